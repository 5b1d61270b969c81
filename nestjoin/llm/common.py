"""Helpers shared by the training-data operators: table access, Arrow text maps, lineage cuts, byte-level word hashing."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bytes of one Arrow batch sent to Python; bounds a worker's memory whatever the length of the texts.
BATCH_BYTES = 8 << 20
#: The ASCII white space that separates words in the contracts.
SPACES = r"[\x20\x09-\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder that all machines share. A session on one machine that names none gets a temporary one."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        named = context.getConf().get("spark.checkpoint.dir")
        if not named and not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="nestjoin-"))
    return context.getCheckpointDir()


def remove_folder(spark: SparkSession, path: str) -> None:
    """Remove a folder of written tables wherever the path leads."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


#: Tables that `written` made in this session and that nothing has removed yet.
_WRITTEN: list[str] = []


def written(df: DataFrame) -> DataFrame:
    """The rows as a table in the shared folder: lineage is cut, and who reads it reads only the columns needed. The table stays
    until `clear_written`."""
    path = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _WRITTEN.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def clear_written(spark: SparkSession) -> None:
    """Remove the tables of `written`; no DataFrame over them may be used after it."""
    while _WRITTEN:
        remove_folder(spark, _WRITTEN.pop())


def input_bytes(df: DataFrame, unknown: int = 1 << 30) -> int:
    """The plan's estimate of the rows' size; `unknown` where it has none (rows of an RDD, say)."""
    size = int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    return size if size < 1 << 55 else unknown


def pack(a: np.ndarray) -> bytes:
    """Byte planes of an array, compressed."""
    import zstandard

    flat = np.ascontiguousarray(a)
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(flat.view(np.uint8).reshape(len(flat), -1).T).tobytes())


def unpack(data: bytes, dtype) -> np.ndarray:
    import zstandard

    raw = np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8)
    return np.ascontiguousarray(raw.reshape(np.dtype(dtype).itemsize, -1).T).view(dtype).reshape(-1)


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def bounded_batches(spark: SparkSession) -> None:
    """Limit Arrow batches by bytes (a run-time setting), so that a batch of long texts stays small."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    if int(spark.conf.get(key, str(2**31 - 1)).rstrip("bB") or 0) > BATCH_BYTES:
        spark.conf.set(key, str(BATCH_BYTES))


def map_arrow(df: DataFrame, work: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: T.StructType) -> DataFrame:
    bounded_batches(df.sparkSession)
    return df.mapInArrow(work, schema)


def map_texts(df: DataFrame, id_col: str, text_col: str, make: Callable[[], Callable[[list[str]], list]], fields: list[T.StructField]) -> DataFrame:
    """One output row per input row: the id and what `make()` computes from the texts (null texts come as empty).

    `make` runs once a task; the function that it returns gets a list of texts and gives one list or array for each of `fields`.
    """
    schema = T.StructType([T.StructField(id_col, df.schema[id_col].dataType), *fields])
    narrow = df.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))

    def work(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        out, of = to_arrow_schema(schema), make()
        for batch in batches:
            if batch.num_rows:
                made = of(batch.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([batch.column(0).cast(out.field(0).type), *(pa.array(x, type=f.type) for x, f in zip(made, list(out)[1:], strict=True))], schema=out)

    return map_arrow(narrow, work, schema)


def filter_texts(df: DataFrame, text_col: str, make: Callable[[], Callable[[list[str]], list[bool]]]) -> DataFrame:
    """The rows of `df`, all columns, whose text (null: empty) the function that `make()` returns keeps."""
    at = df.columns.index(text_col)

    def work(batches):
        keeps = make()
        for batch in batches:
            if batch.num_rows:
                yield batch.filter(pa.array(keeps([t or "" for t in batch.column(at).to_pylist()]), pa.bool_()))

    return map_arrow(df, work, df.schema)


def fold(id_col: Column, parts: int) -> Column:
    """crc32 of the id as text, modulo `parts`; null ids give null."""
    return F.crc32(id_col.cast("string")) % parts


def training_rows(documents: DataFrame, labels: DataFrame, label: str, parts: int, held: int, bound: int) -> DataFrame:
    """(text, y) of at most `bound` labelled documents whose fold is not `held`.

    Labels of one document are merged by their maximum; null ids and labels are left out. The sample is the `bound`
    smallest hashes of doc_id, so it is the same in every run and its broadcast has a proven size (16 bytes a row).
    """
    chosen = (
        labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull() & (fold(F.col("doc_id"), parts) != held))
        .groupBy(F.col("doc_id").alias("labelled")).agg(F.max(label).cast("int").alias("y"))
        .orderBy(F.xxhash64("labelled"), "labelled").limit(bound)
    )
    texts = documents.select("doc_id", F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    return texts.join(F.broadcast(chosen), F.col("doc_id") == F.col("labelled")).select("doc_id", "text", "y")


# --- words of many texts at once -------------------------------------------------------------------------------------

_P = np.uint64(0x9E3779B97F4A7C15)  # odd, so it has an inverse modulo 2**64
_P_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))


def _powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    with np.errstate(over="ignore"):
        return np.cumprod(out, dtype=np.uint64)


_TABLE: dict[str, np.ndarray] = {}


def _power_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    if "up" not in _TABLE or len(_TABLE["up"]) < n:
        _TABLE["up"], _TABLE["down"] = _powers(_P, n + n // 4), _powers(_P_INV, n + n // 4)
    return _TABLE["up"], _TABLE["down"]


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser that spreads each bit of a 64-bit word over all."""
    with np.errstate(over="ignore"):
        h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
        return h ^ (h >> np.uint64(32))


#: Bytes whose words are found at once; bounds the working memory (a single longer word is taken whole).
CHUNK = 1 << 20


def words_of(data: bytes, separators: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and 64-bit hashes of the maximal runs of bytes that aren't `separators` (a table of 256 booleans)."""
    raw, at, found = np.frombuffer(data, np.uint8), 0, []
    while at < len(raw):
        to, step = min(len(raw), at + CHUNK), CHUNK
        while to < len(raw):
            back = np.flatnonzero(separators[raw[max(at, to - step) : to]])
            if len(back):
                to = max(at, to - step) + int(back[-1]) + 1
                break
            to, step = min(len(raw), to + step), step * 2
        starts, ends, hashes = _words(raw[at:to], separators)
        found.append((starts + at, ends + at, hashes))
        at = to
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
    return tuple(np.concatenate(x) for x in zip(*found, strict=True))


def _words(raw: np.ndarray, separators: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    inside = np.zeros(len(raw) + 2, np.int8)
    inside[1:-1] = ~separators[raw]
    edges = np.diff(inside)
    starts, ends = np.flatnonzero(edges == 1), np.flatnonzero(edges == -1)
    up, down = _power_tables(len(raw) + 1)
    with np.errstate(over="ignore"):
        sums = np.zeros(len(raw) + 1, np.uint64)
        np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], out=sums[1:])
        return starts, ends, mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(np.uint64))
