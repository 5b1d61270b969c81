"""Language-model scores by stupid backoff, computed relationally.

Three relations: (1) each batch of documents gives its distinct n-grams with their counts there, dealt by hash into
buckets; (2) a bucket adds up the counts of equal n-grams over all batches: one partition of the count table; (3) the
count table is joined back to the n-grams of each batch, and scores are summed per document. As batches are counted
before the shuffle, an n-gram that every document holds is one row a batch, so no bucket is hot. N-grams travel as
compressed arrays of hashes (56 bits), not as rows of strings.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestjoin.llm.common import cut, input_bytes, map_arrow, mix, pack, unpack, words_of

#: Bytes of input that one bucket of the count table stands for about, and buckets at least.
BUCKET_BYTES, LEAST_BUCKETS = 4 << 20, 256
#: Bytes of texts that are counted at once, which bounds a task's memory (a longer text is taken alone).
SLICE_BYTES = 4 << 20
BACKOFF = 0.4
SEPARATORS = np.array([b == 0x20 or 0x09 <= b <= 0x0D for b in range(256)])


class Grams:
    """The n-grams of a list of texts: distinct hashes in order, and for each word and length the place of its gram (-1: none)."""

    def __init__(self, texts: list[str], order: int):
        parts = [t.encode().lower() for t in texts]
        data = b"\n".join(parts)
        starts, _, h = words_of(data, SEPARATORS)
        self.bounds = np.searchsorted(starts, np.cumsum([0, *(len(p) + 1 for p in parts)]))
        sizes = np.diff(self.bounds)
        self.doc = np.repeat(np.arange(len(parts)), sizes)
        at = np.arange(len(h)) - np.repeat(self.bounds[:-1], sizes)
        hashes, held, last = [h], [np.ones(len(h), bool)], h
        for k in range(2, order + 1):
            with np.errstate(over="ignore"):
                longer = mix(last[:-1] * np.uint64(0x9E3779B97F4A7C15) + h[1:] + np.uint64(k)) if len(h) else h
            last = np.concatenate([h[:1], longer])
            hashes.append(last)
            held.append(at >= k - 1)
        every = np.concatenate([x[m] for x, m in zip(hashes, held, strict=True)]) >> np.uint64(8)
        del hashes, last, h
        self.distinct, back, self.count = np.unique(every, return_inverse=True, return_counts=True)
        self.place, done = [], 0
        for m in held:
            p = np.full(len(at), -1, np.int32)
            p[m] = back[done : done + m.sum()]
            done += int(m.sum())
            self.place.append(p)

    def cuts(self, bits: int) -> tuple[np.ndarray, np.ndarray]:
        """Those of the 2**bits buckets that have n-grams, and their bounds in `distinct`."""
        bucket = (self.distinct >> np.uint64(56 - bits)).astype(np.int64)
        first = np.flatnonzero(np.diff(bucket, prepend=-1))
        return bucket[first], np.append(first, len(bucket))

    def scores(self, total: np.ndarray) -> tuple[list, list, list, list]:
        """Words, words that back off to single words, seen n-grams of the full order and the sum of log10 scores (single words
        not yet divided by the corpus size), per text. `total`: corpus counts of `distinct`, 0 where pruned."""
        n, order = len(self.doc), len(self.place)
        log, done, single = np.zeros(n), np.zeros(n, bool), np.zeros(n, bool)
        most = np.minimum(np.arange(n) - np.repeat(self.bounds[:-1], np.diff(self.bounds)) + 1, order)
        for k in range(order, 1, -1):
            p = self.place[k - 1]
            open_ = ~done & (p >= 0)
            c = np.where(open_, total[np.maximum(p, 0)], 0)
            hit = np.flatnonzero(c > 0)
            log[hit] = np.log10(c[hit] / np.maximum(total[self.place[k - 2][hit - 1]], c[hit])) + (most[hit] - k) * np.log10(BACKOFF)
            done[hit] = True
        rest = np.flatnonzero(~done)
        log[rest] = np.log10(np.maximum(total[self.place[0][rest]], 1)) + (most[rest] - 1) * np.log10(BACKOFF) if n else 0
        single[rest] = True
        full = done & (most == order) & (total[np.maximum(self.place[-1], 0)] > 0) if n else done
        add = lambda w: np.bincount(self.doc, weights=w, minlength=len(self.bounds) - 1)[: len(self.bounds) - 1]
        return np.diff(self.bounds).tolist(), add(single).astype(int).tolist(), add(full).astype(int).tolist(), add(log).tolist()


def backoff_scores(df: DataFrame, order: int = 3, min_count: int = 2, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_words, n_full, n_single, log10_sum, score) of every row; score is the mean log10 score of a word.

    Words are runs of other characters than ASCII white space in ASCII lower case. All n-grams up to `order` of all
    documents are counted; those found less than `min_count` times are pruned from the table (single words count one then).
    A word is scored by the longest n-gram that is left, times 0.4 for each step down. Null and empty texts have no words
    and score 0. Null ids and repeated rows are kept; an empty table gives an empty result.
    """
    rows = df.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    size = input_bytes(df, BUCKET_BYTES * 16 * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    bits = min(30, max(LEAST_BUCKETS - 1, size // BUCKET_BYTES).bit_length())

    def shards(batches):
        """Slices of at most about SLICE_BYTES with a key that a repeated task gives them again."""
        import pyarrow.compute as pc
        from pyspark import TaskContext

        n = 0
        for b in batches:
            part = np.cumsum(pc.binary_length(b.column(1)).to_numpy(zero_copy_only=False)) // SLICE_BYTES
            at = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), b.num_rows]
            for i, j in zip(at[:-1], at[1:], strict=True):
                if j > i:
                    yield f"{TaskContext.get().partitionId()}/{n}", b.slice(i, j - i)
                    n += 1

    def count(batches):
        for name, b in shards(batches):
            g = Grams(b.column(1).to_pylist(), order)
            buckets, at = g.cuts(bits)
            if not len(buckets):
                continue
            parts = [(g.distinct[i:j], g.count[i:j]) for i, j in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([
                pa.array([name] * len(parts), pa.string()), pa.array(buckets, pa.int32()), pa.array([pack(np.diff(x, prepend=np.uint64(0))) for x, _ in parts], pa.binary()),
                pa.array([pack(n.astype(np.uint32)) for _, n in parts], pa.binary()),
            ], names=["shard", "bucket", "grams", "counts"])

    def keep(batches):
        for name, b in shards(batches):
            sink = pa.BufferOutputStream()
            with pa.ipc.new_stream(sink, b.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as out:
                out.write_batch(b)
            yield pa.RecordBatch.from_arrays([pa.array([name]), pa.array([sink.getvalue().to_pybytes()], pa.binary())], names=["shard", "data"])

    def add(group: pa.Table) -> pa.Table:
        steps, counts = (group.column(c).to_pylist() for c in ("grams", "counts"))
        grams = [np.cumsum(unpack(x, np.uint64), dtype=np.uint64) for x in steps]
        _, back = np.unique(np.concatenate(grams), return_inverse=True)
        total = np.bincount(back, weights=np.concatenate([unpack(x, np.uint32) for x in counts])).astype(np.int64)
        total[total < min_count] = 0
        ends = np.cumsum([len(g) for g in grams])
        return pa.table({"shard": group.column("shard"), "bucket": group.column("bucket"), "totals": pa.array([pack(x.astype(np.uint64)) for x in np.split(total[back], ends[:-1])], pa.binary())})

    out = T.StructType([T.StructField("id", df.schema[id_col].dataType), *(T.StructField(c, T.LongType()) for c in ("n_words", "n_single", "n_full")), T.StructField("part", T.DoubleType())])

    def score(docs: pa.Table, table: pa.Table) -> pa.Table:
        from pyspark.sql.pandas.types import to_arrow_schema

        b = pa.ipc.open_stream(docs.column("data")[0].as_py()).read_all()
        g = Grams(b.column(1).to_pylist(), order)
        got = sorted(zip(table.column("bucket").to_pylist(), table.column("totals").to_pylist(), strict=True))
        total = np.concatenate([unpack(x, np.uint64) for _, x in got]).astype(np.int64) if got else np.zeros(1, np.int64)
        return pa.Table.from_arrays([b.column(0), *(pa.array(x) for x in g.scores(total))], schema=to_arrow_schema(out))

    text, binary = T.StringType(), T.BinaryType()
    made = map_arrow(rows, count, T.StructType([T.StructField("shard", text), T.StructField("bucket", T.IntegerType()), T.StructField("grams", binary), T.StructField("counts", binary)]))
    totals = made.groupBy("bucket").applyInArrow(add, T.StructType([T.StructField("shard", text), T.StructField("bucket", T.IntegerType()), T.StructField("totals", binary)]))
    docs = map_arrow(rows, keep, T.StructType([T.StructField("shard", text), T.StructField("data", binary)]))
    parts = cut(docs.groupBy("shard").cogroup(totals.groupBy("shard")).applyInArrow(score, out))
    words = parts.agg(F.coalesce(F.sum("n_words"), F.lit(0))).first()[0]
    total = F.col("part") - F.col("n_single") * F.lit(float(np.log10(max(1, words))))
    return parts.select(
        F.col("id").alias(id_col), "n_words", "n_full", "n_single", total.alias("log10_sum"), F.when(F.col("n_words") > 0, total / F.col("n_words")).otherwise(F.lit(0.0)).alias("score")
    )
