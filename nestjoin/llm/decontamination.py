"""Benchmark decontamination with a distributed positional inverted index.

The index of all training texts is written once to the shared folder. Words of a shard (a slice of documents) are numbered
in a row; for each term the index stores the sorted positions, and its rows are dealt by hash of term into buckets, so that
a lookup reads only the buckets of its terms. Test windows come in blocks of bounded size: the postings of a
block's terms are taken from the index and meet by shard, where a window is looked up from its rarest term: its list, moved by the
term's offset, is intersected with the moved lists of the next rarer terms until it is empty or all terms are done. The same
stored lists answer exact phrases and proximity. Terms are 64-bit hashes of words.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nestjoin.llm.common import cut, input_bytes, map_arrow, pack, remove_folder, shared_folder, unpack, words_of

#: Bytes of benchmark text that are sent to the executors at once; a larger benchmark is matched in blocks.
BLOCK_BYTES = 8 << 20
#: Bytes of texts that make a shard about, and that are indexed at once (a longer text is indexed in pieces).
SHARD_BYTES = 4 << 20
#: Buckets of terms, and bytes of input for which a bucket is kept together in one writing task.
BUCKETS, SPREAD_BYTES = 64, 1 << 30
#: Bytes of words after lower-casing: digits, a to z, and all of non-ASCII characters.
SEPARATORS = np.array([not (0x30 <= b <= 0x39 or 0x61 <= b <= 0x7A or b >= 0x80) for b in range(256)])


def word_list(text: str) -> list[bytes]:
    data = text.encode().lower()
    return [data[a:b] for a, b in zip(*(x.tolist() for x in words_of(data, SEPARATORS)[:2]), strict=True)]


# --- the index of the training texts ---------------------------------------------------------------------------------


def pieces(data: bytes) -> Iterator[bytes]:
    """`data` in pieces of about SHARD_BYTES that no word crosses."""
    at = 0
    while len(data) - at > SHARD_BYTES:
        to = at + SHARD_BYTES
        while to < len(data):
            gap = np.flatnonzero(SEPARATORS[np.frombuffer(data, np.uint8, min(4096, len(data) - to), to)])
            if len(gap):
                to += int(gap[0]) + 1
                break
            to += 4096
        yield data[at : min(to, len(data))]
        at = min(to, len(data))
    yield data[at:]


def postings(hashes: np.ndarray, base: int) -> list[tuple[int, bytes, bytes, bytes]]:
    """By bucket the terms of a row of words, their counts and their sorted positions (from `base` on), packed."""
    order = np.argsort(hashes, kind="stable")
    at = hashes[order]
    first = np.flatnonzero(np.r_[True, at[1:] != at[:-1]]) if len(at) else np.zeros(0, np.int64)
    terms, counts, positions = at[first], np.diff(np.r_[first, len(at)]), (order + base).astype(np.uint32)
    bucket = (terms // np.uint64(2**64 // BUCKETS)).astype(np.int64)
    out = []
    for b in np.unique(bucket).tolist():
        i, j = np.searchsorted(bucket, [b, b + 1])
        held = positions[first[i] : first[j] if j < len(first) else len(at)]
        out.append((b, pack(np.diff(terms[i:j], prepend=np.uint64(0))), pack(counts[i:j].astype(np.uint32)), pack(np.diff(held, prepend=np.uint32(0)))))
    return out


def read_postings(terms: bytes, counts: bytes, positions: bytes, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(numbers, counts, positions) of those terms of a row that are in `wanted` (sorted hashes)."""
    held = np.cumsum(unpack(terms, np.uint64), dtype=np.uint64)
    at = np.minimum(np.searchsorted(wanted, held), max(0, len(wanted) - 1))
    hit = wanted[at] == held if len(wanted) else np.zeros(len(held), bool)
    if not hit.any():
        return at[:0], at[:0], np.zeros(0, np.uint32)
    many = unpack(counts, np.uint32).astype(np.int64)
    return at[hit], many[hit], np.cumsum(unpack(positions, np.uint32), dtype=np.uint32)[np.repeat(hit, many)]


class Index:
    """A stored index: `docs` has (shard, no, id, first, n_words), `rows` has (shard, bucket, terms, counts, positions)."""

    def __init__(self, df: DataFrame, id_col: str, text_col: str):
        spark, self.id_type = df.sparkSession, df.schema[id_col].dataType
        self.spark, self.path = spark, f"{shared_folder(spark)}/index-{uuid.uuid4().hex}"
        rows = df.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
        spread = max(1, input_bytes(df) // SPREAD_BYTES)
        made = map_arrow(rows, _indexed(self.schema()), self.schema()).withColumn("spread", F.pmod(F.xxhash64("shard"), F.lit(spread)))
        made = made.repartition("bucket", "spread").sortWithinPartitions("bucket").drop("spread")
        made.withColumn("kind", F.when(F.col("bucket") < 0, "docs").otherwise("postings")).write.partitionBy("kind").parquet(self.path)

    def schema(self) -> T.StructType:
        text, binary, number = T.StringType(), T.BinaryType(), T.LongType()
        fields = [("shard", text), ("bucket", T.IntegerType()), ("no", T.IntegerType()), ("id", self.id_type), ("first", number), ("n_words", number), ("terms", binary), ("counts", binary), ("positions", binary)]
        return T.StructType([T.StructField(n, t) for n, t in fields])

    def read(self, kind: str) -> DataFrame:
        return self.spark.read.schema(T.StructType([*self.schema(), T.StructField("kind", T.StringType())])).parquet(self.path).where(F.col("kind") == kind)

    @property
    def docs(self) -> DataFrame:
        return self.read("docs").select("shard", "no", "id", "first", "n_words")

    @property
    def rows(self) -> DataFrame:
        return self.read("postings").select("shard", "bucket", "terms", "counts", "positions")

    def drop(self) -> None:
        remove_folder(self.spark, self.path)

    def lookup(self, windows: Windows, task: Callable[[Shard, pa.Table], pa.Table], schema: T.StructType) -> DataFrame:
        """`task` on each shard that holds a term of `windows`: with the lists of these terms and the shard's documents."""
        sent = self.spark.sparkContext.broadcast(windows)
        wanted = sorted(set((windows.hashes // np.uint64(2**64 // BUCKETS)).astype(int).tolist()))

        def lists(batches):
            w = sent.value
            for b in batches:
                got = [(s, *read_postings(*x, w.hashes)) for s, *x in zip(*(b.column(c).to_pylist() for c in (0, 2, 3, 4)), strict=True)]
                got = [(s, pack(t.astype(np.uint32)), pack(n.astype(np.uint32)), pack(p)) for s, t, n, p in got if len(t)]
                if got:
                    yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*got, strict=True), (pa.string(), pa.binary(), pa.binary(), pa.binary()), strict=True)], names=["shard", "terms", "counts", "positions"])

        def meet(docs: pa.Table, found: pa.Table) -> pa.Table:
            return task(Shard(found, docs.sort_by("no"), sent.value), docs.sort_by("no"))

        fields = [T.StructField("shard", T.StringType()), *(T.StructField(c, T.BinaryType()) for c in ("terms", "counts", "positions"))]
        found = map_arrow(self.rows.where(F.col("bucket").isin(wanted)), lists, T.StructType(fields))
        return self.docs.groupBy("shard").cogroup(found.groupBy("shard")).applyInArrow(meet, schema)


def _indexed(schema: T.StructType):
    def work(batches):
        import pyarrow.compute as pc
        from pyspark import TaskContext
        from pyspark.sql.pandas.types import to_arrow_schema

        out, n = to_arrow_schema(schema), 0
        for batch in batches:
            part = np.cumsum(pc.binary_length(batch.column(1)).to_numpy(zero_copy_only=False)) // SHARD_BYTES
            cuts = [0, *(np.flatnonzero(np.diff(part)) + 1).tolist(), batch.num_rows]
            for i, j in zip(cuts[:-1], cuts[1:], strict=True):
                if j == i:
                    continue
                name, base, firsts, sizes = f"{TaskContext.get().partitionId()}/{n}", 0, [], []
                n += 1
                texts = [t.as_py().encode().lower() for t in batch.column(1)[i:j]]
                if len(texts) > 1 and sum(map(len, texts)) <= 2 * SHARD_BYTES:  # the usual slice: all texts at once
                    joined = b"\n".join(texts)
                    starts, _, hashes = words_of(joined, SEPARATORS)
                    bounds = np.searchsorted(starts, np.cumsum([0, *(len(t) + 1 for t in texts)]))
                    firsts, sizes = bounds[:-1].tolist(), np.diff(bounds).tolist()
                    yield from _posting_batches(out, name, postings(hashes, 0))
                else:
                    for t in texts:
                        firsts.append(base)
                        for piece in pieces(t):
                            hashes = words_of(piece, SEPARATORS)[2]
                            yield from _posting_batches(out, name, postings(hashes, base))
                            base += len(hashes)
                        sizes.append(base - firsts[-1])
                none = lambda t: pa.nulls(j - i, t)  # noqa: B023, E731
                yield pa.RecordBatch.from_arrays([
                    pa.array([name] * (j - i)), pa.array([-1 - (TaskContext.get().partitionId() + n) % BUCKETS] * (j - i), pa.int32()), pa.array(range(j - i), pa.int32()), batch.column(0)[i:j].cast(out.field("id").type), pa.array(firsts, pa.int64()),
                    pa.array(sizes, pa.int64()), none(pa.binary()), none(pa.binary()), none(pa.binary()),
                ], schema=out)

    return work


def _posting_batches(out: pa.Schema, name: str, held: list) -> Iterator[pa.RecordBatch]:
    if held:
        buckets, terms, counts, positions = zip(*held, strict=True)
        none = [pa.nulls(len(held), out.field(c).type) for c in ("no", "id", "first", "n_words")]
        yield pa.RecordBatch.from_arrays([pa.array([name] * len(held)), pa.array(buckets, pa.int32()), *none, *(pa.array(x, pa.binary()) for x in (terms, counts, positions))], schema=out)


# --- test windows and their lookup -----------------------------------------------------------------------------------


class Windows:
    """The distinct windows of benchmark items, as term numbers, with the items that hold them."""

    def __init__(self, items: list[tuple[str | None, str | None]], width: int):
        self.names = [str(i) if i is not None else None for i, _ in items]
        found: dict[tuple[bytes, ...], list[int]] = {}
        for n, (_, text) in enumerate(items):
            w = word_list(text or "")
            for i in range(max(1, len(w) - width + 1) if w else 0):
                found.setdefault(tuple(w[i : i + width]), []).append(n)
        windows, self.items = list(found), [sorted(set(x)) for x in found.values()]
        terms = sorted({t for w in windows for t in w})
        hashes = words_of(b" ".join(terms), SEPARATORS)[2] if terms else np.zeros(0, np.uint64)
        order = np.argsort(hashes)
        self.hashes = hashes[order]
        number = {terms[i]: n for n, i in enumerate(order.tolist())}
        self.terms = [np.array([number[t] for t in w]) for w in windows]
        self.flat = np.concatenate(self.terms) if windows else np.zeros(0, np.int64)
        self.starts = np.cumsum([0, *(len(w) for w in self.terms)])[:-1]


class Shard:
    """The lists of test terms in one shard, and where its documents begin and end."""

    def __init__(self, found: pa.Table, docs: pa.Table, windows: Windows):
        self.windows = windows
        got = [[unpack(x, np.uint32) for x in found.column(c).to_pylist()] for c in ("terms", "counts", "positions")]
        terms, counts, positions = (np.concatenate(x) if x else np.zeros(0, np.uint32) for x in got)
        of = np.repeat(terms, counts)
        order = np.lexsort((positions, of))
        self.positions, self.count = positions[order].astype(np.int64), np.bincount(of, minlength=len(windows.hashes))
        self.first = np.concatenate([[0], np.cumsum(self.count)])
        self.begins = docs.column("first").to_numpy()
        self.ends = self.begins + docs.column("n_words").to_numpy()

    def doc(self, positions: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.begins, positions, side="right") - 1

    def list_of(self, term: int) -> np.ndarray:
        return self.positions[self.first[term] : self.first[term + 1]]

    def phrase(self, w: int) -> np.ndarray:
        """Positions at which window `w` starts."""
        terms = self.windows.terms[w]
        order = np.argsort(self.count[terms], kind="stable")
        starts = self.list_of(terms[order[0]]) - order[0]
        for k in order[1:]:
            if not len(starts):
                return starts
            one = self.list_of(terms[k])
            at = np.minimum(np.searchsorted(one, starts + k), len(one) - 1)
            starts = starts[one[at] == starts + k]
        starts = starts[starts >= 0]
        return starts[starts + len(terms) <= self.ends[self.doc(starts)]]

    def near(self, w: int, span: int) -> np.ndarray:
        """Positions of the rarest term of window `w` with each other term at most `span` words away in the same text."""
        terms = self.windows.terms[w]
        order = np.argsort(self.count[terms], kind="stable")
        anchors = self.list_of(terms[order[0]])
        for k in order[1:]:
            one = self.list_of(terms[k])
            if not len(anchors) or not len(one):
                return anchors[:0]
            up = np.minimum(np.searchsorted(one, anchors), len(one) - 1)
            ok = np.zeros(len(anchors), bool)
            for at in (up, np.maximum(up - 1, 0)):
                ok |= (np.abs(one[at] - anchors) <= span) & (self.doc(one[at]) == self.doc(anchors))
            anchors = anchors[ok]
        return anchors

    def present(self) -> list[int]:
        """Windows all of whose terms occur in the shard."""
        if not len(self.windows.flat):
            return []
        return np.flatnonzero(np.minimum.reduceat(self.count[self.windows.flat], self.windows.starts) > 0).tolist()


def blocks(benchmark: DataFrame, width: int, item_col: str, text_col: str) -> Iterator[Windows]:
    """The benchmark in blocks of about BLOCK_BYTES (one block holds at least one item), one at a time. Repeated rows count once."""
    rows = benchmark.select(F.col(item_col).cast("string").alias("i"), F.col(text_col).cast("string").alias("t")).distinct()
    size = rows.agg(F.coalesce(F.sum(F.octet_length("t")), F.lit(0))).first()[0]
    n = size // BLOCK_BYTES + 1
    part = F.pmod(F.xxhash64("i", "t"), F.lit(n))
    for k in range(n):
        yield Windows([(r.i, r.t) for r in (rows if n == 1 else rows.where(part == k)).collect()], width)


SPAN = T.StructType([T.StructField("from", T.LongType()), T.StructField("to", T.LongType())])
HITS = T.StructType([T.StructField("shard", T.StringType()), T.StructField("no", T.IntegerType()), T.StructField("spans", T.ArrayType(SPAN)), T.StructField("items", T.ArrayType(T.StringType()))])


def phrase_hits(index: Index, benchmark: DataFrame, width: int = 10, item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """(shard, no, spans, items) of each document and block with an occurrence of a window; spans don't overlap within a row."""

    def task(shard: Shard, docs: pa.Table) -> pa.Table:
        from pyspark.sql.pandas.types import to_arrow_schema

        spans: dict[int, list[tuple[int, int]]] = {}
        items: dict[int, set[str]] = {}
        for w in shard.present():
            starts = shard.phrase(w)
            for d, s in zip(shard.doc(starts).tolist(), starts.tolist(), strict=True):
                spans.setdefault(d, []).append((s - int(shard.begins[d]), s - int(shard.begins[d]) + len(shard.windows.terms[w])))
                items.setdefault(d, set()).update(x for x in (shard.windows.names[i] for i in shard.windows.items[w]) if x is not None)
        name = docs.column("shard")[0].as_py() if docs.num_rows else ""
        rows = []
        for d, own in sorted(spans.items()):
            merged: list[list[int]] = []
            for a, b in sorted(own):
                if merged and a <= merged[-1][1]:
                    merged[-1][1] = max(b, merged[-1][1])
                else:
                    merged.append([a, b])
            rows.append({"shard": name, "no": d, "spans": [{"from": a, "to": b} for a, b in merged], "items": sorted(items[d])})
        return pa.Table.from_pylist(rows, schema=to_arrow_schema(HITS))

    out = None
    for windows in blocks(benchmark, width, item_col, item_text):
        one = index.lookup(windows, task, HITS)
        out = one if out is None else cut(out).unionByName(one)
    return out


def decontaminate(df: DataFrame, benchmark: DataFrame, width: int = 10, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """(id, n_words, n_hit, n_items, items_sha256, contaminated) of every row.

    A word is hit if it lies in an occurrence of any window of `width` words of an item (of the whole item if it is
    shorter). Null and empty texts have no words; items without words have no windows; an item with a null id hits
    words but can't be listed. Repeated rows and null ids are kept. Blocks of a large benchmark follow one another
    over the same stored index, which is removed in the end.
    """
    index = Index(df, id_col, text_col)
    hits = phrase_hits(index, benchmark, width, item_col, item_text)
    hits = hits.groupBy("shard", "no").agg(F.flatten(F.collect_list("spans")).alias("spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    words = F.size(F.array_distinct(F.flatten(F.transform("spans", lambda s: F.sequence(s["from"], s["to"] - 1)))))
    hits = hits.select("shard", "no", words.cast("long").alias("n_hit"), "items")
    none = F.array().cast("array<string>")
    rows = index.docs.join(hits, ["shard", "no"], "left").withColumns({"n_hit": F.coalesce("n_hit", F.lit(0).cast("long")), "items": F.coalesce("items", none)})
    out = cut(rows.select(
        F.col("id").alias(id_col), "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ",").cast("binary"), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated")
    ))
    index.drop()
    return out


def proximity_matches(df: DataFrame, benchmark: DataFrame, span: int = 20, width: int = 10, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """(id, item, position): words of a text around which all terms of one of an item's windows lie within `span` words."""
    schema = T.StructType([T.StructField("id", df.schema[id_col].dataType), T.StructField("item", T.StringType()), T.StructField("position", T.LongType())])

    def task(shard: Shard, docs: pa.Table) -> pa.Table:
        from pyspark.sql.pandas.types import to_arrow_schema

        ids, rows = docs.column("id").to_pylist(), set()
        for w in shard.present():
            at = shard.near(w, span)
            rows |= {(d, i, p - int(shard.begins[d])) for d, p in zip(shard.doc(at).tolist(), at.tolist(), strict=True) for i in shard.windows.items[w]}
        return pa.Table.from_pylist([{"id": ids[d], "item": shard.windows.names[i], "position": p} for d, i, p in sorted(rows)], schema=to_arrow_schema(schema))

    index, out = Index(df, id_col, text_col), None
    for windows in blocks(benchmark, width, item_col, item_text):
        one = index.lookup(windows, task, schema)
        out = one if out is None else cut(out).unionByName(one)
    out = cut(out.distinct().withColumnRenamed("id", id_col))
    index.drop()
    return out


def keep_clean(df: DataFrame, benchmark: DataFrame, width: int = 10, text_col: str = "text", item_col: str = "item_id", item_text: str = "text") -> DataFrame:
    """The rows, all columns, in which no window of a benchmark item occurs; cases as in `decontaminate`.

    Rows are told apart by two hashes of their text: equal texts have equal verdicts.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    keys = {"_text_a": F.xxhash64(text), "_text_b": F.xxhash64(F.reverse(text), F.length(text))}
    key = F.concat_ws("/", *keys.values())
    hit = decontaminate(df.select(key.alias("key"), text.alias("text")), benchmark, width, "key", "text", item_col, item_text).where("contaminated").select(F.col("key").alias("_hit_key")).distinct()
    return df.join(hit, key == F.col("_hit_key"), "left_anti")
