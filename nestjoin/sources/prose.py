"""Elements of plain texts: doc, line, sentence and word on the axis of characters."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestjoin.sources.dom import ELEMENT

#: Numbers a character has, so that elements of all levels that cover the same characters still nest.
SCALE = 16
WORD = re.compile(r"[^\x20\x09-\x0D]+")
PIECE = re.compile(r"[^\n]+")
SENTENCE_END = re.compile(r"([.!?]) ")
#: Elements of a batch that goes back to the engine, however long a text is.
BATCH = 1 << 16


def number_text(text: str | None) -> Iterator[tuple[str, int, int, int]]:
    """(tag, start, end, level). Lines end at line feeds, sentences there and at a space after a full stop or mark; empty ones are
    no elements. A null or empty text is a doc alone."""
    t = text or ""
    yield "doc", 1, SCALE * max(len(t), 1) - 1, 1
    for level, tag, pattern, body in ((2, "line", PIECE, t), (3, "sentence", PIECE, SENTENCE_END.sub(r"\1\n", t)), (4, "word", WORD, t)):
        for m in pattern.finditer(body):
            yield tag, SCALE * m.start() + level, SCALE * m.end() - level, level


def prose(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Elements of every text; a narrow map. `id_col` is a key: rows of equal ids would share one axis."""

    def work(batches):
        from pyspark.sql.pandas.types import to_arrow_schema

        schema, rows = to_arrow_schema(ELEMENT), []

        def packed():
            return pa.RecordBatch.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*rows, strict=True) if rows else [[]] * 5, schema, strict=True)], schema=schema)

        for b in batches:
            for i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                for e in number_text(t):
                    rows.append((i, *e))
                    if len(rows) == BATCH:
                        yield packed()
                        rows.clear()
        yield packed()

    return docs.select(F.col(id_col).cast("long"), F.col(text_col)).mapInArrow(work, ELEMENT)


def passages(docs: DataFrame, items: DataFrame, key: int = 5) -> DataFrame:
    """(doc_id, tag, start, end) of each place where the text of an item (text) occurs in a document (doc_id, text), told once.

    The first `key` terms of an item, fewer if it has fewer, find its documents by an equi-join of hashes; the text itself then decides.
    Occurrences of one item don't overlap, and their first terms stand whole in the text; items without a term are none.
    """
    terms = lambda c: F.regexp_extract_all(c, F.lit(r"[\p{L}\p{N}]+"), F.lit(0))
    hashed = lambda w, i, k: F.xxhash64(F.array_join(F.slice(w, i, k), " "))
    items = items.where("text is not null").select(F.col("text").alias("p"), terms(F.col("text")).alias("w")).where(F.size("w") > 0).distinct()
    items = items.select("p", F.least(F.size("w"), F.lit(key)).alias("k"), hashed(F.col("w"), F.lit(1), F.least(F.size("w"), F.lit(key))).alias("h"))
    widths = sorted(r.k for r in items.select("k").distinct().collect())  # at most `key` numbers
    said = docs.where("text is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    w = said.select("doc_id", terms(F.col("text")).alias("w"))
    found = w.sparkSession.createDataFrame([], "doc_id long, p string")
    for k in widths:
        windows = F.transform(F.sequence(F.lit(1), F.size("w") - k + 1), lambda i: hashed(F.col("w"), i, F.lit(k)))  # noqa: B023
        at = w.where(F.size("w") >= k).select("doc_id", F.explode(F.array_distinct(windows)).alias("h"))
        found = found.unionByName(at.join(items.where(F.col("k") == k), "h").select("doc_id", "p"))
    quoted = F.concat(F.lit("\\Q"), F.replace("p", F.lit("\\E"), F.lit("\\E\\\\E\\Q")), F.lit("\\E"))
    sizes = F.transform(F.split("text", quoted, F.lit(-1)), F.length)
    pairs = said.join(found.distinct(), "doc_id").select("doc_id", F.length("p").alias("n"), sizes.alias("s")).where(F.size("s") > 1)
    begin = lambda i: F.aggregate(F.slice("s", 1, i), F.lit(0), lambda a, x: a + x) + (i - 1) * F.col("n")
    each = pairs.select("doc_id", "n", F.explode(F.transform(F.sequence(F.lit(1), F.size("s") - 1), begin)).alias("b"))
    return each.select("doc_id", F.lit("passage").alias("tag"), (SCALE * F.col("b").cast("long") + 1).alias("start"), (SCALE * (F.col("b") + F.col("n")).cast("long") - 1).alias("end")).distinct()
