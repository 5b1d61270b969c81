"""Interval numbers from path keys, durable gaps, and the audit of a forest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def number_from_paths(df: DataFrame, doc: str = "doc_id", path: str = "path") -> DataFrame:
    """Adds start, end and level to rows with an array path (the root's has one step); siblings are ordered by their step.

    A subtree's size is the count of paths that the own path begins: prefixes are counted with a map-side combine. With
    preorder rank r and level l, start = 2r - l + 2: r elements opened before, r - (l - 1) of them closed. The join is told to shuffle: sizes of generated paths are underestimated, and a broadcast
    list would have to fit the driver.
    """
    counts = df.select(doc, F.explode(F.transform(F.sequence(F.lit(1), F.size(path)), lambda k: F.slice(path, 1, k))).alias("prefix")).groupBy(doc, "prefix").agg(F.count("*").alias("size"))
    ranked = df.withColumn("rank", F.row_number().over(W.partitionBy(doc).orderBy(path)) - 1).withColumn("level", F.size(path))
    sized = ranked.hint("merge").join(counts.withColumnRenamed("prefix", path), [doc, path])
    start = (2 * F.col("rank") - F.col("level") + 2).cast("long")
    return sized.withColumn("start", start).withColumn("end", (start + 2 * F.col("size") - 1).cast("long")).drop("rank", "size")


def with_gaps(elements: DataFrame, gap: int) -> DataFrame:
    """Numbers with room for `gap` - 1 later insertions between two of them."""
    return elements.withColumns({"start": F.col("start") * gap, "end": F.col("end") * gap})


def renumber(elements: DataFrame) -> DataFrame:
    """Numbers without gaps in the same order, for a document whose gaps are full."""
    marks = elements.select("doc_id", F.col("start").alias("old")).unionByName(elements.select("doc_id", F.col("end").alias("old")))
    fresh = marks.distinct().withColumn("new", F.row_number().over(W.partitionBy("doc_id").orderBy("old")).cast("long"))
    named = lambda c: fresh.withColumnsRenamed({"old": c, "new": f"new_{c}"})
    moved = elements.join(named("start"), ["doc_id", "start"]).join(named("end"), ["doc_id", "end"])
    return moved.withColumns({"start": F.col("new_start"), "end": F.col("new_end")}).select(*elements.columns)


def number_balanced(tokens: DataFrame) -> DataFrame:
    """(doc_id, tag, start, end, level) of tokens (doc_id, at, token) such as <li and </li, by windows alone.

    A running sum of opens and closes gives the level; on each level the next token closes what the last one opened. Tokens that
    don't pair so (a page cut off) give no element.
    """
    opens = ~F.col("token").startswith("</")
    line = W.partitionBy("doc_id").orderBy("at").rowsBetween(W.unboundedPreceding, 0)
    run = F.sum(F.when(opens, 1).otherwise(-1)).over(line)
    level = tokens.select("doc_id", F.col("at").cast("long").alias("start"), opens.alias("opens"), F.regexp_replace(F.lower("token"), "[</]", "").alias("tag"), F.when(opens, run).otherwise(run + 1).cast("int").alias("level"))
    after = W.partitionBy("doc_id", "level").orderBy("start")
    paired = level.withColumns({"end": F.lead("start").over(after), "closes": ~F.lead("opens").over(after), "other": F.lead("tag").over(after)})
    return paired.where("opens and closes and other = tag").select("doc_id", "tag", "start", "end", "level")


def audit(elements: DataFrame) -> DataFrame:
    """One row (rule, violations): empty intervals, repeated starts, crossing intervals, levels that aren't the open count."""
    order = W.partitionBy("doc_id").orderBy("start", F.desc("end"))
    opened = elements.select("doc_id", "level", F.col("start").alias("at"), F.lit(1).alias("step")).unionByName(elements.select("doc_id", F.lit(None).cast("int").alias("level"), F.col("end").alias("at"), F.lit(-1).alias("step")))
    depth = opened.withColumn("open", F.sum("step").over(W.partitionBy("doc_id").orderBy("at", "step").rowsBetween(W.unboundedPreceding, 0)))
    by_level = W.partitionBy("doc_id", "level").orderBy("start")
    rules = {
        "empty": elements.where("end <= start"),
        "repeated": elements.withColumn("p", F.lag("start").over(order)).where("p = start"),
        "crossing": elements.withColumn("p", F.lag("end").over(by_level)).where("p >= start"),
        "level": depth.where("step = 1 and open <> level"),
    }
    out = None
    for rule, rows in rules.items():
        one = rows.agg(F.count("*").alias("violations")).select(F.lit(rule).alias("rule"), "violations")
        out = one if out is None else out.unionByName(one)
    return out
