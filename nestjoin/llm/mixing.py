"""Mixing sources to target weights by a low-discrepancy schedule. DataFrame functions only.

Slot k of the schedule is the point frac(k * golden ratio); cumulative target shares map it to a source, and slots are
ranked within their source. Each source is shuffled (by a hash of its ids) and cut into equal blocks of its own size. Slot
number r of a source takes its block r, going round the blocks again when they are used up; joining the blocks
with their numbers of uses gives the words that each document gives to the mix. The words that a source's slots leave open,
less than a few of its blocks, or all of a source too small for a slot, follow where the last slot ended: the
words taken of each source are its target, rounded.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from nestjoin.llm.common import SPACES, cut

#: Slots that the schedule has about; fixed, so the schedule stays small and only its blocks grow with the data.
SLOTS = 1 << 17
#: Buckets into which each source is dealt for its running sum, so that a hot source isn't one task.
BUCKETS = 1024
#: Bins of the unit interval that bring points and source intervals together by an equal key.
BINS = 4096
GOLDEN = 0.6180339887498949


def word_count(text: Column) -> Column:
    """Runs of other characters than ASCII white space; null and empty texts have none."""
    t = F.coalesce(text.cast("string"), F.lit(""))
    return F.size(F.array_remove(F.split(t, f"{SPACES}+"), "")).cast("long")


def targets(totals: DataFrame, weights: Sequence[float], cap: float) -> DataFrame:
    """(source, source_size, target) from (source, source_size): shares by weight, at most `cap` times the source's size.

    Sources are ordered by code point with null last and take `weights` in turn. With sources in order of size / weight,
    those below the water line are full; assuming too many or too few of them full gives a lower line, so it is the maximum.
    """
    one = W.partitionBy(F.lit(0))
    order = one.orderBy(F.col("source").asc_nulls_last())
    given = totals.withColumn("place", F.row_number().over(order)).withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), ((F.col("place") - 1) % len(weights) + 1).cast("int")))
    full = given.withColumns({"most": F.col("source_size") * float(cap), "ratio": F.col("source_size") / F.col("weight")})
    below = one.orderBy("ratio", "place").rowsBetween(W.unboundedPreceding, -1)
    line = full.withColumns({
        "before": F.coalesce(F.sum("most").over(below), F.lit(0.0)),
        "rest": F.sum("weight").over(one) - F.coalesce(F.sum("weight").over(below), F.lit(0.0)),
        "all": F.sum("source_size").over(one),
    })
    level = (F.col("all") - F.col("before")) / F.col("rest")
    filled = line.withColumn("level", F.max(level).over(one))
    return filled.select("source", "place", "source_size", F.least("most", F.col("level") * F.col("weight")).alias("target"))


def schedule(shares: DataFrame, slots: Column, total_slots: int = 4 * SLOTS) -> DataFrame:
    """(place, slot, rank): the source of each slot below `slots` and its rank within it, by golden-ratio points.

    `shares` has (place, low, high): disjoint intervals that cover [0, 1). Points and intervals meet by bins.
    """
    points = shares.sparkSession.range(total_slots).select(F.col("id").alias("slot"), (F.col("id") * F.lit(GOLDEN) % 1).alias("u")).withColumn("bin", F.floor(F.col("u") * BINS))
    spans = shares.withColumn("slots", slots).select("place", "low", "high", "slots", F.explode(F.sequence(F.floor(F.col("low") * BINS), F.floor(F.least(F.col("high"), F.lit(1 - 1e-12)) * BINS))).alias("bin"))
    hit = points.join(spans, "bin").where((F.col("u") >= F.col("low")) & (F.col("u") < F.col("high")) & (F.col("slot") < F.col("slots")))
    # ranks in two steps: slots fall into ranges, and a source's ranks start anew after the counts of earlier ranges
    part = hit.withColumn("range", F.floor(F.col("slot") / max(1, total_slots // 64)))
    counts = part.groupBy("place", "range").agg(F.count("*").alias("n")).withColumn("start", F.sum("n").over(W.partitionBy("place").orderBy("range")) - F.col("n"))
    ranked = part.withColumn("r", F.row_number().over(W.partitionBy("place", "range").orderBy("slot")) - 1)
    return ranked.join(counts, ["place", "range"]).select("place", "slot", (F.col("start") + F.col("r")).alias("rank"))


def mix(df: DataFrame, weights: Sequence[float] = (5, 2, 1), cap: float = 3, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", keep: Sequence[str] = ()) -> DataFrame:
    """(id, size, source_size, target, taken) of every row, and the columns `keep`.

    Texts are read once: the narrow sizes are checkpointed. The shuffle order is by hash of id and source, and of equal
    rows any order gives the same numbers, so reruns agree. A null source is a source of its own, the last; rows without
    words take 0. A single document longer than a block is cut over several blocks. An empty table gives an empty result.
    """
    base = cut(df.select(
        *[F.col(c).alias(f"kept_{i}") for i, c in enumerate(keep)], F.col(id_col).alias("id"), F.col(source_col).cast("string").alias("source"), word_count(F.col(text_col)).alias("size"),
    ).withColumn("key", F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n"))).withColumn("h", F.xxhash64(F.col("id").cast("string"), "key")).withColumn("bucket", F.pmod(F.col("h"), F.lit(BUCKETS))))
    sums = base.groupBy("key", "source", "bucket").agg(F.sum("size").alias("sum"))
    goal = targets(sums.groupBy("source").agg(F.sum("sum").alias("source_size")), weights, cap)
    one = W.partitionBy(F.lit(0))
    goal = goal.withColumn("all", F.sum("target").over(one)).withColumn("block", F.greatest(F.lit(1), F.floor(F.col("all") / SLOTS)).cast("long"))
    goal = goal.withColumn("high", F.coalesce(F.sum("target").over(one.orderBy("place")) / F.col("all"), F.lit(0.0))).withColumn("low", F.coalesce(F.lag("high").over(one.orderBy("place")), F.lit(0.0)))
    goal = cut(goal.withColumn("key", F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n"))).drop("source"))
    slots = cut(schedule(goal.where(F.col("high") > F.col("low")), F.ceil(F.col("all") / F.col("block")).cast("long")))
    # each source has blocks of its own size, so many that its slots take its target or less; what is left follows by words
    goal = goal.join(slots.groupBy("place").agg(F.count("*").alias("slots")), "place", "left").fillna(0, ["slots"])
    goal = goal.withColumns({"goal": F.round("target").cast("long"), "blocks": F.greatest(F.lit(1), F.when(F.col("target") > 0, F.ceil(F.col("slots") * F.col("source_size") / F.col("target")))).cast("long"), "n": F.greatest(F.lit(1), "source_size")})
    goal = cut(goal.withColumn("reached", F.floor(F.col("slots") / F.col("blocks")) * F.col("source_size") + F.expr("(slots % blocks) * source_size div blocks")))
    # uses of each block: ranks go round the blocks of their source
    uses = slots.join(goal.select("place", "blocks"), "place").groupBy("place", (F.col("rank") % F.col("blocks")).alias("no")).agg(F.count("*").alias("uses"))
    # positions of documents in their shuffled source: the start of a bucket, then a running sum within it
    starts = sums.select("key", "bucket", (F.sum("sum").over(W.partitionBy("key").orderBy("bucket")) - F.col("sum")).alias("start")).join(goal.select("key", "place", "source_size", "target", "n", "blocks", "goal", "reached"), "key")
    local = W.partitionBy("key", "bucket").orderBy("h", F.col("id").cast("string"), "size")
    placed = base.withColumns({"until": F.sum("size").over(local.rowsBetween(W.unboundedPreceding, 0)), "no_in_bucket": F.row_number().over(local)}).join(starts, ["key", "bucket"])
    placed = placed.withColumn("to", F.col("start") + F.col("until")).withColumn("from", F.col("to") - F.col("size"))
    # block i holds the words from i * n / blocks up to (i + 1) * n / blocks, rounded down
    block_of = "((({0} + 1) * blocks - 1) div n)"
    pieces = placed.withColumn("no", F.explode(F.expr(f"sequence({block_of.format('`from`')}, {block_of.format('greatest(`from`, `to` - 1)')})")))
    words = F.least("to", F.expr("(no + 1) * n div blocks")) - F.greatest("from", F.expr("no * n div blocks"))
    joined = pieces.withColumn("words", words).join(uses, ["place", "no"], "left")
    carried = [f"kept_{i}" for i in range(len(keep))]
    whole = joined.groupBy("key", "bucket", "no_in_bucket").agg(*[F.first(c).alias(c) for c in [*carried, "id", "size", "source_size", "target", "from", "n", "goal", "reached"]], F.sum(F.col("words") * F.coalesce("uses", F.lit(0))).alias("taken"))
    taken = F.col("taken") + going_round("goal") - going_round("reached")
    return whole.select(F.col("id").alias(id_col), *[F.col(k).alias(c) for k, c in zip(carried, keep, strict=True)], "size", "source_size", F.col("target").cast("double").alias("target"), taken.cast("long").alias("taken"))


def keep_taken(df: DataFrame, id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", **options) -> DataFrame:
    """The rows, all columns, that the mix takes words of, with size, source_size, target and taken (these replace columns of the same names).

    Rows that are equal in id, source and text share what the mix takes of them evenly, rounded up; none is doubled.
    """
    tag = lambda c: F.coalesce(F.concat(F.lit("v"), F.col(c).cast("string")), F.lit("n"))
    key = F.xxhash64(F.coalesce(F.col(text_col).cast("string"), F.lit("")), tag(id_col), tag(source_col))
    made = ["size", "source_size", "target", "taken"]
    rows = df.drop(*made).withColumns({"_tag": tag(id_col), "_key": key})
    mixed = mix(rows.select(id_col, source_col, text_col, "_tag", "_key"), id_col=id_col, source_col=source_col, text_col=text_col, keep=["_tag", "_key"], **options)
    once = mixed.groupBy("_tag", "_key").agg(*[F.first(c).alias(c) for c in made[:3]], F.ceil(F.avg("taken")).alias("taken")).where("taken > 0")
    return rows.join(once, ["_tag", "_key"]).select(*[c for c in df.columns if c not in made], *made)


def going_round(words: str) -> Column:
    """Words of a document (`from`, `size`) among the first `words` of its source, read round and round (`n` words a round)."""
    return F.expr(f"({words} div n) * size + greatest(0, least(size, {words} % n - `from`))")
