"""Containment links among the elements of one tag: depth, parent, first child, right sibling, next element after."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


#: Numbers of one chunk of the line: windows go over a chunk, and one carried row a chunk links them.
CHUNK = 1 << 16
GROUP = ["doc_id", "tag"]


def line_up(elements: DataFrame, width: int = CHUNK) -> DataFrame:
    """Both marks of every element, (doc_id, tag, at, start, opens), with how many of the tag are open there (depth), have
    started until there (opened) and the first start after it (following)."""
    each = F.explode(F.array(F.struct(F.col("start").alias("at"), F.lit(True).alias("opens")), F.struct(F.col("end").alias("at"), F.lit(False).alias("opens"))))
    marks = elements.select(*GROUP, "start", each.alias("x")).select(*GROUP, "start", "x.at", "x.opens").withColumn("chunk", F.floor(F.col("at") / width))
    step, begun = F.when(F.col("opens"), 1).otherwise(-1), F.when(F.col("opens"), F.col("at"))
    per = marks.groupBy(*GROUP, "chunk").agg(F.sum(step).alias("d"), F.count(begun).alias("n"), F.min(begun).alias("f"))
    chunks = W.partitionBy(*GROUP).orderBy("chunk")
    earlier, later = chunks.rowsBetween(W.unboundedPreceding, -1), chunks.rowsBetween(1, W.unboundedFollowing)
    carried = per.select(*GROUP, "chunk", F.coalesce(F.sum("d").over(earlier), F.lit(0)).alias("d0"), F.coalesce(F.sum("n").over(earlier), F.lit(0)).alias("n0"), F.min("f").over(later).alias("f0"))
    own = W.partitionBy(*GROUP, "chunk").orderBy("at")
    upto, beyond = own.rowsBetween(W.unboundedPreceding, 0), own.rowsBetween(1, W.unboundedFollowing)
    told = marks.withColumns({"d": F.sum(step).over(upto), "n": F.count(begun).over(upto), "f": F.min(begun).over(beyond)}).join(carried, [*GROUP, "chunk"])
    return told.select(*GROUP, "at", "start", "opens", (F.col("d") + F.col("d0")).cast("int").alias("depth"), (F.col("n") + F.col("n0")).alias("opened"), F.coalesce("f", "f0").alias("following"))


def depths(elements: DataFrame, width: int = CHUNK) -> DataFrame:
    """Adds depth: how many elements of the tag are open at the start, the own one included (running sum of opens and closes)."""
    return elements.join(line_up(elements, width).where("opens").select(*GROUP, "start", "depth"), [*GROUP, "start"])


def forest(elements: DataFrame, width: int = CHUNK) -> DataFrame:
    """Adds depth, parent_start, first_child_start, right_sibling_start, next_after and subtree_size (elements of the tag, itself included).

    No window holds more than `width` numbers of a document, but for tables of one row a chunk and depth.
    """
    line = line_up(elements, width)
    opens = line.where("opens").select(*GROUP, "start", "depth", F.col("opened").alias("place"), "following")
    closes = line.where("not opens").select(*GROUP, "start", F.col("opened").alias("until"), F.col("following").alias("next_after"))
    rows = elements.join(opens, [*GROUP, "start"]).join(closes, [*GROUP, "start"])
    rows = rows.withColumns({"first_child_start": F.when(F.col("following") < F.col("end"), F.col("following")), "subtree_size": F.col("until") - F.col("place") + 1}).drop("following", "until", "place")
    # a parent is the last element one level up; every element takes part in its own pair of levels and in that of its children
    roles = rows.withColumn("chunk", F.floor(F.col("start") / width)).select("*", F.explode(F.array(F.struct(F.col("depth").alias("pair"), F.lit(True).alias("child")), F.struct((F.col("depth") + 1).alias("pair"), F.lit(False).alias("child")))).alias("role")).select("*", "role.*").drop("role")
    above = F.when(~F.col("child"), F.col("start"))
    tops = roles.groupBy(*GROUP, "pair", "chunk").agg(F.max(above).alias("m"))
    carried = tops.select(*GROUP, "pair", "chunk", F.max("m").over(W.partitionBy(*GROUP, "pair").orderBy("chunk").rowsBetween(W.unboundedPreceding, -1)).alias("m0"))
    earlier = W.partitionBy(*GROUP, "pair", "chunk").orderBy("start").rowsBetween(W.unboundedPreceding, -1)
    linked = roles.withColumn("m", F.max(above).over(earlier)).where("child").join(carried, [*GROUP, "pair", "chunk"]).withColumn("parent_start", F.greatest("m", "m0")).drop("m", "m0", "pair", "chunk", "child")
    # what starts first after an end is the right sibling if it has the same parent
    follower = linked.select(*GROUP, F.col("start").alias("next_after"), F.col("parent_start").alias("_their_parent"), F.lit(True).alias("_there"))
    linked = linked.join(follower, [*GROUP, "next_after"], "left")
    same = F.col("_there") & F.col("parent_start").eqNullSafe(F.col("_their_parent"))
    return linked.withColumn("right_sibling_start", F.when(same, F.col("next_after"))).drop("_their_parent", "_there")


def statistics(links: DataFrame) -> DataFrame:
    """(doc_id, tag, elements, max_depth, max_span, trees, useful_trees): useful trees have two elements or more."""
    span = links.groupBy("doc_id", "tag", F.coalesce("parent_start", F.lit(-1)).alias("p")).agg(F.count("*").alias("children"))
    widest = span.groupBy("doc_id", "tag").agg(F.max("children").alias("max_span"))
    root = F.col("parent_start").isNull()
    return links.groupBy("doc_id", "tag").agg(F.count("*").alias("elements"), F.max("depth").alias("max_depth"), F.sum(root.cast("long")).alias("trees"), F.sum((root & (F.col("subtree_size") > 1)).cast("long")).alias("useful_trees")).join(widest, ["doc_id", "tag"])


def pages(links: DataFrame, records: int, width: int = CHUNK) -> DataFrame:
    """Adds page and slot in the tag's list, in order of document and start, and the right sibling's page.

    Places are counted within chunks of the line, and a running sum over a table of one row a chunk is added.
    """
    rows = links.withColumn("chunk", F.floor(F.col("start") / width))
    sizes = rows.groupBy(*GROUP, "chunk").agg(F.count("*").alias("n"))
    base = sizes.select(*GROUP, "chunk", (F.sum("n").over(W.partitionBy("tag").orderBy("doc_id", "chunk")) - F.col("n")).alias("base"))
    at = F.row_number().over(W.partitionBy(*GROUP, "chunk").orderBy("start")) - 1
    placed = rows.withColumn("at", at).join(base, [*GROUP, "chunk"]).withColumn("at", F.col("at") + F.col("base"))
    placed = placed.withColumns({"page": F.floor(F.col("at") / records).cast("long"), "slot": (F.col("at") % records).cast("int")}).drop("at", "base", "chunk")
    target = placed.select(*GROUP, F.col("start").alias("right_sibling_start"), F.col("page").alias("sibling_page"))
    return placed.join(target, [*GROUP, "right_sibling_start"], "left")


def prune_links(placed: DataFrame, policy: str = "cross_page", size: int = 100) -> DataFrame:
    """Keeps a right sibling only if it lies on another page, or follows a subtree of more than `size` elements."""
    useful = F.col("sibling_page") != F.col("page") if policy == "cross_page" else F.col("subtree_size") > size
    return placed.withColumn("kept_sibling", F.when(useful, F.col("right_sibling_start")))


def link_census(placed: DataFrame) -> DataFrame:
    """(tag, links, cross_page, large_subtree) counts."""
    has = F.col("right_sibling_start").isNotNull()
    count = lambda c: F.sum((has & c).cast("long"))
    return placed.groupBy("tag").agg(count(F.lit(True)).alias("links"), count(F.col("sibling_page") != F.col("page")).alias("cross_page"), count(F.col("subtree_size") > 100).alias("large_subtree"))


def audit_links(links: DataFrame) -> DataFrame:
    """(rule, violations): a first child that isn't inside its parent, a right sibling that begins inside or isn't the next of its parent, subtrees that don't add up."""
    first = links.where("first_child_start is not null and not (start < first_child_start and first_child_start < end)")
    own = links.select(*GROUP, F.col("start").alias("right_sibling_start"), F.col("parent_start").alias("their_parent"))
    sibling = links.where("right_sibling_start is not null").join(own, [*GROUP, "right_sibling_start"], "left")
    sibling = sibling.where((F.col("right_sibling_start") < F.col("end")) | ~F.col("parent_start").eqNullSafe(F.col("their_parent")))
    inside = links.where("parent_start is not null").groupBy(*GROUP, F.col("parent_start").alias("start")).agg(F.sum("subtree_size").alias("inside"))
    subtree = links.join(inside, [*GROUP, "start"], "left").where(F.col("subtree_size") != F.coalesce("inside", F.lit(0)) + 1)
    out = None
    for rule, rows in (("child", first), ("sibling", sibling), ("subtree", subtree)):
        one = rows.agg(F.count("*").alias("violations")).select(F.lit(rule).alias("rule"), "violations")
        out = one if out is None else out.unionByName(one)
    return out
