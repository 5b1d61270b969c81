"""Structural joins on element DataFrames: (doc_id, start, end, level, ...). DataFrame plans for scale, kernels where costs are asked."""

from __future__ import annotations

import re
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from nestjoin.functions.containment import PageLayout, contains, is_parent
from nestjoin.operators import kernels, streamed

PAIR = ["doc_id", "a_start", "a_end", "a_level", "d_start", "d_end", "d_level"]
KEYS = ["doc_id", "start", "end", "level"]
#: Width of a bin on the number line: an ancestor is copied to the bins that it touches, a descendant lies in one.
BIN = 4096
#: Rows of both lists that an explicit nested-loop join takes at most.
BRUTE_ROWS = 50_000_000


def side(e: DataFrame, p: str) -> DataFrame:
    return e.select("doc_id", *[F.col(c).alias(f"{p}_{c}") for c in KEYS[1:]])


def axis_filter(pairs: DataFrame, axis: str) -> DataFrame:
    return pairs.where(is_parent(F.col("a_level"), F.col("d_level"))) if axis == "child" else pairs


def brute(a: DataFrame, d: DataFrame, axis: str = "descendant") -> DataFrame:
    """Theta join within documents: the truth that the others are tested against; an error for lists beyond BRUTE_ROWS."""
    if a.count() + d.count() > BRUTE_ROWS:
        raise ValueError(f"a nested loop over more than {BRUTE_ROWS} rows; use another strategy")
    pairs = side(a, "a").join(side(d, "d"), "doc_id").where(contains(F.col("a_start"), F.col("a_end"), F.col("d_start")))
    return axis_filter(pairs, axis).select(*PAIR)


def binned(a: DataFrame, d: DataFrame, axis: str = "descendant", width: int = BIN) -> DataFrame:
    """Equi-join on (document, bin) with the containment test as residual; a giant document is as parallel as many small ones.

    Each descendant lies in one bin, so no pair is made twice. At a bin's edge the open elements nest, so copies are at
    most depth x bins.
    """
    left = side(a, "a").withColumn("bin", F.explode(F.sequence(F.floor(F.col("a_start") / width), F.floor(F.col("a_end") / width))))
    right = side(d, "d").withColumn("bin", F.floor(F.col("d_start") / width))
    pairs = left.join(right, ["doc_id", "bin"]).where(contains(F.col("a_start"), F.col("a_end"), F.col("d_start")))
    return axis_filter(pairs, axis).select(*PAIR)


def lists_reduced(a: DataFrame, d: DataFrame, width: int = BIN) -> tuple[DataFrame, DataFrame]:
    """Both lists without elements that can't join: descendants outside every ancestor, ancestors without a start inside.

    Running extremes over the union of both lists, computed within chunks of the number line and carried between chunks by a
    table of one row a chunk, so no window holds a whole document.
    """
    rows = a.select("doc_id", F.lit(True).alias("anc"), *KEYS[1:]).unionByName(d.select("doc_id", F.lit(False).alias("anc"), *KEYS[1:])).withColumn("chunk", F.floor(F.col("start") / width))
    reach, first = F.when(F.col("anc"), F.col("end")), F.when(~F.col("anc"), F.col("start"))
    per = rows.groupBy("doc_id", "chunk").agg(F.max(reach).alias("m"), F.min(first).alias("f"))
    line = W.partitionBy("doc_id").orderBy("chunk")
    carried = per.select("doc_id", "chunk", F.max("m").over(line.rowsBetween(W.unboundedPreceding, -1)).alias("carry_m"), F.min("f").over(line.rowsBetween(1, W.unboundedFollowing)).alias("carry_f"))
    local = W.partitionBy("doc_id", "chunk").orderBy("start", "anc")
    told = rows.withColumns({"m": F.max(reach).over(local.rowsBetween(W.unboundedPreceding, -1)), "f": F.min(first).over(local.rowsBetween(1, W.unboundedFollowing))}).join(carried, ["doc_id", "chunk"])
    kept = told.where(F.when(F.col("anc"), F.coalesce(F.least("f", "carry_f") < F.col("end"), F.lit(False))).otherwise(F.coalesce(F.greatest("m", "carry_m") > F.col("start"), F.lit(False))))
    return kept.where("anc").select(*KEYS), kept.where("not anc").select(*KEYS)


def reduced(a: DataFrame, d: DataFrame, axis: str = "descendant", width: int = BIN) -> DataFrame:
    return binned(*lists_reduced(a, d, width), axis, width)


def joined_counts(rows: DataFrame, steps: int, width: int = BIN) -> DataFrame:
    """One row (na0, ja0, nd0, jd0, na1, ...): ancestors, those that join, descendants, those that join, at each of several cases.

    `rows` (doc_id, start, end, anc, cases) holds both lists; bit k of `cases` tells whether a row takes part in case k. All cases
    share one shuffle by chunks of the line, with the test of `lists_reduced`; both extremes run from a chunk's edge inwards, as a frame
    that ends at the partition's end would be read again for every row.
    """
    rows = rows.where("cases <> 0").withColumn("chunk", F.floor(F.col("start") / width))
    part = [F.col("cases").bitwiseAND(F.lit(1 << k)) != 0 for k in range(steps)]
    reach, first = ([F.when(p & side, F.col(c)) for p in part] for side, c in ((F.col("anc"), "end"), (~F.col("anc"), "start")))
    per = rows.groupBy("doc_id", "chunk").agg(*[f.alias(f"{n}{k}") for k in range(steps) for n, f in (("m", F.max(reach[k])), ("f", F.min(first[k])))])
    line = W.partitionBy("doc_id").orderBy("chunk").rowsBetween(W.unboundedPreceding, -1)
    back = W.partitionBy("doc_id").orderBy(F.desc("chunk")).rowsBetween(W.unboundedPreceding, -1)
    carried = per.select("doc_id", "chunk", *[F.max(f"m{k}").over(line).alias(f"cm{k}") for k in range(steps)], *[F.min(f"f{k}").over(back).alias(f"cf{k}") for k in range(steps)])
    local = W.partitionBy("doc_id", "chunk").orderBy("start", "anc").rowsBetween(W.unboundedPreceding, -1)
    inward = W.partitionBy("doc_id", "chunk").orderBy(F.desc("start"), F.desc("anc")).rowsBetween(W.unboundedPreceding, -1)
    told = rows.withColumns({f"m{k}": F.max(reach[k]).over(local) for k in range(steps)}).withColumns({f"f{k}": F.min(first[k]).over(inward) for k in range(steps)}).join(carried, ["doc_id", "chunk"])
    out = []
    for k in range(steps):
        a, d = part[k] & F.col("anc"), part[k] & ~F.col("anc")
        out += [F.count_if(a).alias(f"na{k}"), F.count_if(a & (F.least(f"f{k}", f"cf{k}") < F.col("end"))).alias(f"ja{k}")]
        out += [F.count_if(d).alias(f"nd{k}"), F.count_if(d & (F.greatest(f"m{k}", f"cm{k}") > F.col("start"))).alias(f"jd{k}")]
    return told.agg(*out)


def page_directory(e: DataFrame, records: int) -> DataFrame:
    """(doc_id, page, min_start, max_start, min_end, max_end, n): one row a page of the sorted list."""
    at = F.row_number().over(W.partitionBy("doc_id").orderBy("start")) - 1
    return e.withColumn("page", F.floor(at / records)).groupBy("doc_id", "page").agg(F.min("start").alias("min_start"), F.max("start").alias("max_start"), F.min("end").alias("min_end"), F.max("end").alias("max_end"), F.count("*").alias("n"))


def page_pairs(a: DataFrame, d: DataFrame, records: int = 64) -> DataFrame:
    """Pages that can hold a pair, by the corner test on the two directories."""
    pa_, pd_ = (page_directory(e, records).select("doc_id", *[F.col(c).alias(f"{p}_{c}") for c in ("page", "min_start", "max_start", "max_end")]) for e, p in ((a, "a"), (d, "d")))
    return pa_.join(pd_, "doc_id").where((F.col("a_min_start") < F.col("d_max_start")) & (F.col("a_max_end") > F.col("d_min_start"))).select("doc_id", "a_page", "d_page")


# --- kernels ---------------------------------------------------------------------------------------------------------


def _lists(table: pa.Table) -> kernels.Elements:
    x = np.stack([table.column(c).to_numpy().astype(np.int64) for c in KEYS[1:]])
    x = x[:, np.argsort(x[0], kind="stable")]
    return kernels.Elements(*x)


def kernel(a: DataFrame, d: DataFrame, method: str = "skip", axis: str = "descendant", emit: str = "pairs", chunk: int | None = None, layout: PageLayout | None = None, pool: int = 80, **options) -> DataFrame:
    """One kernel run for each document, or for each chunk of `chunk` numbers of it: pairs, or a row of costs.

    A chunk gets all ancestors that reach into it and the descendants that start in it, so chunks make each pair once. Costs
    depend on the cut: publish them with one chunk a document only. They are counted from a sorted stream of both lists.
    """
    run = kernels.rtree if method in ("rtree1", "rtree2") else kernels.merge
    options = options | ({"dims": int(method[-1])} if run is kernels.rtree else {"method": method})
    schema = T.StructType([T.StructField(c, T.LongType()) for c in (PAIR if emit == "pairs" else ["doc_id", *kernels.COUNTERS])])

    def work(key, left, right):
        x, y = _lists(left), _lists(right)
        i, j, _ = run(x, y, axis=axis, layout=layout, pool=pool, **options)
        return pa.table({"doc_id": np.full(len(i), key[0].as_py(), np.int64), **{f"a_{c}": getattr(x, c)[i] for c in KEYS[1:]}, **{f"d_{c}": getattr(y, c)[j] for c in KEYS[1:]}})

    keys = [F.col(c).cast("long").alias(c) for c in KEYS]
    cut = F.lit(0).cast("long")
    left = a.select(*keys).withColumn("chunk", F.explode(F.sequence(F.floor(F.col("start") / chunk), F.floor(F.col("end") / chunk))) if chunk else cut)
    right = d.select(*keys).withColumn("chunk", F.floor(F.col("start") / chunk) if chunk else cut)
    if emit == "cost":
        return streamed_costs(left, right, schema, {kernels.rtree: streamed.tree_cost, kernels.merge: streamed.merge_cost}[run], axis=axis, layout=layout, pool=pool, **options)
    return left.groupBy("doc_id", "chunk").cogroup(right.groupBy("doc_id", "chunk")).applyInArrow(work, schema)


def streamed_costs(left: DataFrame, right: DataFrame, schema: T.StructType, run, **options) -> DataFrame:
    """A row of costs for each (doc_id, chunk), from both lists sorted on disk and read once; a first row tells their lengths."""
    kind = lambda e, k: e.select("doc_id", F.col("chunk").cast("long").alias("chunk"), "start", F.lit(k).alias("kind"), "end", "level")
    rows = kind(left, streamed.ANCESTOR).unionByName(kind(right, streamed.DESCENDANT))
    size = lambda k: F.count_if(F.col("kind") == k)
    heads = rows.groupBy("doc_id", "chunk").agg(size(streamed.ANCESTOR).alias("end"), size(streamed.DESCENDANT).alias("level"))
    heads = heads.select("doc_id", "chunk", F.lit(-(1 << 63)).cast("long").alias("start"), F.lit(streamed.HEADER).alias("kind"), "end", "level")

    def work(batches):
        for doc, na, nd, found in streamed.documents(batches):
            yield pa.RecordBatch.from_pylist([{"doc_id": doc[0], **{k: int(v) for k, v in run(found, na, nd, **options).row().items()}}], schema=to_arrow_schema(schema))

    return rows.unionByName(heads).repartition("doc_id", "chunk").sortWithinPartitions("doc_id", "chunk", "start", "kind").mapInArrow(work, schema)


def self_join(a: DataFrame, strategy: str = "binned", axis: str = "descendant", useful: bool = False, emit: str = "pairs") -> DataFrame:
    """Pairs within one list, never of an element with itself. `useful` leaves out trees of one element beforehand."""
    if strategy == "binned":
        if useful:
            w = W.partitionBy("doc_id").orderBy("start")
            inside = F.max("end").over(w.rowsBetween(W.unboundedPreceding, -1)) > F.col("start")
            holds = F.lead("start").over(w) < F.col("end")
            a = a.select(*KEYS, F.coalesce(inside, F.lit(False)).alias("i"), F.coalesce(holds, F.lit(False)).alias("h")).where("i or h").select(*KEYS)
        return binned(a, a, axis)
    schema = T.StructType([T.StructField(c, T.LongType()) for c in (PAIR if emit == "pairs" else ["doc_id", *kernels.COUNTERS])])

    def work(key, table):
        x = _lists(table)
        i, j, cost = kernels.self_merge(x, useful)
        if emit == "cost":
            return pa.table({"doc_id": [key[0].as_py()], **{k: [v] for k, v in cost.row().items()}})
        return pa.table({"doc_id": np.full(len(i), key[0].as_py(), np.int64), **{f"a_{c}": getattr(x, c)[i] for c in KEYS[1:]}, **{f"d_{c}": getattr(x, c)[j] for c in KEYS[1:]}})

    made = a.select(*[F.col(c).cast("long").alias(c) for c in KEYS]).groupBy("doc_id").applyInArrow(work, schema)
    return axis_filter(made, axis) if emit == "pairs" else made


def pipelined(a: DataFrame, d: DataFrame, active: bool = True, emit: str = "pairs") -> DataFrame:
    """Pairs (doc_id, a_start, d_start) of two producers and a join in one task a document, or (doc_id, crossed, pairs)."""
    names = ["doc_id", "a_start", "d_start"] if emit == "pairs" else ["doc_id", "crossed", "pairs"]

    def work(key, left, right):
        x, y = _lists(left), _lists(right)
        found, crossed = kernels.pipeline(x, y, active)
        doc = key[0].as_py()
        if emit == "cost":
            return pa.table({"doc_id": [doc], "crossed": [crossed], "pairs": [len(found)]})
        i, j = np.array(found, np.int64).reshape(-1, 2).T
        return pa.table({"doc_id": np.full(len(i), doc, np.int64), "a_start": x.start[i], "d_start": y.start[j]})

    keys = [F.col(c).cast("long").alias(c) for c in KEYS]
    return a.select(*keys).groupBy("doc_id").cogroup(d.select(*keys).groupBy("doc_id")).applyInArrow(work, T.StructType([T.StructField(c, T.LongType()) for c in names]))


def by_prefixes(a: DataFrame, d: DataFrame) -> DataFrame:
    """Pairs (doc_id, a_node, d_node) of lists with an array path: a descendant's proper prefixes meet the ancestors' paths.

    Sizes of generated paths are underestimated, so the join is told to shuffle: a broadcast list would have to fit the driver.
    """
    left = a.select("doc_id", F.col("node_id").alias("a_node"), F.col("path").alias("prefix"))
    own = d.where(F.size("path") > 1).select("doc_id", F.col("node_id").alias("d_node"), F.explode(F.transform(F.sequence(F.lit(1), F.size("path") - 1), lambda k: F.slice("path", 1, k))).alias("prefix"))
    return left.hint("merge").join(own, ["doc_id", "prefix"]).select("doc_id", "a_node", "d_node")


def partner_counts(a: DataFrame, d: DataFrame, of: str = "a", width: int = BIN) -> DataFrame:
    """(doc_id, start, n): partners of every element of one list by running counts, without making a pair.

    Descendants of an ancestor are the starts counted before its end less those before its start; ancestors of a descendant are
    the opens less the closes before it. Counts run within chunks of the line and add a carried row a chunk.
    """
    mark = lambda e, at, step, ask: e.select("doc_id", F.col(at).alias("at"), F.lit(step).alias("step"), F.lit(ask).alias("ask"), F.col("start").alias("of"))
    if of == "a":
        marks = mark(d, "start", 1, 0).unionByName(mark(a, "start", 0, -1)).unionByName(mark(a, "end", 0, 1))
    else:
        marks = mark(a, "start", 1, 0).unionByName(mark(a, "end", -1, 0)).unionByName(mark(d, "start", 0, 1))
    marks = marks.withColumn("chunk", F.floor(F.col("at") / width))
    carried = marks.groupBy("doc_id", "chunk").agg(F.sum("step").alias("own")).withColumn("carry", F.sum("own").over(W.partitionBy("doc_id").orderBy("chunk")) - F.col("own")).drop("own")
    # of two marks at one number (a list joined with itself) an ancestor asks after its own start and a descendant before it: none counts itself
    line = W.partitionBy("doc_id", "chunk").orderBy("at", F.abs("step").desc() if of == "a" else F.abs("step")).rowsBetween(W.unboundedPreceding, 0)
    run = marks.withColumn("run", F.sum("step").over(line)).where("ask <> 0").join(carried, ["doc_id", "chunk"])
    return run.groupBy("doc_id", F.col("of").alias("start")).agg(F.sum(F.col("ask") * (F.col("run") + F.col("carry"))).cast("long").alias("n"))


# --- packed trees as DataFrames --------------------------------------------------------------------------------------


def packed(e: DataFrame, cap: int) -> list[DataFrame]:
    """Levels of a packed tree, leaves first: (doc_id, node, up, x_lo, x_hi, y_lo, y_hi); each level is one aggregation."""
    at = F.row_number().over(W.partitionBy("doc_id").orderBy("start")) - 1
    box = lambda lo, hi, l2, h2: [F.min(lo).alias("x_lo"), F.max(hi).alias("x_hi"), F.min(l2).alias("y_lo"), F.max(h2).alias("y_hi")]
    level = e.withColumn("node", F.floor(at / cap)).groupBy("doc_id", "node").agg(*box("start", "start", "end", "end"))
    out = [level]
    while out[-1].agg(F.max("node")).first()[0]:
        level = out[-1].withColumn("up", F.floor(F.col("node") / cap)).groupBy("doc_id", F.col("up").alias("node")).agg(*box("x_lo", "x_hi", "y_lo", "y_hi"))
        out.append(level)
    return out


def rtree_levels(a: DataFrame, d: DataFrame, axis: str = "descendant", cap: int = 64) -> DataFrame:
    """Breadth-first synchronised traversal: the frontier of node pairs goes down one level of both trees a round, by equi-joins."""
    la, ld = packed(a, cap), packed(d, cap)
    while len(la) < len(ld):
        la.append(la[-1].groupBy("doc_id", F.floor(F.col("node") / cap).alias("node")).agg(F.min("x_lo").alias("x_lo"), F.max("x_hi").alias("x_hi"), F.min("y_lo").alias("y_lo"), F.max("y_hi").alias("y_hi")))
    while len(ld) < len(la):
        ld.append(ld[-1].groupBy("doc_id", F.floor(F.col("node") / cap).alias("node")).agg(F.min("x_lo").alias("x_lo"), F.max("x_hi").alias("x_hi"), F.min("y_lo").alias("y_lo"), F.max("y_hi").alias("y_hi")))
    named = lambda level, p: level.select("doc_id", F.col("node").alias(f"{p}_node"), F.floor(F.col("node") / cap).alias(f"{p}_up"), *[F.col(c).alias(f"{p}_{c}") for c in ("x_lo", "x_hi", "y_lo", "y_hi")])
    corner = (F.col("a_x_lo") < F.col("d_x_hi")) & (F.col("a_y_hi") > F.col("d_y_lo"))
    frontier = named(la[-1], "a").join(named(ld[-1], "d"), "doc_id").where(corner).select("doc_id", "a_node", "d_node")
    for x, y in zip(la[-2::-1], ld[-2::-1], strict=True):
        down = frontier.withColumnsRenamed({"a_node": "a_up", "d_node": "d_up"})
        frontier = down.join(named(x, "a"), ["doc_id", "a_up"]).join(named(y, "d"), ["doc_id", "d_up"]).where(corner).select("doc_id", "a_node", "d_node")
    leaf = lambda e, p: side(e.withColumn("node", F.floor((F.row_number().over(W.partitionBy("doc_id").orderBy("start")) - 1) / cap)), p).withColumn(f"{p}_node", F.floor((F.row_number().over(W.partitionBy("doc_id").orderBy(f"{p}_start")) - 1) / cap))
    pairs = frontier.join(leaf(a, "a"), ["doc_id", "a_node"]).join(leaf(d, "d"), ["doc_id", "d_node"]).where(contains(F.col("a_start"), F.col("a_end"), F.col("d_start")))
    return axis_filter(pairs, axis).select(*PAIR)


# --- relational forms ------------------------------------------------------------------------------------------------

STRATEGIES = {
    "brute": brute, "binned": binned, "reduced": reduced, "rtree_levels": rtree_levels,
    **{m: (lambda a, d, axis="descendant", m=m: kernel(a, d, m, axis)) for m in ("stack", "skip", "hop", "partial", "rtree1", "rtree2")},
}


def structural_join(a: DataFrame, d: DataFrame, axis: str = "descendant", how: str = "pairs", strategy: str = "auto", order: str | None = None) -> DataFrame:
    """pairs, semi_a, semi_d, anti_a, anti_d, left, count_a, count_d, exists, nearest or outermost; `order` sorts pairs.

    auto takes the exact reduction and then bins: a near tie where all joins, far less to shuffle where little does; forms that
    need no pair (semi, anti, count, exists) come from running counts alone.
    """
    if strategy == "auto" and axis == "descendant" and how in ("semi_a", "anti_a", "semi_d", "anti_d", "count_a", "count_d", "exists"):
        of = "d" if how.endswith("_d") else "a"
        own, counted = side(a if of == "a" else d, of), partner_counts(a, d, of).withColumnRenamed("start", f"{of}_start")
        if how.startswith("count"):
            return counted
        if how == "exists":
            return counted.select("doc_id", "a_start", (F.col("n") > 0).alias("has"))
        wanted = counted.where("n > 0" if how.startswith("semi") else "n = 0").drop("n")
        return own.join(wanted, ["doc_id", f"{of}_start"], "left_semi")
    pairs = STRATEGIES["reduced" if strategy == "auto" else strategy](a, d, axis)
    if how == "pairs":
        by = {"descendant": ["doc_id", "d_start", "a_start"], "ancestor": ["doc_id", "a_start", "d_start"]}
        return pairs.orderBy(*by[order]) if order else pairs
    x, y = side(a, "a"), side(d, "d")
    ka, kd = ["doc_id", "a_start"], ["doc_id", "d_start"]
    if how in ("semi_a", "anti_a", "semi_d", "anti_d"):
        own, keys = (x, ka) if how.endswith("a") else (y, kd)
        return own.join(pairs.select(*keys).distinct(), keys, "left_semi" if how.startswith("semi") else "left_anti")
    if how == "left":
        return x.join(pairs.select(*ka, "d_start"), ka, "left").select(*ka, "d_start")
    if how in ("count_a", "count_d"):
        own, keys = (x, ka) if how == "count_a" else (y, kd)
        return own.select(*keys).join(pairs.groupBy(*keys).agg(F.count("*").alias("n")), keys, "left").select(*keys, F.coalesce("n", F.lit(0)).alias("n"))
    if how == "exists":
        return x.select(*ka).join(pairs.select(*ka).distinct().withColumn("hit", F.lit(True)), ka, "left").select(*ka, F.coalesce("hit", F.lit(False)).alias("has"))
    pick = {"nearest": F.max, "outermost": F.min}[how]
    return pairs.groupBy(*kd).agg(pick("a_start").alias("a_start"))


def path_query(elements: DataFrame, steps: list[tuple[str, str, object]]) -> DataFrame:
    """Elements that the last step reaches. A step is (axis, tag, condition column or None); conditions are applied before joins."""
    lists = [elements.where(F.col("tag") == tag if cond is None else (F.col("tag") == tag) & cond) for _, tag, cond in steps]

    def step(now: DataFrame, k: int) -> DataFrame:
        found = structural_join(now, lists[k], steps[k][0], "semi_d")
        return lists[k].join(found.select("doc_id", F.col("d_start").alias("start")), ["doc_id", "start"], "left_semi")

    return reduce(step, range(1, len(steps)), lists[0])


STEP = re.compile(r"(//?)([A-Za-z][\w-]*)(?:\[([^\]]*)\])?")


def parse_path(path: str) -> list[tuple[str, str, str | None]]:
    """Steps (axis, tag, SQL condition) of a path such as //department//employee[node_id > 3]/email."""
    steps, at = [], 0
    for m in STEP.finditer(path):
        if m.start() != at:
            break
        steps.append(("descendant" if m[1] == "//" else "child", m[2], m[3]))
        at = m.end()
    if at != len(path) or not steps:
        raise ValueError(f"not a path: {path!r} at {at}")
    return steps


def select_path(elements: DataFrame, path: str) -> DataFrame:
    """Elements that a path reaches; conditions in brackets are SQL over the element's columns. A path that begins with / starts at roots."""
    steps = parse_path(path)
    first = [c for c in (steps[0][2], "level = 1" if steps[0][0] == "child" else None) if c]
    steps[0] = (*steps[0][:2], " and ".join(f"({c})" for c in first) or None)
    return path_query(elements, [(axis, tag, F.expr(cond) if cond else None) for axis, tag, cond in steps])


def apply_updates(elements: DataFrame, log: DataFrame) -> DataFrame:
    """Elements after a log (version, op insert or delete, and an element's columns): the latest entry of a start wins."""
    latest = log.withColumn("no", F.row_number().over(W.partitionBy("doc_id", "tag", "start").orderBy(F.desc("version")))).where("no = 1")
    rest = elements.join(latest, ["doc_id", "tag", "start"], "left_anti")
    return rest.unionByName(latest.where("op = 'insert'").select(*elements.columns))


def as_of(elements: DataFrame, version: int) -> DataFrame:
    """Elements of a multi-version store (valid_from, valid_to) at one version."""
    return elements.where((F.col("valid_from") <= version) & (F.col("valid_to").isNull() | (F.col("valid_to") > version)))
