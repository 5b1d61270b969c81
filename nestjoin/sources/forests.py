"""Forests built from the given tables: elements (doc_id, tag, start, end, level, node_id, ...)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from nestjoin.operators.numbering import number_from_paths

#: Sibling steps after all sub-employees.
NAME, EMAIL = 1 << 30, (1 << 30) + 1


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def org_paths(spark: SparkSession, sf_dir: str, fanout: int = 2) -> DataFrame:
    """Departments are nations; the employee of rank r reports to rank (r - 2) div fanout + 1. Paths of ranks from the department."""
    rank = F.row_number().over(W.partitionBy("c_nationkey").orderBy("c_custkey"))
    staff = load(spark, sf_dir, "customer").select(F.col("c_nationkey").cast("long").alias("doc_id"), F.col("c_custkey").alias("node_id"), (F.col("c_acctbal") > 0).alias("mail"), rank.alias("r"))
    up = lambda acc: F.when(acc[0] > 1, F.concat(F.array(F.floor((acc[0] - 2) / fanout).cast("int") + 1), acc)).otherwise(acc)
    steps = F.lit(40) if fanout > 1 else F.col("r")  # ranks are 32-bit, so 40 halvings reach the top
    chain = F.aggregate(F.sequence(F.lit(1), steps), F.array(F.col("r").cast("int")), lambda acc, _: up(acc))
    staff = staff.withColumn("path", F.concat(F.array(F.lit(0)), chain))
    parts = F.array(F.struct(F.lit("employee").alias("tag"), F.col("path").alias("path")), F.struct(F.lit("name").alias("tag"), F.concat("path", F.array(F.lit(NAME))).alias("path")))
    parts = F.when(F.col("mail"), F.concat(parts, F.array(F.struct(F.lit("email").alias("tag"), F.concat("path", F.array(F.lit(EMAIL))).alias("path"))))).otherwise(parts)
    people = staff.select("doc_id", "node_id", F.explode(parts).alias("x")).select("doc_id", "x.tag", "node_id", "x.path")
    nations = load(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("doc_id"), F.lit("department").alias("tag"), F.col("n_nationkey").cast("long").alias("node_id"), F.array(F.lit(0)).alias("path"))
    return people.unionByName(nations)


def org(spark: SparkSession, sf_dir: str, fanout: int = 2) -> DataFrame:
    return number_from_paths(org_paths(spark, sf_dir, fanout)).select("doc_id", "tag", "start", "end", "level", "node_id")


def orderline(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document of all orders and their lines, in order of o_orderkey: the single large document.

    Numbers come from running counts: two levels, so an order's number is twice what opened before it plus its place. The running
    sum goes over ranges of keys first, so that no task orders the whole document.
    """
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice")
    count = lines.groupBy("l_orderkey").agg(F.count("*").alias("n"))
    orders = load(spark, sf_dir, "orders").select("o_orderkey").join(count, F.col("o_orderkey") == F.col("l_orderkey"), "left").select("o_orderkey", F.coalesce("n", F.lit(0)).alias("n"), F.floor(F.col("o_orderkey") / 4096).alias("range"))
    sums = orders.groupBy("range").agg(F.sum(2 * F.col("n") + 2).alias("width"))
    begin = sums.select("range", (F.sum("width").over(W.orderBy("range")) - F.col("width")).alias("begin"))
    own = F.sum(2 * F.col("n") + 2).over(W.partitionBy("range").orderBy("o_orderkey")) - (2 * F.col("n") + 2)
    placed = orders.withColumn("own", own).join(begin, "range").withColumn("start", F.col("begin") + F.col("own") + 2)
    a = placed.select(F.lit(0).cast("long").alias("doc_id"), F.lit("order").alias("tag"), "start", (F.col("start") + 2 * F.col("n") + 1).alias("end"), F.lit(2).alias("level"), F.col("o_orderkey").alias("node_id"))
    place = F.row_number().over(W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice"))
    line = lines.withColumn("k", place).join(placed.select(F.col("o_orderkey").alias("l_orderkey"), "start"), "l_orderkey")
    d = line.select(F.lit(0).cast("long").alias("doc_id"), F.lit("lineitem").alias("tag"), (F.col("start") + 2 * F.col("k") - 1).alias("start"), (F.col("start") + 2 * F.col("k")).alias("end"), F.lit(3).alias("level"), F.col("l_orderkey").alias("node_id"))
    return a.unionByName(d)


def chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conversation, its turns and their lines."""
    rows = load(spark, sf_dir, "conversations").select(F.col("conv_id").alias("doc_id"), F.col("turn").cast("int").alias("turn"), F.split(F.coalesce("text", F.lit("")), "\n").alias("lines"))
    turns = rows.select("doc_id", F.lit("turn").alias("tag"), F.array(F.lit(0), "turn").alias("path"))
    lines = rows.select("doc_id", "turn", F.posexplode("lines").alias("k", "x")).select("doc_id", F.lit("line").alias("tag"), F.array(F.lit(0), "turn", "k").alias("path"))
    tops = rows.select("doc_id").distinct().select("doc_id", F.lit("conversation").alias("tag"), F.array(F.lit(0)).alias("path"))
    return number_from_paths(turns.unionByName(lines).unionByName(tops)).select("doc_id", "tag", "start", "end", "level")


def catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """brand, type and part: each brand is a document."""
    p = load(spark, sf_dir, "part").select("p_brand", "p_type", "p_partkey")
    doc = p.select("p_brand").distinct().withColumn("doc_id", F.row_number().over(W.orderBy("p_brand")).cast("long"))
    kind = p.select("p_brand", "p_type").distinct().withColumn("t", F.row_number().over(W.partitionBy("p_brand").orderBy("p_type")))
    rows = p.join(kind, ["p_brand", "p_type"]).join(doc, "p_brand").withColumn("k", F.row_number().over(W.partitionBy("p_brand", "p_type").orderBy("p_partkey")))
    made = rows.select("doc_id", F.lit("part").alias("tag"), F.array(F.lit(0), "t", "k").alias("path"))
    made = made.unionByName(kind.join(doc, "p_brand").select("doc_id", F.lit("type").alias("tag"), F.array(F.lit(0), "t").alias("path")))
    made = made.unionByName(doc.select("doc_id", F.lit("brand").alias("tag"), F.array(F.lit(0)).alias("path")))
    return number_from_paths(made).select("doc_id", "tag", "start", "end", "level")


def offsets(rows: DataFrame, parent: str, order: str, width: str = "width", span: int = 4096) -> DataFrame:
    """Adds `offset`: the widths of earlier rows of the same parent, by an integer order key; a parent's rows are summed within
    ranges of the key first, so no task orders all children of one parent."""
    ranged = rows.withColumn("range", F.floor(F.col(order) / span))
    sums = ranged.groupBy(parent, "range").agg(F.sum(width).alias("own"))
    before = sums.select(parent, "range", (F.sum("own").over(W.partitionBy(parent).orderBy("range")) - F.col("own")).alias("before"))
    inner = F.sum(width).over(W.partitionBy(parent, "range").orderBy(order).rowsBetween(W.unboundedPreceding, 0)) - F.col(width)
    return ranged.withColumn("inner", inner).join(before, [parent, "range"]).withColumn("offset", F.col("before") + F.col("inner")).drop("inner", "before", "range")


def inner_widths(rows: DataFrame, key: str, name: str) -> DataFrame:
    """(name, inside): the widths that children take inside each parent."""
    return rows.groupBy(F.col(key).alias(name)).agg(F.sum("width").alias("inside"))


def widened(rows: DataFrame, inside: DataFrame, key: str) -> DataFrame:
    """Adds `width`: what the children take and the row's own two numbers."""
    return rows.join(inside, key, "left").withColumn("width", F.coalesce("inside", F.lit(0)) + 2).drop("inside")


def under(rows: DataFrame, parents: DataFrame, link: str, own: str, key: str) -> DataFrame:
    """Adds doc_id and `start` to children from their parents' (key, doc_id, start)."""
    return offsets(rows, link, own).join(parents.select(F.col(key).alias(link), "doc_id", F.col("start").alias("up")), link).withColumn("start", F.col("up") + 1 + F.col("offset")).drop("up", "offset")


def trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """region, nation, customer, order and lineitem, a document a region; `attr` is a customer's segment or a line's return flag.

    Widths are summed from the lines up, numbers given from the regions down; only foreign keys are joined. Customers without orders
    and orders without lines are leaves.
    """
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_returnflag")
    count = line.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg((2 * F.count("*")).alias("inside"))
    order = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(count, "o_orderkey", "left").withColumn("width", F.coalesce("inside", F.lit(0)) + 2).drop("inside")
    customer = widened(load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment"), inner_widths(order, "o_custkey", "c_custkey"), "c_custkey")
    nation = widened(load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"), inner_widths(customer, "c_nationkey", "n_nationkey"), "n_nationkey")
    region = widened(load(spark, sf_dir, "region").select("r_regionkey"), inner_widths(nation, "n_regionkey", "r_regionkey"), "r_regionkey")
    region = region.withColumns({"doc_id": F.col("r_regionkey").cast("long"), "start": F.lit(1).cast("long")})
    nation = under(nation, region, "n_regionkey", "n_nationkey", "r_regionkey")
    customer = under(customer, nation, "c_nationkey", "c_custkey", "n_nationkey")
    order = under(order, customer, "o_custkey", "o_orderkey", "c_custkey")
    place = F.row_number().over(W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice"))
    line = line.withColumn("k", place).join(order.select(F.col("o_orderkey").alias("l_orderkey"), "doc_id", F.col("start").alias("up")), "l_orderkey").withColumns({"start": F.col("up") + 2 * F.col("k") - 1, "width": F.lit(2)})
    none, out = F.lit(None).cast("string"), None
    for level, (tag, rows, key, attr) in enumerate([("region", region, "r_regionkey", none), ("nation", nation, "n_nationkey", none), ("customer", customer, "c_custkey", F.col("c_mktsegment")), ("order", order, "o_orderkey", none), ("lineitem", line, "l_orderkey", F.col("l_returnflag"))], 1):
        one = rows.select("doc_id", F.lit(tag).alias("tag"), F.col("start").cast("long").alias("start"), (F.col("start") + F.col("width") - 1).cast("long").alias("end"), F.lit(level).alias("level"), F.col(key).cast("long").alias("node_id"), attr.alias("attr"))
        out = one if out is None else out.unionByName(one)
    return out


def supply(spark: SparkSession, sf_dir: str) -> DataFrame:
    """region, nation and supplier, a document a region; numbered like `trade`. Regions and nations without children are leaves."""
    supplier = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey").withColumn("width", F.lit(2))
    nation = widened(load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"), inner_widths(supplier, "s_nationkey", "n_nationkey"), "n_nationkey")
    region = widened(load(spark, sf_dir, "region").select("r_regionkey"), inner_widths(nation, "n_regionkey", "r_regionkey"), "r_regionkey")
    region = region.withColumns({"doc_id": F.col("r_regionkey").cast("long"), "start": F.lit(1).cast("long")})
    nation = under(nation, region, "n_regionkey", "n_nationkey", "r_regionkey")
    supplier = under(supplier, nation, "s_nationkey", "s_suppkey", "n_nationkey")
    out = None
    for level, (tag, rows, key) in enumerate([("region", region, "r_regionkey"), ("nation", nation, "n_nationkey"), ("supplier", supplier, "s_suppkey")], 1):
        one = rows.select("doc_id", F.lit(tag).alias("tag"), F.col("start").cast("long").alias("start"), (F.col("start") + F.col("width") - 1).cast("long").alias("end"), F.lit(level).alias("level"), F.col(key).cast("long").alias("node_id"))
        out = one if out is None else out.unionByName(one)
    return out


def sessions(spark: SparkSession, sf_dir: str, gap: int = 21_600_000_000) -> DataFrame:
    """session and event elements on the axis of microseconds, a document a user; a session ends after a pause of `gap`."""
    at = F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(ts as timestamp_ntz))")
    w = W.partitionBy("user_id").orderBy("at")
    e = load(spark, sf_dir, "events").select(F.col("user_id").cast("long").alias("doc_id"), F.col("user_id"), at.alias("at"), "event_id")
    pause = F.col("at") - F.lag("at").over(w)
    numbered = e.withColumn("session", F.sum(F.when(pause.isNull() | (pause > gap), 1).otherwise(0)).over(w))
    tops = numbered.groupBy("doc_id", "session").agg((F.min("at") - 1).alias("start"), (F.max("at") + 1).alias("end")).select("doc_id", F.lit("session").alias("tag"), "start", "end", F.lit(1).alias("level"), F.col("session").cast("long").alias("node_id"))
    return tops.unionByName(numbered.select("doc_id", F.lit("event").alias("tag"), F.col("at").alias("start"), F.col("at").alias("end"), F.lit(2).alias("level"), F.col("event_id").cast("long").alias("node_id")))
