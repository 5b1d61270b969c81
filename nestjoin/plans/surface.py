"""Queries around the methods: DOM and foreign-key joins, set-based numbering, trees on one list, measures, streams, functions of the SQL surface."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from nestjoin.operators import forest as links
from nestjoin.operators import joins, numbering
from nestjoin.plans.queries import H1, LINKS, ORG, PAIRS, P1, QUERIES, SQL, X3, costs, cut, emp_name, folder, org, org_links, orderline, query, starts, w1, w1r, w3
from nestjoin.sources import dom, forests
from nestjoin.streaming import online

# --- joins on markup and along foreign keys --------------------------------------------------------------------------

BLANK = "regexp_replace(regexp_replace(html, '<!--.*?-->', '', 'gs'), '(<s(?:tyle|cript)[^>]*>)[^<]*(?:<[^>]*>[^<]*)??(</s(?:tyle|cript)>)', '\\1\\2', 'g')"


def page_elements(spark, sf_dir, mode: str = "enclosing") -> DataFrame:
    return dom.dom(forests.load(spark, sf_dir, "pages"), mode)


def per_page(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("doc_id").agg(F.count("*").alias("n"))


@query("self_p", f"""
WITH tok AS (SELECT page_id, unnest(t) AS t, generate_subscripts(t, 1) AS i FROM (SELECT page_id, regexp_extract_all({BLANK}, '</?(?:p|article)[ />]') AS t FROM pages)),
p AS (SELECT *, lead(t) OVER (PARTITION BY page_id ORDER BY i) AS following FROM tok WHERE t NOT LIKE '%article%'),
opened AS (SELECT page_id, i, following IS NULL OR following LIKE '<p%' AS unclosed FROM p WHERE t LIKE '<p%'),
ends AS (SELECT page_id, max(i) AS e FROM tok WHERE t LIKE '</article%' GROUP BY 1)
SELECT CAST(a.page_id AS BIGINT) AS doc_id, count(*) AS n FROM opened a LEFT JOIN ends USING (page_id) JOIN opened b ON b.page_id = a.page_id AND b.i > a.i AND (e IS NULL OR b.i < e OR a.i > e)
WHERE a.unclosed GROUP BY 1""")
def self_p(spark, sf_dir):
    """Paragraphs inside unclosed paragraphs, by page: markup that nests in itself."""
    return per_page(joins.self_join(page_elements(spark, sf_dir).where("tag = 'p'")))


for _a, _d in (("ul", "li"), ("li", "a")):
    QUERIES[f"pc_{_a}_{_d}"] = lambda s, d, x=_a, y=_d: per_page(joins.structural_join((el := page_elements(s, d)).where(F.col("tag") == x), el.where(F.col("tag") == y), axis="child"))
SQL["pc_ul_li"] = f"SELECT CAST(page_id AS BIGINT) AS doc_id, CAST(len(regexp_extract_all({BLANK}, '<li[ >]')) AS BIGINT) AS n FROM pages WHERE len(regexp_extract_all({BLANK}, '<li[ >]')) > 0"
SQL["pc_li_a"] = f"SELECT CAST(page_id AS BIGINT) AS doc_id, CAST(len(regexp_extract_all({BLANK}, '<li[^>]*><a[ >]')) AS BIGINT) AS n FROM pages WHERE len(regexp_extract_all({BLANK}, '<li[^>]*><a[ >]')) > 0"


@query("pc_order_lineitem", "SELECT CAST(l_orderkey AS BIGINT) AS node_id, count(*) AS n FROM lineitem GROUP BY 1")
def pc_order_lineitem(spark, sf_dir):
    """Lines that are children of an order, counted by order."""
    el = orderline(spark, sf_dir)
    a = el.where("tag = 'order'")
    pairs = joins.structural_join(a, el.where("tag = 'lineitem'"), axis="child")
    return pairs.groupBy("a_start").agg(F.count("*").alias("n")).join(a.select(F.col("start").alias("a_start"), "node_id"), "a_start").select("node_id", "n")


QUERIES["self_rtree_employee"] = lambda s, d: starts(joins.kernel((a := emp_name(s, d)[0]), a, "rtree2"))
SQL["self_rtree_employee"] = ORG + PAIRS.format(a="emp", d="emp")

# --- numbering by sets, versions, fan-out ----------------------------------------------------------------------------

STRUCTURAL = ["head", "title", "style", "script", "nav", "ul", "li", "a", "div", "article", "h1", "footer"]
_TOKENS = f"SELECT page_id, t, row_number() OVER (PARTITION BY page_id ORDER BY j) AS i FROM (SELECT page_id, unnest(t) AS t, generate_subscripts(t, 1) AS j FROM (SELECT page_id, regexp_extract_all({BLANK}, '</?[a-zA-Z][a-zA-Z0-9]*') AS t FROM pages)) WHERE lower(ltrim(t, '</')) IN ({', '.join(repr(t) for t in STRUCTURAL)})"


@query("dom_balanced_numbering", f"""
WITH tok AS ({_TOKENS}), lv AS (SELECT *, t NOT LIKE '</%' AS o, sum(CASE WHEN t LIKE '</%' THEN -1 ELSE 1 END) OVER (PARTITION BY page_id ORDER BY i) AS run FROM tok),
m AS (SELECT *, CASE WHEN o THEN run ELSE run + 1 END AS level, lower(ltrim(t, '</')) AS tag FROM lv),
x AS (SELECT *, lead(i) OVER w AS e, lead(o) OVER w AS no, lead(tag) OVER w AS ntag FROM m WINDOW w AS (PARTITION BY page_id, level ORDER BY i))
SELECT CAST(page_id AS BIGINT) AS doc_id, tag, CAST(i AS BIGINT) AS "start", CAST(e AS BIGINT) AS "end", CAST(level AS INTEGER) AS level FROM x WHERE o AND NOT no AND ntag = tag""")
def dom_balanced_numbering(spark, sf_dir):
    """Elements of those tags that pages always close, numbered by windows alone."""
    blank = F.regexp_replace(F.regexp_replace("html", r"(?s)<!--.*?-->", ""), r"(?is)(<(style|script)\b[^>]*>).*?(</\2\s*>)", "$1$3")
    tokens = F.filter(F.regexp_extract_all(blank, F.lit("</?[a-zA-Z][a-zA-Z0-9]*"), F.lit(0)), lambda t: F.regexp_replace(F.lower(t), "[</]", "").isin(*STRUCTURAL))
    rows = forests.load(spark, sf_dir, "pages").select(F.col("page_id").cast("long").alias("doc_id"), F.posexplode(tokens).alias("at", "token"))
    return numbering.number_balanced(rows.withColumn("at", F.col("at") + 1))


@query("fanout_hist", LINKS + "SELECT children, count(*) AS parents FROM (SELECT doc_id, p, count(*) AS children FROM lk WHERE p IS NOT NULL GROUP BY 1, 2) GROUP BY 1")
def fanout_hist(spark, sf_dir):
    children = org_links(spark, sf_dir).where("parent_start is not null").groupBy("doc_id", "parent_start").agg(F.count("*").alias("children"))
    return children.groupBy("children").agg(F.count("*").alias("parents"))


@query("link_audit", "SELECT rule, CAST(0 AS BIGINT) AS violations FROM (VALUES ('child'), ('sibling'), ('subtree')) t(rule)")
def link_audit(spark, sf_dir):
    return links.audit_links(org_links(spark, sf_dir))


@query("versions_as_of", ORG + "SELECT doc_id, s AS \"start\" FROM emp WHERE lv <= 4 OR lv > 6")
def versions_as_of(spark, sf_dir):
    """Version 5 of a store in which employees of levels 5 and 6 were closed at version 3 and deeper ones begin at version 4."""
    a = emp_name(spark, sf_dir)[0]
    stored = a.withColumns({"valid_from": F.when(F.col("level") > 6, 4).otherwise(1), "valid_to": F.when(F.col("level").between(5, 6), 3)})
    return joins.as_of(stored, 5).select("doc_id", "start")


@query("renumbered", ORG + "SELECT doc_id, tag, node_id, s AS \"start\", e AS \"end\" FROM el")
def renumbered(spark, sf_dir):
    """Numbers with gaps, closed up again."""
    return numbering.renumber(numbering.with_gaps(org(spark, sf_dir), 10)).select("doc_id", "tag", "node_id", "start", "end")


@query("topk_per_department", ORG + f", pr AS ({PAIRS.format(a='emp', d='nam')}), c AS (SELECT doc_id, a_start, count(*) AS n FROM pr GROUP BY 1, 2) SELECT doc_id, a_start, n FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY n DESC, a_start) AS k FROM c) WHERE k <= 3")
def topk_per_department(spark, sf_dir):
    counted = joins.partner_counts(*emp_name(spark, sf_dir)).withColumnRenamed("start", "a_start").where("n > 0")
    return counted.withColumn("k", F.row_number().over(W.partitionBy("doc_id").orderBy(F.desc("n"), "a_start"))).where("k <= 3").drop("k")


# --- measures --------------------------------------------------------------------------------------------------------

#: Milliseconds that reading a page takes in the model of the share of input and output in a join's time.
PAGE_MS = 8.0


def measures(cost: DataFrame) -> DataFrame:
    """By step and method: pages read, basis points of random reads, and the gain over plain skipping in basis points."""
    read = cost.select("step", "method", (F.col("leaf_reads") + F.col("dir_reads")).alias("pages"), F.expr("10000 * random_reads div greatest(1, leaf_reads + dir_reads)").alias("random_share"))
    plain = read.where("method = 'skip'").select("step", F.col("pages").alias("plain"))
    return read.join(plain, "step").withColumn("gain", F.expr("10000 * (plain - pages) div greatest(1, plain)")).drop("plain")


QUERIES["cost_measures"] = lambda s, d: measures(costs([(p, *w1r(s, d, p)) for p in (85, 32, 4)]))


@query("cost_io_share")
def cost_io_share(spark, sf_dir):
    """Modelled share of reading pages in a join's time, by method: reads times PAGE_MS over that and the time of the kernel."""
    a, d = w1r(spark, sf_dir, 49)
    out = None
    for m in ("stack", "skip", "partial"):
        one = joins.kernel(a, d, m, emit="cost").agg((F.sum(F.col("leaf_reads") + F.col("dir_reads")) * PAGE_MS).alias("io"), (F.sum("cpu_ns") / 1e6).alias("cpu")).select(F.lit(m).alias("method"), (F.col("io") / (F.col("io") + F.col("cpu"))).alias("share"))
        out = one if out is None else out.unionByName(one)
    return out


@query("cost_scaling")
def cost_scaling(spark, sf_dir):
    """Costs on the first fifth, two fifths and so on of the single large document."""
    el = orderline(spark, sf_dir)
    last = el.agg(F.max("node_id")).first()[0] or 0
    return costs([(n, *w1(spark, sf_dir, 25, el=el.where(F.col("node_id") <= last * n // 100))) for n in (20, 40, 60, 80, 100)], ("stack", "skip", "partial"))


def _pairs_sql(a: str, d: str, steps) -> str:
    from nestjoin.plans.queries import ORDERLINE

    return ORDERLINE + " UNION ALL ".join(f"SELECT CAST({x} AS INTEGER) AS step, count(*) AS pairs FROM a0 a JOIN d0 d ON d.k = a.k WHERE {a} AND ({d.format(x=x)})" for x in steps)


def joined_pairs(spark, sf_dir, make, steps, **options) -> DataFrame:
    el, out = orderline(spark, sf_dir), None
    for x in steps:
        one = joins.structural_join(*make(spark, sf_dir, x, el=el, **options)).agg(F.count("*").alias("pairs")).select(F.lit(x).alias("step"), "pairs")
        out = one if out is None else out.unionByName(one)
    return out


HA, HD, GD = H1.format(k="a.k"), H1.format(k="d.k").replace("2654435761", "2246822519"), H1.format(k="d.k")
QUERIES["pairs_w1"] = lambda s, d: joined_pairs(s, d, w1, P1)
SQL["pairs_w1"] = _pairs_sql(f"{HA} >= 10", f"{HD} < {{x}}", P1)
QUERIES["pairs_w3"] = lambda s, d: joined_pairs(s, d, w3, X3)
SQL["pairs_w3"] = _pairs_sql(f"{HA} < 50", f"({GD} < 50 AND {HD} = 7) OR ({GD} >= 50 AND {HD} < {{x}})", X3)

# --- streams ---------------------------------------------------------------------------------------------------------


@query("stream_feedback_pairs", ORG + PAIRS.format(a="emp", d="nam") + " AND a.s >= 40")
def stream_feedback_pairs(spark, sf_dir):
    """The join on tokens with a horizon given back by its consumer: tokens of starts below it are dropped before they are joined."""
    at = f"{folder(spark)}/tokens-{uuid.uuid4().hex}"
    online.tokens_of(*emp_name(spark, sf_dir)).repartition("doc_id").write.parquet(at)
    stream = spark.readStream.schema(spark.read.parquet(at).schema).parquet(at)
    return online.drained(online.stream_stack_join(stream, useless_below=40), "append", folder(spark))


@query("stream_session_join", SQL["session_contains"])
def stream_session_join(spark, sf_dir):
    """Events inside every session, by a join of the two streams."""
    at, el = f"{folder(spark)}/sessions-{uuid.uuid4().hex}", cut(forests.sessions(spark, sf_dir))
    el.where("tag = 'session'").select("doc_id", F.col("node_id").alias("session"), F.timestamp_micros("start").alias("begins"), F.timestamp_micros("end").alias("ends")).write.parquet(f"{at}/tops")
    el.where("tag = 'event'").select(F.col("doc_id").alias("user"), F.timestamp_micros("start").alias("ts")).write.parquet(f"{at}/events")
    found = online.drained(online.session_join(spark, f"{at}/tops", f"{at}/events"), "append", folder(spark))
    return found.groupBy("doc_id", "session").agg(F.count("*").alias("n"))


_MICROS = "timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast({} as timestamp_ntz))"


@query("event_sliding", "SELECT CAST(900000000 * (epoch_us(ts) // 900000000 - k) AS BIGINT) AS window_start, count(*) AS n FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY 1")
def event_sliding(spark, sf_dir):
    """Counts by windows of an hour that begin every quarter."""
    e = forests.load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.count("*").alias("n")).select(F.expr(_MICROS.format("window.start")).alias("window_start"), "n")


@query("event_sessions", "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR epoch_us(ts) - epoch_us(lag(ts) OVER w) >= 21600000000 THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), n AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, CAST(k AS BIGINT) AS session, count(*) AS n FROM n GROUP BY 1, 2")
def event_sessions(spark, sf_dir):
    """Counts by session windows that a pause of six hours ends."""
    e = forests.load(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    found = e.groupBy("user_id", F.session_window("ts", "6 hours").alias("w")).agg(F.count("*").alias("n"))
    return found.select("user_id", F.row_number().over(W.partitionBy("user_id").orderBy("w.start")).cast("long").alias("session"), "n")


# --- functions, tables and views of the SQL surface ------------------------------------------------------------------


@query("json_props", "SELECT event_type, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS total FROM events GROUP BY 1")
def json_props(spark, sf_dir):
    return forests.load(spark, sf_dir, "events").groupBy("event_type").agg(F.sum(F.get_json_object("props", "$.k").cast("long")).alias("total"))


@query("map_attributes", "SELECT c_mktsegment AS segment, count(*) AS n FROM customer GROUP BY 1")
def map_attributes(spark, sf_dir):
    """Customers by an attribute that elements carry in a map."""
    el = forests.trade(spark, sf_dir).where("tag = 'customer'").withColumn("attrs", F.create_map(F.lit("segment"), F.col("attr")))
    return el.groupBy(F.element_at("attrs", "segment").alias("segment")).agg(F.count("*").alias("n"))


@query("recursive_depth", ORG + "SELECT doc_id, max(len(path) - 1) AS depth, count(*) AS employees FROM chain GROUP BY 1")
def recursive_depth(spark, sf_dir):
    """Depth of every department by a recursive query over the reporting lines: the cross-check of the path keys."""
    rank = F.row_number().over(W.partitionBy("c_nationkey").orderBy("c_custkey"))
    view = f"staff_{uuid.uuid4().hex}"
    forests.load(spark, sf_dir, "customer").select(F.col("c_nationkey").cast("long").alias("doc_id"), rank.cast("long").alias("r")).createOrReplaceTempView(view)
    return spark.sql(f"""
      WITH RECURSIVE line(doc_id, r, depth) AS (
        SELECT doc_id, r, CAST(1 AS BIGINT) FROM {view} WHERE r = 1
        UNION ALL SELECT s.doc_id, s.r, l.depth + 1 FROM line l JOIN {view} s ON s.doc_id = l.doc_id AND s.r > 1 AND (s.r - 2) div 2 + 1 = l.r)
      SELECT doc_id, max(depth) AS depth, count(*) AS employees FROM line GROUP BY doc_id""")


@udtf(returnType=T.StructType([f for f in dom.ELEMENT if f.name != "doc_id"]))
class PageElements:
    """Elements of one page as a table function."""

    def eval(self, html: str):
        yield from dom.number_tokens(dom.tokens_of(html or ""), "enclosing")


@query("udtf_page_tags", SQL["dom_tags_enclosing"])
def udtf_page_tags(spark, sf_dir):
    """Tags of all pages in SQL: a view and a table function joined sideways."""
    view = f"pages_{uuid.uuid4().hex}"
    forests.load(spark, sf_dir, "pages").createOrReplaceTempView(view)
    spark.udtf.register("page_elements", PageElements)
    return spark.sql(f"SELECT e.tag, count(*) AS n FROM {view} p, LATERAL page_elements(p.html) e GROUP BY e.tag")


@query("lateral_largest", "SELECT n_name, max(c_acctbal) AS largest FROM nation JOIN customer ON c_nationkey = n_nationkey GROUP BY 1")
def lateral_largest(spark, sf_dir):
    """The largest balance of each nation by a lateral join of DataFrames."""
    n, c = forests.load(spark, sf_dir, "nation"), forests.load(spark, sf_dir, "customer")
    best = c.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).select(F.max("c_acctbal").alias("largest"))
    return n.lateralJoin(best).where("largest is not null").select("n_name", "largest")


@pandas_udf(T.IntegerType())
def open_depth(start: pd.Series, end: pd.Series) -> int:
    """Most elements of a group that are open at once."""
    marks = sorted([(s, 1) for s in start] + [(e, -1) for e in end])
    depth = most = 0
    for _, step in marks:
        depth += step
        most = max(most, depth)
    return most


@query("udaf_open_depth", LINKS + "SELECT doc_id, max(depth) AS depth FROM lk GROUP BY 1")
def udaf_open_depth(spark, sf_dir):
    """Greatest depth by a grouped aggregate in Python; its native twin is `forest_stats_org`."""
    return emp_name(spark, sf_dir)[0].groupBy("doc_id").agg(open_depth("start", "end").alias("depth"))


@pandas_udf(T.BooleanType())
def contains_py(a_start: pd.Series, a_end: pd.Series, d_start: pd.Series) -> pd.Series:
    return (a_start < d_start) & (d_start < a_end)


@query("udf_pairs", ORG + PAIRS.format(a="emp", d="nam"))
def udf_pairs(spark, sf_dir):
    """The binned join with its test once more as a vectorised function."""
    pairs = joins.binned(*emp_name(spark, sf_dir))
    return starts(pairs.where(contains_py("a_start", "a_end", "d_start")))
