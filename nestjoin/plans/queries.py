"""Queries of the containment engine on the given tables, with the SQL that another engine runs for the same rows."""

from __future__ import annotations

import hashlib
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from nestjoin.functions.containment import SECOND, PageLayout, thin
from nestjoin.operators import forest as links
from nestjoin.operators import joins, kernels, maintenance, numbering
from nestjoin.sources import dom, forests, store
from nestjoin.streaming import online

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def folder(spark: SparkSession) -> str:
    """The folder that all machines share; a session on one machine that names none gets a temporary one."""
    context = spark.sparkContext
    named = context.getCheckpointDir() or context.getConf().get("spark.checkpoint.dir")
    if not named and not context.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(named or tempfile.mkdtemp(prefix="nestjoin-"))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    folder(df.sparkSession)
    return df.checkpoint()


def stored(spark: SparkSession, sf_dir: str, tables: tuple[str, ...], make: Callable[[SparkSession, str], DataFrame]) -> DataFrame:
    """Elements of a forest from the store: numbered and written once a session, by tag, as a join's lists are loaded and indexed
    before it. Tables whose files have changed since are numbered anew."""
    fs_path, conf, stamp = spark._jvm.org.apache.hadoop.fs.Path, spark._jsc.hadoopConfiguration(), []
    for name in tables:
        at = fs_path(f"{sf_dir}/{name}.parquet")
        stamp += [f"{f.getPath()}:{f.getLen()}:{f.getModificationTime()}" for f in at.getFileSystem(conf).listStatus(at)]
    key = hashlib.sha256("|".join([spark.sparkContext.applicationId, make.__name__, *stamp]).encode()).hexdigest()[:24]
    path = f"{folder(spark)}/elements-{make.__name__}-{key}"
    made, done = make(spark, sf_dir), fs_path(f"{path}/_SUCCESS")
    if not done.getFileSystem(conf).exists(done):
        store.write_elements(made, path, mode="overwrite")
    return spark.read.schema(made.schema).parquet(path)


def org(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored(spark, sf_dir, ("customer", "nation"), forests.org)


def orderline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return stored(spark, sf_dir, ("orders", "lineitem"), forests.orderline)


# --- the same forests in SQL -----------------------------------------------------------------------------------------

ORG = f"""
WITH RECURSIVE staff AS (
  SELECT CAST(c_nationkey AS BIGINT) AS doc_id, c_custkey AS node_id, c_acctbal > 0 AS mail,
         CAST(row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) AS BIGINT) AS r
  FROM customer),
chain(doc_id, r, node_id, mail, path) AS (
  SELECT doc_id, r, node_id, mail, [CAST(0 AS BIGINT), r] FROM staff WHERE r = 1
  UNION ALL
  SELECT s.doc_id, s.r, s.node_id, s.mail, list_append(c.path, s.r)
  FROM chain c JOIN staff s ON s.doc_id = c.doc_id AND s.r > 1 AND (s.r - 2) // 2 + 1 = c.r),
paths AS (
  SELECT doc_id, 'employee' AS tag, node_id, path FROM chain
  UNION ALL SELECT doc_id, 'name', node_id, list_append(path, CAST({forests.NAME} AS BIGINT)) FROM chain
  UNION ALL SELECT doc_id, 'email', node_id, list_append(path, CAST({forests.EMAIL} AS BIGINT)) FROM chain WHERE mail
  UNION ALL SELECT CAST(n_nationkey AS BIGINT), 'department', CAST(n_nationkey AS BIGINT), [CAST(0 AS BIGINT)] FROM nation),
sizes AS (
  SELECT doc_id, path[1:k] AS path, count(*) AS size
  FROM (SELECT doc_id, path, unnest(range(1, len(path) + 1)) AS k FROM paths) GROUP BY 1, 2),
ranked AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY path) - 1 AS rk, len(path) AS lv FROM paths),
el AS (
  SELECT r.doc_id, r.tag, r.node_id, CAST(2 * rk - lv + 2 AS BIGINT) AS s, CAST(2 * rk - lv + 1 + 2 * size AS BIGINT) AS e, CAST(lv AS INTEGER) AS lv
  FROM ranked r JOIN sizes z ON z.doc_id = r.doc_id AND z.path = r.path),
emp AS (SELECT * FROM el WHERE tag = 'employee'),
nam AS (SELECT * FROM el WHERE tag = 'name')
"""
PAIRS = "SELECT a.doc_id, a.s AS a_start, d.s AS d_start FROM {a} a JOIN {d} d ON d.doc_id = a.doc_id AND a.s < d.s AND d.s < a.e"
H1 = "(({k}) % 2147483648 * 2654435761 % 4294967296) // 65536 % 100"
H2 = "(({k}) % 2147483648 * 2246822519 % 4294967296) // 65536 % 100"
ORDERLINE = """
WITH cnt AS (SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY 1),
o AS (SELECT o_orderkey, coalesce(n, 0) AS n FROM orders LEFT JOIN cnt ON o_orderkey = l_orderkey),
ord AS (SELECT CAST(o_orderkey AS BIGINT) AS k, CAST(sum(2 * n + 2) OVER (ORDER BY o_orderkey) - (2 * n + 2) + 2 AS BIGINT) AS s, n FROM o),
lin AS (SELECT CAST(l_orderkey AS BIGINT) AS k, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) AS j FROM lineitem),
a0 AS (SELECT k, s, s + 2 * n + 1 AS e FROM ord),
d0 AS (SELECT l.k, CAST(s + 2 * j - 1 AS BIGINT) AS s FROM lin l JOIN ord USING (k))
"""


def emp_name(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    el = org(spark, sf_dir)
    return el.where("tag = 'employee'"), el.where("tag = 'name'")


def starts(pairs: DataFrame) -> DataFrame:
    return pairs.select("doc_id", "a_start", "d_start")


# --- numbering -------------------------------------------------------------------------------------------------------


@query("org_elements", ORG + 'SELECT doc_id, tag, s AS "start", e AS "end", lv AS level, node_id FROM el')
def org_elements(spark, sf_dir):
    return forests.org(spark, sf_dir)


@query("orderline_elements", ORDERLINE + "SELECT 'order' AS tag, k AS node_id, s AS \"start\" FROM ord UNION ALL SELECT 'lineitem', k, s FROM d0")
def orderline_elements(spark, sf_dir):
    return forests.orderline(spark, sf_dir).select("tag", "node_id", "start")


for _name, _make in (("chat", forests.chat), ("catalog", forests.catalog)):
    QUERIES[f"{_name}_tags"] = lambda s, d, f=_make: f(s, d).groupBy("tag", "level").agg(F.count("*").alias("n"))
SQL["chat_tags"] = """
SELECT 'conversation' AS tag, CAST(1 AS INTEGER) AS level, count(DISTINCT conv_id) AS n FROM conversations
UNION ALL SELECT 'turn', CAST(2 AS INTEGER), count(*) FROM conversations
UNION ALL SELECT 'line', CAST(3 AS INTEGER), CAST(sum(len(string_split(coalesce(text, ''), chr(10)))) AS BIGINT) FROM conversations"""
SQL["catalog_tags"] = """
SELECT 'brand' AS tag, CAST(1 AS INTEGER) AS level, count(DISTINCT p_brand) AS n FROM part
UNION ALL SELECT 'type', CAST(2 AS INTEGER), count(*) FROM (SELECT DISTINCT p_brand, p_type FROM part)
UNION ALL SELECT 'part', CAST(3 AS INTEGER), count(*) FROM part"""


@query("forest_audit", "SELECT rule, CAST(0 AS BIGINT) AS violations FROM (VALUES ('empty'), ('repeated'), ('crossing'), ('level')) t(rule)")
def forest_audit(spark, sf_dir):
    return numbering.audit(forests.org(spark, sf_dir))


for _mode in ("enclosing", "implied"):
    QUERIES[f"dom_elements_{_mode}"] = lambda s, d, m=_mode: dom.dom(forests.load(s, d, "pages"), m)
    SQL[f"dom_tags_{_mode}"] = """
SELECT lower(t[2:]) AS tag, count(*) AS n FROM (
  SELECT unnest(regexp_extract_all(regexp_replace(regexp_replace(html, '<!--.*?-->', '', 'gs'), '(<s(?:tyle|cript)[^>]*>)[^<]*(?:<[^>]*>[^<]*)??(</s(?:tyle|cript)>)', '\\1\\2', 'g'), '<[a-zA-Z][a-zA-Z0-9]*')) AS t FROM pages)
GROUP BY 1"""
    QUERIES[f"dom_tags_{_mode}"] = lambda s, d, m=_mode: dom.dom(forests.load(s, d, "pages"), m).groupBy("tag").agg(F.count("*").alias("n"))


# --- joins: every strategy gives the pairs of the theta join ---------------------------------------------------------

for _s in joins.STRATEGIES:
    QUERIES[f"ad_{_s}_org"] = lambda s, d, m=_s: starts(joins.structural_join(*emp_name(s, d), strategy=m))
    SQL[f"ad_{_s}_org"] = ORG + PAIRS.format(a="emp", d="nam")


#: What orders and what lines a workload keeps at a step, by both hashes of the key.
W1 = lambda h1, h2, p: (h1 >= 10, h2 < p)
W2 = lambda h1, h2, q: (h1 < q, (h1 >= q) | (h2 < 86))
W3 = lambda h1, h2, x: (h1 < 50, ((h1 < 50) & (h2 == 7)) | ((h1 >= 50) & (h2 < x)))


def hashes(run: int = 1) -> tuple[Column, Column]:
    key = F.floor(F.col("node_id") / run).cast("long")
    return thin(key), thin(key, SECOND)


def w1(spark, sf_dir, p: int = 55, run: int = 1, el: DataFrame | None = None, keep=W1) -> tuple[DataFrame, DataFrame]:
    """Orders of nine keys in ten; lines thinned to a share of the keys."""
    el = el if el is not None else orderline(spark, sf_dir)
    orders, lines = keep(*hashes(run), p)
    return el.where("tag = 'order'").where(orders), el.where("tag = 'lineitem'").where(lines)


def w2(spark, sf_dir, q: int, run: int = 1, el: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    return w1(spark, sf_dir, q, run, el, W2)


def w3(spark, sf_dir, x: int, run: int = 1, el: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    return w1(spark, sf_dir, x, run, el, W3)


A1, D1 = f"a1 AS (SELECT * FROM a0 WHERE {H1.format(k='k')} >= 10)", f"d1 AS (SELECT * FROM d0 WHERE {H2.format(k='k')} < 55)"
for _s in ("binned", "reduced", "stack", "skip", "hop", "partial", "rtree2"):
    QUERIES[f"ad_{_s}_orderline"] = lambda s, d, m=_s: starts(joins.STRATEGIES[m](*w1(s, d)))
    SQL[f"ad_{_s}_orderline"] = ORDERLINE + f", {A1}, {D1} SELECT CAST(0 AS BIGINT) AS doc_id, a1.s AS a_start, d1.s AS d_start FROM a1 JOIN d1 USING (k)"
QUERIES["ad_skip_chunked"] = lambda s, d: starts(joins.kernel(*w1(s, d), method="skip", chunk=5_000))
SQL["ad_skip_chunked"] = SQL["ad_skip_orderline"]

for _s in ("binned", "skip", "rtree1"):
    QUERIES[f"pc_{_s}_org"] = lambda s, d, m=_s: starts(joins.structural_join(*emp_name(s, d), axis="child", strategy=m))
    SQL[f"pc_{_s}_org"] = ORG + PAIRS.format(a="emp", d="nam") + " AND d.lv = a.lv + 1"
QUERIES["self_employee"] = lambda s, d: starts(joins.self_join(emp_name(s, d)[0]))
QUERIES["self_employee_kernel"] = lambda s, d: starts(joins.self_join(emp_name(s, d)[0], "stack"))
QUERIES["self_useful"] = lambda s, d: starts(joins.self_join(emp_name(s, d)[0], useful=True))
QUERIES["self_useful_kernel"] = lambda s, d: starts(joins.self_join(emp_name(s, d)[0], "stack", useful=True))
for _k in ("self_employee", "self_employee_kernel", "self_useful", "self_useful_kernel"):
    SQL[_k] = ORG + PAIRS.format(a="emp", d="emp")
QUERIES["pc_self_employee"] = lambda s, d: starts(joins.self_join(emp_name(s, d)[0], axis="child"))
SQL["pc_self_employee"] = SQL["self_employee"] + " AND d.lv = a.lv + 1"


def few(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """All employees, and all emails and departments: employees without an email below and departments, which none holds, stay alone."""
    el = org(spark, sf_dir)
    return el.where("tag = 'employee'"), el.where("tag in ('email', 'department')")


FEW = ORG + f", few AS (SELECT * FROM el WHERE tag IN ('email', 'department')), pr AS ({PAIRS.format(a='emp', d='few')}) "
_SELECTS = {
    "semi_a": "SELECT doc_id, s AS a_start FROM emp a WHERE EXISTS (SELECT 1 FROM pr WHERE pr.doc_id = a.doc_id AND a_start = a.s)",
    "anti_a": "SELECT doc_id, s AS a_start FROM emp a WHERE NOT EXISTS (SELECT 1 FROM pr WHERE pr.doc_id = a.doc_id AND a_start = a.s)",
    "semi_d": "SELECT doc_id, s AS d_start FROM few a WHERE EXISTS (SELECT 1 FROM pr WHERE pr.doc_id = a.doc_id AND d_start = a.s)",
    "anti_d": "SELECT doc_id, s AS d_start FROM few a WHERE NOT EXISTS (SELECT 1 FROM pr WHERE pr.doc_id = a.doc_id AND d_start = a.s)",
    "left": "SELECT a.doc_id, a.s AS a_start, d_start FROM emp a LEFT JOIN pr ON pr.doc_id = a.doc_id AND a_start = a.s",
    "count_a": "SELECT a.doc_id, a.s AS a_start, count(d_start) AS n FROM emp a LEFT JOIN pr ON pr.doc_id = a.doc_id AND a_start = a.s GROUP BY 1, 2",
    "count_d": "SELECT a.doc_id, a.s AS d_start, count(a_start) AS n FROM few a LEFT JOIN pr ON pr.doc_id = a.doc_id AND d_start = a.s GROUP BY 1, 2",
    "exists": "SELECT a.doc_id, a.s AS a_start, count(d_start) > 0 AS has FROM emp a LEFT JOIN pr ON pr.doc_id = a.doc_id AND a_start = a.s GROUP BY 1, 2",
    "nearest": "SELECT doc_id, d_start, max(a_start) AS a_start FROM pr GROUP BY 1, 2",
    "outermost": "SELECT doc_id, d_start, min(a_start) AS a_start FROM pr GROUP BY 1, 2",
}
for _h, _q in _SELECTS.items():
    _cols = {"semi_a": ["a_start"], "anti_a": ["a_start"], "semi_d": ["d_start"], "anti_d": ["d_start"], "left": ["a_start", "d_start"], "count_a": ["a_start", "n"], "count_d": ["d_start", "n"], "exists": ["a_start", "has"]}.get(_h, ["a_start", "d_start"])
    QUERIES[f"how_{_h}"] = lambda s, d, h=_h, c=tuple(_cols): joins.structural_join(*few(s, d), how=h).select("doc_id", *c)
    SQL[f"how_{_h}"] = FEW + _q


# --- forest links ----------------------------------------------------------------------------------------------------

LINKS = ORG + """, par AS (SELECT d.doc_id, d.s, max(a.s) AS p, count(a.s) + 1 AS depth FROM emp d LEFT JOIN emp a ON a.doc_id = d.doc_id AND a.s < d.s AND d.s < a.e GROUP BY 1, 2),
sub AS (SELECT a.doc_id, a.s, count(d.s) + 1 AS z, min(d.s) AS c FROM emp a LEFT JOIN emp d ON a.doc_id = d.doc_id AND a.s < d.s AND d.s < a.e GROUP BY 1, 2),
nxt AS (SELECT a.doc_id, a.s, min(d.s) AS x FROM emp a LEFT JOIN emp d ON a.doc_id = d.doc_id AND d.s > a.e GROUP BY 1, 2),
lk AS (SELECT par.doc_id, par.s, p, CAST(depth AS INTEGER) AS depth, z, c, x, lead(par.s) OVER (PARTITION BY par.doc_id, p ORDER BY par.s) AS rs FROM par JOIN sub USING (doc_id, s) JOIN nxt USING (doc_id, s)) """


def org_links(spark, sf_dir):
    return links.forest(emp_name(spark, sf_dir)[0])


@query("forest_links_org", LINKS + 'SELECT doc_id, s AS "start", depth, p AS parent_start, c AS first_child_start, rs AS right_sibling_start, x AS next_after, z AS subtree_size FROM lk')
def forest_links_org(spark, sf_dir):
    return org_links(spark, sf_dir).select("doc_id", "start", "depth", "parent_start", "first_child_start", "right_sibling_start", "next_after", "subtree_size")


@query("forest_stats_org", LINKS + "SELECT doc_id, count(*) AS elements, max(depth) AS max_depth, (SELECT max(n) FROM (SELECT count(*) AS n FROM lk y WHERE y.doc_id = lk.doc_id GROUP BY y.p)) AS max_span, CAST(sum(CASE WHEN p IS NULL THEN 1 ELSE 0 END) AS BIGINT) AS trees, CAST(sum(CASE WHEN p IS NULL AND z > 1 THEN 1 ELSE 0 END) AS BIGINT) AS useful_trees FROM lk GROUP BY 1")
def forest_stats_org(spark, sf_dir):
    return links.statistics(org_links(spark, sf_dir)).select("doc_id", "elements", "max_depth", "max_span", "trees", "useful_trees")


@query("pointer_census", LINKS + ", pg AS (SELECT *, (row_number() OVER (ORDER BY doc_id, s) - 1) // 16 AS pg FROM lk), n AS (SELECT *, lead(pg) OVER (PARTITION BY doc_id, p ORDER BY s) AS sp FROM pg) SELECT 'employee' AS tag, count(rs) AS links, CAST(sum(CASE WHEN rs IS NOT NULL AND sp <> pg THEN 1 ELSE 0 END) AS BIGINT) AS cross_page, CAST(sum(CASE WHEN rs IS NOT NULL AND z > 100 THEN 1 ELSE 0 END) AS BIGINT) AS large_subtree FROM n")
def pointer_census(spark, sf_dir):
    return links.link_census(links.pages(org_links(spark, sf_dir), 16))


@query("space_overhead", ORG + ", c AS (SELECT count(*) AS n FROM emp) SELECT CAST((n + 255) // 256 AS BIGINT) AS plain_pages, CAST((n + 169) // 170 AS BIGINT) AS linked_pages FROM c")
def space_overhead(spark, sf_dir):
    layout = PageLayout()
    page = lambda k: F.ceil(F.count("*") / k).alias
    return emp_name(spark, sf_dir)[0].agg(page(layout.records())("plain_pages"), page(layout.records(True))("linked_pages"))


# --- workloads -------------------------------------------------------------------------------------------------------


def shares(spark, sf_dir, keep, steps) -> DataFrame:
    """Joined shares of both lists in basis points, all steps from one pass over the document."""
    a, h = F.col("tag") == "order", hashes()
    cases = sum((F.when(F.when(a, orders).otherwise(lines), 1 << k).otherwise(0) for k, (orders, lines) in enumerate(keep(*h, x) for x in steps)), F.lit(0))
    counts = joins.joined_counts(orderline(spark, sf_dir).select("doc_id", "start", "end", a.alias("anc"), cases.alias("cases")), len(steps))
    share = lambda s, k: F.expr(f"10000 * j{s}{k} div nullif(n{s}{k}, 0)").alias(f"{s}_share")
    rows = F.explode(F.array(*[F.struct(F.lit(x).alias("step"), share("a", k), share("d", k)) for k, x in enumerate(steps)]))
    return counts.select(rows.alias("x")).select("x.*")


def _share_sql(cases) -> str:
    one = "SELECT CAST({step} AS INTEGER) AS step, CAST(10000 * (SELECT count(*) FROM a0 a WHERE ({a}) AND EXISTS (SELECT 1 FROM d0 d WHERE d.k = a.k AND ({d}))) // (SELECT count(*) FROM a0 a WHERE {a}) AS BIGINT) AS a_share, CAST(10000 * (SELECT count(*) FROM d0 d WHERE ({d}) AND EXISTS (SELECT 1 FROM a0 a WHERE d.k = a.k AND ({a}))) // (SELECT count(*) FROM d0 d WHERE {d}) AS BIGINT) AS d_share"
    return ORDERLINE + " UNION ALL ".join(one.format(step=s, a=a, d=d) for s, a, d in cases)


HA, HD, GD = H1.format(k="a.k"), H2.format(k="d.k"), H1.format(k="d.k")
P1, Q2, X3 = (92, 71, 56, 41, 25, 15), (90, 70, 40, 15, 5, 1), (0, 1, 4, 20, 100)
QUERIES["join_share_w1"] = lambda s, d: shares(s, d, W1, P1)
SQL["join_share_w1"] = _share_sql([(p, f"{HA} >= 10", f"{HD} < {p}") for p in P1])
QUERIES["join_share_w2"] = lambda s, d: shares(s, d, W2, Q2)
SQL["join_share_w2"] = _share_sql([(q, f"{HA} < {q}", f"{GD} >= {q} OR {HD} < 86") for q in Q2])
QUERIES["join_share_w3"] = lambda s, d: shares(s, d, W3, X3)
SQL["join_share_w3"] = _share_sql([(x, f"{HA} < 50", f"({GD} < 50 AND {HD} = 7) OR ({GD} >= 50 AND {HD} < {x})") for x in X3])

METHODS = ("stack", "skip", "partial", "hop", "rtree1", "rtree2")
SMALL = PageLayout(page_bytes=512)


def costs(cases, methods=METHODS, layout: PageLayout = SMALL, pool: int = 80, **options) -> DataFrame:
    """(step, method, counters): one kernel run a document, summed."""
    out = None
    for step, a, d in cases:
        for m in methods:
            one = joins.kernel(a, d, m, emit="cost", layout=layout, pool=pool, **({} if m.startswith("rtree") else options))
            one = one.agg(*[F.sum(c).alias(c) for c in kernels.COUNTERS if c != "cpu_ns"]).select(F.lit(str(step)).alias("step"), F.lit(m).alias("method"), "*")
            out = one if out is None else out.unionByName(one)
    return out


def w1r(spark, sf_dir, p):
    a, d = emp_name(spark, sf_dir)
    return a, d.where(thin(F.col("node_id"), SECOND) < p)


def w4(spark, sf_dir):
    a, d = emp_name(spark, sf_dir)
    rank = a.withColumn("rank", F.row_number().over(W.partitionBy("doc_id").orderBy("node_id")))
    near = d.join(rank.where("rank <= 3").select("doc_id", "node_id"), ["doc_id", "node_id"], "left_semi")
    return [("rank", a, near), ("department", a, d.where("doc_id = 7")), ("rare", a, d.where(thin(F.col("node_id"), SECOND) < 1))]




@query("cost_w0")
def cost_w0(spark, sf_dir):
    out, el = None, orderline(spark, sf_dir)
    for n in (20, 40, 80, 100, 150, 200):
        one = costs([(n, *w1(spark, sf_dir, 56, el=el))], ("stack", "skip", "partial", "hop"), pool=n)
        out = one if out is None else out.unionByName(one)
    return out


def swept(spark, sf_dir, make, steps, **options) -> DataFrame:
    """Costs of all methods at all steps of a workload; the numbered document is written once for all of them."""
    el = orderline(spark, sf_dir)
    return costs([(x, *make(spark, sf_dir, x, el=el, **options)) for x in steps])


QUERIES["cost_w1"] = lambda s, d: swept(s, d, w1, P1)
QUERIES["cost_w1r"] = lambda s, d: costs([(p, *w1r(s, d, p)) for p in (85, 49, 32, 18, 8, 4)])
QUERIES["cost_w2"] = lambda s, d: swept(s, d, w2, Q2, run=256)
QUERIES["cost_w3"] = lambda s, d: swept(s, d, w3, X3, run=256)
QUERIES["cost_w4"] = lambda s, d: costs(w4(s, d), ("stack", "skip", "partial", "hop"))
QUERIES["cost_ablation"] = lambda s, d: costs([("a", *w2(s, d, 5, 256))], ("skip",), skip="a").unionByName(costs([("d", *w2(s, d, 5, 256))], ("skip",), skip="d")).unionByName(costs([("both", *w2(s, d, 5, 256))], ("skip",)))
QUERIES["cost_self"] = lambda s, d: joins.self_join(emp_name(s, d)[0], "stack", emit="cost").select(F.lit(False).alias("useful"), "doc_id", "a_visited", "pairs").unionByName(joins.self_join(emp_name(s, d)[0], "stack", useful=True, emit="cost").select(F.lit(True).alias("useful"), "doc_id", "a_visited", "pairs"))
SQL["page_pairs"] = ORG + ", ap AS (SELECT doc_id, (row_number() OVER (PARTITION BY doc_id ORDER BY s) - 1) // 16 AS pg, s, e FROM emp), dp AS (SELECT doc_id, (row_number() OVER (PARTITION BY doc_id ORDER BY s) - 1) // 16 AS pg, s FROM nam), ab AS (SELECT doc_id, pg, min(s) AS lo, max(e) AS hi FROM ap GROUP BY 1, 2), db AS (SELECT doc_id, pg, min(s) AS lo, max(s) AS hi FROM dp GROUP BY 1, 2) SELECT ab.doc_id, CAST(ab.pg AS BIGINT) AS a_page, CAST(db.pg AS BIGINT) AS d_page FROM ab JOIN db ON ab.doc_id = db.doc_id AND ab.lo < db.hi AND ab.hi > db.lo"
QUERIES["page_pairs"] = lambda s, d: joins.page_pairs(*emp_name(s, d), records=16).select("doc_id", F.col("a_page").cast("long").alias("a_page"), F.col("d_page").cast("long").alias("d_page"))


# --- paths, updates, streams, summaries ------------------------------------------------------------------------------


@query("path_org", ORG + ", mail AS (SELECT * FROM el WHERE tag = 'email') SELECT DISTINCT m.doc_id, m.s AS \"start\" FROM emp a JOIN emp b ON b.doc_id = a.doc_id AND a.s < b.s AND b.s < a.e JOIN mail m ON m.doc_id = b.doc_id AND b.s < m.s AND m.s < b.e AND m.lv = b.lv + 1 WHERE a.lv = 4")
def path_org(spark, sf_dir):
    steps = [("", "employee", F.col("level") == 4), ("descendant", "employee", None), ("child", "email", None)]
    return joins.path_query(org(spark, sf_dir), steps).select("doc_id", "start")


@query("updates_final", ORG + f"SELECT doc_id, s AS \"start\" FROM emp WHERE NOT {H2.format(k='node_id')} < 10")
def updates_final(spark, sf_dir):
    return joins.apply_updates(*update_log(spark, sf_dir)).select("doc_id", "start")


for _kind, _active in (("passive", False), ("active", True)):
    QUERIES[f"pipeline_pairs_{_kind}"] = lambda s, d, x=_active: joins.pipelined(*few(s, d), x)
    SQL[f"pipeline_pairs_{_kind}"] = FEW + "SELECT * FROM pr"


@query("pipeline_crossing")
def pipeline_crossing(spark, sf_dir):
    """Elements that cross between modules, with and without feedback, on the workloads of skipped descendants and of few joins."""
    out = None
    for name, (a, d) in (("descendants", w2(spark, sf_dir, 5, 256)), ("few", w3(spark, sf_dir, 100, 256))):
        for active in (False, True):
            one = joins.pipelined(a, d, active, "cost").agg(F.sum("crossed").alias("crossed"), F.sum("pairs").alias("pairs")).select(F.lit(name).alias("workload"), F.lit(active).alias("active"), "*")
            out = one if out is None else out.unionByName(one)
    return out


@query("ad_prefix_org", ORG + "SELECT a.doc_id, a.node_id AS a_node, d.node_id AS d_node FROM emp a JOIN nam d ON d.doc_id = a.doc_id AND a.s < d.s AND d.s < a.e")
def ad_prefix_org(spark, sf_dir):
    paths = forests.org_paths(spark, sf_dir)
    return joins.by_prefixes(paths.where("tag = 'employee'"), paths.where("tag = 'name'"))


for _of in ("a", "d"):
    QUERIES[f"partner_counts_{_of}"] = lambda s, d, of=_of: joins.partner_counts(*few(s, d), of=of).withColumnRenamed("start", f"{of}_start")
    SQL[f"partner_counts_{_of}"] = SQL[f"how_count_{_of}"]

MIX = (("employee", "name"), ("employee", "email"), ("department", "employee"), ("department", "email"))


@query("path_org_mix", ORG + " UNION ALL ".join(f"SELECT '{a}//{d}' AS pair, count(*) AS n FROM el a JOIN el d ON d.doc_id = a.doc_id AND a.s < d.s AND d.s < a.e WHERE a.tag = '{a}' AND d.tag = '{d}'" for a, d in MIX))
def path_org_mix(spark, sf_dir):
    el = org(spark, sf_dir)
    out = None
    for a, d in MIX:
        one = joins.structural_join(el.where(F.col("tag") == a), el.where(F.col("tag") == d)).agg(F.count("*").alias("n")).select(F.lit(f"{a}//{d}").alias("pair"), "n")
        out = one if out is None else out.unionByName(one)
    return out


QUERIES["path_text_org"] = lambda s, d: joins.select_path(org(s, d), "//employee[level = 4]//employee/email").select("doc_id", "start")
SQL["path_text_org"] = SQL["path_org"]
QUERIES["cost_tree_orders"] = lambda s, d: tree_variants(s, d, (("dfs", {}), ("bfs", {"order": "bfs"})))
QUERIES["cost_tree_builds"] = lambda s, d: tree_variants(s, d, (("packed", {}), ("inserted", {"build": "inserted"})))


def tree_variants(spark, sf_dir, variants) -> DataFrame:
    """Costs of both trees under variants, nested ancestors; document by document."""
    out = None
    for p in (49, 8):
        for name, options in variants:
            for m in ("rtree1", "rtree2"):
                one = joins.kernel(*w1r(spark, sf_dir, p), m, emit="cost", layout=SMALL, **options)
                one = one.agg(*[F.sum(c).alias(c) for c in kernels.COUNTERS if c != "cpu_ns"]).select(F.lit(p).alias("step"), F.lit(name).alias("variant"), F.lit(m).alias("method"), "*")
                out = one if out is None else out.unionByName(one)
    return out


@query("trade_tags", "SELECT 'region' AS tag, count(*) AS n FROM region UNION ALL SELECT 'nation', count(*) FROM nation UNION ALL SELECT 'customer', count(*) FROM customer UNION ALL SELECT 'order', count(*) FROM orders UNION ALL SELECT 'lineitem', count(*) FROM lineitem")
def trade_tags(spark, sf_dir):
    return forests.trade(spark, sf_dir).groupBy("tag").agg(F.count("*").alias("n"))


@query("trade_audit", "SELECT rule, CAST(0 AS BIGINT) AS violations FROM (VALUES ('empty'), ('repeated'), ('crossing'), ('level')) t(rule)")
def trade_audit(spark, sf_dir):
    return numbering.audit(forests.trade(spark, sf_dir))


@query("path_customer_lines", "SELECT CAST(o_custkey AS BIGINT) AS customer, count(*) AS n FROM customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey WHERE c_mktsegment = 'BUILDING' AND l_returnflag = 'R' GROUP BY 1")
def path_customer_lines(spark, sf_dir):
    """customer[segment]//lineitem[flag], counted by customer."""
    el = forests.trade(spark, sf_dir)
    a = el.where("tag = 'customer' and attr = 'BUILDING'")
    counts = joins.partner_counts(a, el.where("tag = 'lineitem' and attr = 'R'")).where("n > 0")
    return counts.join(a.select("doc_id", "start", F.col("node_id").alias("customer")), ["doc_id", "start"]).select("customer", "n")


@query("session_contains", "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR epoch_us(ts) - epoch_us(lag(ts) OVER w) > 21600000000 THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), n AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT CAST(user_id AS BIGINT) AS doc_id, CAST(k AS BIGINT) AS session, count(*) AS n FROM n GROUP BY 1, 2")
def session_contains(spark, sf_dir):
    """Events inside every session by containment on the axis of time, in bins of a day."""
    el = forests.sessions(spark, sf_dir)
    a = el.where("tag = 'session'")
    pairs = joins.binned(a, el.where("tag = 'event'"), width=86_400_000_000)
    named = a.select("doc_id", F.col("start").alias("a_start"), F.col("node_id").alias("session"))
    return pairs.join(named, ["doc_id", "a_start"]).groupBy("doc_id", "session").agg(F.count("*").alias("n"))


_HOLDS = "SELECT a.doc_id, a.s AS a_start FROM emp a WHERE EXISTS (SELECT 1 FROM el d WHERE d.tag = '{tag}' AND d.doc_id = a.doc_id AND a.s < d.s AND d.s < a.e)"


def holders(spark, sf_dir, tag) -> DataFrame:
    el = org(spark, sf_dir)
    return joins.structural_join(el.where("tag = 'employee'"), el.where(F.col("tag") == tag), how="semi_a").select("doc_id", "a_start")


QUERIES["setops_hits"] = lambda s, d: holders(s, d, "email").intersect(holders(s, d, "employee"))
SQL["setops_hits"] = ORG + f"{_HOLDS.format(tag='email')} INTERSECT {_HOLDS.format(tag='employee')}"
QUERIES["setops_except"] = lambda s, d: holders(s, d, "email").exceptAll(holders(s, d, "employee"))
SQL["setops_except"] = ORG + f"{_HOLDS.format(tag='email')} EXCEPT {_HOLDS.format(tag='employee')}"


@query("grouping_sets", ORG + "SELECT tag, lv AS level, count(*) AS n FROM el GROUP BY GROUPING SETS ((tag), (lv), ())")
def grouping_sets(spark, sf_dir):
    tag, level = F.col("tag"), F.col("level")
    return org(spark, sf_dir).groupingSets([[tag], [level], []], tag, level).agg(F.count("*").alias("n"))


@query("pointer_policies", LINKS + ", pg AS (SELECT *, (row_number() OVER (ORDER BY doc_id, s) - 1) // 16 AS pg FROM lk), n AS (SELECT *, lead(pg) OVER (PARTITION BY doc_id, p ORDER BY s) AS sp FROM pg) SELECT 'cross_page' AS policy, count(*) FILTER (rs IS NOT NULL AND sp <> pg) AS kept FROM n UNION ALL SELECT 'subtree', count(*) FILTER (rs IS NOT NULL AND z > 10) FROM n")
def pointer_policies(spark, sf_dir):
    placed = links.pages(org_links(spark, sf_dir), 16)
    one = lambda policy: links.prune_links(placed, policy, 10).agg(F.count("kept_sibling").alias("kept")).select(F.lit(policy).alias("policy"), "kept")
    return one("cross_page").unionByName(one("subtree"))


def update_log(spark, sf_dir) -> tuple[DataFrame, DataFrame]:
    """Employees without one in ten, and a log that inserts those and then deletes another tenth of all."""
    a = emp_name(spark, sf_dir)[0]
    early, late, gone = a.where(thin(F.col("node_id")) >= 10), a.where(thin(F.col("node_id")) < 10), a.where(thin(F.col("node_id"), SECOND) < 10)
    return early, late.select(F.lit(1).alias("version"), F.lit("insert").alias("op"), "*").unionByName(gone.select(F.lit(2).alias("version"), F.lit("delete").alias("op"), "*"))


UPDATED = LINKS.replace("WHERE tag = 'employee')", f"WHERE tag = 'employee' AND NOT {H2.format(k='node_id')} < 10)") + 'SELECT doc_id, s AS "start", p AS parent_start, rs AS right_sibling_start FROM lk'
LINKED = ("doc_id", "start", "parent_start", "right_sibling_start")
QUERIES["updates_kernel_forest"] = lambda s, d: maintenance.maintain(*update_log(s, d)).select(*LINKED)
QUERIES["updates_rebuilt_forest"] = lambda s, d: maintenance.rebuilt(*update_log(s, d)).select(*LINKED)
SQL["updates_kernel_forest"] = SQL["updates_rebuilt_forest"] = UPDATED


@query("cost_updates")
def cost_updates(spark, sf_dir):
    """Sums over documents (largest height, span and depth), with and without links."""
    early, log = update_log(spark, sf_dir)
    total = [F.sum(c).alias(c) for c in maintenance.COUNTERS[:6]] + [F.max(c).alias(c) for c in maintenance.COUNTERS[6:]]
    one = lambda linked: maintenance.maintain(early, log, "cost", linked=linked).agg(*total).select(F.lit(linked).alias("linked"), "*")
    return one(True).unionByName(one(False))


@query("stream_token_pairs", ORG + PAIRS.format(a="emp", d="few").replace("few", "nam"))
def stream_token_pairs(spark, sf_dir):
    at = f"{folder(spark)}/tokens-{uuid.uuid4().hex}"
    online.tokens_of(*emp_name(spark, sf_dir)).repartition("doc_id").write.parquet(at)  # one micro-batch sorts each document's tokens
    stream = spark.readStream.schema(spark.read.parquet(at).schema).parquet(at)
    return online.drained(online.stream_stack_join(stream), "append", folder(spark))


@query("stream_event_windows", "SELECT epoch_us(date_trunc('hour', ts)) AS window_start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def stream_event_windows(spark, sf_dir):
    return online.drained(online.event_windows(spark, sf_dir), "complete", folder(spark))


@query("cube_tag_level", ORG + "SELECT tag, lv AS level, count(*) AS n FROM el GROUP BY CUBE (tag, lv)")
def cube_tag_level(spark, sf_dir):
    return org(spark, sf_dir).cube("tag", "level").agg(F.count("*").alias("n"))


@query("rollup_trade", "SELECT r_name, n_name, count(*) AS n FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_trade(spark, sf_dir):
    r, n, c = (forests.load(spark, sf_dir, t) for t in ("region", "nation", "customer"))
    return r.join(n, F.col("n_regionkey") == F.col("r_regionkey")).join(c, F.col("c_nationkey") == F.col("n_nationkey")).rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("topk_ancestors", ORG + f", pr AS ({PAIRS.format(a='emp', d='nam')}) SELECT doc_id, a_start, count(*) AS n FROM pr GROUP BY 1, 2 ORDER BY n DESC, doc_id, a_start LIMIT 20")
def topk_ancestors(spark, sf_dir):
    return joins.structural_join(*emp_name(spark, sf_dir)).groupBy("doc_id", "a_start").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "doc_id", "a_start").limit(20)


@query("sessions", "WITH g AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL OR epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts)) > 21600000000 THEN 1 ELSE 0 END AS fresh FROM events) SELECT user_id, CAST(sum(fresh) AS BIGINT) AS sessions, count(*) AS events FROM g GROUP BY 1")
def sessions(spark, sf_dir):
    w = W.partitionBy("user_id").orderBy("at")
    gap = F.col("at") - F.lag("at").over(w)
    at = F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(ts as timestamp_ntz))")
    e = forests.load(spark, sf_dir, "events").withColumn("at", at).withColumn("fresh", F.when(gap.isNull() | (gap > 21_600_000_000), 1).otherwise(0))
    return e.groupBy("user_id").agg(F.sum("fresh").alias("sessions"), F.count("*").alias("events"))
