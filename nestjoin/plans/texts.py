"""Queries on plain texts, suppliers and marked-up pages: values together with structure, links over pages, late rows."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestjoin.operators import forest as links
from nestjoin.operators import joins, kernels
from nestjoin.plans.queries import QUERIES, SMALL, SQL, folder, orderline, query, stored, w2
from nestjoin.plans.surface import _TOKENS, BLANK, dom_balanced_numbering
from nestjoin.sources import dom, forests, prose
from nestjoin.streaming import online


def _prose(spark, sf_dir) -> DataFrame:
    return prose.prose(forests.load(spark, sf_dir, "documents"))


def text(spark, sf_dir) -> DataFrame:
    return stored(spark, sf_dir, ("documents",), _prose)


@query("supply_elements", """
WITH n AS (SELECT n_regionkey, n_nationkey, 2 + 2 * count(s_suppkey) AS w FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey GROUP BY 1, 2),
p AS (SELECT *, 2 + sum(w) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) - w AS s FROM n),
r AS (SELECT r_regionkey, coalesce(sum(w), 0) + 2 AS e FROM region LEFT JOIN n ON n_regionkey = r_regionkey GROUP BY 1),
l AS (SELECT *, s + 2 * row_number() OVER (PARTITION BY n_nationkey ORDER BY s_suppkey) - 1 AS b FROM supplier JOIN p ON s_nationkey = n_nationkey)
SELECT CAST(r_regionkey AS BIGINT) AS doc_id, 'region' AS tag, CAST(1 AS BIGINT) AS "start", CAST(e AS BIGINT) AS "end", 1 AS level, CAST(r_regionkey AS BIGINT) AS node_id FROM r
UNION ALL SELECT n_regionkey, 'nation', CAST(s AS BIGINT), CAST(s + w - 1 AS BIGINT), 2, n_nationkey FROM p
UNION ALL SELECT n_regionkey, 'supplier', CAST(b AS BIGINT), CAST(b + 1 AS BIGINT), 3, s_suppkey FROM l""")
def supply_elements(spark, sf_dir):
    return forests.supply(spark, sf_dir)


@query("pc_nation_supplier", "SELECT CAST(s_nationkey AS BIGINT) AS node_id, count(*) AS n FROM supplier GROUP BY 1")
def pc_nation_supplier(spark, sf_dir):
    """Suppliers that are children of a nation, counted by nation."""
    el = forests.supply(spark, sf_dir)
    a = el.where("tag = 'nation'")
    pairs = joins.structural_join(a, el.where("tag = 'supplier'"), axis="child")
    return pairs.groupBy("doc_id", "a_start").agg(F.count("*").alias("n")).join(a.select("doc_id", F.col("start").alias("a_start"), "node_id"), ["doc_id", "a_start"]).select("node_id", "n")


# --- plain texts -----------------------------------------------------------------------------------------------------

TEXT = r"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
cuts AS (SELECT doc_id, 'line' AS tag, 2 AS level, string_split(t, chr(10)) AS x FROM t
  UNION ALL SELECT doc_id, 'sentence', 3, string_split(regexp_replace(t, '([.!?]) ', '\1' || chr(10), 'g'), chr(10)) FROM t),
piece AS (SELECT doc_id, tag, level, unnest(x) AS x, generate_subscripts(x, 1) AS i FROM cuts),
ends AS (SELECT *, CAST(sum(length(x) + 1) OVER (PARTITION BY doc_id, tag ORDER BY i) AS BIGINT) - 1 AS e FROM piece),
parts AS (SELECT doc_id, tag, x, CAST(16 * (e - length(x)) + level AS BIGINT) AS s, CAST(16 * e - level AS BIGINT) AS e, level FROM ends WHERE length(x) > 0)
"""


@query("text_elements", TEXT + """SELECT doc_id, tag, s AS "start", e AS "end", level FROM parts UNION ALL SELECT doc_id, 'doc', 1, CAST(16 * greatest(length(t), 1) - 1 AS BIGINT), 1 FROM t""")
def text_elements(spark, sf_dir):
    """Documents, lines and sentences; words are held by `text_sentence_words`."""
    return text(spark, sf_dir).where("tag <> 'word'").select("doc_id", "tag", "start", "end", "level")


_WORDS = r"""SELECT doc_id, s AS a_start, CAST(len(regexp_extract_all(x, '[^\x20\x09-\x0D]+')) AS BIGINT) AS n FROM parts WHERE tag = '{tag}' AND n > 0"""
SQL["text_sentence_words"] = TEXT + _WORDS.format(tag="sentence")
QUERIES["text_sentence_words"] = lambda s, d: _words_in(text(s, d), "sentence")


def _words_in(el: DataFrame, tag: str) -> DataFrame:
    return joins.partner_counts(el.where(F.col("tag") == tag), el.where("tag = 'word'")).where("n > 0").select("doc_id", F.col("start").alias("a_start"), "n")


@query("path_good_lines", TEXT + _WORDS.format(tag="line") + " AND doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def path_good_lines(spark, sf_dir):
    """Words of the lines of documents that a label calls good: a value outside the tree, then structure."""
    good = forests.load(spark, sf_dir, "labels").where("quality = 1").select(F.col("doc_id").cast("long").alias("doc_id"))
    return _words_in(text(spark, sf_dir).where("tag in ('line', 'word')").join(good, "doc_id", "left_semi"), "line")


@query("text_passages", """
WITH c AS (SELECT doc_id, b.text AS p, string_split(d.text, b.text) AS x FROM documents d JOIN benchmark b ON b.text <> '' AND contains(d.text, b.text)),
u AS (SELECT doc_id, p, len(x) AS last, unnest(x) AS x, generate_subscripts(x, 1) AS i FROM c),
v AS (SELECT *, sum(length(x) + length(p)) OVER (PARTITION BY doc_id, p ORDER BY i) AS e FROM u)
SELECT DISTINCT doc_id, CAST(16 * (e - length(p)) + 1 AS BIGINT) AS "start", CAST(16 * e - 1 AS BIGINT) AS "end" FROM v WHERE i < last""")
def text_passages(spark, sf_dir):
    """Where texts of the benchmark occur in documents, as elements beside lines and sentences (they may cross those)."""
    return prose.passages(forests.load(spark, sf_dir, "documents"), forests.load(spark, sf_dir, "benchmark").select("text")).select("doc_id", "start", "end")


# --- pages -----------------------------------------------------------------------------------------------------------


@query("path_article_p", f"""
WITH a AS (SELECT page_id, {BLANK} AS h FROM pages),
b AS (SELECT page_id, regexp_extract(h, '(?s)<article.*</article') AS h FROM a)
SELECT CAST(page_id AS BIGINT) AS doc_id, CAST(len(list_filter(regexp_extract_all(h, '<p(?: [^>]*)?>([^<]*)', 1), lambda x: contains(x, 'the'))) AS BIGINT) AS n
FROM b WHERE contains(regexp_extract(h, '<h1(?: [^>]*)?>([^<]*)', 1), 'the') AND n > 0""")
def path_article_p(spark, sf_dir):
    """Paragraphs that hold a word, inside articles whose headline holds it, by page."""
    el = dom.dom_with_text(forests.load(spark, sf_dir, "pages").select("page_id", "html")).where("tag in ('article', 'h1', 'p')")
    said = el.where(F.col("text").contains("the"))
    article = el.where("tag = 'article'").drop("text")
    titled = joins.structural_join(article, said.where("tag = 'h1'").drop("text"), how="semi_a").select("doc_id", F.col("a_start").alias("start"))
    held = joins.structural_join(article.join(titled, ["doc_id", "start"], "left_semi"), said.where("tag = 'p'").drop("text"), how="semi_d")
    return held.groupBy("doc_id").agg(F.count("*").alias("n"))


@query("forest_links_dom", f"""
WITH tok AS ({_TOKENS}), lv AS (SELECT *, t NOT LIKE '</%' AS o, sum(CASE WHEN t LIKE '</%' THEN -1 ELSE 1 END) OVER (PARTITION BY page_id ORDER BY i) AS run FROM tok),
m AS (SELECT *, CASE WHEN o THEN run ELSE run + 1 END AS level FROM lv),
x AS (SELECT page_id, i, level, o, lead(i) OVER (PARTITION BY page_id, level ORDER BY i) AS e FROM m),
el AS (SELECT page_id, i, level, e FROM x WHERE o),
up AS (SELECT c.page_id, c.i, p.i AS p FROM el c JOIN el p ON p.page_id = c.page_id AND p.level = c.level - 1 AND p.i < c.i AND c.i < p.e),
lk AS (SELECT el.*, p, lead(el.i) OVER (PARTITION BY el.page_id, p ORDER BY el.i) AS rs FROM el LEFT JOIN up USING (page_id, i))
SELECT CAST(page_id AS BIGINT) AS doc_id, CAST(i AS BIGINT) AS "start", CAST(level AS INTEGER) AS depth, CAST(p AS BIGINT) AS parent_start, CAST(rs AS BIGINT) AS right_sibling_start,
  CAST((SELECT min(c.i) FROM up c WHERE c.page_id = lk.page_id AND c.p = lk.i) AS BIGINT) AS first_child_start, CAST((e - i + 1) // 2 AS BIGINT) AS subtree_size FROM lk""")
def forest_links_dom(spark, sf_dir):
    """Links of the forest that all balanced elements of a page make together, whatever their tag."""
    el = dom_balanced_numbering(spark, sf_dir).withColumn("tag", F.lit("any"))
    return links.forest(el).select("doc_id", "start", "depth", "parent_start", "right_sibling_start", "first_child_start", "subtree_size")


# --- costs and late rows ---------------------------------------------------------------------------------------------


@query("cost_w2_built")
def cost_w2_built(spark, sf_dir):
    """Skipped descendants: the sequential merge beside trees on points, packed and built by insertion."""
    el, out = orderline(spark, sf_dir), None
    for q in (90, 40, 5):
        a, d = w2(spark, sf_dir, q, 256, el)
        for variant, method, options in (("sequential", "stack", {}), ("packed", "rtree2", {}), ("inserted", "rtree2", {"build": "inserted"})):
            one = joins.kernel(a, d, method, emit="cost", layout=SMALL, **options)
            one = one.agg(*[F.sum(c).alias(c) for c in kernels.COUNTERS if c != "cpu_ns"]).select(F.lit(q).alias("step"), F.lit(variant).alias("variant"), "*")
            out = one if out is None else out.unionByName(one)
    return out


HOUR = 3_600_000_000


@query("late_rows", f"""
WITH e AS (SELECT event_id, epoch_us(ts) AS happened, epoch_us(ts) + CASE WHEN event_id % 7 = 0 THEN {3 * HOUR} ELSE 0 END AS arrival FROM events),
m AS (SELECT *, max(happened) OVER (ORDER BY arrival, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS latest FROM e)
SELECT CAST(event_id AS BIGINT) AS event_id, CAST(happened AS BIGINT) AS happened FROM m WHERE latest - happened > {2 * HOUR}""")
def late_rows(spark, sf_dir):
    """The side output of late events: every seventh arrives three hours after its time, in four arrivals that the stream takes one by one."""
    at = F.expr("timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', cast(ts as timestamp_ntz))")
    e = forests.load(spark, sf_dir, "events").select("event_id", at.alias("at")).withColumn("arrival", F.col("at") + F.when(F.col("event_id") % 7 == 0, 3 * HOUR).otherwise(0))
    ends = e.agg(F.min("arrival"), F.max("arrival")).first()
    base, rows = f"{folder(spark)}/late-{uuid.uuid4().hex}", None
    for k in range(4):
        lo, hi = (ends[0] + (ends[1] - ends[0] + 1) * i // 4 for i in (k, k + 1))
        e.where((F.col("arrival") >= lo) & (F.col("arrival") < hi)).write.mode("append").parquet(f"{base}/source")
        rows = online.route_late(spark, f"{base}/source", f"{base}/routed", 2 * HOUR)
    return spark.read.parquet(rows).where(F.col("is_late").cast("boolean")).select(F.col("event_id").cast("long").alias("event_id"), F.col("at").alias("happened"))
