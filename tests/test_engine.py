"""The engine on the given tables: anchors, equality of strategies, plans, numbering, DOM, streams, and the entry without its optional parts."""

import os
import shutil
import subprocess
import sys

from pyspark.sql import functions as F

from nestjoin.operators import forest as links
from nestjoin.operators import joins, numbering
from nestjoin.plans import queries as q
from nestjoin.sources import dom, forests

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
SF = "/root/testdata/sf0.01"


def test_org_anchors(spark):
    el = forests.org(spark, SF).cache()
    assert {r.tag: r["count"] for r in el.groupBy("tag").count().collect()} == {"department": 25, "employee": 1500, "name": 1525 - 25, "email": 1378}
    emp = el.where("tag = 'employee'")
    assert joins.self_join(emp).count() == 6135
    assert links.depths(emp).agg(F.sum(F.col("depth") - 1)).first()[0] == 6135
    assert links.depths(emp).agg(F.max("depth")).first()[0] == 7
    assert all(r.violations == 0 for r in numbering.audit(el).collect())
    gapped = numbering.with_gaps(emp, 10)
    assert joins.self_join(gapped).count() == 6135


def test_strategies_agree(spark, small):
    a, d = q.few(spark, small)
    want = sorted(map(tuple, joins.brute(a, d).collect()))
    for name, f in joins.STRATEGIES.items():
        assert sorted(tuple(map(int, r)) for r in f(a, d).collect()) == [tuple(map(int, r)) for r in want], name
    for chunk in (1, 7, 64):
        assert sorted(tuple(r) for r in joins.kernel(a, d, chunk=chunk).collect()) == [tuple(map(int, r)) for r in want]
    child = joins.brute(a, d, "child").count()
    assert 0 < child < len(want)


def test_dom_anchors(spark):
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    el = dom.dom(pages).cache()
    p = el.where("tag = 'p'")
    assert p.count() == 2358 and joins.self_join(p).count() == 4047
    flat = dom.dom(pages, "implied")
    assert joins.self_join(flat.where("tag = 'p'")).count() == 0
    assert dom.number_tokens([]) == [] and dom.tokens_of(None) == []
    assert dom.dom(pages.limit(0)).count() == 0


def test_join_shares(spark):
    got = {r.step: r for r in q.QUERIES["join_share_w1"](spark, SF).collect()}
    for p, share in zip((92, 71, 56, 41, 25, 15), (90, 70, 55, 40, 25, 15), strict=True):
        assert abs(got[p].a_share / 100 - share) < 3 and got[p].d_share > 8900


def test_cost_shape(spark):
    rows = {(r.step, r.method): r for r in q.QUERIES["cost_w1r"](spark, SF).collect()}
    for p in ("85", "18", "4"):
        assert rows[p, "skip"].a_visited <= rows[p, "stack"].a_visited
        assert rows[p, "hop"].seeks == 0 or rows[p, "hop"].dir_reads <= rows[p, "skip"].dir_reads
        assert len({rows[p, m].pairs for m in q.METHODS}) == 1
    assert rows["4", "skip"].a_visited < 0.8 * rows["4", "stack"].a_visited


def test_plans(spark, small):
    a, d = q.few(spark, small)
    plan = joins.binned(a, d)._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan and "bin" in plan


def test_edge_lists(spark):
    schema = "doc_id long, tag string, start long, end long, level int"
    none, one = spark.createDataFrame([], schema), spark.createDataFrame([(1, "a", 1, 4, 1), (2, "a", 1, 4, 1)], schema)
    d = spark.createDataFrame([(1, "d", 2, 3, 2)], schema)
    for name, f in joins.STRATEGIES.items():
        assert f(none, d).count() == 0 and f(one, none).count() == 0, name
        assert f(one, d).count() == 1, name
    assert joins.structural_join(one, d, how="count_a").where("n = 0").count() == 1


def test_entry_without_optional_parts(tmp_path):
    shutil.copytree(ROOT, tmp_path / "r", ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "spark-warehouse"))
    code = "import __spark_entry__ as e; n = list(e.queries()); assert 'ad_binned_org' in n and 'pipeline' not in n and not any(x.startswith('op') for x in n); e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path / "r", check=True)
