"""Queries around the methods: invariants where no SQL can say them, and the file source."""

import pytest
from pyspark.sql import functions as F

from nestjoin.functions.containment import thin
from nestjoin.operators import joins, numbering
from nestjoin.plans import surface
from nestjoin.plans.queries import QUERIES, costs, w1r
from nestjoin.sources import dom, forests
from nestjoin.sources.tree_files import NestedElements


def test_tree_files(spark, tmp_path):
    pages = ["<a><b><c></c></b></a>", "<ul><li><li></ul>", ""]
    for i, p in enumerate(pages):
        (tmp_path / f"{i}.html").write_text(p)
    spark.dataSource.register(NestedElements)
    got = sorted(tuple(r)[:5] for r in spark.read.format("nested_elements").load(str(tmp_path)).collect())
    assert got == sorted((i, *e) for i, p in enumerate(pages) for e in dom.number_tokens(dom.tokens_of(p)))


def test_balanced_numbering_agrees_with_the_stack(spark, small):
    pages = forests.load(spark, small, "pages")
    whole = {(r.doc_id, r.tag) for r in QUERIES["dom_balanced_numbering"](spark, small).collect()}
    stack = dom.dom(pages).where(F.col("tag").isin(*surface.STRUCTURAL))
    assert whole <= {(r.doc_id, r.tag) for r in stack.collect()}
    tokens = [(1, i, t) for i, t in enumerate(["<a", "<b", "</b", "<b", "</b", "</a", "<c"])]
    got = numbering.number_balanced(spark.createDataFrame(tokens, "doc_id long, at int, token string")).collect()
    assert sorted((r.tag, r.start, r.end, r.level) for r in got) == [("a", 0, 5, 1), ("b", 1, 2, 2), ("b", 3, 4, 2)]


def test_measures_of_nested_ancestors(spark, small):
    rows = {(r.step, r.method): r for r in surface.measures(costs([(p, *w1r(spark, small, p)) for p in (85, 4)])).collect()}
    for step in ("85", "4"):
        assert rows[step, "skip"].gain == 0 and rows[step, "partial"].gain >= 0
        assert all(0 <= rows[step, m].random_share <= 10000 for m in ("stack", "skip", "partial", "hop", "rtree1", "rtree2"))
    assert rows["4", "skip"].pages <= rows["4", "stack"].pages


def test_large_keys_are_thinned(spark):
    got = spark.range(1).select(thin(F.lit(5_000_000_000).cast("long")).alias("x")).first().x
    assert 0 <= got < 100


def test_chains_have_no_limit(spark, tmp_path):
    spark.createDataFrame([(i, 0, 1.0) for i in range(1, 61)], "c_custkey long, c_nationkey int, c_acctbal double").write.parquet(f"{tmp_path}/customer.parquet")
    spark.createDataFrame([(0, "x", 0)], "n_nationkey int, n_name string, n_regionkey int").write.parquet(f"{tmp_path}/nation.parquet")
    assert forests.org(spark, str(tmp_path), fanout=1).where("tag = 'employee'").agg(F.max("level")).first()[0] == 61


def test_a_list_counted_with_itself(spark):
    el = spark.createDataFrame([(1, 1, 8, 1), (1, 2, 3, 2), (1, 4, 7, 2), (1, 5, 6, 3)], "doc_id long, start long, end long, level int")
    assert {r.start: r.n for r in joins.partner_counts(el, el).collect()} == {1: 3, 2: 0, 4: 1, 5: 0}
    assert {r.start: r.n for r in joins.partner_counts(el, el, "d").collect()} == {1: 0, 2: 1, 4: 1, 5: 2}


def test_nested_loop_is_guarded(spark, monkeypatch):
    el = spark.createDataFrame([(1, 1, 2, 1)], "doc_id long, start long, end long, level int")
    monkeypatch.setattr(joins, "BRUTE_ROWS", 1)
    with pytest.raises(ValueError):
        joins.brute(el, el)
