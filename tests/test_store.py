"""Element store and trees from files; links do not depend on the width of chunks."""

from nestjoin.operators import forest as links
from nestjoin.plans import queries as q
from nestjoin.sources import forests, store


def test_store_round_trip(spark, small, tmp_path):
    el = forests.org(spark, small).cache()
    at = str(tmp_path / "elements")
    store.write_elements(el, at, bin_width=64)
    back = store.read_elements(spark, at).select(*el.columns)
    assert back.exceptAll(el).count() == 0 == el.exceptAll(back).count()
    names = store.read_elements(spark, at, "name", (10, 90), 64)
    assert names.count() == el.where("tag = 'name' and start between 10 and 90").count()
    plan = names._jdf.queryExecution().explainString(spark._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    assert "PartitionFilters: [isnotnull(tag" in plan and "GreaterThanOrEqual(start,10)" in plan


def test_trees_from_files(spark, tmp_path):
    (tmp_path / "one.html").write_text("<div><p>a<b>c</b></p></div>")
    (tmp_path / "two.xml").write_text("<x><y/></x>")
    (tmp_path / "none.xml").write_text("")
    got = sorted((r.file.rsplit("/", 1)[1], r.tag, r.start, r.end) for r in store.read_trees(spark, str(tmp_path)).collect())
    assert got[:3] == [("one.html", "b", 3, 4), ("one.html", "div", 1, 6), ("one.html", "p", 2, 5)] and len(got) == 5


def test_links_in_chunks(spark, small):
    emp = q.emp_name(spark, small)[0].cache()
    want = sorted(map(tuple, links.forest(emp).select(sorted(links.forest(emp).columns)).collect()), key=str)
    for width in (3, 64):
        got = links.forest(emp, width)
        assert sorted(map(tuple, got.select(sorted(got.columns)).collect()), key=str) == want
        placed = links.pages(got, 4, width)
        assert [r.page * 4 + r.slot for r in placed.orderBy("doc_id", "start").collect()] == list(range(emp.count()))
