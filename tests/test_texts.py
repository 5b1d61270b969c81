"""Texts, pages with text, late rows and trees built by insertion."""

import re

from pyspark.sql import functions as F

from nestjoin.plans import texts
from nestjoin.sources import dom, prose
from nestjoin.streaming import online


def test_texts_are_numbered_by_characters(spark):
    text = "One two. Three!\n\n e.g. four"
    got = list(prose.number_text(text))
    cut = lambda tag: [text[s // prose.SCALE : -(-e // prose.SCALE)] for t, s, e, _ in got if t == tag]
    assert cut("line") == ["One two. Three!", " e.g. four"]
    assert cut("sentence") == ["One two.", "Three!", " e.g.", "four"]
    assert cut("word") == re.findall(r"\S+", text)
    assert all(s < e for _, s, e, _ in got)
    opened = []  # no two elements cross
    for _, s, e, level in sorted(got, key=lambda x: x[1]):
        while opened and opened[-1][0] < s:
            opened.pop()
        assert not opened or (e < opened[-1][0] and level > opened[-1][1])
        opened.append((e, level))
    assert list(prose.number_text(None)) == list(prose.number_text("")) == [("doc", 1, 15, 1)]


def test_texts_in_batches(spark, monkeypatch):
    rows = [(1, "a b c d"), (2, None), (3, ""), (4, "x. y\nz " * 50)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = sorted((i, *e) for i, t in rows for e in prose.number_text(t))
    assert sorted(map(tuple, prose.prose(df).collect())) == want
    monkeypatch.setattr(prose, "BATCH", 3)
    assert sorted(map(tuple, prose.prose(df).collect())) == want
    assert prose.prose(df.limit(0)).count() == 0


def test_texts_of_open_tags(spark):
    html = "<div>a<p class=x>b &amp; c<b>d</b>e<!-- <p>no --><script>if(a<b)</script><p>"
    tokens = dom.number_tokens(dom.tokens_of(html))
    assert [(t[0], x) for t, x in zip(tokens, dom.texts_of(html), strict=True)] == [("div", "a"), ("p", "b &amp; c"), ("b", "d"), ("script", ""), ("p", "")]
    assert dom.texts_of("<p") == [""] and dom.texts_of(None) == []
    df = spark.createDataFrame([(1, html), (2, None), (3, "")], "page_id long, html string")
    assert dom.dom_with_text(df).drop("text").collect() == dom.dom(df).collect()


def test_late_rows_go_to_the_side(spark, tmp_path):
    source, folder = str(tmp_path / "source"), str(tmp_path / "routed")
    arrivals = [[(1, 100, 1), (2, 50, 2), (3, 95, 3)], [(4, 200, 4), (5, 89, 5), (6, 191, 6)]]
    for rows in arrivals:
        spark.createDataFrame(rows, "event_id long, at long, arrival long").write.mode("append").parquet(source)
        at = online.route_late(spark, source, folder, 10)
    got = spark.read.parquet(at)
    assert {r.event_id for r in got.where(F.col("is_late").cast("boolean")).collect()} == {2, 5} and got.count() == 6
    one = spark.createDataFrame([(5, 89, 5)], "event_id long, at long, arrival long")
    assert [online.split_late(one, 10, seen).first().is_late for seen in (None, 100, 95)] == [False, True, False]  # earlier batches count


def test_trees_built_by_insertion_find_the_same_pairs(spark, small):
    rows = {(r.step, r.variant): r for r in texts.cost_w2_built(spark, small).collect()}
    for step in (90, 40, 5):
        assert len({rows[step, v].pairs for v in ("sequential", "packed", "inserted")}) == 1
        assert rows[step, "inserted"].leaf_reads >= rows[step, "packed"].leaf_reads


def test_passages(spark):
    items = ["a b c d e f", "q\\\\E. r", "x", "", None, "--", "b c d e f g"]
    texts = [(1, "a b c d e f g, a b c d e f"), (2, "see q\\\\E. r and x.x"), (3, None), (4, ""), (5, "a b c d e"), (6, "xx")]
    docs = spark.createDataFrame(texts, "doc_id long, text string")
    got = sorted((r.doc_id, (r.start - 1) // prose.SCALE, (r.end + 1) // prose.SCALE) for r in prose.passages(docs, spark.createDataFrame([(i,) for i in items], "text string")).collect())
    want = [(i, m.start(), m.end()) for i, t in texts for p in ("a b c d e f", "q\\\\E. r", "b c d e f g") for m in re.finditer(re.escape(p), t or "")]
    want += [(2, m.start(), m.end()) for m in re.finditer("x", texts[1][1])]  # not in 6, where no term is x
    assert got == sorted(want)
    assert prose.passages(docs, spark.createDataFrame([], "text string")).count() == 0
