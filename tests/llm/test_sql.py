"""What SQL says of the operators, on plain and on awkward rows; tables that stages write for themselves."""

import collections
import os

import duckdb
import pytest

from nestjoin.llm import common, queries, quality_rules
from tests.llm.test_operators import SCHEMA, TEXTS

URLS = [None, "", "no scheme", "http://", "HTTPS://Net/es", "x://NET/es/?q", "http://www.example.com/en/a#b", "http://example.com/en/", "http://a.example.com/en/x?y", "http://wwwexample.com/en/", "http://example.com.net/fr/", "a://b://net/fr/", "http://com", "http://n\u00c4.com/\n/x"]


@pytest.fixture(scope="module")
def awkward_tables(spark, small, tmp_path_factory):
    at = str(tmp_path_factory.mktemp("awkward"))
    items = [r.text for r in spark.read.parquet(f"{small}/benchmark.parquet").limit(3).collect()]
    texts = [*TEXTS, f"before {items[0]} after", f"{items[1].upper()}; {items[1]}", " ".join(items[2].split()[:9]), "k l"]
    rows = [(i, t, ["en", "de", None, "xx"][i % 4], ["s1", None, "s1", "\u00e4"][i % 4], 0, "clash", 1, 2, 3) for i, t in enumerate(texts)]
    write = lambda rows, schema, name: spark.createDataFrame(rows, schema).write.parquet(f"{at}/{name}.parquet")
    write(rows, SCHEMA, "documents")
    write([*enumerate(items), (7, None), (8, " ,"), (9, "K-L"), (10, "k l")], "item_id long, text string", "benchmark")
    write([(i, u, "") for i, u in enumerate(URLS)], "page_id long, url string, html string", "pages")
    return at


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
@pytest.mark.parametrize("tables", ["small", "awkward_tables"])
def test_sql_says_the_same(spark, request, name, tables):
    sf_dir, con = request.getfixturevalue(tables), duckdb.connect()
    for t in ("documents", "benchmark", "pages"):
        path = f"{sf_dir}/{t}.parquet"
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path + '/*.parquet' if os.path.isdir(path) else path}'")
    got = queries.queries()[name](spark, sf_dir)
    said = con.execute(queries.oracle_sql()[name])
    at = [c[0] for c in said.description]
    assert sorted(at) == sorted(got.columns)
    assert collections.Counter(said.fetchall()) == collections.Counter(tuple(r[c] for c in at) for r in got.collect())


def test_written_tables_go(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    common.clear_written(spark)
    kept = quality_rules.keep_good(docs)
    assert kept.count() > 0 and len(common._WRITTEN) == 1
    path = common._WRITTEN[0].removeprefix("file:")
    assert os.path.isdir(path)
    common.clear_written(spark)
    assert not os.path.exists(path) and not common._WRITTEN
