"""What must not depend on a table's size: plans without broadcast lists, costs from streams, counts over all rows."""

import random
import tracemalloc

import numpy as np
from pyspark.sql import functions as F

from nestjoin.functions.containment import PageLayout
from nestjoin.operators import joins, kernels, numbering, streamed
from nestjoin.plans import queries as q
from nestjoin.plans import surface  # noqa: F401  (adds its queries to those of `q`)
from nestjoin.sources import forests


def final_plan(df):
    df.collect()
    return df._jdf.queryExecution().executedPlan().toString()


def test_prefix_join_broadcasts_no_list(spark, small):
    paths = forests.org_paths(spark, small)
    assert "BroadcastHashJoin" not in final_plan(joins.by_prefixes(paths.where("tag = 'employee'"), paths.where("tag = 'name'")))


def test_numbering_broadcasts_no_list(spark, small):
    assert "BroadcastHashJoin" not in final_plan(numbering.audit(forests.org(spark, small)))


def test_shares_of_all_steps_take_one_pass(spark, small):
    plan = q.QUERIES["join_share_w2"](spark, small)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Relation [") <= 2, plan  # six steps read the store once for the chunks' extremes and once for the rows


def test_joined_counts_are_those_of_the_semi_joins(spark, small):
    a, d = q.few(spark, small)
    rows = a.select("doc_id", "start", "end", F.lit(True).alias("anc")).unionByName(d.select("doc_id", "start", "end", F.lit(False).alias("anc")))
    some = F.col("start") % 3
    got = joins.joined_counts(rows.withColumn("cases", F.when(some == 0, 3).when(some == 1, 1).otherwise(0)), 2, 64).first()
    for k, keep in enumerate((some < 2, some == 0)):
        x, y = a.where(keep), d.where(keep)
        want = [x.count(), joins.structural_join(x, y, how="semi_a", strategy="brute").count(), y.count(), joins.structural_join(x, y, how="semi_d", strategy="brute").count()]
        assert [got[f"{n}{k}"] for n in ("na", "ja", "nd", "jd")] == want


def lists(seed):
    """Two lists of a random forest, and their rows (kind, start, end, level) in order of start."""
    rng, made = random.Random(seed), []

    def node(at, level):
        inner = at
        for _ in range(rng.randint(0, 4) if level < 6 and len(made) < 150 else 0):
            inner = node(inner + 1, level + 1)
        made.append((at, inner + 1, level))
        return inner + 1

    at = 1
    while len(made) < 150:
        at = node(at, 1) + 1
    a, d = ([x for x in sorted(made) if rng.random() < share] for share in (rng.choice([0.05, 0.5, 0.9]), rng.choice([0.05, 0.5, 0.9])))
    rows = sorted([(s, streamed.ANCESTOR, e, x) for s, e, x in a] + [(s, streamed.DESCENDANT, e, x) for s, e, x in d])
    return a, d, np.array(rows, np.int64).reshape(-1, 4)[:, [1, 0, 2, 3]]


def test_streamed_costs_are_those_of_the_kernels(monkeypatch):
    monkeypatch.setattr(streamed, "BEHIND", 3), monkeypatch.setattr(streamed, "BLOCK", 8), monkeypatch.setattr(streamed, "BLOCKS", 2)
    fresh = lambda x: kernels.Elements(*np.array(x, np.int64).reshape(-1, 3).T)
    told = lambda cost: {k: int(v) for k, v in cost.row().items() if k != "cpu_ns"}
    for seed in range(12):
        a, d, rows = lists(seed)
        blocks = lambda k: iter([tuple(rows[x : x + k].T) for x in range(0, len(rows), k)])  # noqa: B023, E731
        for layout, pool, k in ((PageLayout(page_bytes=96, fanout=3), 2, 1), (PageLayout(page_bytes=512), 20, 7)):
            for m in ("stack", "skip", "hop", "partial"):
                for more in ({}, {"axis": "child"}, {"skip": "d"}, {"keep": "size"}):
                    options = {"method": m, "layout": layout, "pool": pool} | more
                    assert told(streamed.merge_cost(blocks(k), len(a), len(d), **options)) == told(kernels.merge(fresh(a), fresh(d), **options)[2]), (seed, options)
            for more in ({"dims": 1}, {"dims": 2}, {"dims": 2, "order": "bfs"}, {"dims": 1, "axis": "child"}):
                options = {"layout": layout, "pool": pool} | more
                assert told(streamed.tree_cost(blocks(k), len(a), len(d), **options)) == told(kernels.rtree(fresh(a), fresh(d), **options)[2]), (seed, options)


def chain(seed, n):
    """Siblings with uneven gaps and widths, as rows of start, end and level."""
    rng = np.random.default_rng(seed)
    gap = np.where(rng.random(n) < 0.05, 5_000, rng.integers(2, [3, 12, 200][seed % 3], n))
    start = 2 * np.cumsum(gap)
    return np.stack([start, start + 2 * (rng.random(n) * np.append(gap[1:], 2)).astype(int) + 1, start * 0 + 2], axis=1)


def test_trees_of_chains_are_those_of_any_list(monkeypatch):
    """What makes the insertion fast must not change the tree; leaves that are put by come back when they are needed."""
    for seed, loose in ((1, 64), (2, 1), (3, 0), (4, 0)):
        monkeypatch.setattr(kernels.ChainTree, "LOOSE", loose)
        e = kernels.Elements(*chain(seed, 250).T)
        for dims in (1, 2):
            for cap, fanout in ((16, 16), (4, 4), (7, 3)):
                made = kernels.inserted(e, cap, fanout, dims)
                plain = kernels.InsertedTree(e, cap, fanout, dims)
                assert type(made) is kernels.ChainTree and made.order.tolist() == plain.order.tolist() and len(made.levels) == len(plain.levels)
                assert all((x == y).all() for p, q in zip(made.levels, plain.levels, strict=True) for x, y in zip(p, q, strict=True))
    nested = kernels.Elements(*np.array([(1, 10, 1), (2, 3, 2), (12, 15, 1)]).T)
    assert type(kernels.inserted(nested, 16, 16, 2)) is kernels.InsertedTree


def test_streamed_costs_of_trees_built_by_insertion():
    for seed in range(4):
        a, d, rows = lists(seed)
        told = lambda cost: {k: int(v) for k, v in cost.row().items() if k != "cpu_ns"}
        for more in ({"dims": 1}, {"dims": 2}, {"dims": 2, "order": "bfs", "axis": "child"}):
            options = {"layout": PageLayout(page_bytes=128), "build": "inserted"} | more
            want = kernels.rtree(*(kernels.Elements(*np.array(x, np.int64).reshape(-1, 3).T) for x in (a, d)), **options)[2]
            assert told(streamed.tree_cost(iter([tuple(rows.T)]), len(a), len(d), **options)) == told(want)


def test_long_lists_of_siblings_are_built_by_insertion():
    """300,000 elements, one in ten an ancestor: minutes, not the hours of a search from the root for every element."""
    rows = chain(1, 300_000)
    kind = np.where(np.arange(len(rows)) % 10 == 0, streamed.ANCESTOR, streamed.DESCENDANT)
    kept = [int((kind == k).sum()) for k in (streamed.ANCESTOR, streamed.DESCENDANT)]
    cost = streamed.tree_cost(iter([(kind, *rows.T)]), *kept, layout=PageLayout(page_bytes=512), build="inserted")
    assert cost.pairs == 0 and cost.cpu_ns < 120e9


def test_costs_hold_no_whole_list():
    """A long flat document: what Python holds at its peak doesn't grow with it."""

    def peak(n):
        def blocks():
            for at in range(0, n, 4096):
                s = 10 * np.arange(at, min(n, at + 4096))
                yield tuple(np.concatenate(x)[np.argsort(np.concatenate([s, s + 1]))] for x in ((np.full(len(s), 1), np.full(len(s), 2)), (s, s + 1), (s + 5, s + 2), (s * 0 + 1, s * 0 + 2)))

        tracemalloc.start()
        cost = streamed.merge_cost(blocks(), n, n, "partial", layout=PageLayout(page_bytes=512))
        top = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        assert cost.pairs == n
        return top

    assert peak(400_000) < 1.5 * peak(100_000)


def test_cost_queries_stream_their_lists(spark, small):
    for name in ("cost_w0", "cost_w1", "cost_w2", "cost_scaling"):
        plan = q.QUERIES[name](spark, small)._jdf.queryExecution().optimizedPlan().toString()
        assert "CoGroup" not in plan and "MapInArrow" in plan, name
