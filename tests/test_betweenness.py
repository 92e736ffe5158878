"""Betweenness without a table of all pairs' distances."""

import heapq

import numpy as np
import pytest

from tollpath.operators import search
from tollpath.operators.kernel import PriceNet
from tollpath.plans.workload import literal_queries
from tollpath.sources import graphs as gr


def brute(u, v, price, sources):
    score = np.zeros(len(u))
    for s in sources:
        cost, heap = {}, [(0.0, s)]
        while heap:
            c, x = heapq.heappop(heap)
            if x not in cost:
                cost[x] = c
                for a in np.flatnonzero(u == x):
                    heapq.heappush(heap, (c + price[a], int(v[a])))
        on = [a for a in range(len(u)) if u[a] in cost and abs(cost[u[a]] + price[a] - cost[v[a]]) < 1e-9]
        ways = dict.fromkeys(cost, 0.0) | {s: 1.0}
        for a in sorted(on, key=lambda a: cost[v[a]]):
            ways[v[a]] += ways[u[a]]
        behind = dict.fromkeys(cost, 1.0)
        for a in sorted(on, key=lambda a: -cost[v[a]]):
            part = behind[v[a]] * ways[u[a]] / ways[v[a]]
            behind[u[a]] += part
            score[a] += part
    return score


@pytest.mark.parametrize("top", [1, 3, 40])
def test_shares_equal_brute_force(top):
    """Ties, parallel arcs, loops, nodes out of reach, a source that no arc knows, and few or many sources at once."""
    rng = np.random.default_rng(top)
    u, v = rng.integers(0, 30, 120) * 7, rng.integers(0, 30, 120) * 7
    price = rng.integers(1, top + 1, 120) * 0.5
    sources = np.append(np.unique(u), 5_000)
    want = brute(u, v, price, sources[:-1].tolist())
    for step in (1, 7, 100):
        g, got = PriceNet(u, v, price), np.zeros(120)
        for lo in range(0, len(sources), step):
            g.shares(sources[lo : lo + step], 6, got)
        assert np.allclose(got, want, rtol=1e-12)


def test_no_distance_of_pairs_is_kept(spark, monkeypatch):
    g = gr.literal_graph(spark, gr.TINY[1], gr.TINY[0])
    nodes = literal_queries(spark, [(k, k, 0, 0, 0, None) for k in range(3)]).selectExpr("s AS node")
    monkeypatch.setattr(search, "static_shortest", None)
    got = search.edge_betweenness(g, nodes, "hops").collect()
    rows = g.arcs.select("arc", "u", "v").orderBy("arc").collect()
    want = brute(*(np.array([r[c] for r in rows]) for c in ("u", "v")), np.ones(len(rows)), range(3))
    assert {r["arc"]: r["score"] for r in got} == pytest.approx({r["arc"]: s for r, s in zip(rows, want) if s})


def test_a_net_of_prices_has_its_own_limit(spark, monkeypatch):
    """A graph whose functions are too many for a worker: prices alone fit, so no distances of pairs are written."""
    g = gr.literal_graph(spark, gr.SPLIT[1], gr.SPLIT[0])
    nodes = g.arcs.selectExpr("u AS node").distinct()
    want = {r["arc"]: r["score"] for r in search.edge_betweenness(g, nodes, "hi_time").collect()}
    monkeypatch.setattr(search, "LOCAL_ARCS", 0)
    monkeypatch.setattr(search, "static_shortest", None)
    assert not search.fits_worker(g)
    got = {r["arc"]: r["score"] for r in search.edge_betweenness(g, nodes, "hi_time").collect()}
    assert got == want and len(want) == 8


def test_sources_are_dealt_to_many_tasks(spark):
    """As many shuffle partitions as tasks: the exchange of the sources' distinct() must not replace the dealing."""
    g = gr.literal_graph(spark, gr.SPLIT[1], gr.SPLIT[0])
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", max(8, spark.sparkContext.defaultParallelism * 2))
    try:
        plan = search.edge_betweenness(g, g.arcs.selectExpr("u AS node").distinct(), "hi_time")._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
    assert "REPARTITION_BY_NUM" in plan
