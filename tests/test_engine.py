"""Worked examples, invariants and engine equality of the routing methods."""

import os
import random
import shutil
import subprocess
import sys
from pathlib import Path

import pytest
from pyspark.sql import functions as F

from tollpath.functions import frames as fx
from tollpath.functions.pwl import arrival, latest_departure, loss_to_toll, milli
from tollpath.model import TDGraph, edges_from_csv, edges_from_json
from tollpath.operators import fragpar, search
from tollpath.operators.exact import brute_force, exact_arrival_function, exact_at
from tollpath.operators.interval import IntervalPlan, arrival_function, candidates, validate_points
from tollpath.operators.kernel import LocalGraph, value_at
from tollpath.operators.measures import approx_ratio, count_points, explain_cost, sample_times, scaling_report, timed, uncovered
from tollpath.operators.point import frozen, point_csp, point_csp_budgets, point_csp_lagrange
from tollpath.operators.retrieve import best_departure, retrieve_path
from tollpath.operators.timepar import arrival_function_time, sliced_functions
from tollpath.plans import registry as reg
from tollpath.plans.workload import literal_queries, pick_queries
from tollpath.sources import generate as gen
from tollpath.sources import graphs as gr


def literal(spark, g):
    return gr.literal_graph(spark, g[1], g[0])


@pytest.fixture(scope="module")
def tiny(spark):
    return literal(spark, gr.TINY)


@pytest.fixture(scope="module")
def corner(spark, sf_small):
    return reg.corner(spark, sf_small, 5)


@pytest.fixture(scope="module")
def corner_q(spark, sf_small):
    w = reg.width(spark, sf_small)
    return literal_queries(spark, [(1, 0, 2 + 2 * w, 100, 300, 60), (2, 1, 3 + w, 1990, 2100, 45), (3, 0, 2 + 2 * w, 100, 300, None)])


def test_tiny_optimum_and_heuristics(spark, tiny):
    q, t = reg.tiny_queries(spark), reg.tiny_times(spark)
    at = lambda f: {(r["query"], r["t"]): r["arr"] for r in fx.evaluate(f, t).collect()}
    exact = at(exact_arrival_function(tiny, q, 5))
    assert [exact[7, float(x)] for x in reg.TINY_T] == list(reg.TINY_7)
    assert [exact[5, float(x)] for x in reg.TINY_T] == list(reg.TINY_5)
    assert not any(k[0] == 1 for k in exact)
    mine = at(arrival_function(tiny, q))
    assert [mine[5, float(x)] for x in reg.TINY_T] == list(reg.TINY_5_HEURISTIC)
    assert all(mine[k] >= exact[k] for k in mine)  # exact evaluation never runs under the optimum
    line = at(arrival_function(tiny, q, pieces="polyline"))
    assert line[7, 24.0] == 40 < exact[7, 24.0] == 44
    assert at(arrival_function(tiny, q, cheapest=True)).keys() >= mine.keys()


def test_tiny_candidates_and_both_dominance_rules(spark, tiny):
    q = reg.tiny_queries(spark).filter("query = 7")
    c = candidates(tiny, q, "toll", IntervalPlan(corridor=False))
    strict = {r["lst"] for r in validate_points(tiny, c).filter("arc <> 2").collect()}
    sky = {r["lst"] for r in validate_points(tiny, c, "skyline").filter("arc <> 2").collect()}
    assert strict == {0, 16, 20, 32} and sky == {0, 16}


def test_options_of_pieces(spark, tiny):
    q = reg.tiny_queries(spark).filter("query = 7")
    opened = arrival_function(tiny, q, pieces="polyline", endpoints=False)
    assert opened.filter("wgh = 2").count() == 0  # a path with one point yields nothing
    assert arrival_function(tiny, q, pieces="polyline", joins="equal", endpoints=False).count() <= opened.count()
    strict = arrival_function(tiny, literal_queries(spark, [(1, 0, 3, 0, 40, 2)]), strict_budget=True)
    assert strict.count() == 0 and arrival_function(tiny, literal_queries(spark, [(1, 0, 3, 0, 40, 2)])).count() > 0


def test_retrieval(spark, tiny):
    q = reg.tiny_queries(spark)
    f = exact_arrival_function(tiny, q, 5)
    assert {r["query"]: (r["dep"], r["arr"]) for r in best_departure(f).collect()} == {7: (0, 16), 5: (0, 18)}
    assert {r["query"]: r["path"] for r in retrieve_path(tiny, q, f, pruning="same_arrival").collect()} == {7: [0, 1], 5: [0, 4, 3]}
    assert best_departure(f, feasible="hull").count() == 2
    flat = spark.createDataFrame([(1, 0.0, 5.0, 9.0, 9.0, 1, 1, 0)], "query bigint, lo double, hi double, arr_lo double, arr_hi double, wgh bigint, grp bigint, cross int")
    assert best_departure(flat, "latest").first()["dep"] == 5 and best_departure(flat).first()["dep"] == 0


def test_slope_minus_one_takes_the_latest_departure(spark):
    g = literal(spark, gr.FIG1)
    for engine in ("local", "frames"):
        got = {r["node"]: r["dep"] for r in search.latest_start(g, spark.createDataFrame([(1, 3, 90.0)], "task bigint, node bigint, t double"), engine=engine).collect()}
        assert got == {3: 90, 2: 80, 1: 70}
    ok = point_csp(g, literal_queries(spark, [(t, 1, 3, t, t, 60) for t in (0, 49, 50, 70, 89, 90, 99)]))
    assert {r["query"] for r in ok.collect()} == {50, 70, 89}


def test_pareto_pruning_misses_what_exact_pruning_finds(spark):
    g, q = literal(spark, gr.PRUNE), literal_queries(spark, [(1, 0, 4, 0, 0, 3)])
    for engine in ("local", "frames"):
        assert point_csp(g, q, "pareto", engine=engine).count() == 0
        r = point_csp(g, q, "same_arrival", engine=engine).first()
        assert (r["arr"], r["wgh"]) == (21, 2)


def test_odd_queries(spark, tiny):
    q = literal_queries(spark, [(1, 0, 0, 5, 9, 3), (2, 3, 0, 0, 9, None), (3, 0, 77, 0, 9, None), (4, 0, 3, 9, 5, None), (5, 0, 3, 0, 9, -1), (6, 0, 3, 60, 70, None)])
    got = {r["query"]: r["arr"] for r in point_csp(tiny, q).collect()}
    assert got[1] == 5 and {2, 3, 5}.isdisjoint(got)
    f = arrival_function(tiny, q)
    assert {r["query"] for r in f.select("query").distinct().collect()} == {1, 6}  # s = d is where one is; 6 runs over the period's end
    low, high = f.filter("query = 6").agg(F.min("lo"), F.max("hi")).first()
    assert (low, high) == (60, 70)
    assert point_csp(tiny, literal_queries(spark, [(1, 0, 3, 0, 0, 7)]), max_labels=2).first()["status"] == "capped"


def test_edge_functions_terminate(spark):
    arcs = spark.createDataFrame([(0, 0, 1), (1, 1, 2), (2, 2, 1), (5, 2, 3), (4, 0, 3), (3, 1, 3)], "arc bigint, u bigint, v bigint")
    full = gen.edge_case_time(arcs).withColumn("wf", F.expr("array(struct(0D AS t, 1L AS w))"))
    g = TDGraph(full.select("arc", "u", "v", "tf", "wf"), 64.0)
    assert fx.validate(g.arcs, 64).count() == 0
    t = spark.createDataFrame([(1, 0, 0.0), (2, 0, 4.0)], "task bigint, node bigint, t double")
    a = {tuple(r[:4]) + (tuple(r["path"]),) for r in search.earliest_arrival(g, t, engine="local").collect()}
    b = {tuple(r[:4]) + (tuple(r["path"]),) for r in search.earliest_arrival(g, t, engine="frames").collect()}
    assert a == b and len(a) == 8


def test_engines_agree_on_the_lattice(spark, corner):
    t = spark.createDataFrame([(1, 0, 100.0), (2, 7, 2040.0)], "task bigint, node bigint, t double")
    for f in (search.earliest_arrival, search.latest_start):
        a, b = f(corner, t, engine="local"), f(corner, t, engine="frames")
        assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.select(*a.columns).collect()))
    for cost in ("hi_time", "lo_time", "hops", "min_toll"):
        a, b = (search.static_shortest(corner, t.select("task", "node"), cost, engine=e) for e in ("local", "frames"))
        assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.select(*a.columns).collect()))


def test_interval_is_whole_on_frames(spark, corner, corner_q):
    q = corner_q.filter("query = 2")
    cols = ["arc", "seq", "t", "lst", "eat", "wgh"]
    a = candidates(corner, q, plan=IntervalPlan(engine="local")).select(*cols)
    b = candidates(corner, q, plan=IntervalPlan(engine="frames")).select(*cols)
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect())) and a.count() > 0


def test_fifo_inverse_and_wrap(spark, corner):
    x = corner.arcs.withColumn("x", F.explode(F.array(*[F.lit(v) for v in (0.0, 100.25, 2047.75, 4100.5)])))
    x = x.withColumn("a", arrival(F.col("tf"), F.col("x"), 2048)).withColumn("back", latest_departure(F.col("tf"), F.col("a"), 2048)).withColumn("shift", arrival(F.col("tf"), F.col("x") + 2048, 2048))
    assert x.filter("back <> x OR shift <> a + 2048").count() == 0


def test_kernel_path_functions_equal_traversal(corner):
    rows = [(r["arc"], r["u"], r["v"], [tuple(p) for p in r["tf"]], [tuple(p) for p in r["wf"]]) for r in corner.arcs.collect()]
    g = LocalGraph(rows, 2048)
    rng = random.Random(3)
    for _ in range(40):
        x, path = 0, []
        for _ in range(rng.randrange(1, 9)):
            path.append(rng.choice(g.out[x]))
            x = g.arcs[path[-1]][1]
        pieces = g.path_function(path, 50.0, 2500.0)
        assert pieces[0][0] == 50 and pieces[-1][1] == 2500 and all(a[1] == b[0] for a, b in zip(pieces, pieces[1:]))
        for t in [50.0, 2500.0, *(rng.randrange(50 * 8, 2500 * 8) / 8 for _ in range(20))]:
            got, want = value_at(pieces, t), g.traverse(path, t)
            assert abs(got[0] - want[0]) < 1e-6 and (got[1] == want[1] or t in {p[0] for p in pieces} | {2500.0})


def test_heuristic_is_an_upper_bound_and_point_is_interval_of_one_instant(spark, corner, corner_q):
    times = sample_times(corner_q, 12, even=True)
    truth = exact_at(corner, corner_q, times)
    f = arrival_function(corner, corner_q)
    r = {x["query"]: x for x in approx_ratio(f, truth, times).collect()}
    assert all(x["ratio_min"] is None or x["ratio_min"] >= 1 - 1e-9 for x in r.values())
    assert r[3]["covered"] == 12 and r[3]["ratio_max"] < 1.5
    assert {x["query"] for x in uncovered(f, corner_q).collect()} == {1, 2, 3}
    assert count_points(f).count() > 0


def test_larger_budgets_never_arrive_later(spark, corner, sf_small):
    w = reg.width(spark, sf_small)
    q = literal_queries(spark, [(c, 0, 2 + 2 * w, 100, 100, c) for c in range(20, 90, 10)])
    got = sorted((r["query"], r["arr"]) for r in point_csp(corner, q, "same_arrival").collect())
    assert got and all(a[1] >= b[1] for a, b in zip(got, got[1:]))


def test_exact_equals_brute_force(spark, sf_small):
    g = reg.corner(spark, sf_small, 3)
    w = reg.width(spark, sf_small)
    q = literal_queries(spark, [(1, 0, 2 + w, 100, 300, 50), (2, 0, 1 + 2 * w, 1990, 2100, 45)])
    times = sample_times(q, 10)
    a = {(r["query"], round(r["t"], 6)): round(r["arr"], 6) for r in brute_force(g, q, times, 6).collect()}
    b = {(r["query"], round(r["t"], 6)): round(r["arr"], 6) for r in fx.evaluate(exact_arrival_function(g, q, 6), times).collect()}
    assert a == b
    with pytest.raises(ValueError):
        exact_arrival_function(g, q, fragments=4)


def test_time_form(spark, corner, corner_q):
    q = corner_q.filter("query = 1")
    t = sample_times(q, 20, even=True)
    at = lambda f: {r["t"]: r["arr"] for r in fx.evaluate(f, t).collect()}
    seq = at(arrival_function(corner, q))
    assert at(arrival_function_time(corner, q, 12, halo="full")) == seq
    plain = at(arrival_function_time(corner, q, 12, halo="full", revalidate=False))
    assert all(plain[k] <= seq[k] for k in seq)  # slices keep at least what survives them all
    near = at(arrival_function_time(corner, q, 12, halo=1))
    assert near and all(near[k] >= seq[k] - 1e-9 for k in near)  # routes that leave a worker's window are missing


def test_slices_hold_their_window_only(spark, corner):
    cut = sliced_functions(corner, 8, 0)
    whole = {r["arc"]: (r["tf"], r["wf"]) for r in corner.arcs.collect()}
    assert cut.count() == 8 * len(whole)
    for r in cut.collect():
        tf, wf = whole[r["arc"]]
        lo, hi = r["slice"] * 256, r["slice"] * 256 + 256
        assert [p["t"] for p in r["tf"]] == sorted({p["t"] for a, b in zip(tf, tf[1:]) if a["t"] < hi and b["t"] > lo for p in (a, b)})
        ends = [*(p["t"] for p in wf[1:]), 2048]
        assert [p["t"] for p in r["wf"]] == [p["t"] for p, e in zip(wf, ends) if p["t"] < hi and e > lo]


def test_degenerate_intervals(spark, tiny):
    q = literal_queries(spark, [(1, 0, 3, 8, 8, 7), (2, 0, 0, 3, 9, 0), (3, 0, 0, 3, 9, -1), (4, 3, 0, 5, 5, None)])
    rows = {r["query"]: (r["lo"], r["hi"], r["arr_lo"], r["arr_hi"], r["wgh"]) for r in arrival_function(tiny, q).collect()}
    assert rows == {1: (8.0, 8.0, 24.0, 24.0, 6), 2: (3.0, 9.0, 3.0, 9.0, 0)}


def test_graphs_too_large_for_a_worker(spark, tiny, monkeypatch):
    """All three forms' last stages and both baselines answer the same on frames."""
    q = reg.tiny_queries(spark).filter("query = 7")
    t = reg.tiny_times(spark).filter("query = 7")
    at = lambda f: [r["arr"] for r in fx.evaluate(f, t).orderBy("t").collect()]
    want, label = at(arrival_function(tiny, q, corridor=False)), at(exact_arrival_function(tiny, q, 5))
    monkeypatch.setattr(search, "LOCAL_ARCS", 0)
    assert not search.fits_worker(tiny)
    assert at(arrival_function(tiny, q, corridor=False)) == want
    assert at(exact_arrival_function(tiny, q, 5)) == label == list(reg.TINY_7)


def test_betweenness_shares_equal_paths(spark):
    """Two equal routes from 0 to 3 halve the demand; the arc behind them carries its own end and both."""
    g = gr.literal_graph(spark, [(0, 1, 1, 0), (0, 2, 1, 0), (1, 3, 1, 0), (2, 3, 1, 0), (3, 4, 1, 0)], 64)
    got = {r["arc"]: r["score"] for r in search.edge_betweenness(g, spark.createDataFrame([(0,)], "node bigint"), "hi_time").collect()}
    assert got == {0: 2.0, 1: 2.0, 2: 1.0, 3: 1.0, 4: 1.0}


def test_caps_are_told(spark, tiny):
    stats = search.SearchStats()
    search.earliest_arrival(tiny, reg.tasks(spark, ((1, 0, 0.0),)), engine="frames", max_rounds=1, stats=stats).count()
    assert stats.status == "round cap"
    q = literal_queries(spark, [(1, 0, 3, 0, 0, 7)])
    assert {r["status"] for r in point_csp(tiny, q, "same_arrival", engine="frames", max_labels=1).collect()} == {"capped"}
    assert point_csp(tiny, q, engine="frames", epsilon=0.1).first()["arr"] >= 16


def test_a_large_coarse_graph_is_coarsened_again(spark, corner, monkeypatch):
    monkeypatch.setattr(fragpar, "COARSE", 12)
    f = fragpar.fragment(corner, 2, "lpa")
    assert f.count() == 25 and f.select("id").distinct().count() == 25
    monkeypatch.setattr(fragpar, "COARSE", 0)
    with pytest.raises(ValueError, match="coarsened"):
        fragpar.fragment(corner, 2, "lpa")


def test_fragment_tasks_are_bounded(spark, corner, monkeypatch):
    frags = fragpar.fragment(corner, 2, "range")
    whole = {tuple(r)[:5] for r in fragpar.fragment_distances(corner, frags).collect()}
    monkeypatch.setattr(fragpar, "PART_ROWS", 20)
    assert {tuple(r)[:5] for r in fragpar.fragment_distances(corner, frags).collect()} == whole


def dist(spark, g, frags, x, y, mode):
    idx = fragpar.build_index(g, spark.createDataFrame(frags, "id bigint, frag int"), spark.createDataFrame([(x,), (y,)], "id bigint"))
    ends = spark.createDataFrame([(1, x, y)], "query bigint, x bigint, y bigint")
    return fragpar.overlay_distance(idx, ends, mode).first()["hi"], fragpar.overlay_graph(idx, x, y, mode)


def test_overlays(spark):
    split = [(x, 1) for x in range(5)] + [(x, 2) for x in (5, 6, 7)]
    for mode in ("lean", "full"):
        d, o = dist(spark, literal(spark, gr.SPLIT), split, 0, 7, mode)
        assert d == 7 and o.count() == 6
    ret = [(0, 1), (1, 1), (2, 1), (3, 1), (4, 2), (5, 3)]
    assert dist(spark, literal(spark, gr.RETURN), ret, 0, 5, "full")[0] == 5
    assert dist(spark, literal(spark, gr.RETURN), ret, 0, 5, "lean")[0] == 11


def test_bounds_bracket_and_partitions_balance(spark, corner, corner_q):
    for method in ("lpa", "range", "hash"):
        f = fragpar.fragment(corner, 4, method)
        assert f.count() == 25 and f.select("id").distinct().count() == 25
        stats = fragpar.fragment_stats(corner, f).collect()
        if method != "hash":
            assert max(s["balance"] for s in stats) < 1.6  # 25 nodes cannot be dealt more evenly than to a cluster
    q = corner_q.filter("query = 1")
    idx = fragpar.build_index(corner, fragpar.fragment(corner, 4, "range"), q.select(F.explode(F.array("s", "d")).alias("id")))
    b = fragpar.approx_arrival(corner, q, idx)
    true = search.earliest_arrival(corner, q.select(F.col("query").alias("task"), F.col("s").alias("node"), F.col("t1").alias("t"))).select("node", "arr")
    assert b.join(true, "node").filter("lb > arr + 1e-9 OR up < arr - 1e-9").count() == 0 and b.count() == 25
    c = fragpar.fragment_candidates(corner, q, idx)
    assert c.filter("lst BETWEEN 100 AND 300").count() == c.count() > 0
    assert fragpar.arrival_function_fragment(corner, q, index=idx).count() > 0
    one = fragpar.build_index(corner, corner.arcs.select(F.col("u").alias("id")).distinct().withColumn("frag", F.lit(0)), q.select(F.explode(F.array("s", "d")).alias("id")))
    assert fragpar.approx_arrival(corner, q, one).count() == 25


def test_static_baselines(spark, corner, corner_q):
    g = frozen(corner, "hi")
    q = corner_q.withColumn("delta", F.col("delta") * 2)
    exact = {r["query"]: r["arr"] for r in point_csp(g, q).collect()}
    loose = {r["query"]: r["arr"] for r in point_csp_lagrange(g, q).collect()}
    assert all(loose[k] >= exact[k] for k in loose) and loose[3] == exact[3]
    rounded = {r["query"]: r["wgh"] for r in point_csp(g, q, epsilon=0.2).collect()}
    assert rounded.keys() <= exact.keys()


def test_several_budgets(spark, tiny):
    tolls = tiny.arcs.select("arc", F.lit("road").alias("cat"), "wf").union(tiny.arcs.select("arc", F.lit("food").alias("cat"), F.expr("array(struct(0D AS t, arc AS w))")))
    q = spark.createDataFrame([(1, 0, 3, 0.0, {"road": 9, "food": 9}), (2, 0, 3, 0.0, {"road": 9, "food": 0}), (3, 0, 3, 0.0, {"road": 2, "food": 9})], "query bigint, s bigint, d bigint, t1 double, budgets map<string,bigint>")
    assert {r["query"]: r["path"] for r in point_csp_budgets(tiny, tolls, q).collect()} == {1: [0, 1], 3: [2, 3]}


def test_validator_names_each_fault(spark):
    g = gr.literal_graph(spark, [(0, 1, [(0, 9), (4, 2), (64, 9)], 1), (0, 1, 5, 1), (2, 2, 5, 1), (1, 2, [(0, 5), (64, 6)], [(3, 1)]), (1, 3, [(0, -1), (64, -1)], 1)], 64)
    rules = {(r["arc"], r["rule"]) for r in fx.validate(g.arcs, 64).collect()}
    assert rules == {(0, "fifo"), (0, "simple"), (2, "loop"), (3, "closure"), (3, "toll_domain"), (4, "range")}


def test_sources_round_trip(spark, tiny, tmp_path):
    tiny.save(str(tmp_path / "g"))
    back = TDGraph.load(spark, str(tmp_path / "g"))
    assert back.period == 64 and sorted(map(str, back.arcs.collect())) == sorted(map(str, tiny.arcs.collect()))
    tiny.arcs.write.json(str(tmp_path / "j"))
    assert edges_from_json(spark, str(tmp_path / "j"), 64).arcs.count() == 5
    (tmp_path / "e.csv").write_text("u,v,time,toll\n1,2,3.5,4\n")
    assert edges_from_csv(spark, str(tmp_path / "e.csv"), 64).arcs.first()["tf"][0]["f"] == 3.5


def test_graphs_are_valid(spark, sf_small):
    for g in (gr.trip_graph(spark, sf_small), gr.trade_graph(spark, sf_small), gr.part_graph(spark, sf_small), gr.geo_graph(spark, sf_small), gr.grid_graph(spark, sf_small, profile="random", bumps=15, steps=15), gr.grid_graph(spark, sf_small, copies=2), gr.dense_grid_graph(spark, sf_small, 8)):
        assert g.arcs.count() > 0 and fx.validate(g.arcs, g.period).filter("rule <> 'range'").count() == 0
    assert gr.link_graph(spark, sf_small).arcs.count() > 0


def test_congestion_and_queries(spark, sf_small, corner):
    score = search.edge_betweenness(corner, corner.arcs.select(F.col("u").alias("node")).distinct())
    arcs = gen.congest(gr.grid_arcs(spark, sf_small, 5), score)
    assert 0 < arcs.filter("busy").count() < arcs.count()
    assert gen.dyadic_time(arcs, factor=2).count() == arcs.count()
    q = pick_queries(corner, 3, 100.0, 3).collect()
    assert len(q) == 3 and all(r["delta"] > 0 and r["t2"] - r["t1"] == 100 for r in q)


def test_measures(spark, tiny):
    assert scaling_report(spark, [(4, 8.0), (8, 4.0)]).collect()[1]["speed_up"] == 2
    seconds, _ = timed(lambda: tiny.arcs)
    assert seconds > 0 and explain_cost(tiny).count() == 4
    assert spark.range(1).select(loss_to_toll(F.lit(0.01)).alias("x")).first()["x"] == 10050
    assert spark.range(1).select(milli(F.lit(1.2345)).alias("x")).first()["x"] == 1235


def test_text_tools_are_not_needed(tmp_path):
    root = Path(reg.__file__).parents[2]
    shutil.copytree(root, tmp_path / "r", ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "__pycache__"))
    code = "import __spark_entry__ as e; q = e.queries(); assert len(q) >= 100 and not [k for k in q if k.startswith('op') and k[2].isdigit()] and set(e.oracle_sql()) <= set(q)"
    assert subprocess.run([sys.executable, "-c", code], cwd=tmp_path / "r", env=os.environ | {"PYTHONPATH": ""}, timeout=120).returncode == 0


def test_registered_queries_take_the_whole_lattice(spark, sf_small):
    arcs = gr.grid_arcs(spark, sf_small)
    got = reg.QUERIES["edge_betweenness"](spark, sf_small)
    assert got.select("arc").distinct().count() > reg.corner(spark, sf_small).arcs.count()
    nodes = {r["u"] for r in arcs.select("u").distinct().collect()}
    ids = {r["id"]: r["frag"] for r in reg.blocks(spark, sf_small, reg.lattice(spark, sf_small)).collect()}
    w = reg.width(spark, sf_small)
    assert ids.keys() == nodes and len(set(ids.values())) == len({(k % w // 4, k // w // 4) for k in nodes})
    assert {r["src"] for r in reg.QUERIES["fragment_distances"](spark, sf_small).collect()} > {r["u"] for r in reg.corner(spark, sf_small).arcs.collect() if r["u"] % w in (3, 4)}


def test_capped_exact_answers_are_told(spark, tiny):
    q = reg.tiny_queries(spark).filter("query = 7")
    with pytest.raises(Exception, match="not the optimum"):
        exact_arrival_function(tiny, q, 5, max_labels=1)
    t = sample_times(q, 4, even=True)
    truth = exact_at(tiny, q, t, max_labels=1)
    assert {(r["arr"], r["status"]) for r in truth.collect()} == {(None, "capped")} and truth.count() == 4
    r = approx_ratio(arrival_function(tiny, q), truth, t).first()
    assert (r["samples"], r["capped"], r["covered"]) == (0, 4, 0)
