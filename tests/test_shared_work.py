"""Work that is done once: hashes of the lattice, few rows of the driver, the windows of both kinds of breakpoints."""

from tollpath.operators import interval
from tollpath.plans.workload import literal_queries
from tollpath.sources import graphs as gr


def plan_of(df):
    return df._jdf.queryExecution().toString()


def test_lattice_functions_are_compiled(spark, sf_small):
    g = gr.grid_graph(spark, sf_small)
    assert "lambdafunction" not in plan_of(g.arcs)
    tf = g.arcs.orderBy("arc").first()["tf"]
    assert len(tf) == 14 and tf[0]["t"] == 0.0 and tf[-1]["t"] == 2048.0


def test_few_rows_need_no_python_worker(spark):
    q = literal_queries(spark, [(1, 0, 2, 3, 4, None), (2, 0, 1, 0, 9, 5)])
    assert "ExistingRDD" not in plan_of(q)
    assert [tuple(r) for r in q.orderBy("query").collect()] == [(1, 0, 2, 3.0, 4.0, None), (2, 0, 1, 0.0, 9.0, 5)]
    assert literal_queries(spark, []).count() == 0


def test_both_kinds_of_breakpoints_share_their_windows(spark, monkeypatch):
    g = gr.literal_graph(spark, gr.TINY[1], gr.TINY[0])
    q = literal_queries(spark, [(1, 0, 3, 0, 20, 20)])
    calls, keep = [], interval.reach
    monkeypatch.setattr(interval, "reach", lambda *a, **k: calls.append(1) or keep(*a, **k))
    r = interval.interval_query(g, q)
    assert len(calls) == 1
    for kind, got in (("time", r.time_candidates), ("toll", r.toll_candidates)):
        assert got.count() == interval.candidates(g, q, kind).count()
