"""The part of a graph that budgets leave: fragment form, and intervals whose last departure has no answer."""

from pyspark.sql import functions as F

from tollpath.functions import frames as fx
from tollpath.model import TDGraph, settle
from tollpath.operators import corridor, fragpar
from tollpath.operators.measures import sample_times
from tollpath.plans import registry as reg
from tollpath.sources import graphs as gr


def at(f, times):
    return {(r["query"], round(r["t"], 6)): round(r["arr"], 6) for r in fx.evaluate(f, times).collect()}


def test_a_query_without_a_last_arrival_takes_what_its_budget_leaves(spark, sf_small, monkeypatch):
    monkeypatch.setattr(corridor, "NEAR_ARCS", 0)
    g = gr.grid_graph(spark, sf_small)
    g = TDGraph(settle(g.arcs, "graph"), g.period)
    q = reg.literal_queries(spark, [(1, 0, 2, 100, 400, 3)])
    assert corridor.for_intervals(g, q).arcs.count() < g.arcs.count()


def test_part_of_the_budget_gives_the_answers_of_the_whole_graph(spark, sf_small, monkeypatch):
    g = gr.grid_graph(spark, sf_small)
    g = TDGraph(settle(g.arcs, "graph"), g.period)
    w = reg.width(spark, sf_small)
    q = reg.literal_queries(spark, [(1, 0, 2 + w, 100, 400, 30)])
    times = settle(sample_times(q, 6, even=True))
    index = fragpar.build_index(g, reg.blocks(spark, sf_small, g), q.select(F.explode(F.array("s", "d")).alias("id")).distinct())
    whole = at(fragpar.arrival_function_fragment(g, q, index=index), times)
    monkeypatch.setattr(corridor, "NEAR_ARCS", 0)
    near, inside = corridor.for_budgets(g, q)
    assert inside.select("node").distinct().count() < g.arcs.select("u").distinct().count()
    got = at(fragpar.arrival_function_near(g, lambda x: reg.blocks(spark, sf_small, x), q), times)
    assert got.keys() >= whole.keys() and all(got[k] <= v for k, v in whole.items()) and len(got) > 0
