"""Answers on the part of a graph that queries can touch equal those on the whole graph."""

import pytest
from pyspark.sql import functions as F

from tollpath.functions.pwl import milli
from tollpath.operators import corridor, search
from tollpath.operators.interval import IntervalPlan, candidates
from tollpath.operators.point import frozen, point_csp, point_csp_lagrange
from tollpath.plans import registry as reg
from tollpath.plans.workload import literal_queries


@pytest.fixture(scope="module")
def grid(spark):
    return reg.lattice(spark, "/root/testdata/sf0.01")


@pytest.fixture
def near(spark):
    return literal_queries(spark, [(1, 0, 1, 100, 160, 20), (2, 0, 40, 900, 940, None)])


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


def test_a_graph_too_large_for_a_worker_is_cut_to_what_queries_touch(grid, near, monkeypatch):
    q = near.filter("query = 1")
    whole = [rows(point_csp_lagrange(frozen(grid, "hi"), q)), rows(search.latest_departure_path(grid, near)), rows(point_csp(grid, near, "same_arrival").drop("labels"))]
    monkeypatch.setattr(corridor, "NEAR_ARCS", 0)
    monkeypatch.setattr(search, "LOCAL_ARCS", 3000)
    monkeypatch.setattr(search, "relax", lambda *a, **k: pytest.fail("a search over the whole graph"))
    cut = [rows(point_csp_lagrange(frozen(grid, "hi"), q)), rows(search.latest_departure_path(grid, near)), rows(point_csp(grid, near, "same_arrival").drop("labels"))]
    assert cut == whole


def test_both_ways_to_find_the_part_agree(grid, near, monkeypatch):
    ends = near.withColumn("span", F.lit(90.0))
    one = rows(corridor.ellipse(grid, ends, "lo_time"))
    first = rows(corridor.first_routes(grid, near))
    monkeypatch.setattr(corridor, "NET_ARCS", 0)
    assert rows(corridor.ellipse(grid, ends, "lo_time")) == one and rows(corridor.first_routes(grid, near)) == first and len(one) > 4


def test_candidates_of_the_part_are_those_of_the_whole_graph(grid, near, monkeypatch):
    told = lambda kind: rows(candidates(grid, near, kind, IntervalPlan()).select("query", "arc", "seq", milli(F.col("t")), milli(F.col("lst")), milli(F.col("eat")), "wgh"))
    whole = told("time"), told("toll")
    monkeypatch.setattr(corridor, "NEAR_ARCS", 1000)
    part = corridor.for_intervals(grid, near)
    assert part.arcs.count() < grid.arcs.count() and (told("time"), told("toll")) == whole and whole[0]
