"""SQL surface: views, scalar SQL functions that Catalyst inlines, and a table function that expands a route."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from .model import TDGraph
from .operators.search import shipped


def register(graph: TDGraph, name: str = "arcs") -> None:
    """View `name`, functions tf_eval(tf, t) and toll_eval(wf, t), table function route(s, d, t, delta)."""
    spark, period = graph.spark, float(graph.period)
    graph.arcs.createOrReplaceTempView(name)
    spark.sql(f"""CREATE OR REPLACE TEMPORARY FUNCTION toll_eval(wf ARRAY<STRUCT<t: DOUBLE, w: BIGINT>>, t DOUBLE) RETURNS BIGINT
        RETURN element_at(filter(wf, p -> p.t <= pmod(t, {period}D)), -1).w""")
    spark.sql(f"""CREATE OR REPLACE TEMPORARY FUNCTION tf_eval(tf ARRAY<STRUCT<t: DOUBLE, f: DOUBLE>>, t DOUBLE) RETURNS DOUBLE
        RETURN element_at(transform(
            filter(zip_with(slice(tf, 1, size(tf) - 1), slice(tf, 2, size(tf) - 1), (a, b) -> struct(a AS a, b AS b)), s -> s.a.t <= pmod(t, {period}D) AND pmod(t, {period}D) < s.b.t),
            s -> s.a.f + (s.b.f - s.a.f) * (pmod(t, {period}D) - s.a.t) / (s.b.t - s.a.t)), 1)""")
    _register_route(spark, graph)


def _register_route(spark: SparkSession, graph: TDGraph) -> None:
    get = shipped(graph)

    class Route:
        def eval(self, s: int, d: int, t: float, delta: int | None):
            g = get()
            got, _, _ = g.constrained(s, d, t, delta, "same_arrival")
            if got is not None:
                at, spent = t, 0
                for hop, arc in enumerate(got[2]):
                    spent += g.toll(arc, at)
                    at = g.arrive(arc, at)
                    yield hop, arc, g.arcs[arc][1], at, spent

    spark.udtf.register("route", udtf(Route, returnType="hop INT, arc BIGINT, node BIGINT, arr DOUBLE, wgh BIGINT"))
