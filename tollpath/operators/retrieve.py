"""Path retrieval: the best departure of an interval and the path that realises it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import TDGraph
from .point import point_csp


def best_departure(function: DataFrame, ties: str = "earliest", feasible: str = "exact") -> DataFrame:
    """(query, dep, arr): arrival is least at the left end of a feasible piece, as arrivals never fall.

    feasible="hull" takes one hull over all feasible pieces and only its left end.
    ties="latest" leaves as late as a flat stretch of the best arrival allows.
    """
    if feasible == "hull":
        left = function.groupBy("query").agg(F.min_by(F.struct(F.col("lo").alias("dep"), F.col("arr_lo").alias("arr")), "lo").alias("v"))
        return left.select("query", "v.dep", "v.arr")
    best = function.groupBy("query").agg(F.min("arr_lo").alias("arr"))
    j = function.join(best, "query").filter("arr_lo = arr")
    dep = F.min("lo") if ties == "earliest" else F.max(F.when(F.col("arr_hi") == F.col("arr"), F.col("hi")).otherwise(F.col("lo")))
    return j.groupBy("query").agg(dep.alias("dep"), F.first("arr").alias("arr")).select("query", "dep", "arr")


def retrieve_path(graph: TDGraph, queries: DataFrame, function: DataFrame, ties: str = "earliest", feasible: str = "exact", **options) -> DataFrame:
    """(query, dep, arr, wgh, path): a point query at the best departure."""
    at = best_departure(function, ties, feasible).select("query", "dep")
    q = queries.join(at, "query").select("query", "s", "d", F.col("dep").alias("t1"), "delta")
    return point_csp(graph, q, **options).join(at, "query").select("query", "dep", "arr", "wgh", "path")
