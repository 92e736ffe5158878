"""Query generation and the experiment sweeps: accuracy, sequential cost, parallel cost, ablations."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import QUERIES, TDGraph, few_rows, settle
from ..operators.corridor import for_routes
from ..operators.exact import exact_arrival_function, exact_at
from ..operators.fragpar import build_index, fragment, fragment_stats, interval_fragment
from ..operators.interval import IntervalPlan, interval_query
from ..operators.measures import approx_ratio, sample_times, uncovered
from ..operators.point import point_csp
from ..operators.search import nodes_at_hops, static_shortest
from ..operators.timepar import interval_time
from ..sources.generate import hashed
from ..sources.graphs import grid_graph, trip_graph

#: Defaults of the sweeps: distance in hops, interval length, time pieces, toll steps, samples, machines.
D_S, L_S, N_F, N_W, SAMPLES, MACHINES = 20, 800, 15, 15, 40, 12


def pick_queries(graph: TDGraph, d_s: int, l_s: float, n: int = 8, share: float = 0.5, start: float = 0.0, seed: int = 1) -> DataFrame:
    """n queries at exactly d_s hops; the budget lies at `share` between the least toll and the fastest path's toll."""
    nodes = graph.arcs.select(F.col("u").alias("node")).distinct()
    sources = nodes.withColumn("h", hashed(F.col("node"), 1, 1, seed)).orderBy("h", "node").limit(4 * n).select(F.col("node").alias("task"), "node")
    far = nodes_at_hops(graph, sources, d_s).filter(F.col("hops") == d_s)
    one = far.groupBy("task").agg(F.min_by("node", F.struct(hashed(F.col("task"), F.col("node"), 2, seed), "node")).alias("d"))
    q = settle(one.withColumn("h", hashed(F.col("task"), 1, 1, seed)).orderBy("h", "task").limit(n).select(F.col("task").alias("query"), F.col("task").alias("s"), "d", F.lit(float(start)).alias("t1"), F.lit(float(start + l_s)).alias("t2"), F.lit(None).cast("bigint").alias("delta")), "picked")
    fast = point_csp(graph, q).select("query", F.col("wgh").alias("most"))
    low = static_shortest(for_routes(graph, q, ("min_toll",)), q.select(F.col("query").alias("task"), F.col("s").alias("node")), "min_toll").select(F.col("task").alias("query"), F.col("node").alias("d"), F.col("cost").alias("least"))
    j = q.join(fast, "query").join(low, ["query", "d"])
    delta = F.ceil(F.col("least") + share * F.greatest(F.col("most") - F.col("least"), F.lit(0))).cast("bigint")
    return settle(j.select("query", "s", "d", "t1", "t2", delta.alias("delta")), "queries")


#: What a sweep returns; measures of a query set that no sample covers are null.
ROWS = "parameter string, value double, form string, seconds double, exact_seconds double, candidates bigint, groups bigint, pieces bigint, ratio_mean double, ratio_min double, ratio_max double, covered bigint, samples bigint, capped bigint, uncovered double"


def run_forms(graph: TDGraph, queries: DataFrame, forms: tuple[str, ...] = ("sequential",), machines: int = MACHINES, plan: IntervalPlan = IntervalPlan(), exact_hops: int | None = None, samples: int = SAMPLES) -> list[dict]:
    """One row per form: seconds, work counts, accuracy against the exact answers at sampled departures."""
    times = settle(sample_times(queries, samples), "samples")
    rows, truth = [], None
    began = time.time()
    truth = settle(exact_at(graph, queries, times, max_hops=exact_hops), "truth")
    exact_s = time.time() - began
    for form in forms:
        began = time.time()
        if form == "sequential":
            r = interval_query(graph, queries, plan)
        elif form == "time":
            r = interval_time(graph, queries, machines, plan=plan)
        else:
            mode = "lean" if form == "fragment_lean" else "full"
            r = interval_fragment(graph, queries, machines, mode, plan=plan)
        count = r.function.count()
        seconds = time.time() - began
        a = approx_ratio(r.function, truth, times).agg(F.avg("ratio_mean"), F.min("ratio_min"), F.max("ratio_max"), F.sum("covered"), F.sum("samples"), F.sum("capped")).first()
        gap = uncovered(r.function, queries).agg(F.avg("share")).first()[0]
        rows.append({"form": form, "seconds": round(seconds, 3), "exact_seconds": round(exact_s, 3), "candidates": r.time_candidates.count() + r.toll_candidates.count(), "groups": r.groups.count(), "pieces": count, "ratio_mean": a[0], "ratio_min": a[1], "ratio_max": a[2], "covered": a[3], "samples": a[4], "capped": a[5], "uncovered": gap})
    return rows


def _graph(spark: SparkSession, sf_dir: str, which: str, bumps: int, steps: int, side: int | None) -> TDGraph:
    return trip_graph(spark, sf_dir, 100, sparse=True) if which == "trip" else grid_graph(spark, sf_dir, side, bumps, steps)


def sweep(spark: SparkSession, sf_dir: str, parameter: str, values: list, forms: tuple[str, ...] = ("sequential",), which: str = "grid", side: int | None = 16, n: int = 4, d_s: int = 6, l_s: float = 400, bumps: int = 4, steps: int = 4, machines: int = MACHINES) -> DataFrame:
    """One experiment: vary d_s, l_s, bumps (time pieces), steps (toll pieces), side (nodes) or machines, others at their defaults."""
    out = []
    for value in values:
        at = {"d_s": d_s, "l_s": l_s, "bumps": bumps, "steps": steps, "side": side, "machines": machines} | {parameter: value}
        g = _graph(spark, sf_dir, which, at["bumps"], at["steps"], at["side"])
        g = TDGraph(settle(g.arcs, "graph"), g.period)
        q = pick_queries(g, at["d_s"], at["l_s"], n)
        out += [{"parameter": parameter, "value": float(value), **r} for r in run_forms(g, q, forms, at["machines"])]
    names = [c.split()[0] for c in ROWS.split(", ")]
    return spark.createDataFrame([tuple(r[c] for c in names) for r in out], ROWS)


def accuracy_sequential(spark: SparkSession, sf_dir: str, parameter: str = "d_s", values: list | None = None) -> DataFrame:
    return sweep(spark, sf_dir, parameter, values or {"d_s": [2, 4, 6, 8], "l_s": [200, 400, 800], "bumps": [1, 2, 4, 8], "steps": [1, 2, 4, 8]}[parameter])


def accuracy_fragment(spark: SparkSession, sf_dir: str, parameter: str = "d_s", values: list | None = None) -> DataFrame:
    return sweep(spark, sf_dir, parameter, values or [2, 4, 6], ("sequential", "fragment", "fragment_lean"), machines=4)


def parallel_forms(spark: SparkSession, sf_dir: str, values: tuple[int, ...] = (4, 8, 12)) -> DataFrame:
    return sweep(spark, sf_dir, "machines", list(values), ("sequential", "time", "fragment"))


def ablations(graph: TDGraph, queries: DataFrame) -> DataFrame:
    """Options against each other on one graph: dominance, pieces, endpoints, joins, extra cheapest path, partitioner."""
    plans = {"default": {}, "skyline": {"dominance": "skyline"}, "polyline": {"pieces": "polyline"}, "polyline_open": {"pieces": "polyline", "endpoints": False}, "equal_joins": {"pieces": "polyline", "joins": "equal"}, "cheapest": {"cheapest": True}, "no_corridor": {"corridor": False}}
    rows = []
    for name, change in plans.items():
        rows += [{"option": name, **r} for r in run_forms(graph, queries, plan=replace(IntervalPlan(), **change))]
    return graph.spark.createDataFrame(rows)


def partitioners(graph: TDGraph, n: int = 4) -> DataFrame:
    """(method, cut, borders, balance) of the node partitions."""
    out = None
    for method in ("lpa", "range", "hash"):
        s = fragment_stats(graph, fragment(graph, n, method)).agg(F.sum("cut").alias("cut"), F.sum("borders").alias("borders"), F.max("balance").alias("balance")).select(F.lit(method).alias("method"), "*")
        out = s if out is None else out.union(s)
    return out


def literal_queries(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return few_rows(spark, [(q, s, d, float(a), float(b), None if c is None else int(c)) for q, s, d, a, b, c in rows], QUERIES)


__all__ = ["accuracy_fragment", "accuracy_sequential", "ablations", "build_index", "exact_arrival_function", "literal_queries", "parallel_forms", "partitioners", "pick_queries", "run_forms", "sweep"]
