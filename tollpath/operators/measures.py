"""Accuracy, work, time and scaling measures."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import evaluate, point_kinds
from ..model import TDGraph
from ..sources.generate import hashed


def sample_times(queries: DataFrame, w: int = 40, seed: int = 3, even: bool = False) -> DataFrame:
    """(query, t): w departures in each query's interval, hashed (uniform) or evenly spaced."""
    k = F.explode(F.sequence(F.lit(0), F.lit(w - 1))).alias("k")
    q = queries.select("query", "t1", "t2", k)
    share = F.col("k") / max(1, w - 1) if even else hashed(F.col("query"), F.col("k"), 1, seed) / 1_000_003.0
    return q.select("query", (F.col("t1") + share * (F.col("t2") - F.col("t1"))).alias("t")).distinct()


def approx_ratio(found: DataFrame, exact: DataFrame, times: DataFrame) -> DataFrame:
    """(query, samples, capped, covered, ratio_mean, ratio_min, ratio_max, below_one) of found over exact arrivals.

    Both are piece-wise functions, or exact is a table (query, t, arr).  Samples
    where the exact answer exists and found has none count as uncovered, not in
    the mean; a ratio below 1 shows a polyline that runs under the truth.  Samples
    whose exact answer is unknown, as its search was capped, count as capped only.
    """
    mine = evaluate(found, times).select("query", "t", F.col("arr").alias("own"))
    true = exact.select("query", "t", "arr", *(["status"] if "status" in exact.columns else [])) if "t" in exact.columns else evaluate(exact, times).select("query", "t", "arr")
    j = true.join(mine.hint("merge"), ["query", "t"], "left").withColumn("r", F.try_divide("own", "arr"))
    capped = F.coalesce(F.col("status") != "ok", F.lit(False)) if "status" in j.columns else F.lit(False)
    return j.groupBy("query").agg(F.count(F.when(~capped, 1)).alias("samples"), F.count(F.when(capped, 1)).alias("capped"), F.count("r").alias("covered"), F.avg("r").alias("ratio_mean"), F.min("r").alias("ratio_min"), F.max("r").alias("ratio_max"), F.sum((F.col("r") < 1 - 1e-9).cast("int")).alias("below_one"))


def uncovered(function: DataFrame, queries: DataFrame) -> DataFrame:
    """(query, share): part of the departure interval without an answer."""
    have = function.groupBy("query").agg(F.sum(F.col("hi") - F.col("lo")).alias("have"))
    return queries.join(have, "query", "left").select("query", F.when(F.col("t2") > F.col("t1"), 1 - F.coalesce("have", F.lit(0.0)) / F.nullif(F.col("t2") - F.col("t1"), F.lit(0.0))).otherwise(F.lit(0.0)).alias("share"))


def count_points(function: DataFrame) -> DataFrame:
    return point_kinds(function)


def communication(index, ends: DataFrame) -> DataFrame:
    """(query, to_borders, between_borders): distances that fragments send for ends(query, x, y), from and to the ends and among border nodes.

    The latter are sent once per graph here; a form that asks anew sends them with every query.
    """
    border = index.borders.select(F.col("id").alias("b"))
    d = index.distances.filter("src <> dst").select("src", "dst")
    out = d.join(border, F.col("dst") == F.col("b")).groupBy(F.col("src").alias("x")).agg(F.count("*").alias("out"))
    into = d.join(border, F.col("src") == F.col("b")).groupBy(F.col("dst").alias("y")).agg(F.count("*").alias("into"))
    pairs = d.join(border, F.col("src") == F.col("b")).drop("b").join(border, F.col("dst") == F.col("b")).count()
    j = ends.join(out, "x", "left").join(into, "y", "left").na.fill(0, ["out", "into"])
    return j.select("query", (F.col("out") + F.col("into")).alias("to_borders"), F.lit(pairs).cast("bigint").alias("between_borders"))


def timed(make: Callable[[], DataFrame]) -> tuple[float, DataFrame]:
    """(seconds, frame): the plan run to the end without keeping its rows."""
    began = time.time()
    df = make()
    df.write.format("noop").mode("overwrite").save()
    return time.time() - began, df


def scaling_report(spark, times: list[tuple[int, float]]) -> DataFrame:
    """(workers, seconds, speed_up, efficiency) against the first entry."""
    base_n, base_t = times[0]
    return spark.createDataFrame([(n, t, base_t / t, base_t / t * base_n / n) for n, t in times], "workers int, seconds double, speed_up double, efficiency double")


def memory_report(spark) -> DataFrame:
    """(executor, used_mb, max_mb): storage memory in use now, by executor."""
    status = spark.sparkContext._jsc.sc().getExecutorMemoryStatus()
    it, rows = status.iterator(), []
    while it.hasNext():
        e = it.next()
        most, left = e._2()._1(), e._2()._2()
        rows.append((str(e._1()), (most - left) / 1e6, most / 1e6))
    return spark.createDataFrame(rows, "executor string, used_mb double, max_mb double")


def explain_cost(graph: TDGraph, slices: int = 1) -> DataFrame:
    """(side, expression, value): orders of growth with this graph's own counts put in."""
    from math import log2

    r = graph.arcs.selectExpr("count(*) AS m", "sum(size(tf) - 1) AS k", "sum(size(wf)) AS w").first()
    n = graph.arcs.select("u").union(graph.arcs.select("v")).distinct().count()
    m, k, w = r["m"] or 0, r["k"] or 0, r["w"] or 0
    search = m + n * log2(max(2, n))
    arrival = k * search + k * k * (log2(max(2, k)) + m + n)
    toll = w * w * (n + m) + w * search + w * log2(max(2, w))
    rows = [("arrival", "K (m + n log n) + K^2 (log K + m + n)", arrival), ("toll", "W^2 (n + m) + W (m + n log n) + W log W", toll), ("parallel", "t / n_s + n_s", (arrival + toll) / slices + slices), ("memory", "m", float(m))]
    return graph.spark.createDataFrame(rows, "side string, expression string, value double")
