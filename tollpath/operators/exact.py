"""Exact baselines: forward function labels to all nodes, and brute force at sampled departures."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.frames import compose, first_hop, lower_envelope
from ..functions.pwl import hi_time
from ..model import TDGraph, settle
from .search import fits_worker, shipped, spread


def exact_labels(graph: TDGraph, queries: DataFrame, max_hops: int, pruning: str = "same_arrival", max_labels: int = 200_000, everywhere: bool = False, whole: bool = False, engine: str = "auto") -> DataFrame:
    """(query, node, grp, lo, hi, arr_lo, arr_hi, wgh, status): function labels from s; the work does not depend on d.

    `whole` makes a query that hits the label cap an error.  On frames, for graphs
    of any size, every simple path within the budget is a label and none is pruned.
    """
    q = queries.filter("t1 <= t2").select("query", "s", "d", F.col("t1").cast("double").alias("t1"), F.col("t2").cast("double").alias("t2"), "delta")
    if engine == "frames" or (engine == "auto" and not fits_worker(graph)):
        return _walked(graph, q, max_hops, everywhere)
    get = shipped(graph)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = get()
        for f in frames:
            rows = []
            for r in f.itertuples(index=False):
                best, status, _ = g.label_functions(r.s, r.t1, r.t2, None if pd.isna(r.delta) else int(r.delta), max_hops, pruning, max_labels)
                if whole and status != "ok":
                    raise RuntimeError(f"query {r.query}: {status} at {max_labels} labels, which is not the optimum; give a larger max_labels")
                for node in best if everywhere else [r.d]:
                    for k, (_, pieces) in enumerate(sorted(best.get(node, []))):
                        rows += [(r.query, node, k, *p, status) for p in pieces]
            yield pd.DataFrame(rows, columns=["query", "node", "grp", "lo", "hi", "arr_lo", "arr_hi", "wgh", "status"])

    return spread(q, "query").mapInPandas(run, "query bigint, node bigint, grp bigint, lo double, hi double, arr_lo double, arr_hi double, wgh bigint, status string")


def _walked(graph: TDGraph, queries: DataFrame, max_hops: int, everywhere: bool) -> DataFrame:
    """Function labels by one composition per hop: pieces of every simple path from s that keep to the budget."""
    most = graph.arcs.agg(F.coalesce(F.max(hi_time(F.col("tf"))), F.lit(0.0))).first()[0]
    last = queries.agg(F.coalesce(F.max("t2"), F.lit(0.0))).first()[0]
    hop = settle(first_hop(graph.arcs, graph.period, int((last + max_hops * most) // graph.period) + 1), "hops")
    ends = graph.arcs.select(F.col("arc").alias("next_arc"), "u", "v")
    none = F.expr("CAST(array() AS array<bigint>)")
    state = settle(queries.select(F.struct("query", "delta", F.col("s").alias("node"), none.alias("arcs"), F.array("s").alias("seen")).alias("path"), F.col("t1").alias("lo"), F.col("t2").alias("hi"), F.col("t1").alias("arr_lo"), F.col("t2").alias("arr_hi"), F.lit(0).cast("bigint").alias("wgh")), "walks")
    waves = [state]
    for _ in range(max_hops):
        on = state.join(ends, F.col("path.node") == F.col("u")).filter(~F.array_contains("path.seen", F.col("v")))
        far = F.struct("path.query", "path.delta", F.col("v").alias("node"), F.concat("path.arcs", F.array("next_arc")).alias("arcs"), F.concat("path.seen", F.array("v")).alias("seen"))
        state = settle(compose(on.withColumn("path", far).drop("u", "v"), hop).drop("next_arc").filter("path.delta IS NULL OR wgh <= path.delta"), "walks")
        if state.isEmpty():
            break
        waves.append(state)
    out = reduce(DataFrame.union, waves).select("path.query", "path.node", F.xxhash64("path.arcs").alias("grp"), "lo", "hi", "arr_lo", "arr_hi", "wgh", F.lit("ok").alias("status"))
    return out if everywhere else out.join(queries.select("query", F.col("d").alias("node")), ["query", "node"], "left_semi").select(*out.columns)


def exact_arrival_function(graph: TDGraph, queries: DataFrame, max_hops: int = 12, pruning: str = "same_arrival", max_labels: int = 200_000, fragments: int | None = None, engine: str = "auto") -> DataFrame:
    """The optimum over paths of at most max_hops arcs; a search that hits max_labels is an error; has no fragment form, as none can scale."""
    if fragments is not None:
        raise ValueError("the exact solver cannot be split by fragments")
    labels = settle(exact_labels(graph, queries, max_hops, pruning, max_labels, whole=True, engine=engine), "exact")
    return lower_envelope(labels.select("query", "grp", "lo", "hi", "arr_lo", "arr_hi", "wgh"))


def brute_force(graph: TDGraph, queries: DataFrame, times: DataFrame, max_hops: int = 6) -> DataFrame:
    """(query, t, arr, wgh): best simple path of at most max_hops arcs at each of times(query, t), all of them tried."""
    get = shipped(graph)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = get()

        def best(x, d, a, w, seen, left, limit):
            if x == d:
                return (a, w)
            got = None
            if left:
                for arc in g.out.get(x, ()):
                    v, nw = g.arcs[arc][1], w + g.toll(arc, a)
                    if v not in seen and nw <= limit:
                        c = best(v, d, g.arrive(arc, a), nw, seen | {v}, left - 1, limit)
                        if c is not None and (got is None or c < got):
                            got = c
            return got

        for f in frames:
            rows = []
            for r in f.itertuples(index=False):
                c = best(r.s, r.d, r.t, 0, {r.s}, max_hops, float("inf") if pd.isna(r.delta) else r.delta)
                if c is not None:
                    rows.append((r.query, r.t, *c))
            yield pd.DataFrame(rows, columns=["query", "t", "arr", "wgh"])

    j = times.join(queries.select("query", "s", "d", "delta"), "query")
    return spread(j, "t").mapInPandas(run, "query bigint, t double, arr double, wgh bigint")


def exact_at(graph: TDGraph, queries: DataFrame, times: DataFrame, **options) -> DataFrame:
    """(query, t, arr, wgh, status): exact point answers at sampled departures, for graphs where function labels explode.

    A departure whose search hit its label cap stays, with arr null and status "capped".
    """
    from .point import point_csp

    ids = settle(times.join(queries.select("query", "s", "d", "delta"), "query").withColumn("id", F.xxhash64("query", "t")), "samples")
    got = point_csp(graph, ids.select(F.col("id").alias("query"), "s", "d", F.col("t").alias("t1"), "delta"), pruning="same_arrival", **options)
    return got.withColumnRenamed("query", "id").join(ids.select("id", "query", "t"), "id").select("query", "t", "arr", "wgh", "status")
