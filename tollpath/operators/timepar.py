"""Time-parallel form: the period in equal slices, each worker holding the functions of its own slice alone.

A worker has all nodes and arcs, but travel times and tolls only for departures
in its slice and, as a route may run on, in `halo` slices to either side.  It
expands the breakpoints of its slice with searches that end where its knowledge
ends.  Which breakpoints matter is told by the static bounds of the arcs, two
numbers each, so no search over the whole functions precedes the workers.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.frames import lower_envelope, time_pieces, toll_pieces
from ..model import LOCAL_ARCS, TDGraph, settle
from .corridor import for_intervals
from .interval import CANDIDATES, IntervalPlan, IntervalResult, group_by_path, groups_of, instant_groups, interval_query, path_functions, validate_points, within_budget
from .kernel import SliceGraph
from .point import point_csp
from .search import static_shortest


def _window(n: int, period: float, halo: str | int) -> tuple[Column, float]:
    """(start of the slice's window, its length)."""
    width = period / n
    k = n if halo == "full" else int(halo)
    return (F.col("slice") - k) * width, min(period, (2 * k + 1) * width)


def sliced_functions(graph: TDGraph, n: int, halo: str | int = 1) -> DataFrame:
    """(slice, arc, u, v, tf, wf): of each arc's functions what departures in the slice and its halo need."""
    start, length = _window(n, graph.period, halo)
    T = graph.period
    rows = graph.arcs.withColumn("slice", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).withColumn("start", F.pmod(start, F.lit(T)))
    if length >= T:
        return rows.select("slice", "arc", "u", "v", "tf", "wf")

    def meets(lo: Column, hi: Column) -> Column:
        """Whether [lo, hi) of the period overlaps the window, which may wrap."""
        end = F.col("start") + length
        return (hi > F.col("start")) & (lo < end) | (hi + T > F.col("start")) & (lo + T < end)

    at = lambda a, i: F.get(a, i)["t"]
    tf = F.filter("tf", lambda p, i: F.coalesce(meets(p["t"], at(F.col("tf"), i + 1)), F.lit(False)) | F.coalesce(meets(at(F.col("tf"), i - 1), p["t"]), F.lit(False)))
    wf = F.filter("wf", lambda p, i: meets(p["t"], F.coalesce(at(F.col("wf"), i + 1), F.lit(T))))
    return rows.select("slice", "arc", "u", "v", tf.alias("tf"), wf.alias("wf"))


def bounded_breakpoints(graph: TDGraph, queries: DataFrame, kind: str = "time", corridor: bool = True) -> DataFrame:
    """(query, arc, u, v, seq, t): breakpoints that the arcs' static bounds leave possible for a departure in the interval.

    No time-dependent search is made but one point query for the corridor: what
    starts too late to be at d when the last departure is, by least times, goes.
    """
    from_s = queries.select(F.col("query").alias("task"), F.col("s").alias("node"))
    dist = lambda g, tasks, cost: static_shortest(g, tasks, cost).select(F.col("task").alias("query"), "node", F.col("cost").alias(cost))
    near = dist(graph, from_s, "lo_time").join(dist(graph, from_s, "hi_time"), ["query", "node"]).join(queries.select("query", "t1", "t2"), "query")
    near = near.select("query", "node", (F.col("t1") + F.col("lo_time")).alias("first"), (F.col("t2") + F.col("hi_time")).alias("last"))
    if corridor:
        td = point_csp(graph, queries.select("query", "s", "d", F.col("t2").alias("t1"), "delta")).filter("arr IS NOT NULL").select("query", F.col("arr").alias("td"))
        back = TDGraph(graph.arcs.select("arc", F.col("v").alias("u"), F.col("u").alias("v"), "tf", "wf"), graph.period)
        left = dist(back, queries.select(F.col("query").alias("task"), F.col("d").alias("node")), "lo_time").join(td, "query").select("query", "node", (F.col("td") - F.col("lo_time")).alias("until"))
        known = td.select("query", F.lit(True).alias("has"))
        near = near.join(known, "query", "left").join(left, ["query", "node"], "left").filter("has IS NULL OR until >= first")
        near = near.withColumn("last", F.least("last", F.coalesce("until", "last"))).drop("has", "until")
    flat = (time_pieces(graph.arcs) if kind == "time" else toll_pieces(graph.arcs, graph.period)).select("arc", "seq", F.col("lo").alias("t0"))
    at = near.join(graph.arcs.select("arc", "u", "v"), near["node"] == F.col("u")).join(flat, "arc")
    k0, k1 = F.ceil((F.col("first") - F.col("t0")) / graph.period), F.floor((F.col("last") - F.col("t0")) / graph.period)
    at = at.filter(k0 <= k1).withColumn("k", F.explode(F.sequence(k0, k1)))
    return at.select("query", "arc", "u", "v", "seq", (F.col("t0") + F.col("k") * graph.period).alias("t"))


def sliced_breakpoints(graph: TDGraph, queries: DataFrame, n: int, kind: str = "time", corridor: bool = True) -> DataFrame:
    """Possible breakpoints with the slice of the period that they lie in."""
    if corridor:
        graph = for_intervals(graph, queries)
    return bounded_breakpoints(graph, queries, kind, corridor).withColumn("slice", F.floor(F.pmod("t", F.lit(graph.period)) / (graph.period / n)).cast("int"))


def time_candidates(graph: TDGraph, queries: DataFrame, n: int = 12, kind: str = "time", halo: str | int = 1, plan: IntervalPlan = IntervalPlan()) -> DataFrame:
    """Candidates of all slices with their slice: one task per slice, given that slice's functions and its breakpoints.

    A breakpoint whose route leaves what its worker knows yields no candidate.
    """
    if plan.corridor:
        graph = for_intervals(graph, queries)
    if graph.arcs.count() > LOCAL_ARCS:
        raise ValueError("a slice holds every arc once; graphs of more arcs take the fragment form or the sequential one on frames")
    T = graph.period
    start, length = _window(n, T, halo)
    points = sliced_breakpoints(graph, queries, n, kind, plan.corridor).join(queries.select("query", "s", "d", "t1", "t2"), "query")
    points = settle(points.withColumn("start", F.pmod(start, F.lit(T))), "slices")
    lists = [F.col("tf.t").alias("ts"), F.col("tf.f").alias("fs"), F.col("wf.t").alias("wt"), F.col("wf.w").alias("ww")]
    functions = sliced_functions(graph, n, halo).join(points.select("slice").distinct(), "slice", "left_semi").select("slice", "arc", "u", "v", *lists)

    def run(tasks: pd.DataFrame, arcs: pd.DataFrame) -> pd.DataFrame:
        rows = []
        if len(tasks):
            made = ((a, u, v, list(zip(ts.tolist(), fs.tolist())), list(zip(wt.tolist(), ww.tolist()))) for a, u, v, ts, fs, wt, ww in zip(arcs["arc"], arcs["u"], arcs["v"], arcs["ts"], arcs["fs"], arcs["wt"], arcs["ww"]))
            g = SliceGraph(made, T, tasks["start"].iloc[0], length)
            for r in tasks.itertuples(index=False):
                back = g.latest(r.u, r.t, {r.s}, r.t1, g.bounds(r.s, False)).get(r.s)
                if back is None or not r.t1 <= back[0] <= r.t2:
                    continue
                on = g.earliest(r.v, g.arrive(r.arc, r.t), {r.d}, near=g.bounds(r.d, True)).get(r.d)
                if on is not None:
                    path = (*back[1], r.arc, *on[2])
                    rows.append((r.query, kind, r.arc, r.seq, r.t, back[0], on[0], g.traverse(path, back[0])[1], list(path), r.slice))
        return pd.DataFrame(rows, columns=[*(c.split()[0] for c in CANDIDATES.split(", ")), "slice"])

    return group_by_path(points.groupBy("slice").cogroup(functions.groupBy("slice")).applyInPandas(run, f"{CANDIDATES}, slice int"))


def sliced_validation(graph: TDGraph, cands: DataFrame, dominance: str) -> DataFrame:
    """Each slice validates against its own candidates only, as separate machines would."""
    keys = settle(cands.select("query", "slice").distinct().withColumn("key", F.xxhash64("query", "slice")), "keys")
    flat = cands.join(keys, ["query", "slice"]).withColumn("query", F.col("key")).drop("key", "slice")
    return validate_points(graph, flat, dominance).withColumnRenamed("query", "key").join(keys, "key").select(*cands.columns)


def interval_time(graph: TDGraph, queries: DataFrame, n: int = 12, halo: str | int = 1, revalidate: bool = True, plan: IntervalPlan = IntervalPlan()) -> IntervalResult:
    """All stages; revalidate=False is the plain union of what the slices keep."""
    queries = queries.filter("t1 <= t2")
    wide = queries.filter("s <> d AND t1 < t2")
    near = for_intervals(graph, wide) if plan.corridor else graph
    ct, cw = (settle(time_candidates(near, wide, n, k, halo, plan), "sliced") for k in ("time", "toll"))
    if revalidate:
        return interval_query(graph, queries, plan, (ct.drop("slice"), cw.drop("slice")), near)
    pt, pw = settle(sliced_validation(near, ct, plan.dominance), "kept"), settle(sliced_validation(near, cw, plan.toll_dominance), "kept")
    extra = settle(instant_groups(graph, queries, plan.engine), "extra")
    found = settle(groups_of(pt).union(groups_of(pw)).dropDuplicates(["query", "grp"]), "groups")
    pairs = path_functions(near, queries, found.join(extra, ["query", "grp"], "left_anti"), plan.engine)
    if not extra.isEmpty():
        pairs = pairs.union(path_functions(graph, queries, extra, plan.engine))
    pairs, groups = settle(within_budget(pairs, queries, plan.strict_budget), "pairs"), found.union(extra).dropDuplicates(["query", "grp"])
    return IntervalResult(ct, cw, pt, pw, pairs, settle(lower_envelope(pairs), "function"), groups)


def arrival_function_time(graph: TDGraph, queries: DataFrame, n: int = 12, halo: str | int = 1, revalidate: bool = True, plan: IntervalPlan = IntervalPlan()) -> DataFrame:
    return interval_time(graph, queries, n, halo, revalidate, plan).function
