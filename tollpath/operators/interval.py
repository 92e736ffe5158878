"""The interval heuristic: one candidate per breakpoint, validated against other paths, joined to functions per path."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.util import inheritable_thread_target

from ..functions.frames import compose, first_hop, lower_envelope, time_pieces, toll_pieces
from ..functions.pwl import arrival, hi_time
from ..model import TDGraph, settle
from .corridor import for_intervals
from .point import point_csp
from .search import earliest_arrival, fits_worker, latest_start, shipped, spread, static_shortest, traverse

CANDIDATES = "query bigint, kind string, arc bigint, seq int, t double, lst double, eat double, wgh bigint, path array<bigint>"


@dataclass(frozen=True)
class IntervalPlan:
    """Options only, no data.

    dominance: "strict" (worse in both) or "skyline"; the toll side always uses
    strict unless toll_dominance says otherwise.  endpoints adds each path at
    both ends of the interval; without it a path with one point yields nothing.
    pieces: "polyline" joins a path's points (may run below the truth);
    "traverse" evaluates the path exactly.  joins: "next" runs a toll step to the
    path's next point, "equal" only between points of equal toll.  cheapest adds
    the least-toll path as one more candidate path.  corridor skips breakpoints
    of nodes from which the destination is out of reach by the time bound.
    """

    dominance: str = "strict"
    toll_dominance: str = "strict"
    endpoints: bool = True
    pieces: str = "traverse"
    joins: str = "next"
    cheapest: bool = False
    corridor: bool = True
    strict_budget: bool = False
    engine: str = "auto"


def reach(graph: TDGraph, queries: DataFrame, engine: str = "auto") -> DataFrame:
    """(query, node, ea1, ea2): earliest arrivals when leaving at either end of the interval."""
    tasks = queries.select(F.explode(F.array(F.struct((F.col("query") * 2).alias("task"), F.col("s").alias("node"), F.col("t1").cast("double").alias("t")), F.struct((F.col("query") * 2 + 1).alias("task"), F.col("s").alias("node"), F.col("t2").cast("double").alias("t")))).alias("x")).select("x.*")
    got = earliest_arrival(graph, tasks, engine=engine, paths=False)
    return got.groupBy(F.floor(F.col("task") / 2).cast("bigint").alias("query"), "node").agg(F.min(F.when(F.col("task") % 2 == 0, F.col("arr"))).alias("ea1"), F.min(F.when(F.col("task") % 2 == 1, F.col("arr"))).alias("ea2"))


def windows(graph: TDGraph, queries: DataFrame, corridor: bool = True, engine: str = "auto") -> DataFrame:
    """(query, node, ea1, ea2): when departures of the interval can be at a node, as far as breakpoints there matter; the same for both kinds."""
    near = reach(graph, queries, engine)
    if corridor:
        last = point_csp(graph, queries.select("query", "s", "d", F.col("t2").alias("t1"), "delta"), engine=engine).filter("arr IS NOT NULL").select("query", F.col("arr").alias("td"))
        tasks = queries.join(last, "query").select(F.col("query").alias("task"), F.col("d").alias("node"), F.col("td").alias("t"))
        bound = latest_start(graph, tasks, engine=engine, paths=False).select(F.col("task").alias("query"), "node", F.col("dep").alias("ls"))
        known = bound.select("query").distinct().withColumn("has", F.lit(True))
        near = near.join(known, "query", "left").join(bound, ["query", "node"], "left").filter("has IS NULL OR ls >= ea1")
        near = near.withColumn("ea2", F.when(F.col("ls") < F.col("ea2"), F.col("ls")).otherwise(F.col("ea2"))).drop("has", "ls")
    return near


def relevant_breakpoints(graph: TDGraph, queries: DataFrame, kind: str = "time", corridor: bool = True, engine: str = "auto", near: DataFrame | None = None) -> DataFrame:
    """(query, arc, u, v, seq, t): breakpoints, shifted by whole periods, that some departure of the interval can meet.

    By FIFO these are exactly the ones between the earliest arrivals of both
    interval ends at the arc's tail.  `corridor` drops tails from which d cannot
    be reached by the constrained arrival of the last departure.
    """
    near = near if near is not None else windows(graph, queries, corridor, engine)
    flat = (time_pieces(graph.arcs) if kind == "time" else toll_pieces(graph.arcs, graph.period)).select("arc", "seq", F.col("lo").alias("t0"))
    arcs = graph.arcs.select("arc", "u", "v")
    T = graph.period
    at = near.join(arcs, near["node"] == arcs["u"]).join(flat, "arc")
    k0, k1 = F.ceil((F.col("ea1") - F.col("t0")) / T), F.floor((F.col("ea2") - F.col("t0")) / T)
    at = at.filter(k0 <= k1).withColumn("k", F.explode(F.sequence(k0, k1)))
    return at.select("query", "arc", "u", "v", "seq", (F.col("t0") + F.col("k") * T).alias("t"))


def candidates(graph: TDGraph, queries: DataFrame, kind: str = "time", plan: IntervalPlan = IntervalPlan(), breakpoints: DataFrame | None = None) -> DataFrame:
    """Per relevant breakpoint: latest start at s that meets it, earliest arrival at d after it, the path and its toll."""
    if breakpoints is None and plan.corridor and plan.engine == "auto":
        graph = for_intervals(graph, queries)
    points = breakpoints if breakpoints is not None else relevant_breakpoints(graph, queries, kind, plan.corridor, plan.engine)
    ends = queries.select("query", "s", "d", "t1", "t2")
    if plan.engine == "local" or (plan.engine == "auto" and fits_worker(graph)):
        get = shipped(graph)

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            g = get()
            for f in frames:
                rows = []
                for r in f.itertuples(index=False):
                    back = g.latest(r.u, r.t, {r.s}, r.t1, g.bounds(r.s, False)).get(r.s)
                    if back is None or not r.t1 <= back[0] <= r.t2:
                        continue
                    on = g.earliest(r.v, g.arrive(r.arc, r.t), {r.d}, near=g.bounds(r.d, True)).get(r.d)
                    if on is None:
                        continue
                    path = (*back[1], r.arc, *on[2])
                    rows.append((r.query, kind, r.arc, r.seq, r.t, back[0], on[0], g.traverse(path, back[0])[1], list(path)))
                yield pd.DataFrame(rows, columns=[c.split()[0] for c in CANDIDATES.split(", ")])

        got = spread(points.join(ends, "query"), "t").mapInPandas(run, CANDIDATES)
    else:
        tasks = settle(points.join(ends, "query").withColumn("task", F.xxhash64("query", "arc", "seq", "t")), "tasks")
        back = latest_start(graph, tasks.select("task", F.col("u").alias("node"), "t", F.col("s").alias("goal")), goals=True, engine="frames").select("task", F.col("dep").alias("lst"), F.col("path").alias("head"))
        arcs = graph.arcs.select("arc", "tf")
        ahead = tasks.join(arcs, "arc").select("task", F.col("v").alias("node"), arrival(F.col("tf"), F.col("t"), graph.period).alias("t"), F.col("d").alias("goal"))
        on = earliest_arrival(graph, ahead, goals=True, engine="frames").select("task", F.col("arr").alias("eat"), F.col("path").alias("tail"))
        j = tasks.join(back, "task").filter("lst BETWEEN t1 AND t2").join(on, "task")
        j = j.select("query", F.lit(kind).alias("kind"), "arc", "seq", F.col("t").alias("t_"), F.col("lst").alias("t"), "eat", F.concat("head", F.array("arc"), "tail").alias("path"))
        got = traverse(graph, j, "frames").select("query", "kind", "arc", "seq", F.col("t_").alias("t"), F.col("t").alias("lst"), "eat", "wgh", "path")
    return group_by_path(got)


def group_by_path(cands: DataFrame) -> DataFrame:
    """A group is a path; its hash is the key, the path itself stays beside it."""
    return cands.withColumn("grp", F.xxhash64("path"))


def groups_of(cands: DataFrame) -> DataFrame:
    return cands.select("query", "grp", "path").dropDuplicates(["query", "grp"])


def validate_points(graph: TDGraph, cands: DataFrame, dominance: str = "strict", groups: DataFrame | None = None, engine: str = "auto") -> DataFrame:
    """Candidates that no other path of the query dominates at the same departure.

    All points of a group share its path, so each departure meets each distinct
    group once; the order of comparisons and early breaks do not matter.
    """
    groups = groups if groups is not None else groups_of(cands)
    c = cands.select("query", "grp", "lst", "eat", "wgh").distinct()
    if engine == "local" or (engine == "auto" and fits_worker(graph)):
        get = shipped(graph)
        beats = (lambda a, w, r: a < r.eat and w < r.wgh) if dominance == "strict" else (lambda a, w, r: a <= r.eat and w <= r.wgh and (a < r.eat or w < r.wgh))

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            g = get()
            for f in frames:
                bad = []
                for r in f.itertuples(index=False):
                    hit = False
                    for x in r.others:
                        if x["grp"] != r.grp:
                            hit = beats(*g.traverse(x["path"], r.lst), r)
                            if hit:
                                break
                    bad.append(hit)
                yield f.loc[bad, ["query", "grp", "lst"]]

        # Most points fall to a few good paths, so those come first; the survivors then meet all others, in blocks of
        # bounded size, so a query with many paths has many rows, not a long one.  The result is the same set.
        per = Window.partitionBy("query")
        merit = c.groupBy("query", "grp").agg(F.min(F.col("eat") - F.col("lst")).alias("time"), F.min("wgh").alias("least"))
        rank = F.least(F.row_number().over(per.orderBy("time", "grp")), F.row_number().over(per.orderBy("least", "time", "grp")))
        best = merit.withColumn("rank", rank).filter(F.col("rank") <= 16).join(groups, ["query", "grp"]).withColumn("b", F.lit(0).cast("bigint"))
        block = groups.withColumn("b", F.pmod("grp", F.greatest(F.lit(1), F.floor(F.count("*").over(per) / 64).cast("bigint"))))
        schema = "query bigint, grp bigint, lst double"
        gather = lambda g: g.groupBy("query", "b").agg(F.collect_list(F.struct("grp", "path")).alias("others"))
        early = settle(spread(c.join(gather(best), "query"), "lst").mapInPandas(run, schema).distinct(), "early")
        left = settle(c.join(early, ["query", "grp", "lst"], "left_anti"), "left")
        lost = early.union(spread(left.join(gather(block), "query"), "lst").mapInPandas(run, schema)).distinct()
    else:
        pairs = c.join(groups.select("query", F.col("grp").alias("g2"), "path"), "query").filter("grp <> g2").select("query", "grp", "lst", "eat", F.col("wgh").alias("own"), "path", F.col("lst").alias("t"))
        t = traverse(graph, pairs, "frames")
        worse = (F.col("arr") < F.col("eat")) & (F.col("wgh") < F.col("own")) if dominance == "strict" else (F.col("arr") <= F.col("eat")) & (F.col("wgh") <= F.col("own")) & ((F.col("arr") < F.col("eat")) | (F.col("wgh") < F.col("own")))
        lost = t.filter(worse).select("query", "grp", "lst").distinct()
    return cands.join(lost, ["query", "grp", "lst"], "left_anti")


def with_endpoints(graph: TDGraph, queries: DataFrame, cands: DataFrame, groups: DataFrame | None = None, engine: str = "auto") -> DataFrame:
    """Add every group's path evaluated at both ends of the interval."""
    groups = groups if groups is not None else groups_of(cands)
    ends = groups.join(queries.select("query", "t1", "t2"), "query").select("query", "grp", "path", F.explode(F.array(F.col("t1").cast("double"), F.col("t2").cast("double"))).alias("t"))
    t = traverse(graph, ends, engine)
    return cands.select("query", "grp", "path", "lst", "eat", "wgh").union(t.select("query", "grp", "path", F.col("t").alias("lst"), F.col("arr").alias("eat"), "wgh")).dropDuplicates(["query", "grp", "lst"])


def build_pieces(points: DataFrame) -> DataFrame:
    """(query, grp, lo, hi, arr_lo, arr_hi): neighbouring points of a path joined to a polyline."""
    w = Window.partitionBy("query", "grp").orderBy("lst")
    p = points.select("query", "grp", F.col("lst").alias("lo"), F.lead("lst").over(w).alias("hi"), F.col("eat").alias("arr_lo"), F.lead("eat").over(w).alias("arr_hi"))
    return p.filter("hi IS NOT NULL AND hi > lo")


def build_steps(points: DataFrame, queries: DataFrame, joins: str = "next") -> DataFrame:
    """(query, grp, lo, hi, wgh): tolls of a path between its points."""
    w = Window.partitionBy("query", "grp").orderBy("lst")
    p = points.select("query", "grp", F.col("lst").alias("lo"), F.lead("lst").over(w).alias("hi"), "wgh", F.lead("wgh").over(w).alias("next"))
    if joins == "equal":
        return p.filter("hi IS NOT NULL AND next = wgh").drop("next")
    ends = queries.select("query", F.col("t2").cast("double").alias("t2"))
    return p.join(ends, "query").select("query", "grp", "lo", F.coalesce("hi", "t2").alias("hi"), "wgh").filter("hi > lo")


def pair_functions(pieces: DataFrame, steps: DataFrame) -> DataFrame:
    """Linear pieces cut by toll steps of the same path: the (arrival, toll) function pairs at d."""
    s = steps.select("query", "grp", F.col("lo").alias("s0"), F.col("hi").alias("s1"), "wgh")
    j = pieces.join(s, ["query", "grp"]).filter("s0 < hi AND s1 > lo")
    lo, hi = F.greatest("lo", "s0"), F.least("hi", "s1")
    at = lambda x: F.col("arr_lo") + F.try_divide((F.col("arr_hi") - F.col("arr_lo")) * (x - F.col("lo")), F.col("hi") - F.col("lo"))
    return j.select("query", "grp", lo.alias("l"), hi.alias("h"), at(lo).alias("a0"), at(hi).alias("a1"), "wgh").select("query", "grp", F.col("l").alias("lo"), F.col("h").alias("hi"), F.col("a0").alias("arr_lo"), F.col("a1").alias("arr_hi"), "wgh")


def within_budget(pairs: DataFrame, queries: DataFrame, strict: bool = False) -> DataFrame:
    j = pairs.join(queries.select("query", "delta"), "query")
    return j.filter("delta IS NULL OR wgh < delta" if strict else "delta IS NULL OR wgh <= delta").drop("delta")


def path_functions(graph: TDGraph, queries: DataFrame, groups: DataFrame, engine: str = "auto") -> DataFrame:
    """Exact (arrival, toll) pieces of every group's path over the query's interval."""
    j = groups.join(queries.select("query", F.col("t1").cast("double").alias("t1"), F.col("t2").cast("double").alias("t2")), "query")
    if engine == "frames" or (engine == "auto" and not fits_worker(graph)):
        return _composed(graph, j)
    get = shipped(graph)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = get()
        for f in frames:
            rows = [(r.query, r.grp, *p) for r in f.itertuples(index=False) for p in g.path_function(r.path, r.t1, r.t2)]
            yield pd.DataFrame(rows, columns=["query", "grp", "lo", "hi", "arr_lo", "arr_hi", "wgh"])

    return spread(j, "grp").mapInPandas(run, PAIRS)


PAIRS = "query bigint, grp bigint, lo double, hi double, arr_lo double, arr_hi double, wgh bigint"


def _composed(graph: TDGraph, paths: DataFrame) -> DataFrame:
    """The same pieces by one join per hop; only arcs that a path uses are unrolled, over the periods it can meet."""
    paths = settle(paths, "paths")
    used = paths.select(F.explode("path").alias("arc")).distinct()
    arcs = graph.arcs.join(used, "arc", "left_semi")
    most = arcs.agg(F.coalesce(F.max(hi_time(F.col("tf"))), F.lit(0.0))).first()[0]
    longest, last = paths.agg(F.coalesce(F.max(F.size("path")), F.lit(0)), F.coalesce(F.max("t2"), F.lit(0.0))).first()
    hop = settle(first_hop(arcs, graph.period, int((last + longest * most) // graph.period) + 1), "hops")
    at = F.col("t1"), F.col("t2")
    state = paths.select(F.struct("query", "grp", F.col("path").alias("arcs")).alias("path"), at[0].alias("lo"), at[1].alias("hi"), at[0].alias("arr_lo"), at[1].alias("arr_hi"), F.lit(0).cast("bigint").alias("wgh"))
    for h in range(longest):
        going = state.filter(F.size("path.arcs") > h).withColumn("next_arc", F.get("path.arcs", F.lit(h)))
        state = settle(state.filter(F.size("path.arcs") <= h).unionByName(compose(going, hop).drop("next_arc")), "composed")
    return state.select("path.query", "path.grp", "lo", "hi", "arr_lo", "arr_hi", "wgh")


def cheapest_groups(graph: TDGraph, queries: DataFrame, engine: str = "auto") -> DataFrame:
    """The path of least static toll of each query, as one more group."""
    tasks = queries.select(F.col("query").alias("task"), F.col("s").alias("node"))
    got = static_shortest(graph, tasks, "min_toll", engine=engine).select(F.col("task").alias("query"), F.col("node").alias("d"), "path")
    return got.join(queries.select("query", "d"), ["query", "d"]).select("query", F.xxhash64("path").alias("grp"), "path")


def instant_groups(graph: TDGraph, queries: DataFrame, engine: str = "auto") -> DataFrame:
    """The paths of queries that no breakpoint stands for: an interval of one instant is a point query, s = d the empty path."""
    own = queries.filter("s = d").select("query", F.expr("CAST(array() AS array<bigint>)").alias("path"))
    point = queries.filter("s <> d AND t1 = t2")
    got = point_csp(graph, point.select("query", "s", "d", "t1", "delta"), "same_arrival", engine=engine).filter("path IS NOT NULL").select("query", "path")
    return own.union(got).select("query", F.xxhash64("path").alias("grp"), "path")


def at_once(spark: SparkSession, *steps: Callable[[], DataFrame]) -> list[DataFrame]:
    """What steps that need nothing of each other make; their jobs share the cores."""
    with ThreadPoolExecutor(len(steps)) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(spark)(step)) for step in steps]]


@dataclass
class IntervalResult:
    """Frames of the stages, for inspection: candidates, validated points, pieces within budget, the final function."""

    time_candidates: DataFrame
    toll_candidates: DataFrame
    points: DataFrame
    wpoints: DataFrame
    pairs: DataFrame
    function: DataFrame
    groups: DataFrame


def interval_query(graph: TDGraph, queries: DataFrame, plan: IntervalPlan = IntervalPlan(), found: tuple[DataFrame, DataFrame] | None = None, near: TDGraph | None = None) -> IntervalResult:
    """All stages; `found` hands over candidates of both kinds that another form has made, `near` the part of the graph that holds their paths."""
    queries = queries.filter("t1 <= t2")
    wide = queries.filter("s <> d AND t1 < t2")
    near = near or (for_intervals(graph, wide) if plan.corridor and plan.engine == "auto" and not found else graph)
    near_at = None if found else settle(windows(near, wide, plan.corridor, plan.engine), "windows")

    def found_of(k: int, kind: str) -> DataFrame:
        return settle(found[k] if found else candidates(near, wide, kind, plan, relevant_breakpoints(near, wide, kind, plan.corridor, plan.engine, near_at)), kind)

    def more() -> DataFrame:
        extra = instant_groups(graph, queries, plan.engine)
        return settle(extra.union(cheapest_groups(graph, wide, plan.engine)) if plan.cheapest else extra, "extra")

    ct, cw, extra = at_once(graph.spark, lambda: found_of(0, "time"), lambda: found_of(1, "toll"), more)
    groups, points, wpoints = at_once(
        graph.spark,
        lambda: settle(groups_of(ct).union(groups_of(cw)).union(extra).dropDuplicates(["query", "grp"]), "groups"),
        lambda: settle(validate_points(near, ct, plan.dominance, groups_of(ct), plan.engine), "points"),
        lambda: settle(validate_points(near, cw, plan.toll_dominance, groups_of(cw), plan.engine), "wpoints"),
    )
    if plan.pieces == "traverse":
        live = points.select("query", "grp").union(wpoints.select("query", "grp")).join(extra, ["query", "grp"], "left_anti").distinct()
        pairs = path_functions(near, queries, groups.join(live, ["query", "grp"], "left_semi"), plan.engine)
        if not extra.isEmpty():
            pairs = pairs.union(path_functions(graph, queries, extra.select("query", "grp", "path"), plan.engine))
    else:
        p = with_endpoints(near, queries, points, groups_of(points), plan.engine) if plan.endpoints else points.select("query", "grp", "path", "lst", "eat", "wgh")
        tolls = wpoints.select("query", "grp", "path", "lst", "eat", "wgh").union(p).dropDuplicates(["query", "grp", "lst"]) if plan.endpoints else wpoints.select("query", "grp", "path", "lst", "eat", "wgh")
        pairs = pair_functions(build_pieces(p), build_steps(tolls, queries, plan.joins)).union(path_functions(graph, queries, extra, plan.engine))
    pairs = settle(within_budget(pairs, queries, plan.strict_budget), "pairs")
    function = settle(lower_envelope(pairs), "function")
    return IntervalResult(ct, cw, points, wpoints, pairs, function, groups)


def arrival_function(graph: TDGraph, queries: DataFrame, plan: IntervalPlan = IntervalPlan(), **changes) -> DataFrame:
    """(query, lo, hi, arr_lo, arr_hi, wgh, grp, cross): earliest arrivals over the interval within the budget."""
    return interval_query(graph, queries, replace(plan, **changes)).function


def opoint_region(graph: TDGraph, queries: DataFrame, plan: IntervalPlan = IntervalPlan()) -> DataFrame:
    """(query, arc, seq, t, lst, eat, td): the rectangle that holds all own breakpoints of t, td being the last departure's arrival."""
    c = candidates(graph, queries, "time", plan)
    last = point_csp(graph, queries.select("query", "s", "d", F.col("t2").alias("t1"), "delta")).select("query", F.col("arr").alias("td"))
    return c.join(last, "query").select("query", "arc", "seq", "t", "lst", "eat", "td")


def points_exact(graph: TDGraph, queries: DataFrame, kind: str = "time", max_hops: int = 6) -> DataFrame:
    """(query, arc, seq, t, dep, arr, wgh, path): exact O-points (or W-points) by path enumeration, the skyline per departure."""
    get = shipped(graph)
    points = relevant_breakpoints(graph, queries, kind, corridor=False)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = get()

        def walks(x, goal, t, back, used=()):
            if x == goal:
                yield t, used
            if len(used) < max_hops:
                for arc in (g.into if back else g.out).get(x, ()):
                    y = g.arcs[arc][0 if back else 1]
                    if all(y not in g.arcs[a][:2] for a in used):
                        yield from walks(y, goal, g.depart(arc, t) if back else g.arrive(arc, t), back, (arc, *used) if back else (*used, arc))

        for f in frames:
            rows = []
            for r in f.itertuples(index=False):
                tails = list(walks(r.v, r.d, g.arrive(r.arc, r.t), False))
                for dep, head in walks(r.u, r.s, r.t, True):
                    if r.t1 <= dep <= r.t2:
                        for arr, tail in tails:
                            p = (*head, r.arc, *tail)
                            if len(p) <= max_hops:
                                rows.append((r.query, r.arc, r.seq, r.t, dep, arr, g.traverse(p, dep)[1], list(p)))
            yield pd.DataFrame(rows, columns=["query", "arc", "seq", "t", "dep", "arr", "wgh", "path"])

    from ..functions.frames import skyline

    got = spread(points.join(queries.select("query", "s", "d", "t1", "t2"), "query"), "t").mapInPandas(run, "query bigint, arc bigint, seq int, t double, dep double, arr double, wgh bigint, path array<bigint>")
    return skyline(settle(got, "points"), ["query", "dep"])
