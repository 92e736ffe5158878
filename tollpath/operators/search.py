"""Batched searches: every task is a row.

Two engines with equal results.  "frames": rounds of frontier ⋈ arcs, each new
label set written to the shared folder; works for graphs of any size.
"local": the graph, checked against a size limit, goes to the workers and each
task runs there with a priority queue.  "auto" picks by size.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import reduce
from itertools import count
from threading import RLock

import numpy as np
import pandas as pd
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.pwl import arrival, hi_time, latest_departure, lo_time, step_eval
from ..model import LOCAL_ARCS, LOCAL_POINTS, LOCAL_PRICES, TDGraph, settle
from .kernel import LABELS_AT_ONCE, LEAST_PRICE, LocalGraph, PriceNet

LABELS = "task bigint, node bigint, arr double, wgh bigint, path array<bigint>"


@dataclass
class SearchStats:
    """Work done: rounds, labels kept per round, whether a cap cut the search."""

    rounds: int = 0
    labels: list[int] = field(default_factory=list)
    status: str = "ok"
    seconds: float = 0.0


def fits_worker(graph: TDGraph) -> bool:
    m, k = _remembered(graph, "size", graph.size)
    return m <= LOCAL_ARCS and k <= LOCAL_POINTS


#: What is known of the graphs searched last: their sizes and, if small enough, their copies on the workers.
_known: dict[int, dict] = {}
KNOWN = 6
_knowing = RLock()


def _remembered(graph: TDGraph, what: str, make: Callable):
    """Made once per graph, which is taken to stay as it was read; the frame is held, so that its identity stays its own."""
    with _knowing:
        mine = _known.setdefault(id(graph.arcs), {"frame": graph.arcs})
        if what not in mine:
            while len(_known) > KNOWN:
                old = _known.pop(next(k for k in _known if k != id(graph.arcs)))
                if "copy" in old:
                    old["copy"][1].unpersist()
            mine[what] = make()
        return mine[what]


def _flat(graph: TDGraph) -> dict[str, np.ndarray]:
    """A graph as a few arrays: arcs in order, their points one after another, and where each arc's points end."""
    lists = [F.col(f"{f}.{x}").alias(f + x) for f, x in (("tf", "t"), ("tf", "f"), ("wf", "t"), ("wf", "w"))]
    table = graph.arcs.select("arc", "u", "v", *lists).orderBy("arc").toArrow()
    out = {c: table[c].to_numpy() for c in ("arc", "u", "v")}
    for c in ("tft", "tff", "wft", "wfw"):
        column = table[c].combine_chunks()
        out[c] = column.flatten().to_numpy()
        out[f"{c[:2]}_ends"] = np.cumsum(pc.list_value_length(column).to_numpy())
    return out


def shipped(graph: TDGraph) -> Callable[[], LocalGraph]:
    """A graph of checked size on the workers: sent once, built once per Python process."""
    if not fits_worker(graph):
        raise ValueError("the graph is too large for the workers; use the frames engine")
    token, shared = _remembered(graph, "copy", lambda: (time.time_ns(), graph.spark.sparkContext.broadcast(_flat(graph))))
    period = graph.period

    def get() -> LocalGraph:
        if token not in _built:
            if len(_built) > 1:
                _built.clear()
            _built[token] = LocalGraph.of_arrays(shared.value, period)
        return _built[token]

    return get


_built: dict[int, LocalGraph] = {}


def spread(tasks: DataFrame, key: str = "task") -> DataFrame:
    """Tasks over all cores, whatever file they came from."""
    return tasks.repartition(max(8, tasks.sparkSession.sparkContext.defaultParallelism * 2), key)


def _pick(graph: TDGraph, engine: str) -> str:
    return engine if engine != "auto" else ("local" if fits_worker(graph) else "frames")


#: Rounds after which the generations of labels are merged into one table.
GENERATIONS = 8


def relax(graph: TDGraph, tasks: DataFrame, start: str, end: str, step: Callable[[DataFrame], DataFrame], order: Callable[[str], Column], max_rounds: int | None = None, stats: SearchStats | None = None, within: DataFrame | None = None) -> DataFrame:
    """Label-correcting rounds over frames: frontier ⋈ arcs, best label per (task, node), only changed labels go on.

    Runs until no label changes; `max_rounds` asks for the best labels of so many
    arcs instead, and `stats` then tells whether that cut the search.  A round
    writes its changed labels alone; older ones stay where they are.
    """
    stats = stats if stats is not None else SearchStats()
    began = time.time()
    frontier = settle(tasks, "labels")
    kept, arcs = [frontier], graph.arcs
    cols = [c for c in frontier.columns if c not in ("task", "node")]
    pack = F.struct(*[F.col(c) for c in cols])
    best = lambda rows: rows.groupBy("task", "node").agg(F.min_by(pack, order("")).alias("l"))
    while max_rounds is None or stats.rounds < max_rounds:
        made = step(frontier.join(arcs, frontier["node"] == arcs[start]).drop("node").withColumnRenamed(end, "node"))
        if within is not None:
            made = made.join(within, ["task", "node"], "left_semi")
        new, old = best(made), best(reduce(DataFrame.union, kept))
        both = new.join(old.withColumnRenamed("l", "old"), ["task", "node"], "left")
        frontier = settle(both.filter(F.col("old").isNull() | (order("l.") < order("old."))).select("task", "node", "l.*"), "labels")
        n = frontier.count()
        stats.rounds += 1
        stats.labels.append(n)
        if not n:
            break
        kept.append(frontier.select(*kept[0].columns))
        if len(kept) > GENERATIONS:
            kept = [settle(best(reduce(DataFrame.union, kept)).select("task", "node", "l.*"), "labels")]
    else:
        stats.status = "round cap"
    stats.seconds += time.time() - began
    return best(reduce(DataFrame.union, kept)).select("task", "node", "l.*")


def earliest_arrival(graph: TDGraph, tasks: DataFrame, goals: bool = False, max_rounds: int | None = None, engine: str = "auto", stats: SearchStats | None = None, paths: bool = True) -> DataFrame:
    """(task, node, arr, wgh, path) of the earliest arrivals from tasks(task, node, t[, goal]).

    Order of labels: arrival, then toll, then path.  With `goals` only the row of
    each task's goal is returned.  Unreachable nodes have no row.  Without `paths`
    the path may be null.
    """
    T = graph.period
    if _pick(graph, engine) == "local":
        get = shipped(graph)

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            g = get()
            for f in frames:
                rows = []
                for r in f.itertuples(index=False):
                    got = g.earliest(r.node, r.t, {r.goal} if goals else None)
                    keep = [(r.goal, got[r.goal])] if goals and r.goal in got else ([] if goals else got.items())
                    rows += [(r.task, x, a, w, list(p) if paths else None) for x, (a, w, p) in keep]
                yield pd.DataFrame(rows, columns=["task", "node", "arr", "wgh", "path"])

        return spread(tasks).mapInPandas(run, LABELS)
    begin = tasks.select("task", "node", F.col("t").alias("arr"), F.lit(0).cast("bigint").alias("wgh"), F.expr("CAST(array() AS array<bigint>)").alias("path"))

    def step(j: DataFrame) -> DataFrame:
        # Renamed first: inside a lambda an alias of the same select would win over the column.
        j, at = j.withColumnRenamed("arr", "at_"), F.col("at_")
        return j.select("task", "node", arrival(F.col("tf"), at, T).alias("arr"), (F.col("wgh") + step_eval(F.col("wf"), at, T)).alias("wgh"), F.concat("path", F.array("arc")).alias("path"))

    order = lambda p: F.struct(F.col(f"{p}arr"), F.col(f"{p}wgh"), F.col(f"{p}path"))
    out = relax(graph, begin, "u", "v", step, order, max_rounds, stats)
    if goals:
        out = out.join(tasks.select("task", F.col("goal").alias("node")), ["task", "node"], "left_semi")
    return out


def latest_start(graph: TDGraph, tasks: DataFrame, goals: bool = False, max_rounds: int | None = None, engine: str = "auto", stats: SearchStats | None = None, paths: bool = True) -> DataFrame:
    """(task, node, dep, path) of the latest departures that reach tasks(task, node, t[, goal]) at t."""
    T = graph.period
    if _pick(graph, engine) == "local":
        get = shipped(graph)

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            g = get()
            for f in frames:
                rows = []
                for r in f.itertuples(index=False):
                    got = g.latest(r.node, r.t, {r.goal} if goals else None)
                    keep = [(r.goal, got[r.goal])] if goals and r.goal in got else ([] if goals else got.items())
                    rows += [(r.task, x, d, list(p) if paths else None) for x, (d, p) in keep]
                yield pd.DataFrame(rows, columns=["task", "node", "dep", "path"])

        return spread(tasks).mapInPandas(run, "task bigint, node bigint, dep double, path array<bigint>")
    begin = tasks.select("task", "node", F.col("t").alias("dep"), F.expr("CAST(array() AS array<bigint>)").alias("path"))

    def step(j: DataFrame) -> DataFrame:
        return j.select("task", "node", latest_departure(F.col("tf"), F.col("dep"), T).alias("dep"), F.concat(F.array("arc"), "path").alias("path")).filter("dep IS NOT NULL")

    order = lambda p: F.struct(-F.col(f"{p}dep"), F.col(f"{p}path"))
    out = relax(graph, begin, "v", "u", step, order, max_rounds, stats)
    if goals:
        out = out.join(tasks.select("task", F.col("goal").alias("node")), ["task", "node"], "left_semi")
    return out


def static_shortest(graph: TDGraph, tasks: DataFrame, cost: str = "hi_time", max_rounds: int | None = None, engine: str = "auto") -> DataFrame:
    """(task, node, cost, path) on one number per arc: hi_time, lo_time, hops or min_toll."""
    price = {"hi_time": hi_time(F.col("tf")), "lo_time": lo_time(F.col("tf")), "hops": F.lit(1.0), "min_toll": F.array_min(F.transform("wf", lambda p: p["w"])).cast("double")}[cost]
    if _pick(graph, engine) == "local":
        get = shipped(graph)
        field = {"hi_time": lambda a: a[5], "lo_time": lambda a: a[6], "hops": lambda a: 1.0, "min_toll": lambda a: float(min(a[8]))}[cost]

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            g = get()
            for f in frames:
                rows = [(r.task, x, c, list(p)) for r in f.itertuples(index=False) for x, (c, p) in g.static(r.node, lambda a: field(g.arcs[a])).items()]
                yield pd.DataFrame(rows, columns=["task", "node", "cost", "path"])

        return spread(tasks).mapInPandas(run, "task bigint, node bigint, cost double, path array<bigint>")
    begin = tasks.select("task", "node", F.lit(0.0).alias("cost"), F.expr("CAST(array() AS array<bigint>)").alias("path"))
    priced = TDGraph(graph.arcs.select("arc", "u", "v", price.alias("price")), graph.period)
    step = lambda j: j.select("task", "node", (F.col("cost") + F.col("price")).alias("cost"), F.concat("path", F.array("arc")).alias("path"))
    return relax(priced, begin, "u", "v", step, lambda p: F.struct(F.col(f"{p}cost"), F.col(f"{p}path")), max_rounds)


def nodes_at_hops(graph: TDGraph, tasks: DataFrame, max_hops: int | None = None) -> DataFrame:
    """(task, node, hops): fewest arcs from each task's node, up to max_hops if given; breadth-first over frames."""
    arcs = graph.arcs.select("u", "v").distinct()
    seen = frontier = settle(tasks.select("task", "node", F.lit(0).alias("hops")), "hops")
    for h in count(1):
        if max_hops is not None and h > max_hops:
            break
        near = frontier.join(arcs, frontier["node"] == arcs["u"]).select("task", F.col("v").alias("node")).distinct()
        frontier = settle(near.join(seen, ["task", "node"], "left_anti").withColumn("hops", F.lit(h)), "hops")
        if frontier.isEmpty():
            break
        seen = seen.union(frontier)
    return seen


def reachable(graph: TDGraph, queries: DataFrame, max_hops: int | None = None) -> DataFrame:
    """Queries whose destination can be reached at all."""
    far = nodes_at_hops(graph, queries.select(F.col("query").alias("task"), F.col("s").alias("node")), max_hops)
    return queries.join(far.select(F.col("task").alias("query"), F.col("node").alias("d")), ["query", "d"], "left_semi").select(*queries.columns)


def traverse(graph: TDGraph, paths: DataFrame, engine: str = "auto") -> DataFrame:
    """paths(id..., path, t) with arr and wgh at the path's end, by the true functions."""
    ddl = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in paths.schema.fields) + ", arr double, wgh bigint"
    if _pick(graph, engine) == "local":
        get = shipped(graph)

        def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            g = get()
            for f in frames:
                got = [g.traverse(p, t) for p, t in zip(f["path"], f["t"])]
                yield f.assign(arr=[a for a, _ in got], wgh=[w for _, w in got])

        return paths.mapInPandas(run, ddl)
    T, arcs = graph.period, graph.arcs.select(F.col("arc").alias("arc_"), "tf", "wf")
    state = settle(paths.withColumn("arr", F.col("t").cast("double")).withColumn("wgh", F.lit(0).cast("bigint")), "walk")
    longest = paths.agg(F.coalesce(F.max(F.size("path")), F.lit(0))).first()[0]
    for h in range(longest):  # one join per hop; paths that have ended pass by
        going = state.filter(F.size("path") > h)
        moved = going.join(arcs, F.get("path", F.lit(h)) == F.col("arc_")).withColumn("wgh", F.col("wgh") + step_eval(F.col("wf"), F.col("arr"), T)).withColumn("arr", arrival(F.col("tf"), F.col("arr"), T)).drop("arc_", "tf", "wf")
        state = settle(state.filter(F.size("path") <= h).unionByName(moved), "walk")
    return state


def latest_departure_path(graph: TDGraph, queries: DataFrame, by: str = "t2", engine: str = "auto") -> DataFrame:
    """(query, dep, path): leave s as late as possible and be at d at time `by`."""
    from .corridor import for_routes

    if engine == "auto":  # the best route takes no longer than a first one
        graph = for_routes(graph, queries)
    tasks = queries.select(F.col("query").alias("task"), F.col("d").alias("node"), F.col(by).alias("t"), F.col("s").alias("goal"))
    return latest_start(graph, tasks, goals=True, engine=engine).select(F.col("task").alias("query"), "dep", "path")


def shortest_duration(graph: TDGraph, queries: DataFrame) -> DataFrame:
    """(query, dep, duration): least travel time over a departure interval, tolls ignored.

    Travel time is piece-wise linear in the departure, so its minimum is at a
    breakpoint of the arrival function: the latest starts of relevant breakpoints
    and the interval's ends.
    """
    from .interval import candidates

    c = candidates(graph, queries, "time").select("query", F.col("lst").alias("t"), F.col("eat").alias("arr"))
    q = queries.select("query", "s", "d", F.explode(F.array("t1", "t2")).alias("t"))
    ends = q.select((F.row_number().over(Window.partitionBy("query").orderBy("t")) + F.col("query") * 4).cast("bigint").alias("task"), "query", F.col("s").alias("node"), F.col("d").alias("goal"), "t")
    got = earliest_arrival(graph, ends.select("task", "node", "goal", "t"), goals=True).join(ends.select("task", "query", "t"), "task").select("query", "t", "arr")
    return c.union(got).groupBy("query").agg(F.min_by(F.struct(F.col("t").alias("dep"), (F.col("arr") - F.col("t")).alias("duration")), F.struct(F.col("arr") - F.col("t"), "t")).alias("v")).select("query", "v.*")


def edge_betweenness(graph: TDGraph, sources: DataFrame, cost: str = "hops", digits: int = 6) -> DataFrame:
    """(arc, score): over all nodes that the sources(node) reach, the share of their shortest paths that use each arc.

    Distances first, then two passes over the arcs that lie on shortest paths, in
    order of distance: how many paths reach a node, and how much of the demand
    behind a node each of its arcs carries.  Costs that agree to `digits` decimal
    places are equal; arcs of no cost are not counted on.  Only prices are needed, no
    functions: a net of them that fits a worker is searched there, and a task adds
    up its sources' shares: no distance of a pair of nodes is kept beyond that.
    """
    from ..functions.pwl import hi_time, lo_time

    price = {"hi_time": hi_time(F.col("tf")), "lo_time": lo_time(F.col("tf")), "hops": F.lit(1.0), "min_toll": F.array_min(F.transform("wf", lambda p: p["w"])).cast("double")}[cost]
    if _remembered(graph, "size", graph.size)[0] <= LOCAL_PRICES:
        table = graph.arcs.select("arc", "u", "v", price.alias("price")).orderBy("arc").toArrow()
        names, *net = (table[c].to_numpy() for c in ("arc", "u", "v", "price"))
        del table
        if len(names) and net[2].min() >= max(LEAST_PRICE, 10_000 * 10.0**-digits):
            return _shares_of(graph.spark, sources, names, PriceNet(*net), digits)
    far = settle(static_shortest(graph, sources.select(F.col("node").alias("task"), "node"), cost).select("task", "node", F.round("cost", digits).alias("cost")), "distances")
    arcs = graph.arcs.select("arc", "u", "v", price.alias("price")).filter("price > 0")
    on = arcs.join(far.select("task", F.col("node").alias("u"), F.col("cost").alias("cu")), "u").join(far.select("task", F.col("node").alias("v"), F.col("cost").alias("cv")), ["task", "v"])
    on = on.filter(F.round(F.col("cu") + F.col("price"), digits) == F.col("cv")).select("task", "arc", "u", "v", "cu", "cv")

    def one(f: pd.DataFrame) -> pd.DataFrame:
        rows = f.sort_values(["cv", "arc"], kind="stable")
        ways, into = {int(f["task"].iloc[0]): 1.0}, {}
        for arc, u, v in zip(rows["arc"], rows["u"], rows["v"]):
            ways[v] = ways.get(v, 0.0) + ways[u]
            into.setdefault(v, []).append((arc, u))
        behind, out = dict.fromkeys(into, 1.0), []
        for v in reversed(list(into)):  # farthest first
            for arc, u in into[v]:
                part = behind[v] * ways[u] / ways[v]
                behind[u] = behind.get(u, 0.0) + part
                out.append((arc, part))
        return pd.DataFrame(out, columns=["arc", "score"])

    return on.groupBy("task").applyInPandas(one, "arc bigint, score double").groupBy("arc").agg(F.sum("score").alias("score"))


def _shares_of(spark: SparkSession, sources: DataFrame, names: np.ndarray, net: PriceNet, digits: int) -> DataFrame:
    shared = spark.sparkContext.broadcast((names, net))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names, g = shared.value
        score = np.zeros(len(names))
        step = max(1, LABELS_AT_ONCE // len(g.nodes))
        for f in frames:
            nodes = f["node"].to_numpy()
            for lo in range(0, len(nodes), step):
                g.shares(nodes[lo : lo + step], digits, score)
        used = np.flatnonzero(score)
        for lo in range(0, len(used), 100_000):
            part = used[lo : lo + 100_000]
            yield pd.DataFrame({"arc": names[part], "score": score[part]})

    # Dealt by a hash of its own: the exchange of a `distinct` before it, with as many partitions, would stand in for it and end as one task.
    dealt = spread(sources.select("node", F.xxhash64("node").alias("deal")), "deal")
    # A task has each arc once, so its rows are dealt out as they are: nothing could be summed up before that.
    return dealt.mapInPandas(run, "arc bigint, score double").repartition("arc").groupBy("arc").agg(F.sum("score").alias("score"))


def arrival_profile(graph: TDGraph, queries: DataFrame, max_hops: int = 12, engine: str = "auto") -> DataFrame:
    """(query, node, lo, hi, arr_lo, arr_hi): earliest arrival functions of all nodes, tolls ignored (function-valued search)."""
    from ..functions.frames import lower_envelope
    from .exact import exact_labels

    free = queries.select("query", "s", "d", "t1", "t2", F.lit(None).cast("bigint").alias("delta"))
    raw = exact_labels(graph, free, max_hops, "time_only", everywhere=True, whole=True, engine=engine).drop("status")
    keyed = raw.withColumn("key", F.concat_ws(":", "query", "node"))
    env = lower_envelope(keyed.select("key", "grp", "lo", "hi", "arr_lo", "arr_hi", "wgh"), "key")
    return env.select(F.split("key", ":")[0].cast("bigint").alias("query"), F.split("key", ":")[1].cast("bigint").alias("node"), "lo", "hi", "arr_lo", "arr_hi")
