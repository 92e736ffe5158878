"""The part of a large graph that given queries can touch.

A route from s to d within a bound visits only nodes whose least cost from s plus
least cost to d keeps to the bound.  Searches on that part give what they give on
the whole graph; which bound holds is computed, checked and raised until it does.
"""

from __future__ import annotations

import heapq
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.pwl import arrival, hi_time, lo_time
from ..model import TDGraph, few_rows, settle
from .search import _remembered, earliest_arrival, relax, static_shortest

#: Graphs of fewer arcs are taken whole.
NEAR_ARCS = 20_000
#: Up to so many arcs, and for so many queries at a time, the driver searches the arcs' bounds (six numbers each); above, frames do.
NET_ARCS, NET_QUERIES = 5_000_000, 200
PRICES = ("lo_time", "hi_time", "min_toll", "max_toll")


ROUTES = T.StructType([T.StructField("query", T.LongType()), T.StructField("time", T.DoubleType()), T.StructField("toll", T.DoubleType())])


def is_small(graph: TDGraph) -> bool:
    return _remembered(graph, "size", graph.size)[0] <= NEAR_ARCS


def skeleton(graph: TDGraph) -> DataFrame:
    """(arc, u, v, lo_time, hi_time, min_toll, max_toll): the bounds of every arc."""
    tolls = F.transform("wf", lambda p: p["w"])
    made = graph.arcs.select("arc", "u", "v", lo_time(F.col("tf")).alias("lo_time"), hi_time(F.col("tf")).alias("hi_time"), F.array_min(tolls).cast("double").alias("min_toll"), F.array_max(tolls).cast("double").alias("max_toll"))
    return _remembered(graph, "skeleton", lambda: settle(made, "skeleton"))


class _Net:
    """The skeleton as arrays, with the order of its arcs by either end."""

    def __init__(self, graph: TDGraph):
        table = skeleton(graph).select("u", "v", *PRICES).toArrow()
        self.ends = [table["u"].to_numpy(), table["v"].to_numpy()]
        self.price = {c: table[c].to_numpy() for c in PRICES}
        self.order = [np.argsort(x, kind="stable") for x in self.ends]
        self.sorted = [x[o] for x, o in zip(self.ends, self.order)]

    def at(self, node: int, side: int) -> np.ndarray:
        lo, hi = np.searchsorted(self.sorted[side], (node, node + 1))
        return self.order[side][lo:hi]

    def ball(self, node: int, span: float, price: str, back: int) -> dict[int, float]:
        """node -> least cost from (or to) a node, where it is within the span."""
        done, heap, cost, far = {}, [(0.0, node)], self.price[price], self.ends[1 - back]
        while heap:
            c, x = heapq.heappop(heap)
            if x not in done:
                done[x] = c
                for a in self.at(x, back):
                    y, e = int(far[a]), c + float(cost[a])
                    if e <= span and y not in done:
                        heapq.heappush(heap, (e, y))
        return done

    def first(self, s: int, d: int) -> tuple[float, float] | None:
        """(largest time, largest toll) of a route of the fewest arcs."""
        front, seen = {s: (0.0, 0.0)}, {s}
        time, toll = self.price["hi_time"], self.price["max_toll"]
        while front and d not in front:
            made: dict[int, tuple] = {}
            for x, (t, w) in front.items():
                for a in self.at(x, 0):
                    y = int(self.ends[1][a])
                    if y not in seen:
                        made[y] = min(made.get(y, (np.inf, np.inf)), (t + float(time[a]), w + float(toll[a])))
            seen.update(made)
            front = made
        return front.get(d)


def _net(graph: TDGraph, queries: DataFrame) -> _Net | None:
    fits = _remembered(graph, "size", graph.size)[0] <= NET_ARCS and queries.count() <= NET_QUERIES
    return _remembered(graph, "net", lambda: _Net(graph)) if fits else None


def first_routes(graph: TDGraph, ends: DataFrame) -> DataFrame:
    """(query, time, toll): upper bounds, by a route of the fewest arcs for each of ends(query, s, d); no row where none exists."""
    net = _net(graph, ends)
    if net:
        got = [(r["query"], net.first(r["s"], r["d"])) for r in ends.select("query", "s", "d").collect()]  # counted above
        return few_rows(graph.spark, [(q, *b) for q, b in got if b], ROUTES)
    arcs = skeleton(graph)
    goals = settle(ends.select("query", "s", "d"), "goals")
    pack = F.struct("time", "toll")
    seen = front = settle(goals.select("query", F.col("s").alias("node"), F.lit(0.0).alias("time"), F.lit(0.0).alias("toll")), "routes")
    open_, found = goals, []
    while True:
        there = settle(open_.join(front, (open_["query"] == front["query"]) & (open_["d"] == front["node"])).select(open_["query"], "time", "toll"), "there")
        found.append(there)
        open_ = settle(open_.join(there.select("query"), "query", "left_anti"), "goals")
        front = front.join(open_.select("query"), "query", "left_semi")
        made = front.join(arcs, front["node"] == arcs["u"]).select("query", F.col("v").alias("node"), (F.col("time") + F.col("hi_time")).alias("time"), (F.col("toll") + F.col("max_toll")).alias("toll"))
        made = made.join(seen.select("query", "node"), ["query", "node"], "left_anti").groupBy("query", "node").agg(F.min_by(pack, pack).alias("m")).select("query", "node", "m.*")
        front = settle(made, "routes")
        if front.isEmpty():
            return reduce(DataFrame.union, found)
        seen = seen.union(front)


def ellipse(graph: TDGraph, ends: DataFrame, price: str) -> DataFrame:
    """(query, node, before, after): nodes with least cost from s plus least cost to d within ends(query, s, d, span)."""
    net = _net(graph, ends)
    if net:
        cols: list[list] = [[], [], [], []]
        for r in ends.select("query", "s", "d", F.col("span").cast("double").alias("span")).filter("span IS NOT NULL").collect():  # counted above
            one, two = net.ball(r["s"], r["span"], price, 0), net.ball(r["d"], r["span"], price, 1)
            for x in sorted(one.keys() & two.keys()):
                if one[x] + two[x] <= r["span"]:
                    for c, y in zip(cols, (r["query"], x, one[x], two[x])):
                        c.append(y)
        table = pa.table(dict(zip(("query", "node", "before", "after"), map(pa.array, cols, (pa.int64(), pa.int64(), pa.float64(), pa.float64())))))
        return settle(graph.spark.createDataFrame(table), "ellipse")
    arcs = skeleton(graph).select("u", "v", F.col(price).alias("price"))
    both = arcs.withColumn("side", F.lit(0)).union(arcs.select("v", "u", "price", F.lit(1)))
    start = lambda c, side: F.struct((F.col("query") * 2 + side).alias("task"), F.col(c).alias("node"))
    tasks = ends.select(F.explode(F.array(start("s", 0), start("d", 1))).alias("x"), F.col("span").cast("double").alias("span"))
    tasks = tasks.select("x.*", F.lit(0.0).alias("cost"), "span").filter("span IS NOT NULL")

    def step(j: DataFrame) -> DataFrame:
        return j.filter(F.pmod("task", F.lit(2)) == F.col("side")).select("task", "node", (F.col("cost") + F.col("price")).alias("cost"), "span").filter("cost <= span")

    got = relax(TDGraph(both, graph.period), tasks, "u", "v", step, lambda p: F.struct(F.col(f"{p}cost")))
    got = settle(got.select(F.floor(F.col("task") / 2).cast("bigint").alias("query"), F.pmod("task", F.lit(2)).alias("side"), "node", "cost", "span"), "balls")
    one = got.filter("side = 0").select("query", "node", F.col("cost").alias("before"), "span")
    two = got.filter("side = 1").select("query", "node", F.col("cost").alias("after"))
    return settle(one.join(two, ["query", "node"]).filter("before + after <= span").select("query", "node", "before", "after"), "ellipse")


def part(graph: TDGraph, nodes: DataFrame) -> TDGraph:
    """The arcs with both ends among nodes(node)."""
    n = nodes.select("node").distinct()
    inside = graph.arcs.join(n.withColumnRenamed("node", "u"), "u", "left_semi").join(n.withColumnRenamed("node", "v"), "v", "left_semi")
    return TDGraph(settle(inside.select(*graph.arcs.columns), "part"), graph.period)


def for_points(graph: TDGraph, queries: DataFrame) -> TDGraph:
    """What earliest routes of queries(query, s, d, delta) can use: by the budget where there is one, else by the time of a first route."""
    if is_small(graph):
        return graph
    q = settle(queries.select("query", "s", "d", "delta"), "points")
    free = q.filter("delta IS NULL")
    nodes = ellipse(graph, q.select("query", "s", "d", F.col("delta").alias("span")), "min_toll").select("node")
    if not free.isEmpty():
        nodes = nodes.union(ellipse(graph, free.join(first_routes(graph, free), "query").select("query", "s", "d", F.col("time").alias("span")), "lo_time").select("node"))
    return part(graph, nodes)


def for_routes(graph: TDGraph, ends: DataFrame, prices: tuple[str, ...] = ("lo_time",)) -> TDGraph:
    """What the cheapest routes of ends(query, s, d) can use, by each of some prices; with both also by every sum of the two."""
    if is_small(graph):
        return graph
    known = settle(ends.select("query", "s", "d").join(first_routes(graph, ends), "query"), "known")
    sets = [ellipse(graph, known.select("query", "s", "d", F.col("toll" if p.endswith("toll") else "time").alias("span")), p).select("node") for p in prices]
    return part(graph, reduce(DataFrame.union, sets))


def for_budgets(graph: TDGraph, queries: DataFrame) -> tuple[TDGraph, DataFrame | None]:
    """(part, nodes(query, node)) for queries(query, s, d, delta): what routes within the budgets visit, and a part that holds
    the fastest routes between these nodes and both ends, on any travel times within the arcs' bounds.

    The whole graph and no nodes if it is small or a query has no budget.
    """
    q = settle(queries.select("query", "s", "d", "delta"), "budgets")
    if is_small(graph) or not q.filter("delta IS NULL").isEmpty():
        return graph, None
    nodes = settle(ellipse(graph, q.select("query", "s", "d", F.col("delta").alias("span")), "min_toll").select("query", "node"), "nodes")
    inner = part(graph, nodes)
    turned = TDGraph(settle(inner.arcs.select("arc", F.col("v").alias("u"), F.col("u").alias("v"), "tf", "wf"), "turned"), graph.period)

    def most(g: TDGraph, end: str) -> DataFrame:
        far = static_shortest(g, q.select(F.col("query").alias("task"), F.col(end).alias("node")), "hi_time").select(F.col("task").alias("query"), "node", "cost")
        return far.join(nodes, ["query", "node"]).groupBy("query").agg(F.max("cost").alias(f"far_{end}"))

    # A fastest route from s to such a node, and on from it to d, is no longer than both of these together.
    spans = q.join(most(inner, "s"), "query").join(most(turned, "d"), "query").select("query", "s", "d", (F.col("far_s") + F.col("far_d")).alias("span"))
    return part(graph, ellipse(graph, spans, "lo_time").select("node").union(nodes.select("node"))), nodes


def for_intervals(graph: TDGraph, queries: DataFrame) -> TDGraph:
    """What the heuristic's candidates within the corridor can use, for queries(query, s, d, t1, t2, delta).

    The corridor's nodes are those on a route that is at d when the last departure
    is; every breakpoint of their out-arcs must have its best route inside the
    part, so the part grows until the latest of these arrivals keeps to its bound.
    A query without a last arrival has no corridor: it takes what its budget lets
    routes use, and the whole graph if it has none.
    """
    from .point import point_csp

    if is_small(graph):
        return graph
    last = point_csp(graph, queries.select("query", "s", "d", F.col("t2").alias("t1"), "delta")).filter("arr IS NOT NULL").select("query", F.col("arr").alias("td"))
    q = settle(queries.select("query", "s", "d", "delta", F.col("t1").cast("double").alias("t1"), F.col("t2").cast("double").alias("t2")).join(last, "query", "left"), "last")
    late, held = q.filter("td IS NULL"), None
    if not late.isEmpty():
        near, held = for_budgets(graph, late)
        q = settle(q.filter("td IS NOT NULL"), "last")
        if held is None or q.isEmpty():
            return near
        held = near.arcs.select(F.explode(F.array("u", "v")).alias("node")).distinct()
    q = q.drop("delta")
    until = settle(q.select("query", (2 * F.col("td") - F.col("t2")).alias("until")), "until")
    while True:
        within = settle(ellipse(graph, q.join(until, "query").select("query", "s", "d", (F.col("until") - F.col("t1")).alias("span")), "lo_time").join(q, "query"), "within")
        near = part(graph, within)
        on = within.filter("before + after <= td - t1").join(near.arcs, F.col("node") == F.col("u"))
        tasks = settle(on.select("query", F.xxhash64("query", "arc").alias("task"), F.col("v").alias("node"), F.col("d").alias("goal"), arrival(F.col("tf"), F.col("td") - F.col("after"), graph.period).alias("t")), "tasks")
        got = earliest_arrival(near, tasks.select("task", "node", "goal", "t"), goals=True, paths=False).select("task", "arr")
        top = settle(tasks.join(got, "task", "left").groupBy("query").agg(F.max("arr").alias("top"), F.count_if(F.col("arr").isNull()).alias("lost")), "top")
        # Out-arcs of the corridor that the part does not hold.
        heads = within.filter("before + after <= td - t1").join(skeleton(graph), F.col("node") == F.col("u")).select("query", "arc")
        out = heads.join(near.arcs.select("arc"), "arc", "left_anti").groupBy("query").agg(F.count("*").alias("out"))
        state = settle(until.join(top, "query", "left").join(out, "query", "left").join(q, "query"), "state")
        short = F.coalesce("lost", F.lit(0)) + F.coalesce("out", F.lit(0)) > 0
        if state.filter(short | (F.col("top") > F.col("until"))).isEmpty():
            return near if held is None else part(graph, within.select("node").union(held))
        if near.arcs.count() == graph.arcs.count():
            return graph
        wider = F.when(short, F.greatest("until", F.coalesce("top", "until")) + (F.col("td") - F.col("t2")) + 1).otherwise(F.greatest("until", F.coalesce("top", "until")))
        until = settle(state.select("query", wider.alias("until")), "until")
