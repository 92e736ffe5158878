"""Fragment-parallel form: a balanced node partition, static bounds inside fragments, a summary graph of border nodes.

Distances inside fragments are computed once per graph, one fragment per task;
a query then joins its own fragment's distances to the summary graph.  Bounds
bracket the true travel time (summary "full"); their midpoint stands for it.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.frames import arc_load, static_bounds, time_pieces, toll_pieces
from ..functions.pwl import arrival
from ..model import TDGraph, settle
from .corridor import ellipse, first_routes, for_budgets, for_routes, part
from .interval import IntervalPlan, IntervalResult, group_by_path, interval_query
from .search import spread, traverse

#: A fragment of more arcs than this is not handed to one task.
FRAGMENT_ARCS = 1_000_000
#: Rows that one search task inside a fragment may make.
PART_ROWS = 1_000_000


def fragment(graph: TDGraph, n: int, method: str = "lpa", slack: float = 1.3, rounds: int = 6) -> DataFrame:
    """(id, frag): nodes in n fragments.

    "lpa" grows labels along heavy arcs, cuts them to the size limit and packs
    them greedily by load; "range" cuts the ordered node ids into equal loads;
    "hash" ignores the graph (an ablation).
    """
    ends = arc_load(graph.arcs)
    weight = ends.select(F.col("u").alias("id"), "load").union(ends.select(F.col("v").alias("id"), F.lit(0).alias("load"))).groupBy("id").agg(F.sum("load").alias("load"))
    if method == "hash":
        return weight.select("id", F.pmod(F.xxhash64("id"), F.lit(n)).cast("int").alias("frag"))
    total = weight.agg(F.sum("load")).first()[0] or 1
    if method == "range":
        # Running load over ranges of ids: sums of coarse ranges first, so no window sees all rows.
        lo, hi = weight.agg(F.min("id"), F.max("id")).first()
        span = max(1, (hi - lo + 1) // 1_024)
        w = weight.withColumn("r", F.floor((F.col("id") - lo) / span))
        base = w.groupBy("r").agg(F.sum("load").alias("s")).withColumn("before", F.coalesce(F.sum("s").over(Window.orderBy("r").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("s")  # about 1,024 rows
        run = w.join(F.broadcast(base), "r").withColumn("sum", F.col("before") + F.sum("load").over(Window.partitionBy("r").orderBy("id").rowsBetween(Window.unboundedPreceding, Window.currentRow)))
        return run.select("id", F.least(F.lit(n - 1), F.floor((F.col("sum") - 1) * n / total)).cast("int").alias("frag"))
    links = settle(ends.select(F.col("u").alias("id"), F.col("v").alias("other"), "load").union(ends.select(F.col("v").alias("id"), F.col("u").alias("other"), "load")).filter("id <> other").groupBy("id", "other").agg(F.sum("load").alias("load")), "links")
    limit = max(1.0, slack * total / n / 4)  # coarse clusters stay small enough to pack evenly
    place, mass, many = weight.select("id", F.col("id").alias("cluster")), settle(weight.withColumnRenamed("load", "mass"), "mass"), 0
    while True:  # the coarse graph is coarsened again until the driver can pack it
        label = _grow(links, mass, limit, rounds)
        size = label.join(mass, "id").groupBy("label").agg(F.sum("mass").alias("whole"))
        # Clusters over the limit are cut by hash.
        cut = settle(label.join(size, "label").select("id", F.xxhash64("label", F.pmod(F.xxhash64("id"), F.greatest(F.lit(1), F.ceil(F.col("whole") / limit)))).alias("to")), "cut")
        place = settle(place.join(cut, place["cluster"] == cut["id"]).select(place["id"], F.col("to").alias("cluster")), "place")
        mass = settle(cut.join(mass, "id").groupBy(F.col("to").alias("id")).agg(F.sum("mass").alias("mass")), "mass")
        near = links.join(cut.select("id", F.col("to").alias("a")), "id").join(cut.select(F.col("id").alias("other"), F.col("to").alias("b")), "other")
        links = settle(near.filter("a <> b").groupBy(F.col("a").alias("id"), F.col("b").alias("other")).agg(F.sum("load").alias("load")), "links")
        before, many = many, mass.count()
        if many <= COARSE and links.count() <= 8 * COARSE:
            break
        if many == before:
            raise ValueError(f"{many} clusters cannot be coarsened further: use fewer fragments")
    found = _pack(mass.collect(), links.collect(), n, slack * total / n)  # sizes checked above
    table = graph.spark.createDataFrame(list(found.items()), "cluster bigint, frag int")
    return place.join(table, "cluster").select("id", "frag")


#: The largest coarse graph that is packed on the driver, in clusters; its links are bounded by eight times as many.
COARSE = 100_000


def _grow(links: DataFrame, mass: DataFrame, limit: float, rounds: int) -> DataFrame:
    """(id, label): labels that spread along heavy links(id, other, load) while their nodes weigh no more than `limit`."""
    label = mass.select("id", F.col("id").alias("label"))
    for k in range(rounds):
        votes = links.join(label.withColumnRenamed("id", "other"), "other").groupBy("id", "label").agg(F.sum("load").alias("votes"))
        room = label.join(mass, "id").groupBy("label").agg(F.sum("mass").alias("whole")).filter(F.col("whole") <= limit)
        best = votes.join(room, "label").groupBy("id").agg(F.max_by("label", F.struct("votes", -F.col("label"))).alias("best"))
        move = F.pmod(F.xxhash64("id", F.lit(k)), F.lit(2)) == 0  # half of the nodes at a time, so neighbours do not swap for ever
        label = settle(label.join(best, "id", "left").select("id", F.when(move & F.col("best").isNotNull(), F.col("best")).otherwise(F.col("label")).alias("label")), "lpa")
    return label


def _pack(clusters, links, n: int, limit: float) -> dict:
    """Grow fragments over the coarse graph: always the lightest fragment takes its best linked cluster."""
    mass = {r["id"]: r["mass"] for r in clusters}
    near: dict[int, dict] = defaultdict(dict)
    for r in links:
        near[r["id"]][r["other"]] = r["load"]
    left, place, load = dict(sorted(mass.items(), key=lambda x: (-x[1], x[0]))), {}, [0] * n
    pull: list[dict] = [defaultdict(int) for _ in range(n)]
    while left:
        f = min(range(n), key=lambda k: (load[k], k))
        open_ = [(w, c) for c, w in pull[f].items() if c in left and load[f] + mass[c] <= limit]
        c = max(open_)[1] if open_ else next(iter(left))
        place[c] = f
        load[f] += left.pop(c)
        for to, w in near[c].items():
            pull[f][to] += w
    return place


def crossing_arcs(graph: TDGraph, frags: DataFrame) -> DataFrame:
    """(arc, u, v, fu, fv): arcs between fragments."""
    a = graph.arcs.select("arc", "u", "v").join(frags.select(F.col("id").alias("u"), F.col("frag").alias("fu")), "u").join(frags.select(F.col("id").alias("v"), F.col("frag").alias("fv")), "v")
    return a.filter("fu <> fv").select("arc", "u", "v", "fu", "fv")


def border_nodes(graph: TDGraph, frags: DataFrame) -> DataFrame:
    """(id, frag): ends of crossing arcs."""
    c = crossing_arcs(graph, frags)
    return c.select(F.col("u").alias("id"), F.col("fu").alias("frag")).union(c.select("v", "fv")).distinct()


def fragment_stats(graph: TDGraph, frags: DataFrame) -> DataFrame:
    """(frag, nodes, load, cut, borders, balance): balance is the load over the mean load."""
    load = arc_load(graph.arcs).select(F.col("u").alias("id"), "load").join(frags, "id").groupBy("frag").agg(F.sum("load").alias("load"))
    nodes = frags.groupBy("frag").agg(F.count("*").alias("nodes"))
    cut = crossing_arcs(graph, frags).groupBy(F.col("fu").alias("frag")).agg(F.count("*").alias("cut"))
    borders = border_nodes(graph, frags).groupBy("frag").agg(F.count("*").alias("borders"))
    j = nodes.join(load, "frag", "left").join(cut, "frag", "left").join(borders, "frag", "left").na.fill(0)
    mean = load.agg(F.sum("load") / F.lit(frags.select("frag").distinct().count())).first()[0] or 1.0
    return j.withColumn("balance", F.col("load") / F.lit(float(mean)))


DIST = "frag int, src bigint, dst bigint, hi double, lo double, path array<bigint>"


def fragment_distances(graph: TDGraph, frags: DataFrame, extra: DataFrame | None = None) -> DataFrame:
    """(frag, src, dst, hi, lo, path): inside each fragment, from and to all border nodes (and nodes of extra(id)).

    A search task is a fragment with some of its border nodes, as many as keep
    its result below `PART_ROWS` rows, on both bounds at once; `path` realises hi.
    """
    b = static_bounds(graph.arcs).select("arc", "u", "v", "hi_time", "lo_time")
    inside = b.join(frags.select(F.col("id").alias("u"), F.col("frag").alias("fu")), "u").join(frags.select(F.col("id").alias("v"), F.col("frag").alias("fv")), "v").filter("fu = fv")
    inside = settle(inside.select(F.col("fu").alias("frag"), "arc", "u", "v", "hi_time", "lo_time"), "inside")
    most = inside.groupBy("frag").count().agg(F.max("count")).first()[0] or 0
    if most > FRAGMENT_ARCS:
        raise ValueError("a fragment is too large for one task: use more fragments")
    marks = border_nodes(graph, frags).select("id", "frag")
    if extra is not None:
        marks = marks.union(extra.select("id").join(frags, "id").select("id", "frag"))
    marks = marks.distinct()
    sizes = frags.groupBy("frag").agg(F.count("*").alias("nodes")).join(marks.groupBy("frag").agg(F.count("*").alias("marks")), "frag")
    parts = settle(sizes.select("frag", F.ceil(F.col("nodes") * F.col("marks") * 2 / PART_ROWS).cast("int").alias("parts")), "parts")  # one row per fragment
    dealt = marks.join(parts, "frag").select("frag", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int").alias("part"), F.col("id").alias("mark"))
    copies = inside.join(parts, "frag").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")

    def solve(ms: pd.DataFrame, f: pd.DataFrame) -> pd.DataFrame:
        marks = ms["mark"].tolist()
        frag = int(ms["frag"].iloc[0]) if marks else 0
        out, into = defaultdict(list), defaultdict(list)
        for arc, u, v, hi, lo in zip(f["arc"].tolist(), f["u"].tolist(), f["v"].tolist(), f["hi_time"], f["lo_time"]):
            out[u].append((arc, v, hi, lo))
            into[v].append((arc, u, hi, lo))

        def run(s, adj, cost, back):
            done, heap = {}, [(0.0, (), s)]
            while heap:
                c, p, x = heapq.heappop(heap)
                if x not in done:
                    done[x] = (c, p)
                    for e in adj.get(x, ()):
                        if e[1] not in done:
                            heapq.heappush(heap, (c + e[cost], (e[0], *p) if back else (*p, e[0]), e[1]))
            return done

        got = {}
        for m in marks:
            for adj, back in ((out, False), (into, True)):
                hi, lo = run(m, adj, 2, back), run(m, adj, 3, back)
                for x in hi:
                    key = (x, m) if back else (m, x)
                    got[key] = (hi[x][0], lo[x][0], list(hi[x][1]))
        return pd.DataFrame([(frag, a, b, *v) for (a, b), v in got.items()], columns=["frag", "src", "dst", "hi", "lo", "path"])

    made = dealt.groupBy("frag", "part").cogroup(copies.groupBy("frag", "part")).applyInPandas(solve, DIST)
    return made.groupBy("frag", "src", "dst").agg(F.min_by(F.struct("hi", "lo", "path"), F.struct("hi", "path")).alias("v")).select("frag", "src", "dst", "v.*")  # a pair of border nodes is found from both ends


@dataclass
class FragmentIndex:
    """What is computed once per graph: fragments, distances inside them, the border graph."""

    frags: DataFrame
    distances: DataFrame
    borders: DataFrame
    crossing: DataFrame


def build_index(graph: TDGraph, frags: DataFrame, extra: DataFrame | None = None) -> FragmentIndex:
    frags = settle(frags, "frags")
    cross = crossing_arcs(graph, frags).join(static_bounds(graph.arcs).select("arc", "hi_time", "lo_time"), "arc")
    return FragmentIndex(frags, settle(fragment_distances(graph, frags, extra), "distances"), settle(border_nodes(graph, frags), "borders"), settle(cross, "crossing"))


def overlay_graph(index: FragmentIndex, x: int, y: int, mode: str = "full") -> DataFrame:
    """(src, dst, kind, cost_hi, cost_lo, path): the summary graph of one pair of ends.

    Kinds: x (x to its fragment's borders), y (borders of y's fragment to y),
    border (pairs inside a fragment), cross, and local (x to y in one fragment).
    "lean" leaves out border pairs of x's and y's own fragments; "full" has all,
    which makes the lower bound a bound.  Searches use the part of it that no
    query changes, see `border_search`.
    """
    d = index.distances.filter("src <> dst")
    is_border = index.borders.select(F.col("id").alias("b_id"))
    own = {r["id"]: r["frag"] for r in index.frags.filter(F.col("id").isin(x, y)).collect()}  # at most two rows
    cols = lambda kind: ["src", "dst", F.lit(kind).alias("kind"), F.col("hi").alias("cost_hi"), F.col("lo").alias("cost_lo"), "path"]
    from_x = d.filter(F.col("src") == x).join(is_border, F.col("dst") == F.col("b_id")).select(*cols("x"))
    to_y = d.filter(F.col("dst") == y).join(is_border, F.col("src") == F.col("b_id")).select(*cols("y"))
    local = d.filter((F.col("src") == x) & (F.col("dst") == y)).select(*cols("local"))
    pairs = d.join(is_border, F.col("src") == F.col("b_id")).drop("b_id").join(is_border, F.col("dst") == F.col("b_id"))
    if mode == "lean":
        pairs = pairs.filter(~F.col("frag").isin(*own.values()))
    cross = index.crossing.select(F.col("u").alias("src"), F.col("v").alias("dst"), F.lit("cross"), "hi_time", "lo_time", F.array("arc"))
    return from_x.union(to_y).union(local).union(pairs.select(*cols("border"))).union(cross)


def overlay_distance(index: FragmentIndex, ends: DataFrame, mode: str = "full") -> DataFrame:
    """(query, x, y, hi, lo, path) of ends(query, x, y): shortest over the summary graph, on both bounds."""
    got = border_search(index, ends.select("query", F.col("x").alias("root"), F.col("y").alias("other")), False, mode)
    return ends.join(got, (got["query"] == ends["query"]) & (got["node"] == ends["y"])).select(ends["query"], "x", "y", "hi", "lo", "path")


def overlay_near(graph: TDGraph, partition: Callable[[TDGraph], DataFrame], ends: DataFrame, mode: str = "full") -> DataFrame:
    """As `overlay_distance`, with an index over the part of the graph that the summary's routes for ends(query, x, y) can use.

    A "lean" route may be longer than a first one; the part then grows to its length.
    """
    q = settle(ends.select("query", F.col("x").alias("s"), F.col("y").alias("d")), "ends")
    near = for_routes(graph, q)
    spans = settle(first_routes(graph, q).select("query", F.col("time").alias("span")), "spans") if near is not graph else None
    while True:
        index = build_index(near, partition(near), q.select(F.explode(F.array("s", "d")).alias("id")).distinct())
        got = overlay_distance(index, ends, mode)
        if near is graph:
            return got
        got = settle(got, "overlay")
        need = spans.join(got.select("query", "hi"), "query", "left").select("query", "span", F.coalesce("hi", 2 * F.col("span") + 1).alias("need"))
        if need.filter("need > span").isEmpty():
            return got
        if near.arcs.count() == graph.arcs.count():
            near = graph
            continue
        spans = settle(need.select("query", F.greatest("span", "need").alias("span")), "spans")
        near = part(graph, ellipse(graph, q.join(spans, "query"), "lo_time"))


def border_search(index: FragmentIndex, roots: DataFrame, back: bool, mode: str = "full") -> DataFrame:
    """(query, node, hi, lo, path): static bounds from roots(query, root, other) to every node, or from every node to the root.

    `other` is the query's opposite end; "lean" drops border pairs of both ends'
    fragments.  Per query one search over borders, then one join with the
    distances inside fragments.
    """
    d, f = index.distances, index.frags
    b = index.borders.select(F.col("id").alias("b_id"))
    near, far = ("dst", "src") if back else ("src", "dst")
    pairs = d.join(b, F.col("src") == F.col("b_id")).drop("b_id").join(b, F.col("dst") == F.col("b_id")).filter("src <> dst")
    cross = index.crossing.select(F.col("fu").alias("frag"), F.col("u").alias("src"), F.col("v").alias("dst"), F.col("hi_time").alias("hi"), F.col("lo_time").alias("lo"), F.array("arc").alias("path"))
    edges = pairs.select("frag", "src", "dst", "hi", "lo", "path", F.lit(True).alias("pair")).union(cross.select("frag", "src", "dst", "hi", "lo", "path", F.lit(False).alias("pair")))
    n = edges.count()
    if n > 5_000_000:
        raise ValueError("the border graph is too large for the workers: use fewer or better fragments")
    shared = index.frags.sparkSession.sparkContext.broadcast([tuple(r) for r in edges.orderBy("src", "dst").collect()])  # size checked above
    r = roots.join(f.select(F.col("id").alias("root"), F.col("frag").alias("fr")), "root").join(f.select(F.col("id").alias("other"), F.col("frag").alias("fo")), "other")
    start = r.join(d, F.col("root") == F.col(near)).join(b, F.col(far) == F.col("b_id")).groupBy("query", "root", "fr", "fo").agg(F.collect_list(F.struct(F.col(far).alias("node"), "hi", "lo", "path")).alias("first"))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        adj = defaultdict(list)
        for frag, s, t, hi, lo, path, pair in shared.value:
            adj[t if back else s].append((s if back else t, hi, lo, tuple(path), frag if pair else None))
        for fr in frames:
            rows = []
            for q in fr.itertuples(index=False):
                both = []
                for k in (1, 2):
                    done = {}
                    heap = [(x["hi"] if k == 1 else x["lo"], tuple(x["path"]), x["node"]) for x in q.first]
                    heapq.heapify(heap)
                    while heap:
                        c, p, x = heapq.heappop(heap)
                        if x not in done:
                            done[x] = (c, p)
                            for e in adj.get(x, ()):
                                if e[0] not in done and not (mode == "lean" and e[4] is not None and e[4] in (q.fr, q.fo)):
                                    heapq.heappush(heap, (c + e[k], e[3] + p if back else p + e[3], e[0]))
                    both.append(done)
                rows += [(q.query, x, c, both[1][x][0], list(p)) for x, (c, p) in both[0].items() if x in both[1]]
            yield pd.DataFrame(rows, columns=["query", "b", "bhi", "blo", "bpath"])

    border = settle(spread(start, "query").mapInPandas(run, "query bigint, b bigint, bhi double, blo double, bpath array<bigint>"), "borders")
    on = border.join(d, F.col("b") == F.col(near))
    path = F.concat("path", "bpath") if back else F.concat("bpath", "path")
    via = on.select("query", F.col(far).alias("node"), (F.col("bhi") + F.col("hi")).alias("hi"), (F.col("blo") + F.col("lo")).alias("lo"), path.alias("path"))
    own = r.join(d, F.col("root") == F.col(near)).select("query", F.col(far).alias("node"), "hi", "lo", "path")
    return via.union(own).groupBy("query", "node").agg(F.min("hi").alias("hi"), F.min("lo").alias("lo"), F.min_by("path", F.struct("hi", "path")).alias("path"))


def approx_arrival(graph: TDGraph, queries: DataFrame, index: FragmentIndex, mode: str = "full") -> DataFrame:
    """(query, node, lb, up, mid, path): bounds of the arrival at every node when leaving s at t1, and their middle."""
    got = border_search(index, queries.select("query", F.col("s").alias("root"), F.col("d").alias("other")), False, mode)
    j = got.join(queries.select("query", "t1"), "query")
    return j.select("query", "node", (F.col("t1") + F.col("lo")).alias("lb"), (F.col("t1") + F.col("hi")).alias("up"), (F.col("t1") + (F.col("lo") + F.col("hi")) / 2).alias("mid"), "path")


def fragment_candidates(graph: TDGraph, queries: DataFrame, index: FragmentIndex, kind: str = "time", mode: str = "full", engine: str = "auto", inside: DataFrame | None = None) -> DataFrame:
    """Candidates whose two searches are bounds from the summary graph: midpoints for lst and eat, a witness path beside them.

    eat_true is the arrival of the witness when it leaves at lst, by the true functions.
    `inside` (query, node) keeps to arcs with both ends there.
    """
    fore = settle(border_search(index, queries.select("query", F.col("s").alias("root"), F.col("d").alias("other")), False, mode), "fore")
    back = settle(border_search(index, queries.select("query", F.col("d").alias("root"), F.col("s").alias("other")), True, mode), "back")
    mid = lambda side, node, name, path: side.select("query", F.col("node").alias(node), ((F.col("hi") + F.col("lo")) / 2).alias(name), F.col("path").alias(path))
    # A breakpoint matters if its latest start, by the middle of the bounds, lies in the interval; no search on the whole graph tells.
    flat = (time_pieces(graph.arcs) if kind == "time" else toll_pieces(graph.arcs, graph.period)).select("arc", "seq", F.col("lo").alias("t0"))
    at = mid(fore, "u", "before", "head").join(queries.select("query", "t1", "t2"), "query").join(graph.arcs.select("arc", "u", "v"), "u").join(flat, "arc")
    if inside is not None:
        at = at.join(inside.withColumnRenamed("node", "u"), ["query", "u"], "left_semi").join(inside.withColumnRenamed("node", "v"), ["query", "v"], "left_semi")
    k0, k1 = F.ceil((F.col("t1") + F.col("before") - F.col("t0")) / graph.period), F.floor((F.col("t2") + F.col("before") - F.col("t0")) / graph.period)
    at = at.filter(k0 <= k1).withColumn("k", F.explode(F.sequence(k0, k1))).withColumn("t", F.col("t0") + F.col("k") * graph.period)
    j = at.drop("t1", "t2", "k", "t0").join(mid(back, "v", "after", "tail"), ["query", "v"])
    j = j.join(graph.arcs.select("arc", "tf"), "arc").withColumn("lst", F.col("t") - F.col("before")).withColumn("eat", arrival(F.col("tf"), F.col("t"), graph.period) + F.col("after"))
    j = j.join(queries.select("query", "t1", "t2"), "query").filter("lst BETWEEN t1 AND t2")
    w = traverse(graph, j.select("query", F.lit(kind).alias("kind"), "arc", "seq", F.col("t").alias("t_"), F.col("lst").alias("t"), "eat", F.concat("head", F.array("arc"), "tail").alias("path")), engine)
    return group_by_path(w.select("query", "kind", "arc", "seq", F.col("t_").alias("t"), F.col("t").alias("lst"), "eat", "wgh", "path", F.col("arr").alias("eat_true")))


def interval_fragment(graph: TDGraph, queries: DataFrame, n: int = 12, mode: str = "full", method: str = "lpa", plan: IntervalPlan = IntervalPlan(), index: FragmentIndex | None = None, inside: DataFrame | None = None) -> IntervalResult:
    """The remaining stages are those of the sequential form."""
    queries = queries.filter("t1 <= t2")
    wide = queries.filter("s <> d AND t1 < t2")
    index = index or build_index(graph, fragment(graph, n, method), queries.select(F.explode(F.array("s", "d")).alias("id")).distinct())
    found = tuple(settle(fragment_candidates(graph, wide, index, k, mode, plan.engine, inside), "found").drop("eat_true") for k in ("time", "toll"))
    return interval_query(graph, queries, plan, found)


def arrival_function_fragment(graph: TDGraph, queries: DataFrame, n: int = 12, mode: str = "full", method: str = "lpa", plan: IntervalPlan = IntervalPlan(), index: FragmentIndex | None = None) -> DataFrame:
    return interval_fragment(graph, queries, n, mode, method, plan, index).function


def arrival_function_near(graph: TDGraph, partition: Callable[[TDGraph], DataFrame], queries: DataFrame, plan: IntervalPlan = IntervalPlan()) -> DataFrame:
    """As `arrival_function_fragment`, with an index over the part of the graph that the queries' budgets leave.

    An arc off every route within the budget yields no candidate, as none of its
    paths can be in the function; the bounds of all others are those of the whole graph.
    """
    near, inside = for_budgets(graph, queries)
    index = build_index(near, partition(near), queries.select(F.explode(F.array("s", "d")).alias("id")).distinct())
    return interval_fragment(near, queries, plan=plan, index=index, inside=inside).function
