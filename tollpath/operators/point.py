"""Budget-constrained point queries: leave at one instant, arrive as early as possible, stay within the toll budget."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.pwl import arrival, constant_tf, constant_wf, hi_time, lo_time, pwl_eval, step_eval
from ..model import TDGraph, settle
from .corridor import for_points, for_routes
from .search import fits_worker, shipped, spread

ANSWER = "query bigint, arr double, wgh bigint, path array<bigint>, status string, labels bigint"


def point_csp(graph: TDGraph, queries: DataFrame, pruning: str = "pareto", bounds: bool = True, max_labels: int = 1_000_000, max_hops: int | None = None, epsilon: float = 0.0, strict_budget: bool = False, engine: str = "auto", priority: str = "arrival") -> DataFrame:
    """(query, arr, wgh, path, status, labels) for queries(query, s, d, t1, delta); no row where no route exists.

    pruning="pareto" is exact while tolls do not change in time; "same_arrival"
    is exact always and keeps more labels.  A label cap that was hit shows in
    `status` (then arr is null).  delta null means no budget.  priority="toll"
    asks for the least toll first, then the earliest arrival.
    """
    q = queries.withColumn("delta", F.col("delta") - 1) if strict_budget else queries
    if engine == "auto" and bounds and not epsilon:
        # Only what budgets, or first routes where there is no budget, leave possible; the answers are those of the whole graph.
        if priority == "arrival" or q.filter("delta IS NULL").isEmpty():
            graph = for_points(graph, q)
    if engine == "frames" or (engine == "auto" and not fits_worker(graph)):
        return _frames(graph, q, pruning, max_hops, max_labels, epsilon, priority)
    get = shipped(graph)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = get()
        for f in frames:
            rows = []
            for r in f.itertuples(index=False):
                delta = None if pd.isna(r.delta) else int(r.delta)
                got, status, made = g.constrained(r.s, r.d, r.t1, delta, pruning, bounds, max_labels, epsilon, max_hops, priority)
                if got is not None or status != "ok":
                    a, w, p = got or (None, None, None)
                    rows.append((r.query, a, w, None if p is None else list(p), status, made))
            yield pd.DataFrame(rows, columns=["query", "arr", "wgh", "path", "status", "labels"]).astype({"wgh": "Int64"})

    return spread(q.select("query", "s", "d", "t1", "delta"), "query").mapInPandas(run, ANSWER)


def _frames(graph: TDGraph, queries: DataFrame, pruning: str, max_hops: int | None, max_labels: int, epsilon: float, priority: str = "arrival") -> DataFrame:
    """The same label search in rounds of joins, for graphs of any size: until no label is new, or for max_hops arcs.

    A query that keeps more than max_labels labels stops there and says so.
    """
    T, arcs = graph.period, graph.arcs
    q = queries.select("query", "s", "d", "delta")
    front = settle(queries.select("query", F.col("s").alias("node"), F.col("t1").cast("double").alias("arr"), F.lit(0).cast("bigint").alias("wgh"), F.expr("CAST(array() AS array<bigint>)").alias("path")), "labels")
    labels, capped, hops = front, None, 0
    key = ["query", "node", "arr", "wgh"]
    tails = arcs.select("u").distinct().count() if epsilon else 0
    while max_hops is None or hops < max_hops:
        hops += 1
        # Renamed first: inside a lambda an alias of the same select would win over the column.
        j = front.withColumnRenamed("arr", "at_").join(arcs, F.col("node") == F.col("u")).join(q.select("query", "delta"), "query")
        made = j.select("query", F.col("v").alias("node"), arrival(F.col("tf"), F.col("at_"), T).alias("arr"), (F.col("wgh") + step_eval(F.col("wf"), F.col("at_"), T)).alias("wgh"), F.concat("path", F.array("arc")).alias("path"), "delta")
        made = made.filter("delta IS NULL OR wgh <= delta").groupBy(*key).agg(F.min("path").alias("path"))
        both = labels.withColumn("old", F.lit(0)).union(made.withColumn("old", F.lit(1))).groupBy(*key).agg(F.min_by("path", F.struct("old", "path")).alias("path"), F.min("old").alias("old"))
        both = both.withColumn("cost", F.col("wgh").cast("double"))
        if epsilon:  # tolls compared on the grid of the rounding scheme
            step = F.greatest(F.lit(1.0), epsilon * F.col("delta") / max(1, tails))
            both = both.join(q.select("query", "delta"), "query").withColumn("cost", F.coalesce(F.ceil(F.col("wgh") / step).cast("double"), F.col("cost"))).drop("delta")
        by = ["query", "node"] if pruning == "pareto" else ["query", "node", "arr"]
        low = F.min("cost").over(Window.partitionBy(*by).orderBy("arr", "cost", "wgh").rowsBetween(Window.unboundedPreceding, -1))
        labels = settle(both.withColumn("low", low).filter("low IS NULL OR low > cost").drop("low", "cost"), "labels")
        front = labels.filter("old = 1").drop("old")
        if front.isEmpty():
            break
        labels = labels.drop("old")
        over = labels.groupBy("query").count().filter(F.col("count") > max_labels).select("query")
        if not over.isEmpty():
            over = settle(over, "capped")
            capped = over if capped is None else capped.union(over)
            labels, front = (settle(x.join(over, "query", "left_anti"), "labels") for x in (labels, front))
    labels = labels.select(*key, "path")
    at = labels.join(q.select("query", F.col("d").alias("node")), ["query", "node"])
    best = at.groupBy("query").agg(F.min_by(F.struct("arr", "wgh", "path"), F.struct(*(["wgh", "arr"] if priority == "toll" else ["arr", "wgh"]), "path")).alias("v"))
    count = labels.groupBy("query").agg(F.count("*").alias("labels"))
    out = best.join(count, "query").select("query", "v.*", F.lit("ok").alias("status"), "labels")
    if capped is not None:
        out = out.union(capped.distinct().select("query", F.lit(None).cast("double"), F.lit(None).cast("bigint"), F.lit(None).cast("array<bigint>"), F.lit("capped"), F.lit(max_labels).cast("bigint")))
    return out


def frozen(graph: TDGraph, at: str | float) -> TDGraph:
    """A static graph: every function replaced by its largest ("hi") or smallest ("lo") value or by its value at one time."""
    tf, wf = F.col("tf"), F.col("wf")
    if at == "hi":
        time, toll = hi_time(tf), F.array_max(F.transform(wf, lambda p: p["w"]))
    elif at == "lo":
        time, toll = lo_time(tf), F.array_min(F.transform(wf, lambda p: p["w"]))
    else:
        time, toll = pwl_eval(tf, F.lit(float(at)), graph.period), step_eval(wf, F.lit(float(at)), graph.period)
    return TDGraph(graph.arcs.select("arc", "u", "v", constant_tf(time, graph.period).alias("tf"), constant_wf(toll).alias("wf")), graph.period)


def static_csp(graph: TDGraph, queries: DataFrame, at: str | float = "hi", **options) -> DataFrame:
    """What ignoring the time of day costs: the answer on a frozen graph, with its true arrival and toll beside it."""
    from .search import traverse

    got = point_csp(frozen(graph, at), queries, **options).withColumnRenamed("arr", "static_arr").withColumnRenamed("wgh", "static_wgh")
    return traverse(graph, got.join(queries.select("query", F.col("t1").alias("t")), "query").filter("path IS NOT NULL"))


def point_csp_lagrange(graph: TDGraph, queries: DataFrame, rounds: int = 12) -> DataFrame:
    """Bisection on one multiplier for static graphs: (query, arr, wgh, path) of the best feasible path found.

    A path of least time plus m times toll, for any m, is no longer or no dearer than
    a first route, so its nodes are within that route's time or within its toll.
    """
    get = shipped(for_routes(graph, queries, ("lo_time", "min_toll")))

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        g = get()
        for f in frames:
            rows = []
            for r in f.itertuples(index=False):
                lo, hi, best = 0.0, 1024.0, None
                for k in range(rounds):
                    m = 0.0 if k == 0 else (hi if k == 1 else (lo + hi) / 2)
                    got = g.static(r.s, lambda a, m=m: g.arcs[a][3][0] + m * g.arcs[a][8][0], {r.d}).get(r.d)
                    if got is None:
                        break
                    arr, wgh = g.traverse(got[1], r.t1)
                    if pd.isna(r.delta) or wgh <= r.delta:
                        best = min(best or (arr, wgh, list(got[1])), (arr, wgh, list(got[1])))
                        hi = m
                    else:
                        lo = m
                    if k == 0 and best:
                        break
                if best:
                    rows.append((r.query, *best))
            yield pd.DataFrame(rows, columns=["query", "arr", "wgh", "path"])

    return spread(queries.select("query", "s", "d", "t1", "delta"), "query").mapInPandas(run, "query bigint, arr double, wgh bigint, path array<bigint>")


def point_csp_budgets(graph: TDGraph, tolls: DataFrame, queries: DataFrame, max_hops: int = 30) -> DataFrame:
    """Several budgets: tolls(arc, cat, wf), queries(query, s, d, t1, budgets MAP<cat, limit>).

    Labels carry a map of spent tolls; dominance over arrival and all categories
    is by anti join, as more than two criteria have no running minimum.
    """
    T = graph.period
    per = tolls.groupBy("arc").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("cat", "wf")))).alias("wfs"))
    arcs = graph.arcs.select("arc", "u", "v", "tf").join(per, "arc")
    q = queries.select("query", "d", "budgets")
    zero = F.transform_values("budgets", lambda k, v: F.lit(0).cast("bigint"))
    labels = front = settle(queries.select("query", F.col("s").alias("node"), F.col("t1").cast("double").alias("arr"), zero.alias("spent"), F.expr("CAST(array() AS array<bigint>)").alias("path")), "labels")
    for _ in range(max_hops):
        j = front.withColumnRenamed("arr", "at_").withColumnRenamed("spent", "had").join(arcs, F.col("node") == F.col("u")).join(q, "query")
        spent = F.transform_values("had", lambda k, w: w + step_eval(F.col("wfs")[k], F.col("at_"), T))
        made = j.select("query", F.col("v").alias("node"), arrival(F.col("tf"), F.col("at_"), T).alias("arr"), spent.alias("spent"), F.concat("path", F.array("arc")).alias("path"), "budgets")
        made = made.filter(F.forall(F.map_keys("budgets"), lambda k: F.col("spent")[k] <= F.col("budgets")[k])).drop("budgets").dropDuplicates(["query", "node", "path"])
        both = settle(labels.withColumn("old", F.lit(0)).union(made.withColumn("old", F.lit(1))), "labels")
        a, b = both.alias("a"), both.alias("b")
        no_worse = (F.col("b.arr") <= F.col("a.arr")) & F.forall(F.map_keys("a.spent"), lambda k: F.col("b.spent")[k] <= F.col("a.spent")[k])
        same = (F.col("b.arr") == F.col("a.arr")) & F.forall(F.map_keys("a.spent"), lambda k: F.col("b.spent")[k] == F.col("a.spent")[k])
        beats = no_worse & (~same | (F.struct("b.old", "b.path") < F.struct("a.old", "a.path")))
        labels = settle(a.join(b, (F.col("a.query") == F.col("b.query")) & (F.col("a.node") == F.col("b.node")) & beats, "left_anti"), "labels")
        front = labels.filter("old = 1").drop("old")
        if front.isEmpty():
            break
        labels = labels.drop("old")
    at = labels.join(q.select("query", F.col("d").alias("node")), ["query", "node"])
    return at.groupBy("query").agg(F.min_by(F.struct("arr", "spent", "path"), F.struct("arr", "path")).alias("v")).select("query", "v.*")
