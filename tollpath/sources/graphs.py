"""Graphs over the given tables, standing in for road, taxi and network data."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.frames import fifo_repair, nest_points
from ..functions.pwl import constant_tf, constant_wf
from ..model import TDGraph
from .generate import chained_time, dyadic_time, hashed, random_time, random_toll


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def grid_arcs(spark: SparkSession, sf_dir: str, side: int | None = None, copies: int = 1) -> DataFrame:
    """(arc, u, v, base): customers on a square lattice; the balance difference of neighbours is the road's length.

    `side` keeps the corner of that many rows and columns; `copies` lays lattices
    side by side, linked at their first row.
    """
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"), F.round(F.col("c_acctbal") * 100).cast("bigint").alias("cents"))
    n = c.count()
    width = int(n**0.5)
    width += width * width < n
    x, y = F.col("k") % width, F.floor(F.col("k") / width)
    pairs = []
    for code, (dx, dy) in enumerate(((1, 0), (-1, 0), (0, 1), (0, -1))):
        ok = (x + dx >= 0) & (x + dx < width) & (y + dy >= 0) & (F.col("k") + dx + dy * width < n)
        pairs.append(c.filter(ok).select(F.col("k").alias("u"), (F.col("k") + dx + dy * width).alias("v"), F.lit(code).alias("code"), "cents"))
    arcs = pairs[0].union(pairs[1]).union(pairs[2]).union(pairs[3])
    other = c.select(F.col("k").alias("v"), F.col("cents").alias("cents_v"))
    arcs = arcs.join(other, "v").select((F.col("u") * 8 + F.col("code")).alias("arc"), "u", "v", (8 + F.abs(F.col("cents") - F.col("cents_v")) % 56).alias("base"))
    if side:
        inside = lambda k: (F.col(k) % width < side) & (F.floor(F.col(k) / width) < side)
        arcs = arcs.filter(inside("u") & inside("v"))
    if copies > 1:
        k = F.explode(F.sequence(F.lit(0), F.lit(copies - 1))).alias("copy")
        many = arcs.select("*", k).select((F.col("arc") + F.col("copy") * n * 8).alias("arc"), (F.col("u") + F.col("copy") * n).alias("u"), (F.col("v") + F.col("copy") * n).alias("v"), "base")
        seams = spark.range(copies - 1).select(F.explode(F.array(F.struct((F.col("id") * n).alias("u"), ((F.col("id") + 1) * n).alias("v"), F.lit(4).alias("code")), F.struct(((F.col("id") + 1) * n).alias("u"), (F.col("id") * n).alias("v"), F.lit(5).alias("code")))).alias("s"))
        arcs = many.union(seams.select(F.col("s.u") * 8 + F.col("s.code"), "s.u", "s.v", F.lit(16).cast("bigint")))
    return arcs


def with_functions(arcs: DataFrame, bumps: int = 4, steps: int = 4, profile: str = "dyadic", seed: int = 1) -> TDGraph:
    """Generated functions for arcs(arc, u, v, base): "dyadic" (period 2,048), "random" or "chained" (period 2,000)."""
    if profile == "dyadic":
        full, period = random_toll(dyadic_time(arcs, bumps, 2048, seed), steps, 20, 2048, seed + 4), 2048
    else:
        make = chained_time if profile == "chained" else random_time
        full, period = random_toll(make(arcs, bumps, 60, 2000, seed), steps, 20, 2000, seed + 4), 2000
    return TDGraph(full.select("arc", "u", "v", "tf", "wf"), float(period))


def grid_graph(spark: SparkSession, sf_dir: str, side: int | None = None, bumps: int = 4, steps: int = 4, profile: str = "dyadic", copies: int = 1) -> TDGraph:
    return with_functions(grid_arcs(spark, sf_dir, side, copies), bumps, steps, profile)


def dense_grid_graph(spark: SparkSession, sf_dir: str, degree: int, bumps: int = 4, steps: int = 4) -> TDGraph:
    """The lattice plus out-arcs up to a mean degree: customers of consecutive orders first, hashed targets after."""
    arcs = grid_arcs(spark, sf_dir)
    n = table(spark, sf_dir, "customer").count()
    extra = max(0, degree - 4)
    o = table(spark, sf_dir, "orders").select("o_orderkey", F.col("o_custkey").alias("u")).withColumn("part", F.floor(F.col("o_orderkey") / 4096))
    w = Window.partitionBy("part").orderBy("o_orderkey")
    near = o.select("u", F.lead("u").over(w).alias("v")).filter("v IS NOT NULL AND u <> v").distinct()
    rank = near.withColumn("j", F.row_number().over(Window.partitionBy("u").orderBy("v"))).filter(F.col("j") <= extra)
    made = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("u"), F.explode(F.sequence(F.lit(1), F.lit(max(1, extra)))).alias("j")).filter(F.lit(extra > 0))
    made = made.select("u", F.pmod(hashed(F.col("u"), F.col("j"), 9, 7), F.lit(n)).alias("v"), "j").join(rank.select("u", "j"), ["u", "j"], "left_anti")
    more = rank.select("u", "v").union(made.select("u", "v")).filter("u <> v").distinct().join(arcs.select("u", "v"), ["u", "v"], "left_anti")
    more = more.select((F.lit(n * 8) + F.col("u") * n + F.col("v")).alias("arc"), "u", "v", (8 + F.pmod(hashed(F.col("u"), F.col("v"), 8, 7), F.lit(56))).alias("base"))
    return with_functions(arcs.union(more), bumps, steps)


def observations(events: DataFrame, places: int = 20) -> DataFrame:
    """(event_id, who, ts, place, toll): the time-stamped points of the event table; works on streams as well."""
    per = 100 // places
    place = F.floor(F.get_json_object("props", "$.k").cast("int") / per).cast("int")
    return events.select("event_id", F.col("user_id").alias("who"), F.col("ts").cast("timestamp").alias("ts"), place.alias("place"), F.round(F.col("value") * 100).cast("bigint").alias("toll"))


def hops(events: DataFrame, places: int = 20) -> DataFrame:
    """(u, v, minute, seconds, toll, ts, te): consecutive places of a user, where they differ."""
    w = Window.partitionBy("who").orderBy("ts", "event_id")
    o = observations(events, places).select("*", F.lead("place").over(w).alias("v"), F.lead("ts").over(w).alias("te"))
    o = o.filter("v IS NOT NULL AND v <> place")
    minute = F.hour("ts") * 60 + F.minute("ts")
    return o.select(F.col("place").cast("bigint").alias("u"), F.col("v").cast("bigint").alias("v"), minute.alias("minute"), (F.unix_timestamp("te") - F.unix_timestamp("ts")).alias("seconds"), "toll", "ts", "te")


def trip_graph(spark: SparkSession, sf_dir: str, places: int = 20, cap: int = 240, sparse: bool = False) -> TDGraph:
    """Taxi-like graph: hourly mean travel minutes (capped, FIFO-repaired) and six-hour mean tolls per place pair."""
    h = hops(table(spark, sf_dir, "events"), places)
    if sparse:  # each place's three busiest out-arcs, ties to the smaller target, and a ring
        rank = Window.partitionBy("u").orderBy(F.desc("n"), "v")
        keep = h.groupBy("u", "v").agg(F.count("*").alias("n")).withColumn("r", F.row_number().over(rank)).filter(f"r <= 3 OR v = (u + 1) % {places}")
        h = h.join(F.broadcast(keep.select("u", "v")), ["u", "v"])  # at most places * places rows
    h = h.withColumn("arc", F.col("u") * places + F.col("v")).withColumn("m", F.least(F.ceil(F.col("seconds") / 60), F.lit(cap)))
    mean = h.groupBy("arc").agg(F.floor(F.sum("m") / F.count("*")).alias("all"), F.floor(F.sum("toll") / F.count("*")).alias("alltoll"), F.first("u").alias("u"), F.first("v").alias("v"))
    hour = h.groupBy("arc", F.floor(F.col("minute") / 60).alias("b")).agg(F.floor(F.sum("m") / F.count("*")).alias("f"))
    quarter = h.groupBy("arc", F.floor(F.col("minute") / 360).alias("b")).agg(F.floor(F.sum("toll") / F.count("*")).alias("w"))
    slots = mean.select("arc", "all", F.explode(F.expr("sequence(0L, 23L)")).alias("b")).join(hour, ["arc", "b"], "left")
    points = fifo_repair(slots.select("arc", (F.col("b") * 60).cast("double").alias("t"), F.coalesce("f", "all").cast("double").alias("f")), 1440)
    tolls = mean.select("arc", "alltoll", F.explode(F.expr("sequence(0L, 3L)")).alias("b")).join(quarter, ["arc", "b"], "left")
    wf = tolls.groupBy("arc").agg(F.array_sort(F.collect_list(F.struct((F.col("b") * 360).cast("double").alias("t"), F.coalesce("w", "alltoll").cast("bigint").alias("w")))).alias("wf"))
    return TDGraph(mean.select("arc", "u", "v").join(nest_points(points, 1440), "arc").join(wf, "arc").select("arc", "u", "v", "tf", "wf"), 1440.0)


def trade_arcs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(arc, u, v, month, quarter, qty, tax): supplier nation to customer nation, where they differ."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity", "l_tax", "l_extendedprice", "l_shipdate")
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("bigint").alias("v"))
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").cast("bigint").alias("u"))
    j = li.join(o, "l_orderkey").join(c, "o_custkey").join(s, "l_suppkey").filter("u <> v")
    return j.select((F.col("u") * 25 + F.col("v")).alias("arc"), "u", "v", (F.month("l_shipdate") - 1).alias("month"), F.col("l_quantity").cast("bigint").alias("qty"), F.floor(F.col("l_tax") * 100 + 0.5).cast("bigint").alias("tax"))


def trade_graph(spark: SparkSession, sf_dir: str) -> TDGraph:
    """Small dense graph: mean quantity per month as time (a month is 64 units), mean tax per quarter as toll."""
    j = trade_arcs(spark, sf_dir)
    mean = j.groupBy("arc", "u", "v").agg(F.floor(F.sum("qty") / F.count("*")).alias("all"), F.floor(F.sum("tax") / F.count("*")).alias("alltoll"))
    month = j.groupBy("arc", "month").agg(F.floor(F.sum("qty") / F.count("*")).alias("f"))
    quarter = j.groupBy("arc", F.floor(F.col("month") / 3).alias("q")).agg(F.floor(F.sum("tax") / F.count("*")).alias("w"))
    t = mean.select("arc", "all", F.explode(F.sequence(F.lit(0), F.lit(11))).alias("month")).join(month, ["arc", "month"], "left")
    points = fifo_repair(t.select("arc", (F.col("month") * 64).cast("double").alias("t"), F.coalesce("f", "all").cast("double").alias("f")), 768)
    q = mean.select("arc", "alltoll", F.explode(F.expr("sequence(0L, 3L)")).alias("q")).join(quarter, ["arc", "q"], "left")
    wf = q.groupBy("arc").agg(F.array_sort(F.collect_list(F.struct((F.col("q") * 192).cast("double").alias("t"), F.coalesce("w", "alltoll").cast("bigint").alias("w")))).alias("wf"))
    return TDGraph(mean.select("arc", "u", "v").join(nest_points(points, 768), "arc").join(wf, "arc").select("arc", "u", "v", "tf", "wf"), 768.0)


def part_graph(spark: SparkSession, sf_dir: str) -> TDGraph:
    """Denser arc set: consecutive parts inside an order; tolls from retail prices in cents."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", F.col("l_partkey").alias("u"), "l_partkey", "l_suppkey")
    pairs = li.select("u", F.lead("u").over(w).alias("v")).filter("v IS NOT NULL AND u <> v").distinct()
    price = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("v"), F.round(F.col("p_retailprice") * 100).cast("bigint").alias("cents"))
    arcs = pairs.join(price, "v").select((F.col("u") * 1_000_000 + F.col("v")).alias("arc"), "u", "v", (8 + F.col("cents") % 56).alias("base"))
    return with_functions(arcs)


def link_graph(spark: SparkSession, sf_dir: str) -> TDGraph:
    """Network motive: page host to link target, loss in parts per million as toll; nodes are hashed names."""
    p = table(spark, sf_dir, "pages").select(F.regexp_extract("url", r"^https?://([^/?#]+)", 1).alias("host"), F.explode(F.regexp_extract_all("html", F.lit(r'href="/([A-Za-z]+)"'), F.lit(1))).alias("to")).filter("host <> ''").distinct()
    node = lambda c: F.pmod(F.crc32(F.col(c).cast("binary")), F.lit(2_000_003)).cast("bigint")
    arcs = p.select(node("host").alias("u"), node("to").alias("v")).filter("u <> v").distinct()
    arcs = arcs.select((F.col("u") * 2_000_003 + F.col("v")).alias("arc"), "u", "v")
    f = 1 + F.pmod(hashed(F.col("u"), F.col("v"), 1, 3), F.lit(40))
    loss = F.pmod(hashed(F.col("u"), F.col("v"), 2, 3), F.lit(10_000))
    return TDGraph(arcs.select("arc", "u", "v", constant_tf(f, 2000).alias("tf"), constant_wf(loss).alias("wf")), 2000.0)


def geo_graph(spark: SparkSession, sf_dir: str, k: int = 4, block: int = 500) -> TDGraph:
    """Metric network: each of a stated set of vectors to its k nearest among all, in blocks of queries.

    The query set is every vector; each block of `block` vectors is small enough
    to go to the workers whole, all vectors stream past it.
    """
    import numpy as np
    import pandas as pd

    e = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    ids = [r["vec_id"] for r in e.select("vec_id").orderBy("vec_id").collect()] if e.count() <= 200_000 else None
    if ids is None:
        raise ValueError("too many vectors for exact neighbours in blocks")
    parts = []
    for lo in range(0, len(ids), block):
        some = e.filter(F.col("vec_id").between(ids[lo], ids[min(lo + block, len(ids)) - 1])).toPandas()
        q = np.stack(some["embedding"].to_numpy()).astype(np.float64)
        q /= np.linalg.norm(q, axis=1, keepdims=True)
        names = some["vec_id"].to_numpy()

        def near(frames, q=q, names=names):
            for f in frames:
                x = np.stack(f["embedding"].to_numpy()).astype(np.float64)
                x /= np.linalg.norm(x, axis=1, keepdims=True)
                far = np.floor(10_000 * (1 - q @ x.T) + 0.5).astype(np.int64)
                far[names[:, None] == f["vec_id"].to_numpy()[None]] = 1 << 40
                at = np.argsort(far, axis=1, kind="stable")[:, :k]
                yield pd.DataFrame({"u": np.repeat(names, at.shape[1]), "v": f["vec_id"].to_numpy()[at].ravel(), "len": np.take_along_axis(far, at, 1).ravel()})

        parts.append(e.mapInPandas(near, "u bigint, v bigint, len bigint"))
    all_ = parts[0]
    for p in parts[1:]:
        all_ = all_.union(p)
    best = all_.withColumn("r", F.row_number().over(Window.partitionBy("u").orderBy("len", "v"))).filter(F.col("r") <= k)
    arcs = best.select((F.col("u") * 1_000_003 + F.col("v")).alias("arc"), "u", "v", F.greatest("len", F.lit(0)).alias("base"))
    return TDGraph(random_toll(arcs.withColumn("tf", constant_tf(F.col("base"), 2000)), 4, 20, 2000, 9).select("arc", "u", "v", "tf", "wf"), 2000.0)


def timetable(spark: SparkSession, sf_dir: str, places: int = 20) -> DataFrame:
    """(u, v, dep, arr, w): hops as scheduled connections, in minutes of the month."""
    h = hops(table(spark, sf_dir, "events"), places)
    zero = F.unix_timestamp(F.lit("2024-01-01 00:00:00").cast("timestamp"))
    return h.select("u", "v", F.floor((F.unix_timestamp("ts") - zero) / 60).alias("dep"), F.ceil((F.unix_timestamp("te") - zero) / 60).alias("arr"), F.col("toll").alias("w"))


def literal_graph(spark: SparkSession, arcs: list[tuple], period: float) -> TDGraph:
    """arcs of (u, v, times, tolls); a number stands for a constant, else lists of (t, value)."""
    rows = []
    for k, (u, v, tf, wf) in enumerate(arcs):
        tf = [(0.0, float(tf)), (float(period), float(tf))] if not isinstance(tf, list) else [(float(t), float(f)) for t, f in tf]
        wf = [(0.0, int(wf))] if not isinstance(wf, list) else [(float(t), int(w)) for t, w in wf]
        rows.append((k, u, v, tf, wf))
    from ..model import ARCS

    return TDGraph(spark.createDataFrame(rows, ARCS), float(period))


#: The small worked graphs; node numbers are s=0, a=1, b=2, d=3 (tiny), others in order of mention.
TINY = (64, [(0, 1, [(0, 8), (16, 8), (24, 16), (40, 8), (64, 8)], [(0, 2), (16, 6), (32, 2)]), (1, 3, 8, [(0, 4), (32, 1)]), (0, 2, 12, 1), (2, 3, 8, 1), (1, 2, 2, 1)])
FIG1 = (100, [(1, 2, 10, 20), (2, 3, [(0, 10), (50, 40), (80, 10), (100, 10)], [(0, 50), (60, 30)])])
PRUNE = (64, [(0, 1, 4, 0), (1, 3, 6, 1), (0, 2, 10, 0), (2, 3, 10, 1), (3, 4, 1, [(0, 5), (15, 1)])])
SPLIT = (64, [(0, 1, 1, 0), (1, 3, 1, 0), (0, 2, 1, 0), (2, 4, 1, 0), (3, 5, 3, 0), (4, 6, 2, 0), (5, 7, 2, 0), (6, 7, 4, 0)])
RETURN = (64, [(0, 1, 1, 0), (1, 4, 1, 0), (4, 2, 1, 0), (2, 3, 1, 0), (3, 5, 1, 0), (0, 3, 10, 0)])
