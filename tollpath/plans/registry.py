"""Registered queries of the engine: each is a callable (spark, sf_dir) -> DataFrame, with checking SQL where there is one.

Numbers leave as BIGINT thousandths.  Searches that are checked by unrolled
relaxations use a stated number of hops on both sides.  Graphs hold their whole
tables; those of the trade graph have few nodes at any scale, so its SQL can
follow every search of the interval heuristic.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import frames as fx
from ..functions.pwl import arrival, latest_departure, milli, pwl_eval, step_eval
from ..model import TDGraph, settle
from ..operators import fragpar, search
from ..operators.exact import brute_force, exact_arrival_function, exact_at
from ..operators.interval import IntervalPlan, arrival_function, candidates, interval_query, opoint_region, path_functions, points_exact, relevant_breakpoints, validate_points, within_budget
from ..operators.measures import approx_ratio, communication, count_points, explain_cost, sample_times, uncovered
from ..operators.point import frozen, point_csp, point_csp_budgets, point_csp_lagrange, static_csp
from ..operators.retrieve import best_departure, retrieve_path
from ..operators.timepar import arrival_function_time, sliced_breakpoints, sliced_functions, time_candidates
from ..sources import generate as gen
from ..sources import graphs as gr
from ..streaming.hops import enriched, hourly, matched
from . import oracle as o
from . import workload
from .workload import literal_queries

Query = Callable[[SparkSession, str], DataFrame]
SIDE, HOPS = 8, 8
#: Corner queries (query, s, d, t1, t2, delta): d is a multiple of the lattice width away, given as (column, row) offsets.
PAIRS = ((1, 0, (3, 3), 100.0, 400.0, 60), (2, 0, (5, 2), 900.0, 1100.0, 75), (3, 0, (2, 4), 1900.0, 2200.0, 55))
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
_cache: dict[tuple, TDGraph] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def kept(spark: SparkSession, key: tuple, make: Callable[[], TDGraph]) -> TDGraph:
    """A graph written once per session and input."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _cache:
        g = make()
        _cache[key] = TDGraph(settle(g.arcs, "graph"), g.period)
    return _cache[key]


def corner(spark: SparkSession, sf: str, side: int = SIDE) -> TDGraph:
    return kept(spark, ("corner", sf, side), lambda: gr.grid_graph(spark, sf, side))


def lattice(spark: SparkSession, sf: str) -> TDGraph:
    return kept(spark, ("grid", sf), lambda: gr.grid_graph(spark, sf))


def traded(spark: SparkSession, sf: str) -> TDGraph:
    return kept(spark, ("trade", sf), lambda: gr.trade_graph(spark, sf))


def tiny(spark: SparkSession) -> TDGraph:
    return gr.literal_graph(spark, gr.TINY[1], gr.TINY[0])


def width(spark: SparkSession, sf: str) -> int:
    n = gr.table(spark, sf, "customer").count()
    w = int(n**0.5)
    return w + (w * w < n)


def corner_queries(spark: SparkSession, sf: str) -> DataFrame:
    w = width(spark, sf)
    return literal_queries(spark, [(q, s, x + y * w, a, b, c) for q, s, (x, y), a, b, c in PAIRS])


CORNER = o.grid(None)
Q_SQL = "q(query, s, dx, dy, t1, t2, delta) AS (VALUES " + ", ".join(f"({q}, {s}, {x}, {y}, {a}, {b}, {c})" for q, s, (x, y), a, b, c in PAIRS) + ")"
QD_SQL = "qq AS (SELECT CAST(query AS BIGINT) AS query, CAST(s AS BIGINT) AS s, dx + dy * width AS d, CAST(t1 AS DOUBLE) AS t1, CAST(t2 AS DOUBLE) AS t2, CAST(delta AS BIGINT) AS delta FROM q, dim)"
CQ = [*CORNER, Q_SQL, QD_SQL]


def tiny_queries(spark: SparkSession) -> DataFrame:
    return literal_queries(spark, [(7, 0, 3, 0, 40, 7), (5, 0, 3, 0, 40, 5), (1, 0, 3, 0, 40, 1)])


def tiny_times(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(q, float(t)) for q in (7, 5, 1) for t in TINY_T], "query bigint, t double")


TINY_T = (0, 8, 15, 16, 18, 20, 24, 28, 32, 36, 40)
#: Optimum arrivals on the tiny graph by budget, at the departures above; and the exact heuristic's at budget 5.
TINY_7 = (16, 24, 31, 36, 38, 40, 44, 48, 52, 54, 56)
TINY_5 = (18, 26, 33, 36, 38, 40, 44, 48, 52, 54, 56)
TINY_5_HEURISTIC = (20, 28, 35, 36, 38, 40, 44, 48, 52, 54, 56)
TINY_7_POLYLINE = (16, 24, 31, 36, 38, 36, 40, 44, 48, 52, 56)


def values(rows: list[tuple], names: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(f'CAST({x} AS BIGINT)' if isinstance(x, int) else str(x) for x in r) + ')' for r in rows)}) v({names})"


def sampled(f: DataFrame, times: DataFrame) -> DataFrame:
    return fx.evaluate(f, times).select("query", milli(F.col("t")).alias("t"), milli(F.col("arr")).alias("arr"))


# ---- graphs and functions -------------------------------------------------------------------


@query("graph_grid_arcs", o.sql(o.grid(None), "SELECT arc, u, v, base FROM arcs"))
def _(spark, sf):
    return gr.grid_arcs(spark, sf).select("arc", "u", "v", "base")


TRIP = "ob AS (SELECT event_id, user_id, ts, CAST(floor(CAST(json_extract_string(props, '$.k') AS INT) / 5) AS BIGINT) AS place, CAST(round(value * 100) AS BIGINT) AS toll FROM events), hp AS (SELECT place AS u, v, hour(ts) * 60 + minute(ts) AS minute, ts, te, toll, epoch(te) - epoch(ts) AS seconds FROM (SELECT *, lead(place) OVER w AS v, lead(ts) OVER w AS te FROM ob WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)) WHERE v <> place)"


@query("graph_trip_arcs", f"WITH {TRIP} SELECT u, v, count(*) AS hops, CAST(sum(least(CAST(ceil(floor(seconds) / 60) AS BIGINT), 240)) AS BIGINT) AS minutes, CAST(sum(toll) AS BIGINT) AS toll FROM (SELECT u, v, toll, floor(epoch(te)) - floor(epoch(ts)) AS seconds FROM hp) GROUP BY u, v")
def _(spark, sf):
    h = gr.hops(gr.table(spark, sf, "events"))
    return h.groupBy("u", "v").agg(F.count("*").alias("hops"), F.sum(F.least(F.ceil(F.col("seconds") / 60), F.lit(240))).alias("minutes"), F.sum("toll").alias("toll"))


@query("graph_trade_arcs", o.sql(o.trade(), "SELECT arc, u, v, " + o.milli("(SELECT max(f) FROM pts WHERE pts.arc = arcs.arc)") + " AS hi, CAST((SELECT sum(w) FROM wp WHERE wp.arc = arcs.arc) AS BIGINT) AS tolls FROM arcs"))
def _(spark, sf):
    g = fx.static_bounds(traded(spark, sf).arcs)
    return g.select("arc", "u", "v", milli(F.col("hi_time")).alias("hi"), F.aggregate("wf", F.lit(0).cast("bigint"), lambda a, p: a + p["w"]).alias("tolls"))


@query("graph_parts_arcs", "SELECT DISTINCT u, v FROM (SELECT l_partkey AS u, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS v FROM lineitem) WHERE v IS NOT NULL AND u <> v")
def _(spark, sf):
    return gr.part_graph(spark, sf).arcs.select("u", "v")


@query("graph_link_arcs")
def _(spark, sf):
    return gr.link_graph(spark, sf).arcs.select("arc", "u", "v")


@query("graph_geo_arcs")
def _(spark, sf):
    return gr.geo_graph(spark, sf).arcs.select("arc", "u", "v", milli(F.col("tf")[0]["f"]).alias("len"))


@query("graph_dense_grid")
def _(spark, sf):
    return gr.dense_grid_graph(spark, sf, 8).arcs.groupBy("u").agg(F.count("*").alias("degree"))


@query("gen_time_dyadic", o.sql(CORNER, "SELECT arc, CAST(row_number() OVER (PARTITION BY arc ORDER BY t) - 1 AS INT) AS seq, CAST(t AS BIGINT) AS t, CAST(f AS BIGINT) AS f FROM pts"))
def _(spark, sf):
    return lattice(spark, sf).arcs.select("arc", F.posexplode("tf").alias("seq", "p")).select("arc", "seq", F.col("p.t").cast("bigint").alias("t"), F.col("p.f").cast("bigint").alias("f"))


RANDOM = f"SELECT arc, seq, CASE WHEN seq = 0 THEN 0 ELSE seq * 133 + {gen.hashed_sql('arc', 'seq', '3', 2)} % 66 END AS t, 1 + {gen.hashed_sql('arc', 'seq', '4', 2)} % 400 AS f FROM arcs, range(15) r(seq)"


@query("gen_time_random", o.sql(CORNER, f"SELECT arc, CAST(seq AS INT) AS seq, CAST(t AS BIGINT) AS t, CAST(f AS BIGINT) AS f FROM ({RANDOM})"))
def _(spark, sf):
    return gen.random_points(lattice(spark, sf).arcs, cap=400).select("arc", "seq", F.col("t").cast("bigint").alias("t"), F.col("f").cast("bigint").alias("f"))


@query("fifo_repair", o.sql([*CORNER, f"rp AS ({RANDOM})", "two AS (SELECT arc, t, k, max(t + k * 2000 + f) OVER (PARTITION BY arc ORDER BY t + k * 2000 ROWS UNBOUNDED PRECEDING) AS best FROM rp, range(2) z(k))"], "SELECT arc, CAST(t AS BIGINT) AS t, CAST(best - t - 2000 AS BIGINT) AS f FROM two WHERE k = 1"))
def _(spark, sf):
    return fx.fifo_repair(gen.random_points(lattice(spark, sf).arcs, cap=400).select("arc", "t", "f"), 2000).select("arc", F.col("t").cast("bigint").alias("t"), F.col("f").cast("bigint").alias("f"))


CHAIN = f"ch AS (SELECT arc, 0 AS seq, CAST(0 AS BIGINT) AS t, {gen.hashed_sql('arc', '0', '4', 2)} % 61 AS f FROM arcs UNION ALL SELECT arc, seq + 1, nt, greatest(0, f - (nt - t)) + {gen.hashed_sql('arc', '(seq + 1)', '4', 2)} % (61 - greatest(0, f - (nt - t))) FROM (SELECT *, (seq + 1) * 133 + {gen.hashed_sql('arc', '(seq + 1)', '3', 2)} % 66 AS nt FROM ch) WHERE seq < 14)"


@query("gen_time_chained", o.sql(CORNER, f"SELECT * FROM (WITH RECURSIVE {CHAIN} SELECT arc, CAST(seq AS INT) AS seq, CAST(t AS BIGINT) AS t, CAST(f AS BIGINT) AS f FROM ch)"))
def _(spark, sf):
    return gen.chained_points(lattice(spark, sf).arcs).select("arc", F.col("seq").cast("int").alias("seq"), F.col("t").cast("bigint").alias("t"), F.col("f").cast("bigint").alias("f"))


@query("gen_toll", o.sql(CORNER, "SELECT arc, CAST(j AS INT) AS seq, CAST(t AS BIGINT) AS t, CAST(w AS BIGINT) AS w FROM ws"))
def _(spark, sf):
    return lattice(spark, sf).arcs.select("arc", F.posexplode("wf").alias("seq", "p")).select("arc", "seq", F.col("p.t").cast("bigint").alias("t"), F.col("p.w").alias("w"))


@query("validate_fifo", o.sql([*CORNER, f"rp AS ({RANDOM})", "nx AS (SELECT arc, t, f, lead(t, 1, 2000) OVER w AS t1, coalesce(lead(f) OVER w, first_value(f) OVER w) AS f1 FROM rp WINDOW w AS (PARTITION BY arc ORDER BY t))"], "SELECT DISTINCT arc, 'fifo' AS rule FROM nx WHERE f1 - f < -(t1 - t)"))
def _(spark, sf):
    arcs = lattice(spark, sf).arcs
    raw = fx.nest_points(gen.random_points(arcs, cap=400).select("arc", "t", "f"), 2000)
    return fx.validate(arcs.drop("tf").join(raw, "arc").select("arc", "u", "v", "tf", F.expr("array(struct(0D AS t, 1L AS w))").alias("wf")), 2000).filter("rule = 'fifo'").select("arc", "rule")


@query("time_pieces", o.sql(CORNER, f"SELECT arc, seq, {o.milli('lo')} AS lo, {o.milli('hi')} AS hi, {o.milli('(f1 - f0) / (hi - lo)')} AS alpha, {o.milli('f0 - (f1 - f0) / (hi - lo) * lo')} AS beta FROM tp"))
def _(spark, sf):
    return fx.time_pieces(lattice(spark, sf).arcs).select("arc", "seq", *(milli(F.col(c)).alias(c) for c in ("lo", "hi", "alpha", "beta")))


@query("toll_pieces", o.sql(CORNER, f"SELECT arc, seq, {o.milli('lo')} AS lo, {o.milli('hi')} AS hi, w FROM wp"))
def _(spark, sf):
    g = lattice(spark, sf)
    return fx.toll_pieces(g.arcs, g.period).select("arc", "seq", milli(F.col("lo")).alias("lo"), milli(F.col("hi")).alias("hi"), "w")


@query("arrival_pieces", o.sql(CORNER, f"SELECT arc, seq, {o.milli('lo')} AS dep_lo, {o.milli('hi + f1')} AS arr_hi, {o.milli('(f1 - f0) / (hi - lo) + 1')} AS slope FROM tp"))
def _(spark, sf):
    return fx.arrival_pieces(lattice(spark, sf).arcs).select("arc", "seq", *(milli(F.col(c)).alias(c) for c in ("dep_lo", "arr_hi", "slope")))


PROBES = "pr AS (SELECT a.arc, x.x FROM arcs a, (SELECT unnest([0.0, 77.5, 1023.25, 2047.5, 5000.125]) AS x) x)"


def probes(g: TDGraph) -> DataFrame:
    return g.arcs.withColumn("x", F.explode(F.array(*[F.lit(x) for x in (0.0, 77.5, 1023.25, 2047.5, 5000.125)])))


PMOD = o.wrapped("pr.x", o.T)


@query("pwl_eval_grid", o.sql([*CORNER, PROBES], f"SELECT pr.arc, {o.milli('pr.x')} AS x, {o.milli(o.arrive('CAST(pr.x AS DOUBLE)', o.T) + ' - pr.x')} AS f FROM pr JOIN tp p ON p.arc = pr.arc AND {PMOD} >= p.lo AND {PMOD} < p.hi"))
def _(spark, sf):
    g = lattice(spark, sf)
    return probes(g).select("arc", milli(F.col("x")).alias("x_"), milli(pwl_eval(F.col("tf"), F.col("x"), g.period)).alias("f")).withColumnRenamed("x_", "x")


@query("step_eval_grid", o.sql([*CORNER, PROBES], f"SELECT pr.arc, {o.milli('pr.x')} AS x, q.w FROM pr JOIN wp q ON q.arc = pr.arc AND {PMOD} >= q.lo AND {PMOD} < q.hi"))
def _(spark, sf):
    g = lattice(spark, sf)
    return probes(g).select("arc", milli(F.col("x")).alias("x_"), step_eval(F.col("wf"), F.col("x"), g.period).alias("w")).withColumnRenamed("x_", "x")


@query("latest_departure_eval", o.sql([*CORNER, PROBES], f"SELECT pr.arc, {o.milli('pr.x')} AS tau, {o.milli('max(k.k * 2048 + p.lo + (pr.x - k.k * 2048 - p.lo - p.f0) * (p.hi - p.lo) / (p.hi + p.f1 - p.lo - p.f0))')} AS dep FROM pr CROSS JOIN (SELECT unnest([-1, 0, 1, 2]) AS k) k JOIN tp p ON p.arc = pr.arc AND pr.x - k.k * 2048 >= p.lo + p.f0 AND pr.x - k.k * 2048 < p.hi + p.f1 GROUP BY pr.arc, pr.x"))
def _(spark, sf):
    g = lattice(spark, sf)
    return probes(g).select("arc", milli(F.col("x")).alias("tau"), milli(latest_departure(F.col("tf"), F.col("x"), g.period)).alias("dep"))


@query("compress_pieces", o.sql(CORNER, f"SELECT arc, seq, {o.milli('lo')} AS lo, {o.milli('hi')} AS hi FROM tp"))
def _(spark, sf):
    # Every piece is cut in two first; joining equal neighbours must give the pieces back.
    p = fx.time_pieces(lattice(spark, sf).arcs)
    mid = (F.col("lo") + F.col("hi")) / 2
    cut = p.withColumn("half", F.explode(F.array(F.lit(0), F.lit(1)))).select("arc", (F.col("seq") * 2 + F.col("half")).alias("seq"), F.when(F.col("half") == 0, F.col("lo")).otherwise(mid).alias("lo"), F.when(F.col("half") == 0, mid).otherwise(F.col("hi")).alias("hi"), "alpha", "beta")
    return fx.compress(cut).select("arc", "seq", milli(F.col("lo")).alias("lo"), milli(F.col("hi")).alias("hi"))


HOPS_SQL = TRIP.replace("epoch(te) - epoch(ts) AS seconds", "floor(epoch(te)) - floor(epoch(ts)) AS seconds")
FIT = f"WITH {HOPS_SQL}, x AS (SELECT u * 20 + v AS arc, minute // 60 AS b, seconds AS f FROM hp), g AS (SELECT arc, b, avg(f) AS f FROM x GROUP BY ALL), a AS (SELECT arc, avg(f) AS f FROM x GROUP BY arc)"


@query("fit_pwl", f"{FIT} SELECT a.arc, CAST(k AS INT) AS seq, CAST(k * 60 AS BIGINT) AS t, CAST(floor(coalesce(g.f, a.f) * 1000 + 0.123) AS BIGINT) AS f FROM a CROSS JOIN range(25) r(k) LEFT JOIN g ON g.arc = a.arc AND g.b = k % 24")
def _(spark, sf):
    h = gr.hops(gr.table(spark, sf, "events"))
    s = h.select((F.col("u") * 20 + F.col("v")).alias("arc"), F.col("minute").alias("t"), F.col("seconds").cast("double").alias("f"))
    return fx.fit_pwl(s, 24, 1440).select("arc", F.posexplode("tf").alias("seq", "p")).select("arc", "seq", F.col("p.t").cast("bigint").alias("t"), F.floor(F.col("p.f") * 1000 + 0.123).alias("f"))


@query("static_bounds", o.sql(o.grid(None), f"SELECT arc, {o.milli('max(f)')} AS hi, {o.milli('min(f)')} AS lo FROM pts GROUP BY arc"))
def _(spark, sf):
    return fx.static_bounds(lattice(spark, sf).arcs).select("arc", milli(F.col("hi_time")).alias("hi"), milli(F.col("lo_time")).alias("lo"))


@query("arc_load", o.sql(o.grid(None), "SELECT arc, CAST((SELECT count(*) FROM tp WHERE tp.arc = arcs.arc) + (SELECT count(*) FROM wp WHERE wp.arc = arcs.arc) AS INT) AS load FROM arcs"))
def _(spark, sf):
    return fx.arc_load(lattice(spark, sf).arcs).select("arc", "load")


AT2 = o.wrapped("p1.y", o.T)


@query("compose_two_hops", o.sql(CQ, f"SELECT a.arc AS a1, b.arc AS a2, {o.milli('p2.x')} AS arr, {o.milli('p2.x - 500.5')} AS time, w1.w + w2.w AS wgh FROM arcs a JOIN arcs b ON b.u = a.v AND b.v <> a.u CROSS JOIN LATERAL (SELECT {o.arrive('CAST(500.5 AS DOUBLE)', o.T)} AS y FROM tp p WHERE p.arc = a.arc AND 500.5 >= p.lo AND 500.5 < p.hi) p1 CROSS JOIN LATERAL (SELECT {o.arrive('p1.y', o.T)} AS x FROM tp p WHERE p.arc = b.arc AND {AT2} >= p.lo AND {AT2} < p.hi) p2 JOIN wp w1 ON w1.arc = a.arc AND 500.5 >= w1.lo AND 500.5 < w1.hi JOIN wp w2 ON w2.arc = b.arc AND {AT2} >= w2.lo AND {AT2} < w2.hi"))
def _(spark, sf):
    g = lattice(spark, sf)
    hop = fx.first_hop(g.arcs, g.period)
    pairs = g.arcs.select(F.col("arc").alias("a1"), F.col("u").alias("u1"), F.col("v").alias("m")).join(g.arcs.select(F.col("arc").alias("a2"), F.col("u").alias("m"), F.col("v").alias("v2")), "m").filter("u1 <> v2")
    one = hop.filter("lo <= 500.5 AND hi > 500.5").withColumnRenamed("arc", "a1").join(pairs.select("a1", "a2"), "a1").select(F.struct("a1", "a2").alias("path"), F.col("a2").alias("next_arc"), "lo", "hi", "arr_lo", "arr_hi", "wgh")
    two = fx.compose(one, hop).filter("lo <= 500.5 AND hi > 500.5")
    arr = F.col("arr_lo") + (F.col("arr_hi") - F.col("arr_lo")) * (500.5 - F.col("lo")) / (F.col("hi") - F.col("lo"))
    return two.select("path.a1", "path.a2", milli(arr).alias("arr"), milli(arr - 500.5).alias("time"), "wgh")


#: An interval of each customer: it begins by the balance and is longer than 100.
OWN = "oq AS (SELECT c_custkey AS query, CAST(abs(CAST(round(c_acctbal * 100) AS BIGINT)) % 1024 AS DOUBLE) AS t1, CAST(abs(CAST(round(c_acctbal * 100) AS BIGINT)) % 1024 + 100 + c_custkey % 400 AS DOUBLE) AS t2 FROM customer)"


def customer_queries(spark: SparkSession, sf: str) -> DataFrame:
    c = gr.table(spark, sf, "customer").selectExpr("c_custkey AS query", "abs(CAST(round(c_acctbal * 100) AS BIGINT)) % 1024 AS t")
    return c.selectExpr("query", "CAST(t AS DOUBLE) AS t1", "CAST(t + 100 + query % 400 AS DOUBLE) AS t2")


@query("split_interval", f"WITH {OWN} SELECT query, CAST(k AS INT) AS slice, {o.milli('t1 + (t2 - t1) / 12 * k')} AS lo, {o.milli('t1 + (t2 - t1) / 12 * (k + 1)')} AS hi FROM oq, range(12) r(k)")
def _(spark, sf):
    return fx.split_interval(customer_queries(spark, sf), 12).select("query", "slice", milli(F.col("lo")).alias("lo"), milli(F.col("hi")).alias("hi"))


# ---- searches -------------------------------------------------------------------------------

TASKS = "SELECT * FROM (VALUES (CAST(1 AS BIGINT), CAST(0 AS BIGINT), CAST(100 AS DOUBLE)), (2, 3, 2000)) v(task, node, arr)"


def tasks(spark: SparkSession, rows=((1, 0, 100.0), (2, 3, 2000.0))) -> DataFrame:
    return spark.createDataFrame(list(rows), "task bigint, node bigint, t double")


@query("earliest_arrival_grid", o.sql([*CORNER, *o.forward(TASKS, 10)], f"SELECT task, node, {o.milli('arr')} AS arr FROM r10"))
def _(spark, sf):
    return search.earliest_arrival(lattice(spark, sf), tasks(spark), max_rounds=10, engine="frames").select("task", "node", milli(F.col("arr")).alias("arr"))


@query("earliest_arrival_trade", o.sql([*o.trade(), *o.forward(TASKS, 26, 768)], f"SELECT task, node, {o.milli('arr')} AS arr FROM r26"))
def _(spark, sf):
    return search.earliest_arrival(traded(spark, sf), tasks(spark)).select("task", "node", milli(F.col("arr")).alias("arr"))


TRIP20 = [HOPS_SQL, *o.trip(20)]
TRIPTASKS = "SELECT * FROM (VALUES (CAST(1 AS BIGINT), CAST(0 AS BIGINT), CAST(480 AS DOUBLE), CAST(0 AS BIGINT), CAST([] AS BIGINT[])), (2, 5, 1200, 0, [])) v(task, node, arr, wgh, path)"


@query("earliest_arrival_trip", o.sql([*TRIP20, *o.routes_on(TRIPTASKS, 6, 1440, "e")], f"SELECT task, node, {o.milli('arr')} AS arr, wgh FROM e6"))
def _(spark, sf):
    g = gr.trip_graph(spark, sf)
    return search.earliest_arrival(g, tasks(spark, ((1, 0, 480.0), (2, 5, 1200.0)))).select("task", "node", milli(F.col("arr")).alias("arr"), "wgh")


BTASKS = "SELECT * FROM (VALUES (CAST(1 AS BIGINT), CAST(0 AS BIGINT), CAST(1500 AS DOUBLE)), (2, 3, 2500)) v(task, node, dep)"


@query("latest_start_grid", o.sql([*CORNER, *o.backward(BTASKS, 10)], f"SELECT task, node, {o.milli('dep')} AS dep FROM b10"))
def _(spark, sf):
    return search.latest_start(lattice(spark, sf), tasks(spark, ((1, 0, 1500.0), (2, 3, 2500.0))), max_rounds=10, engine="frames").select("task", "node", milli(F.col("dep")).alias("dep"))


@query("latest_departure_path", o.sql([*CQ, *o.backward("SELECT query AS task, d AS node, t2 + 300 AS dep FROM qq", 24)], f"SELECT query, {o.milli('dep')} AS dep FROM b24 JOIN qq ON task = query AND node = s"))
def _(spark, sf):
    q = corner_queries(spark, sf).withColumn("by", F.col("t2") + 300)
    return search.latest_departure_path(lattice(spark, sf), q, "by").select("query", milli(F.col("dep")).alias("dep"))


STASKS = "SELECT CAST(1 AS BIGINT) AS task, CAST(0 AS BIGINT) AS node, CAST(0 AS DOUBLE) AS cost"


@query("static_shortest_hi", o.sql([*CORNER, *o.static(STASKS, 24, "max(f)")], f"SELECT task, node, {o.milli('cost')} AS cost FROM s24"))
def _(spark, sf):
    return search.static_shortest(lattice(spark, sf), tasks(spark, ((1, 0, 0.0),)), "hi_time", max_rounds=24, engine="frames").select("task", "node", milli(F.col("cost")).alias("cost"))


@query("static_shortest_lo", o.sql([*CORNER, *o.static(STASKS, 16, "min(f)")], f"SELECT task, node, {o.milli('cost')} AS cost FROM s16"))
def _(spark, sf):
    return search.static_shortest(lattice(spark, sf), tasks(spark, ((1, 0, 0.0),)), "lo_time", max_rounds=16, engine="frames").select("task", "node", milli(F.col("cost")).alias("cost"))


HOPSQL = ["h0 AS (SELECT CAST(0 AS BIGINT) AS node, 0 AS hops)"] + [f"h{i} AS MATERIALIZED (SELECT node, min(hops) AS hops FROM (SELECT * FROM h{i - 1} UNION ALL SELECT a.v, hops + 1 FROM h{i - 1} JOIN arcs a ON a.u = node) GROUP BY node)" for i in range(1, 11)]


@query("nodes_at_hops", o.sql([*o.grid(None), *HOPSQL], "SELECT node, CAST(hops AS INT) AS hops FROM h10"))
def _(spark, sf):
    return search.nodes_at_hops(lattice(spark, sf), tasks(spark, ((1, 0, 0.0),)).select("task", "node"), 10).select("node", "hops")


@query("reachable", "SELECT CAST(query AS BIGINT) AS query FROM (VALUES (1), (3)) v(query)")
def _(spark, sf):
    q = literal_queries(spark, [(1, 0, 3, 0, 40, 7), (2, 3, 0, 0, 40, 7), (3, 1, 2, 0, 40, None), (4, 0, 99, 0, 40, None)])
    return search.reachable(tiny(spark), q, 10).select("query")


@query("edge_betweenness")
def _(spark, sf):
    g = lattice(spark, sf)
    return search.edge_betweenness(g, g.arcs.select(F.col("u").alias("node")).distinct(), "hi_time")


WAYS = [f"n{i + 1} AS MATERIALIZED (SELECT n.task, a.v AS node, sum(n.ways) AS ways FROM n{i} n JOIN on_ a ON a.task = n.task AND a.u = n.node GROUP BY ALL)" for i in range(6)]
BETWEEN = [
    *o.trade(), *o.static("SELECT DISTINCT u AS task, u AS node, CAST(0 AS DOUBLE) AS cost FROM arcs", 6, "max(f)"),
    "on_ AS MATERIALIZED (SELECT x.task, a.arc, a.u, a.v FROM arcs a JOIN price USING (arc) JOIN s6 x ON x.node = a.u JOIN s6 y ON y.task = x.task AND y.node = a.v WHERE x.cost + price = y.cost)",
    "n0 AS (SELECT DISTINCT task, task AS node, CAST(1 AS DOUBLE) AS ways FROM s6)", *WAYS,
    "ways AS MATERIALIZED (SELECT task, node, sum(ways) AS ways FROM (" + " UNION ALL ".join(f"SELECT * FROM n{i}" for i in range(7)) + ") GROUP BY ALL)",
]


# Of all shortest paths from x to z, those over the arc (u, v) are the ways from x to u times the ways from v to z.
@query("edge_betweenness_trade", o.sql(BETWEEN, f"SELECT o.arc, {o.milli('sum(wu.ways * wz.ways / wx.ways)')} AS score FROM on_ o JOIN price USING (arc) JOIN ways wu ON wu.task = o.task AND wu.node = o.u JOIN s6 dz ON dz.task = o.v JOIN s6 dx ON dx.task = o.task AND dx.node = dz.node JOIN s6 du ON du.task = o.task AND du.node = o.u JOIN ways wz ON wz.task = o.v AND wz.node = dz.node JOIN ways wx ON wx.task = o.task AND wx.node = dz.node WHERE du.cost + price + dz.cost = dx.cost GROUP BY o.arc"))
def _(spark, sf):
    g = traded(spark, sf)
    return search.edge_betweenness(g, g.arcs.select(F.col("u").alias("node")).distinct(), "hi_time").select("arc", milli(F.col("score")).alias("score"))


@query("traverse_paths", o.sql([*CORNER, *o.labels("SELECT arc AS task, u AS node, CAST(300 AS DOUBLE) AS arr, CAST(0 AS BIGINT) AS wgh, CAST(NULL AS BIGINT) AS delta FROM arcs", 1)], f"SELECT a.arc, {o.milli('l.arr')} AS arr, l.wgh FROM l1 l JOIN arcs a ON a.arc = l.task AND a.v = l.node"))
def _(spark, sf):
    g = lattice(spark, sf)
    return search.traverse(g, g.arcs.select("arc", F.array("arc").alias("path"), F.lit(300.0).alias("t")), "frames").select("arc", milli(F.col("arr")).alias("arr"), "wgh")


# ---- point queries --------------------------------------------------------------------------

POINT = "SELECT query AS task, s AS node, t1 AS arr, CAST(0 AS BIGINT) AS wgh, delta FROM qq"
BEST = "SELECT task AS query, " + o.milli("min(arr)") + " AS arr FROM lab JOIN qq ON query = task AND node = d GROUP BY task"


@query("point_csp_exact", o.sql([*CQ, *o.labels(POINT, HOPS)], BEST))
def _(spark, sf):
    return point_csp(lattice(spark, sf), corner_queries(spark, sf), "same_arrival", max_hops=HOPS).select("query", milli(F.col("arr")).alias("arr"))


@query("point_csp_exact_frames", o.sql([*CQ, *o.labels(POINT, HOPS)], BEST))
def _(spark, sf):
    return point_csp(lattice(spark, sf), corner_queries(spark, sf), "same_arrival", max_hops=HOPS, engine="frames").select("query", milli(F.col("arr")).alias("arr"))


SWEEP = "sw AS (SELECT query * 100 + x AS query, s, d, t1, t2, CAST(x AS BIGINT) AS delta FROM qq, (SELECT unnest([30, 45, 60, 75, 90]) AS x))"


@query("point_csp_budget_sweep", o.sql([*CQ, SWEEP, *o.labels("SELECT query AS task, s AS node, t1 AS arr, CAST(0 AS BIGINT) AS wgh, delta FROM sw", HOPS)], f"SELECT task AS query, {o.milli('min(arr)')} AS arr FROM lab JOIN sw ON query = task AND node = d GROUP BY task"))
def _(spark, sf):
    q = corner_queries(spark, sf).withColumn("delta", F.explode(F.array(*[F.lit(x).cast("bigint") for x in (30, 45, 60, 75, 90)]))).withColumn("query", F.col("query") * 100 + F.col("delta"))
    return point_csp(lattice(spark, sf), q, "same_arrival", max_hops=HOPS).select("query", milli(F.col("arr")).alias("arr"))


@query("point_csp_unbounded", o.sql([*CQ, *o.forward("SELECT query AS task, s AS node, t1 AS arr FROM qq", 24)], f"SELECT query, {o.milli('arr')} AS arr FROM r24 JOIN qq ON query = task AND node = d"))
def _(spark, sf):
    q = corner_queries(spark, sf).withColumn("delta", F.lit(None).cast("bigint"))
    return point_csp(lattice(spark, sf), q).select("query", milli(F.col("arr")).alias("arr"))


FROZEN = ["fz AS MATERIALIZED (SELECT a.arc, a.u, a.v, (SELECT max(f) FROM pts WHERE pts.arc = a.arc) AS f, (SELECT max(w) FROM wp WHERE wp.arc = a.arc) AS w FROM arcs a)", "z0 AS MATERIALIZED (SELECT query, s AS node, t1 AS arr, CAST(0 AS BIGINT) AS wgh FROM qq)"]
for _i in range(HOPS):
    FROZEN.append(f"z{_i + 1} AS MATERIALIZED (SELECT query, node, arr, min(wgh) AS wgh FROM (SELECT z.query, fz.v AS node, z.arr + fz.f AS arr, z.wgh + fz.w AS wgh FROM z{_i} z JOIN fz ON fz.u = z.node) GROUP BY ALL)")
FROZEN.append("za AS (" + " UNION ALL ".join(f"SELECT * FROM z{_i}" for _i in range(HOPS + 1)) + ")")


@query("point_csp_static", o.sql([*CQ, *FROZEN], f"SELECT query, {o.milli('min(arr)')} AS arr FROM za JOIN qq USING (query) WHERE node = d AND wgh <= 2 * delta GROUP BY query"))
def _(spark, sf):
    q = corner_queries(spark, sf).withColumn("delta", F.col("delta") * 2)
    return point_csp(frozen(lattice(spark, sf), "hi"), q, max_hops=HOPS).select("query", milli(F.col("arr")).alias("arr"))


LEAST = ["fz AS MATERIALIZED (SELECT a.arc, a.u, a.v, (SELECT min(f) FROM pts WHERE pts.arc = a.arc) AS f, (SELECT min(w) FROM wp WHERE wp.arc = a.arc) AS w FROM arcs a)", "z0 AS MATERIALIZED (SELECT query, s AS node, t1 AS arr, CAST(0 AS BIGINT) AS wgh, CAST([] AS BIGINT[]) AS path FROM qq)"]
for _i in range(HOPS):
    LEAST.append(f"z{_i + 1} AS MATERIALIZED (SELECT query, node, arr, wgh, min(path) AS path FROM (SELECT z.query, fz.v AS node, z.arr + fz.f AS arr, z.wgh + fz.w AS wgh, list_append(z.path, fz.arc) AS path FROM z{_i} z JOIN fz ON fz.u = z.node JOIN qq ON qq.query = z.query WHERE z.wgh + fz.w <= qq.delta) GROUP BY ALL)")
LEAST.append("zb AS MATERIALIZED (SELECT query, min({'a': arr, 'w': wgh, 'p': path}) AS m FROM (" + " UNION ALL ".join(f"SELECT * FROM z{_i}" for _i in range(HOPS + 1)) + ") JOIN qq USING (query) WHERE node = d GROUP BY query)")


# Pareto pruning is exact where nothing changes in time.
@query("point_csp_pareto", o.sql([*CQ, *LEAST], f"SELECT query, {o.milli('m.a')} AS arr, m.w AS wgh, CAST(len(m.p) AS INT) AS hops, 'ok' AS status FROM zb"))
def _(spark, sf):
    return point_csp(frozen(lattice(spark, sf), "lo"), corner_queries(spark, sf), "pareto", max_hops=HOPS).select("query", milli(F.col("arr")).alias("arr"), "wgh", F.size("path").alias("hops"), "status")


@query("point_csp_toll_first", o.sql([*CQ, *LEAST[:-1], "zt AS (SELECT query, min({'w': wgh, 'a': arr}) AS m FROM (" + " UNION ALL ".join(f"SELECT * FROM z{_i}" for _i in range(HOPS + 1)) + ") JOIN qq USING (query) WHERE node = d GROUP BY query)"], f"SELECT query, {o.milli('m.a')} AS arr, m.w AS wgh FROM zt"))
def _(spark, sf):
    return point_csp(frozen(lattice(spark, sf), "lo"), corner_queries(spark, sf), "pareto", max_hops=HOPS, priority="toll").select("query", milli(F.col("arr")).alias("arr"), "wgh")


@query("static_csp_baseline", o.sql([*CQ, *LEAST, *o.walk("SELECT zb.query AS key, t1 AS arr, CAST(0 AS BIGINT) AS wgh, m.p AS path FROM zb JOIN qq ON qq.query = zb.query", HOPS, o.T, "sw")], f"SELECT zb.query, {o.milli('m.a')} AS static_arr, {o.milli('x.arr')} AS arr, x.wgh FROM zb JOIN sw{HOPS} x ON x.key = zb.query"))
def _(spark, sf):
    return static_csp(lattice(spark, sf), corner_queries(spark, sf), "lo", max_hops=HOPS).select("query", milli(F.col("static_arr")).alias("static_arr"), milli(F.col("arr")).alias("arr"), "wgh")


@query("point_csp_epsilon")
def _(spark, sf):
    return point_csp(lattice(spark, sf), corner_queries(spark, sf), epsilon=0.1).select("query", milli(F.col("arr")).alias("arr"), "wgh", "labels")


@query("point_csp_lagrange")
def _(spark, sf):
    return point_csp_lagrange(frozen(lattice(spark, sf), "hi"), corner_queries(spark, sf).withColumn("delta", F.col("delta") * 2)).select("query", milli(F.col("arr")).alias("arr"), "wgh")


TWO = ["y0 AS MATERIALIZED (SELECT CAST(0 AS BIGINT) AS node, CAST(100 AS DOUBLE) AS arr, CAST(0 AS BIGINT) AS road, CAST(0 AS BIGINT) AS ferry)"]
for _i in range(4):
    _w = o.wrapped("r.arr", o.T)
    TWO.append(f"y{_i + 1} AS MATERIALIZED (SELECT DISTINCT a.v AS node, {o.arrive('r.arr', o.T)} AS arr, r.road + q.w AS road, r.ferry + 21 - q.w AS ferry FROM y{_i} r JOIN arcs a ON a.u = r.node JOIN tp p ON p.arc = a.arc AND {_w} >= p.lo AND {_w} < p.hi JOIN wp q ON q.arc = a.arc AND {_w} >= q.lo AND {_w} < q.hi WHERE r.road + q.w <= 60 AND r.ferry + 21 - q.w <= 60)")


@query("point_csp_budgets", o.sql([*CORNER, *TWO], f"SELECT CAST(1 AS BIGINT) AS query, {o.milli('min(arr)')} AS arr FROM (" + " UNION ALL ".join(f"SELECT * FROM y{i}" for i in range(5)) + "), dim WHERE node = 2 + width"))
def _(spark, sf):
    g = lattice(spark, sf)
    tolls = g.arcs.select("arc", F.lit("road").alias("cat"), "wf").union(g.arcs.select("arc", F.lit("ferry").alias("cat"), F.transform("wf", lambda p: F.struct(p["t"].alias("t"), (21 - p["w"]).alias("w")))))
    w = width(spark, sf)
    q = spark.createDataFrame([(1, 0, 2 + w, 100.0, {"road": 60, "ferry": 60})], "query bigint, s bigint, d bigint, t1 double, budgets map<string,bigint>")
    return point_csp_budgets(g, tolls, q, 4).select("query", milli(F.col("arr")).alias("arr"))


# ---- interval queries -----------------------------------------------------------------------

#: Queries over the trade graph, and the hops that its best routes keep to.
TRADE_Q = ((1, 0, 7, 100.0, 200.0, None), (2, 3, 11, 300.0, 380.0, 12), (3, 5, 20, 700.0, 800.0, 7))
TRADE_HOPS = 4
WHOLE = IntervalPlan(corridor=False)
TRADE = [*o.trade(), "qq AS (SELECT CAST(query AS BIGINT) AS query, CAST(s AS BIGINT) AS s, CAST(d AS BIGINT) AS d, CAST(t1 AS DOUBLE) AS t1, CAST(t2 AS DOUBLE) AS t2, CAST(delta AS BIGINT) AS delta FROM (VALUES " + ", ".join(f"({q}, {x}, {y}, {a}, {b}, {'NULL' if c is None else c})" for q, x, y, a, b, c in TRADE_Q) + ") v(query, s, d, t1, t2, delta))"]
BY_TIME, BY_TOLL = ([*TRADE, *o.found(TRADE_HOPS, 768, source, name)] for source, name in (("tp", "tc"), ("wp", "wc")))
TWICE = [*BY_TIME, *BY_TOLL[len(TRADE) :], *o.valid(TRADE_HOPS, 768, "tc"), *o.valid(TRADE_HOPS, 768, "wc")]
ANSWER = o.sql([*TWICE, *o.answered(TRADE_HOPS, 768, "SELECT query, t1 + k / 15.0 * (t2 - t1) AS t FROM qq, range(16) r(k)")], f"SELECT query, {o.milli('t')} AS t, {o.milli('arr')} AS arr FROM ans")


def trade_queries(spark: SparkSession) -> DataFrame:
    return literal_queries(spark, list(TRADE_Q))


def told(c: DataFrame, *more: str) -> DataFrame:
    """Candidates as comparable rows."""
    return c.select("query", "arc", "seq", *(milli(F.col(x)).alias(x) for x in ("t", "lst", "eat")), *more)


CAND = f"query, arc, seq, {o.milli('t')} AS t, {o.milli('lst')} AS lst, {o.milli('eat')} AS eat"


@query("relevant_breakpoints", o.sql(BY_TIME, f"SELECT query, arc, seq, {o.milli('t')} AS t FROM tcb"))
def _(spark, sf):
    return relevant_breakpoints(traded(spark, sf), trade_queries(spark), corridor=False).select("query", "arc", "seq", milli(F.col("t")).alias("t"))


@query("candidates_time", o.sql(BY_TIME, f"SELECT {CAND}, wgh, array_to_string(path, '>') AS path FROM tc"))
def _(spark, sf):
    return told(candidates(traded(spark, sf), trade_queries(spark), "time", WHOLE), "wgh", F.concat_ws(">", "path").alias("path"))


@query("candidates_toll", o.sql(BY_TOLL, f"SELECT {CAND}, wgh, array_to_string(path, '>') AS path FROM wc"))
def _(spark, sf):
    return told(candidates(traded(spark, sf), trade_queries(spark), "toll", WHOLE), "wgh", F.concat_ws(">", "path").alias("path"))


@query("candidates_grid")
def _(spark, sf):
    return told(candidates(lattice(spark, sf), corner_queries(spark, sf), "toll"), "wgh")


#: One query over the 20 places of the events, and the arcs that its best routes keep to.
PLACES = [HOPS_SQL, *o.trip(20), "qq AS (SELECT CAST(7 AS BIGINT) AS query, CAST(0 AS BIGINT) AS s, CAST(3 AS BIGINT) AS d, CAST(480 AS DOUBLE) AS t1, CAST(540 AS DOUBLE) AS t2, CAST(NULL AS BIGINT) AS delta)", *o.found(6, 1440, "tp", "tc")]


@query("candidates_tiny", o.sql(PLACES, f"SELECT arc, {o.milli('lst')} AS lst, {o.milli('eat')} AS eat, wgh FROM tc"))
def _(spark, sf):
    q = literal_queries(spark, [(7, 0, 3, 480, 540, None)])
    c = candidates(gr.trip_graph(spark, sf), q, "time", WHOLE)
    return c.select("arc", milli(F.col("lst")).alias("lst"), milli(F.col("eat")).alias("eat"), "wgh")


@query("validated_points_tiny", values([(0, 0, 16, 6), (0, 16, 32, 10), (0, 40, 56, 3), (2, 0, 20, 2)], "arc, lst, eat, wgh"))
def _(spark, sf):
    c = candidates(tiny(spark), tiny_queries(spark).filter("query = 7"), "time", IntervalPlan(corridor=False))
    return validate_points(tiny(spark), settle(c)).select("arc", F.col("lst").cast("bigint").alias("lst"), F.col("eat").cast("bigint").alias("eat"), "wgh")


@query("wpoints_tiny", values([(0, 0, 16, 6), (0, 16, 32, 10), (1, 20, 40, 7), (0, 32, 52, 3), (2, 0, 20, 2)], "arc, lst, eat, wgh"))
def _(spark, sf):
    c = candidates(tiny(spark), tiny_queries(spark).filter("query = 7"), "toll", IntervalPlan(corridor=False))
    return validate_points(tiny(spark), settle(c)).select("arc", F.col("lst").cast("bigint").alias("lst"), F.col("eat").cast("bigint").alias("eat"), "wgh")


@query("wpoints", o.sql([*BY_TOLL, *o.valid(TRADE_HOPS, 768, "wc")], f"SELECT {CAND}, wgh FROM wcv"))
def _(spark, sf):
    g = traded(spark, sf)
    return told(validate_points(g, settle(candidates(g, trade_queries(spark), "toll", WHOLE))), "wgh")


@query("validated_points", o.sql([*BY_TIME, *o.valid(TRADE_HOPS, 768, "tc")], f"SELECT {CAND}, wgh FROM tcv"))
def _(spark, sf):
    g = traded(spark, sf)
    return told(validate_points(g, settle(candidates(g, trade_queries(spark), "time", WHOLE))), "wgh")


@query("validated_skyline", o.sql([*BY_TIME, *o.valid(TRADE_HOPS, 768, "tc", "w.arr <= c.eat AND w.wgh <= c.wgh AND (w.arr < c.eat OR w.wgh < c.wgh)")], f"SELECT {CAND}, wgh FROM tcv"))
def _(spark, sf):
    g = traded(spark, sf)
    return told(validate_points(g, settle(candidates(g, trade_queries(spark), "time", WHOLE)), "skyline", engine="frames"), "wgh")


@query("candidate_groups", o.sql(TWICE, "SELECT query, array_to_string(path, '>') AS path, CAST(sum(n) AS BIGINT) AS points FROM (SELECT query, path, count(*) AS n FROM tcv GROUP BY ALL UNION ALL SELECT query, path, count(*) FROM wcv GROUP BY ALL) GROUP BY query, path"))
def _(spark, sf):
    r = interval_query(traded(spark, sf), trade_queries(spark), WHOLE)
    per = r.points.select("query", "grp").unionAll(r.wpoints.select("query", "grp")).groupBy("query", "grp").agg(F.count("*").alias("points"))
    return per.join(r.groups, ["query", "grp"]).select("query", F.concat_ws(">", "path").alias("path"), "points")


@query("interval_trade", ANSWER)
def _(spark, sf):
    q = trade_queries(spark)
    return sampled(arrival_function(traded(spark, sf), q, WHOLE), sample_times(q, 16, even=True))


@query("path_functions_frames", ANSWER)
def _(spark, sf):
    """Compositions by joins, for graphs of any size, of the paths that the heuristic keeps."""
    g, q = traded(spark, sf), trade_queries(spark)
    r = interval_query(g, q, WHOLE)
    live = r.points.select("query", "grp").union(r.wpoints.select("query", "grp")).distinct()
    pairs = path_functions(g, q, r.groups.join(live, ["query", "grp"], "left_semi"), "frames")
    return sampled(fx.lower_envelope(settle(within_budget(pairs, q), "pairs")), sample_times(q, 16, even=True))


@query("interval_instant", o.sql([*TRADE, *o.labels("SELECT query AS task, s AS node, t1 AS arr, CAST(0 AS BIGINT) AS wgh, delta FROM qq", 3, 768)], f"SELECT query, {o.milli('t1')} AS lo, {o.milli('t1')} AS hi, {o.milli('min(lab.arr)')} AS arr FROM lab JOIN qq ON task = query AND node = d GROUP BY query, t1 UNION ALL SELECT 9, 5000, 9000, 5000"))
def _(spark, sf):
    """Intervals of one instant are point queries, and s = d is where one is already."""
    own = literal_queries(spark, [(9, 4, 4, 5, 9, 0)])
    f = arrival_function(traded(spark, sf), trade_queries(spark).withColumn("t2", F.col("t1")).union(own))
    return f.select("query", *(milli(F.col(c)).alias(c) for c in ("lo", "hi")), milli(F.col("arr_lo")).alias("arr"))


@query("interval_tiny", values([(7, t * 1000, a * 1000) for t, a in zip(TINY_T, TINY_7)] + [(5, t * 1000, a * 1000) for t, a in zip(TINY_T, TINY_5_HEURISTIC)], "query, t, arr"))
def _(spark, sf):
    return sampled(arrival_function(tiny(spark), tiny_queries(spark), corridor=False), tiny_times(spark))


@query("interval_tiny_polyline", values([(7, t * 1000, a * 1000) for t, a in zip(TINY_T, TINY_7_POLYLINE)], "query, t, arr"))
def _(spark, sf):
    q = tiny_queries(spark).filter("query = 7")
    return sampled(arrival_function(tiny(spark), q, pieces="polyline", corridor=False), tiny_times(spark).filter("query = 7"))


SHORT = f"SELECT query, {o.milli('m.dep')} AS dep, {o.milli('m.t')} AS duration FROM (SELECT query, min({{'t': eat - lst, 'dep': lst}}) AS m FROM (SELECT query, lst, eat FROM tc UNION ALL SELECT qq.query, t1, x.arr FROM qq JOIN tcr{TRADE_HOPS} x ON x.task = qq.query * 2 AND x.node = qq.d UNION ALL SELECT qq.query, t2, y.arr FROM qq JOIN tcr{TRADE_HOPS} y ON y.task = qq.query * 2 + 1 AND y.node = qq.d) GROUP BY query)"


@query("shortest_duration", o.sql(BY_TIME, SHORT))
def _(spark, sf):
    return search.shortest_duration(traded(spark, sf), trade_queries(spark).withColumn("delta", F.lit(None).cast("bigint"))).select("query", milli(F.col("dep")).alias("dep"), milli(F.col("duration")).alias("duration"))


@query("interval_pieces")
def _(spark, sf):
    return interval_query(lattice(spark, sf), corner_queries(spark, sf)).pairs.select("query", milli(F.col("lo")).alias("lo"), milli(F.col("hi")).alias("hi"), milli(F.col("arr_lo")).alias("arr_lo"), "wgh")


@query("interval_sampled")
def interval_sampled(spark, sf):
    """The flagship: the heuristic's arrival function on the lattice, at evenly spaced departures."""
    q = corner_queries(spark, sf)
    return sampled(arrival_function(lattice(spark, sf), q), sample_times(q, 16, even=True))


EVEN = "ev AS (SELECT query * 1000 + k AS task, query, s, d, delta, t1 + k / 15.0 * (t2 - t1) AS t FROM qq, range(16) r(k) WHERE query < 3)"


@query("interval_exact_sampled", o.sql([*CQ, EVEN, *o.labels("SELECT task, s AS node, t AS arr, CAST(0 AS BIGINT) AS wgh, delta FROM ev", 7)], f"SELECT ev.query, {o.milli('ev.t')} AS t, {o.milli('min(lab.arr)')} AS arr FROM lab JOIN ev ON ev.task = lab.task AND ev.d = lab.node GROUP BY ev.query, ev.t"))
def _(spark, sf):
    q = corner_queries(spark, sf).filter("query < 3")
    return exact_at(lattice(spark, sf), q, sample_times(q, 16, even=True), max_hops=7).select("query", milli(F.col("t")).alias("t"), milli(F.col("arr")).alias("arr"))


@query("exact_label_setting", values([(q, t * 1000, a * 1000) for q, row in ((7, TINY_7), (5, TINY_5)) for t, a in zip(TINY_T, row)], "query, t, arr"))
def _(spark, sf):
    return sampled(exact_arrival_function(tiny(spark), tiny_queries(spark), 5), tiny_times(spark))


@query("exact_label_setting_grid", o.sql([*CQ, "ev AS (SELECT 1000 + k AS task, query, s, d, delta, t1 + k / 15.0 * (t2 - t1) AS t FROM qq, range(16) r(k) WHERE query = 1)", *o.labels("SELECT task, s AS node, t AS arr, CAST(0 AS BIGINT) AS wgh, delta FROM ev", 6)], f"SELECT ev.query, {o.milli('ev.t')} AS t, {o.milli('min(lab.arr)')} AS arr FROM lab JOIN ev ON ev.task = lab.task AND ev.d = lab.node GROUP BY ev.query, ev.t"))
def _(spark, sf):
    q = corner_queries(spark, sf).filter("query = 1")
    return sampled(exact_arrival_function(lattice(spark, sf), q, 6), sample_times(q, 16, even=True))


SIMPLE = ["w0 AS (SELECT query, s AS node, t, t AS arr, CAST(0 AS BIGINT) AS wgh, d, delta, [s] AS seen FROM qq, (SELECT unnest([0, 5, 10, 15]) AS k), LATERAL (SELECT t1 + k / 15.0 * (t2 - t1) AS t) x)"]
for _i in range(3):
    _w = o.wrapped("r.arr", 768)
    SIMPLE.append(f"w{_i + 1} AS MATERIALIZED (SELECT * FROM (SELECT r.query, a.v AS node, r.t, {o.arrive('r.arr', 768)} AS arr, r.wgh + q.w AS wgh, r.d, r.delta, list_append(r.seen, a.v) AS seen FROM w{_i} r JOIN arcs a ON a.u = r.node AND r.node <> r.d AND NOT list_contains(r.seen, a.v) JOIN tp p ON p.arc = a.arc AND {_w} >= p.lo AND {_w} < p.hi JOIN wp q ON q.arc = a.arc AND {_w} >= q.lo AND {_w} < q.hi) WHERE delta IS NULL OR wgh <= delta)")


@query("brute_force", o.sql([*TRADE, *SIMPLE], f"SELECT query, {o.milli('t')} AS t, {o.milli('min(arr)')} AS arr FROM (" + " UNION ALL ".join(f"SELECT query, t, arr FROM w{i} WHERE node = d" for i in range(4)) + ") GROUP BY query, t"))
def _(spark, sf):
    q = trade_queries(spark)
    return brute_force(traded(spark, sf), q, sample_times(q, 4, even=True), 3).select("query", milli(F.col("t")).alias("t"), milli(F.col("arr")).alias("arr"))


@query("opoint_region", o.sql(BY_TIME, f"SELECT tc.query, tc.arc, tc.seq, {o.milli('t')} AS t, {o.milli('lst')} AS lst, {o.milli('eat')} AS eat, {o.milli('y.arr')} AS td FROM tc JOIN qq ON qq.query = tc.query JOIN tcr{TRADE_HOPS} y ON y.task = tc.query * 2 + 1 AND y.node = qq.d"))
def _(spark, sf):
    q = trade_queries(spark).withColumn("delta", F.lit(None).cast("bigint"))
    return told(opoint_region(traded(spark, sf), q, WHOLE), milli(F.col("td")).alias("td"))


@query("opoints_exact")
def _(spark, sf):
    return points_exact(tiny(spark), tiny_queries(spark)).select("query", "arc", milli(F.col("dep")).alias("dep"), milli(F.col("arr")).alias("arr"), "wgh")


@query("wpoints_exact")
def _(spark, sf):
    return points_exact(tiny(spark), tiny_queries(spark), "toll").select("query", "arc", milli(F.col("dep")).alias("dep"), milli(F.col("arr")).alias("arr"), "wgh")


SEGS = "sg AS (SELECT custkey // 8 AS query, custkey AS grp, custkey % 50 AS lo, custkey % 50 + 10 + custkey % 31 AS hi, 100 + bal % 97 AS a0, 100 + bal % 97 + (custkey % 5) * (10 + custkey % 31) AS a1 FROM (SELECT c_custkey AS custkey, abs(CAST(round(c_acctbal * 100) AS BIGINT)) AS bal FROM customer))"


def segments(spark: SparkSession, sf: str) -> DataFrame:
    c = gr.table(spark, sf, "customer").selectExpr("c_custkey AS k", "abs(CAST(round(c_acctbal * 100) AS BIGINT)) AS bal")
    return c.selectExpr("CAST(floor(k / 8) AS BIGINT) AS query", "k AS grp", "CAST(k % 50 AS DOUBLE) AS lo", "CAST(k % 50 + 10 + k % 31 AS DOUBLE) AS hi", "CAST(100 + bal % 97 AS DOUBLE) AS arr_lo", "CAST(100 + bal % 97 + (k % 5) * (10 + k % 31) AS DOUBLE) AS arr_hi", "k % 3 AS wgh")


@query("lower_envelope", f"WITH {SEGS}, tt AS (SELECT query, k + 0.3125 AS t FROM range(90) r(k), (SELECT DISTINCT query FROM sg)) SELECT query, {o.milli('t')} AS t, {o.milli('min(a0 + (a1 - a0) * (t - lo) / (hi - lo))')} AS arr FROM tt JOIN sg USING (query) WHERE t >= lo AND t <= hi GROUP BY query, t")
def _(spark, sf):
    s = segments(spark, sf)
    times = s.select("query").distinct().withColumn("t", F.explode(F.transform(F.sequence(F.lit(0), F.lit(89)), lambda k: k + 0.3125)))
    return sampled(fx.lower_envelope(s), times)


ENV = [
    SEGS, "sl AS (SELECT *, (a1 - a0) / (hi - lo) AS slope FROM sg)",
    "cx AS (SELECT * FROM (SELECT a.query, a.lo + (b.a0 + b.slope * (a.lo - b.lo) - a.a0) / (a.slope - b.slope) AS t, greatest(a.lo, b.lo) AS l, least(a.hi, b.hi) AS h FROM sl a JOIN sl b ON a.query = b.query AND a.slope > b.slope AND a.lo < b.hi AND b.lo < a.hi) WHERE t > l AND t < h)",
    "mk AS (SELECT query, t, max(c) AS c FROM (SELECT query, CAST(lo AS DOUBLE) AS t, 0 AS c FROM sl UNION ALL SELECT query, hi, 0 FROM sl UNION ALL SELECT query, t, 1 FROM cx) GROUP BY query, t)",
    "ce AS (SELECT query, t AS x0, lead(t) OVER (PARTITION BY query ORDER BY t) AS x1, c FROM mk)",
    "wi AS (SELECT ce.query, x0, x1, c, min({'v': a0 + slope * ((x0 + x1) / 2 - lo), 'w': grp % 3, 'g': grp, 'a': a0 + slope * (x0 - lo)}) AS m FROM ce JOIN sl ON sl.query = ce.query AND lo <= x0 AND hi >= x1 WHERE x1 IS NOT NULL GROUP BY ALL)",
    "wl AS (SELECT *, lag(m.g) OVER (PARTITION BY query ORDER BY x0) AS g0 FROM wi)",
]


@query("ipoints", o.sql(ENV, f"SELECT query, {o.milli('x0')} AS t, {o.milli('m.a')} AS arr FROM wl WHERE c = 1 AND g0 <> m.g"))
def _(spark, sf):
    return fx.lower_envelope(segments(spark, sf)).filter("cross = 1").select("query", milli(F.col("lo")).alias("t"), milli(F.col("arr_lo")).alias("arr"))


SKY = "pt AS (SELECT o_custkey % 50 AS k, o_orderkey AS id, o_orderkey % 997 AS arr, o_custkey * 31 % 101 AS wgh FROM orders)"


@query("skyline", f"WITH {SKY} SELECT id, k FROM pt a WHERE NOT EXISTS (SELECT 1 FROM pt b WHERE b.k = a.k AND b.arr <= a.arr AND b.wgh <= a.wgh AND (b.arr < a.arr OR b.wgh < a.wgh))")
def _(spark, sf):
    p = gr.table(spark, sf, "orders").selectExpr("o_custkey % 50 AS k", "o_orderkey AS id", "o_orderkey % 997 AS arr", "o_custkey * 31 % 101 AS wgh")
    return fx.skyline(p, ["k"]).select("id", "k")


@query("skyline_strict", f"WITH {SKY} SELECT id, k FROM pt a WHERE NOT EXISTS (SELECT 1 FROM pt b WHERE b.k = a.k AND b.arr < a.arr AND b.wgh < a.wgh)")
def _(spark, sf):
    p = gr.table(spark, sf, "orders").selectExpr("o_custkey % 50 AS k", "o_orderkey AS id", "o_orderkey % 997 AS arr", "o_custkey * 31 % 101 AS wgh")
    return fx.skyline(p, ["k"], strict=True).select("id", "k")


@query("best_departure", values([(7, 0, 16000), (5, 0, 18000)], "query, dep, arr"))
def _(spark, sf):
    return best_departure(exact_arrival_function(tiny(spark), tiny_queries(spark), 5)).select("query", milli(F.col("dep")).alias("dep"), milli(F.col("arr")).alias("arr"))


@query("retrieve_path", "SELECT * FROM (VALUES (CAST(7 AS BIGINT), CAST(16000 AS BIGINT), CAST(6 AS BIGINT), '0>1'), (5, 18000, 4, '0>4>3')) v(query, arr, wgh, path)")
def _(spark, sf):
    f = exact_arrival_function(tiny(spark), tiny_queries(spark), 5)
    return retrieve_path(tiny(spark), tiny_queries(spark), f, pruning="same_arrival").select("query", milli(F.col("arr")).alias("arr"), "wgh", F.concat_ws(">", "path").alias("path"))


@query("retrieve_path_grid")
def _(spark, sf):
    q = corner_queries(spark, sf)
    return retrieve_path(lattice(spark, sf), q, arrival_function(lattice(spark, sf), q)).select("query", milli(F.col("dep")).alias("dep"), milli(F.col("arr")).alias("arr"), "wgh")


@query("arrival_profile", o.sql([*CQ, "pf AS (SELECT 100 + k AS task, s AS node, t1 + k * 20 AS arr FROM qq, range(16) r(k) WHERE query = 1)", *o.forward("SELECT task, node, CAST(arr AS DOUBLE) AS arr FROM pf", 5)], f"SELECT node, CAST(task - 100 AS INT) AS k, {o.milli('arr')} AS arr FROM r5 WHERE node <> 0"))
def _(spark, sf):
    q = corner_queries(spark, sf).filter("query = 1")
    p = settle(search.arrival_profile(lattice(spark, sf), q, 5).filter("node <> 0"))
    times = p.select("node").distinct().withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(15)))).withColumn("t", 100.0 + F.col("k") * 20)
    got = fx.evaluate(p.withColumn("wgh", F.lit(0)), times, "node")
    return got.select("node", ((F.col("t") - 100) / 20).cast("int").alias("k"), milli(F.col("arr")).alias("arr"))


# ---- parallel forms -------------------------------------------------------------------------


@query("time_slices")
def _(spark, sf):
    return sliced_breakpoints(lattice(spark, sf), corner_queries(spark, sf), 12).groupBy("query", "slice").agg(F.count("*").alias("n"))


@query("sliced_functions", o.sql(CORNER, f"SELECT CAST(k AS INT) AS slice, count(DISTINCT arc) AS arcs, CAST(count(DISTINCT CASE WHEN keep THEN arc * 10000 + t END) AS BIGINT) AS points FROM (SELECT k, tp.arc, x.t, (hi > st AND lo < st + 512) OR (hi + {o.T} > st AND lo + {o.T} < st + 512) AS keep FROM tp, (SELECT k, CAST((k * 512 + {o.T}) % {o.T} AS DOUBLE) AS st FROM range(4) r(k)), LATERAL (SELECT unnest([lo, hi]) AS t) x) GROUP BY k"))
def _(spark, sf):
    return sliced_functions(lattice(spark, sf), 4, 0).groupBy("slice").agg(F.count("*").alias("arcs"), F.sum(F.size("tf")).alias("points"))


@query("time_candidates", o.sql(BY_TIME, f"SELECT {CAND}, wgh, CAST(floor((t - floor(t / 768) * 768) / 192) AS INT) AS slice FROM tc"))
def _(spark, sf):
    return told(time_candidates(traded(spark, sf), trade_queries(spark), 4, "time", 1, WHOLE), "wgh", "slice")


@query("time_parallel", ANSWER)
def _(spark, sf):
    q = trade_queries(spark)
    return sampled(arrival_function_time(traded(spark, sf), q, 4, halo=1, plan=WHOLE), sample_times(q, 16, even=True))


@query("time_parallel_union")
def _(spark, sf):
    q = corner_queries(spark, sf)
    return sampled(arrival_function_time(lattice(spark, sf), q, 12, halo=2, revalidate=False), sample_times(q, 16, even=True))


def blocks(spark: SparkSession, sf: str, g: TDGraph) -> DataFrame:
    """Square blocks of the lattice, four columns wide: a reference partition."""
    w = width(spark, sf)
    ids = g.arcs.select(F.col("u").alias("id")).union(g.arcs.select("v")).distinct()
    return ids.select("id", (F.floor((F.col("id") % w) / 4) * -(-w // 4) + F.floor(F.floor(F.col("id") / w) / 4)).cast("int").alias("frag"))


BLOCK = "fr AS MATERIALIZED (SELECT DISTINCT u AS id, CAST((u % width) // 4 * ((width + 3) // 4) + (u // width) // 4 AS INT) AS frag FROM arcs, dim)"
CROSS = [*CORNER, BLOCK, "cr AS (SELECT arc, u, v, a.frag AS fu, b.frag AS fv FROM arcs JOIN fr a ON a.id = u JOIN fr b ON b.id = v WHERE a.frag <> b.frag)"]


@query("crossing_arcs", o.sql(CROSS, "SELECT arc, fu, fv FROM cr"))
def _(spark, sf):
    return fragpar.crossing_arcs(lattice(spark, sf), blocks(spark, sf, lattice(spark, sf))).select("arc", "fu", "fv")


@query("border_nodes", o.sql(CROSS, "SELECT u AS id, fu AS frag FROM cr UNION SELECT v, fv FROM cr"))
def _(spark, sf):
    return fragpar.border_nodes(lattice(spark, sf), blocks(spark, sf, lattice(spark, sf)))


STATS = "st AS (SELECT fr.frag, count(*) AS nodes, sum((SELECT sum(17) FROM arcs WHERE u = fr.id)) AS load, sum((SELECT count(*) FROM cr WHERE u = fr.id)) AS cut FROM fr GROUP BY fr.frag)"


@query("fragment_stats", o.sql([*CROSS, STATS], f"SELECT frag, nodes, CAST(load AS BIGINT) AS load, CAST(cut AS BIGINT) AS cut, (SELECT count(*) FROM (SELECT u, fu FROM cr UNION SELECT v, fv FROM cr) b WHERE b.fu = st.frag) AS borders, {o.milli('load / (SELECT sum(load) / count(*) FROM st)')} AS balance FROM st"))
def _(spark, sf):
    return fragpar.fragment_stats(lattice(spark, sf), blocks(spark, sf, lattice(spark, sf))).select("frag", "nodes", F.col("load").cast("bigint").alias("load"), "cut", "borders", milli(F.col("balance")).alias("balance"))


@query("fragment_partitioners")
def _(spark, sf):
    return workload.partitioners(lattice(spark, sf))


#: Inside a block of 16 nodes no shortest path has more than 15 arcs.
INSIDE = [*CROSS, "bd AS MATERIALIZED (SELECT u AS id, fu AS frag FROM cr UNION SELECT v, fv FROM cr)", "pr AS MATERIALIZED (SELECT a.arc, a.u, a.v, CAST(max(f) AS DOUBLE) AS hi, CAST(min(f) AS DOUBLE) AS lo FROM arcs a JOIN pts USING (arc) JOIN fr x ON x.id = a.u JOIN fr y ON y.id = a.v AND y.frag = x.frag GROUP BY ALL)"]
for _side in ("hi", "lo"):
    INSIDE.append(f"{_side}0 AS MATERIALIZED (SELECT id AS src, id AS dst, CAST(0 AS DOUBLE) AS cost FROM fr)")
    for _i in range(15):
        INSIDE.append(f"{_side}{_i + 1} AS MATERIALIZED (SELECT src, dst, min(cost) AS cost FROM (SELECT * FROM {_side}{_i} UNION ALL SELECT r.src, p.v, r.cost + p.{_side} FROM {_side}{_i} r JOIN pr p ON p.u = r.dst) GROUP BY ALL)")


@query("fragment_distances", o.sql(INSIDE, f"SELECT fr.frag, h.src, h.dst, {o.milli('h.cost')} AS hi, {o.milli('l.cost')} AS lo FROM hi15 h JOIN lo15 l USING (src, dst) JOIN fr ON fr.id = h.src WHERE h.src IN (SELECT id FROM bd) OR h.dst IN (SELECT id FROM bd)"))
def _(spark, sf):
    return fragpar.fragment_distances(lattice(spark, sf), blocks(spark, sf, lattice(spark, sf))).select("frag", "src", "dst", milli(F.col("hi")).alias("hi"), milli(F.col("lo")).alias("lo"))


def index(spark: SparkSession, sf: str) -> fragpar.FragmentIndex:
    g, q = lattice(spark, sf), corner_queries(spark, sf)
    return fragpar.build_index(g, blocks(spark, sf, g), q.select(F.explode(F.array("s", "d")).alias("id")).distinct())


def overlay(spark: SparkSession, sf: str, mode: str) -> DataFrame:
    ends = corner_queries(spark, sf).select("query", F.col("s").alias("x"), F.col("d").alias("y"))
    return fragpar.overlay_near(lattice(spark, sf), lambda g: blocks(spark, sf, g), ends, mode).select("query", milli(F.col("hi")).alias("hi"), milli(F.col("lo")).alias("lo"))


def bounds_sql(tasks: str, rounds: int, graph: list[str]) -> list[str]:
    """CTEs up{rounds} and lb{rounds}: static distances on the largest and on the least travel times."""
    hi, lo = o.static(tasks, rounds, "max(f)"), o.static(tasks, rounds, "min(f)")
    name = lambda rows, n: [r.replace("price AS MATERIALIZED", f"{n}p AS MATERIALIZED").replace("JOIN price USING", f"JOIN {n}p USING").replace(" s.", " r.").replace("s.task", "r.task").replace("s.cost", "r.cost") for r in rows]
    import re

    up = [re.sub(r"\bs(\d+)\b", r"up\1", r).replace(" s JOIN", " r JOIN").replace("= s.node", "= r.node") for r in name(hi, "h")]
    lb = [re.sub(r"\bs(\d+)\b", r"lb\1", r).replace(" s JOIN", " r JOIN").replace("= s.node", "= r.node") for r in name(lo, "l")]
    return [*graph, *up, *lb]


QSTART = "SELECT query AS task, s AS node, CAST(0 AS DOUBLE) AS cost FROM qq"


@query("overlay_full", o.sql(bounds_sql(QSTART, 24, CQ), f"SELECT query, {o.milli('u.cost')} AS hi, {o.milli('l.cost')} AS lo FROM up24 u JOIN lb24 l USING (task, node) JOIN qq ON query = task AND node = d"))
def _(spark, sf):
    return overlay(spark, sf, "full")


@query("fragment_communication", o.sql([*CQ, *INSIDE[len(CORNER) :]], "SELECT query, (SELECT count(*) FROM hi15 h WHERE h.src = qq.s AND h.dst <> h.src AND h.dst IN (SELECT id FROM bd)) + (SELECT count(*) FROM hi15 h WHERE h.dst = qq.d AND h.dst <> h.src AND h.src IN (SELECT id FROM bd)) AS to_borders, (SELECT count(*) FROM hi15 h WHERE h.src <> h.dst AND h.src IN (SELECT id FROM bd) AND h.dst IN (SELECT id FROM bd)) AS between_borders FROM qq"))
def _(spark, sf):
    return communication(index(spark, sf), corner_queries(spark, sf).select("query", F.col("s").alias("x"), F.col("d").alias("y")))


@query("overlay_lean")
def _(spark, sf):
    return overlay(spark, sf, "lean")


#: Arcs of the longest least-time route on the lattice that the SQL follows.
FAR = 110


@query("approx_arrival_bounds", o.sql(bounds_sql(QSTART, FAR, CQ), f"SELECT task AS query, node, {o.milli('t1 + l.cost')} AS lb, {o.milli('t1 + u.cost')} AS up, {o.milli('t1 + (l.cost + u.cost) / 2')} AS mid FROM up{FAR} u JOIN lb{FAR} l USING (task, node) JOIN qq ON query = task"))
def _(spark, sf):
    return fragpar.approx_arrival(lattice(spark, sf), corner_queries(spark, sf), index(spark, sf)).select("query", "node", *(milli(F.col(c)).alias(c) for c in ("lb", "up", "mid")))


def trade_index(spark: SparkSession, sf: str) -> fragpar.FragmentIndex:
    g, q = traded(spark, sf), trade_queries(spark)
    ids = g.arcs.select(F.col("u").alias("id")).union(g.arcs.select("v")).distinct()
    return fragpar.build_index(g, ids.select("id", (F.col("id") % 5).cast("int").alias("frag")), q.select(F.explode(F.array("s", "d")).alias("id")).distinct())


BACK = ["al AS MATERIALIZED (SELECT arc, v AS u, u AS v FROM arcs)"]
MIDS = [*bounds_sql(QSTART, 6, TRADE), *BACK, *[r.replace("up", "ub").replace("lb", "lc").replace("hp", "hb").replace("lp ", "lq ").replace("JOIN arcs a", "JOIN al a") for r in bounds_sql("SELECT query AS task, d AS node, CAST(0 AS DOUBLE) AS cost FROM qq", 6, [])], "bf AS (SELECT u.task AS query, u.node, (u.cost + l.cost) / 2 AS m FROM up6 u JOIN lb6 l USING (task, node))", "af AS (SELECT u.task AS query, u.node, (u.cost + l.cost) / 2 AS m FROM ub6 u JOIN lc6 l USING (task, node))"]
MIDS.append("fc AS (SELECT q.query, a.arc, p.seq, p.lo + k.k * 768 AS t, p.lo + k.k * 768 - bf.m AS lst, p.lo + k.k * 768 + p.f0 + af.m AS eat, q.t1, q.t2 FROM qq q JOIN bf ON bf.query = q.query JOIN arcs a ON a.u = bf.node JOIN af ON af.query = q.query AND af.node = a.v JOIN tp p ON p.arc = a.arc CROSS JOIN range(0, 3) k(k))")


@query("fragment_candidates", o.sql(MIDS, f"SELECT {CAND} FROM fc WHERE lst BETWEEN t1 AND t2"))
def _(spark, sf):
    return told(fragpar.fragment_candidates(traded(spark, sf), trade_queries(spark), trade_index(spark, sf)))


@query("fragment_interval_sampled")
def _(spark, sf):
    q = corner_queries(spark, sf)
    return sampled(fragpar.arrival_function_near(lattice(spark, sf), lambda g: blocks(spark, sf, g), q), sample_times(q, 16, even=True))


# ---- measures and workloads -----------------------------------------------------------------


def ratios(spark: SparkSession, sf: str, f: DataFrame) -> DataFrame:
    q = corner_queries(spark, sf)
    t = settle(sample_times(q), "samples")
    r = approx_ratio(f, settle(exact_at(lattice(spark, sf), q, t), "truth"), t)
    return r.select("query", "samples", "capped", "covered", *(milli(F.col(c)).alias(c) for c in ("ratio_mean", "ratio_min", "ratio_max")), "below_one")


@query("approx_ratio_sequential")
def _(spark, sf):
    return ratios(spark, sf, arrival_function(lattice(spark, sf), corner_queries(spark, sf)))


@query("approx_ratio_fragment")
def _(spark, sf):
    return ratios(spark, sf, fragpar.arrival_function_near(lattice(spark, sf), lambda g: blocks(spark, sf, g), corner_queries(spark, sf)))


@query("point_count_report")
def _(spark, sf):
    return count_points(arrival_function(lattice(spark, sf), corner_queries(spark, sf)))


@query("uncovered_share", values([(7, 0), (5, 0), (1, 1000)], "query, share"))
def _(spark, sf):
    return uncovered(arrival_function(tiny(spark), tiny_queries(spark)), tiny_queries(spark)).select("query", milli(F.col("share")).alias("share"))


COST = [*CORNER, "z AS (SELECT (SELECT count(*) FROM arcs) AS m, (SELECT count(*) FROM tp) AS k, (SELECT count(*) FROM wp) AS w, (SELECT count(*) FROM (SELECT u FROM arcs UNION SELECT v FROM arcs)) AS n)", "y AS (SELECT *, m + n * log2(n) AS search FROM z)", "x AS (SELECT *, k * search + CAST(k AS DOUBLE) * k * (log2(k) + m + n) AS a, CAST(w AS DOUBLE) * w * (n + m) + w * search + w * log2(w) AS b FROM y)"]


@query("explain_cost", o.sql(COST, "SELECT side, CAST(floor(log2(v) * 1000 + 0.5) AS BIGINT) AS doublings FROM (SELECT 'arrival' AS side, a AS v FROM x UNION ALL SELECT 'toll', b FROM x UNION ALL SELECT 'parallel', (a + b) / 12 + 12 FROM x UNION ALL SELECT 'memory', m FROM x)"))
def _(spark, sf):
    return explain_cost(lattice(spark, sf), 12).select("side", milli(F.log2("value")).alias("doublings"))


@query("sample_times", f"WITH {OWN} SELECT DISTINCT query, {o.milli('t1 + ' + gen.hashed_sql('query', 'k', '1', 3) + ' / 1000003.0 * (t2 - t1)')} AS t FROM oq, range(40) r(k)")
def _(spark, sf):
    return sample_times(customer_queries(spark, sf)).select("query", milli(F.col("t")).alias("t")).distinct()


RATIO_AT = "ra AS (SELECT a.arc, k * 50 + 25.5 AS t FROM arcs a, range(40) r(k))"


@query("approx_ratio_measure", o.sql([*CORNER, RATIO_AT, f"rr AS (SELECT ra.arc, {o.arrive('CAST(ra.t AS DOUBLE)', o.T)} / (ra.t + (SELECT min(f) FROM pts WHERE pts.arc = ra.arc)) AS r FROM ra JOIN tp p ON p.arc = ra.arc AND ra.t >= p.lo AND ra.t < p.hi)"], f"SELECT arc AS query, count(*) AS samples, {o.milli('avg(r) * 1000')} AS ratio_mean, {o.milli('min(r) * 1000')} AS ratio_min, {o.milli('max(r) * 1000')} AS ratio_max FROM rr GROUP BY arc"))
def _(spark, sf):
    """The measure on known functions: every arc's arrival against its least possible one."""
    g = lattice(spark, sf)
    found = fx.first_hop(g.arcs, g.period, 1).withColumnRenamed("arc", "query")
    times = g.arcs.select(F.col("arc").alias("query"), F.explode(F.transform(F.sequence(F.lit(0), F.lit(39)), lambda k: k * 50 + F.lit(25.5))).alias("t"))
    exact = times.hint("merge").join(fx.static_bounds(g.arcs).select(F.col("arc").alias("query"), "lo_time"), "query").select("query", "t", (F.col("t") + F.col("lo_time")).alias("arr"))
    r = approx_ratio(found, exact, times)
    return r.select("query", "samples", *(milli(F.col(c) * 1000).alias(c) for c in ("ratio_mean", "ratio_min", "ratio_max")))


@query("workload_accuracy")
def _(spark, sf):
    return workload.sweep(spark, sf, "d_s", [2, 4], side=None, n=2, l_s=200).select("parameter", "value", "form", "pieces", "ratio_mean", "covered", "samples")


@query("workload_queries")
def _(spark, sf):
    return workload.pick_queries(lattice(spark, sf), 4, 300.0, 4)


# ---- around the methods ---------------------------------------------------------------------

CONN = f"{TRIP}, cn AS MATERIALIZED (SELECT u, v, CAST(floor((floor(epoch(ts)) - 1704067200) / 60) AS BIGINT) AS dep, CAST(ceil((floor(epoch(te)) - 1704067200) / 60) AS BIGINT) AS arr FROM hp)"


@query("timetable_search", f"WITH {CONN}, k0 AS (SELECT CAST(0 AS BIGINT) AS node, CAST(600 AS BIGINT) AS arr), " + ", ".join(f"k{i + 1} AS MATERIALIZED (SELECT node, min(arr) AS arr FROM (SELECT * FROM k{i} UNION ALL SELECT c.v, c.arr FROM k{i} k JOIN cn c ON c.u = k.node AND c.dep >= k.arr) GROUP BY node)" for i in range(3)) + " SELECT node, arr FROM k3")
def _(spark, sf):
    c = settle(gr.timetable(spark, sf).select(F.col("u").alias("cu"), F.col("v").alias("cv"), "dep", F.col("arr").alias("carr")), "connections")
    labels = spark.createDataFrame([(0, 600)], "node bigint, arr bigint")
    for _i in range(3):
        made = labels.join(c, (F.col("node") == F.col("cu")) & (F.col("dep") >= F.col("arr"))).select(F.col("cv").alias("node"), F.col("carr").alias("arr"))
        labels = settle(labels.union(made).groupBy("node").agg(F.min("arr").alias("arr")), "labels")
    return labels


@query("trip_asof_toll", f"WITH {TRIP}, pr AS (SELECT * FROM ob WHERE event_id % 10 = 0) SELECT p.event_id, o.toll AS in_force FROM pr p ASOF LEFT JOIN (SELECT place, ts, max(toll) AS toll FROM ob WHERE event_id % 10 <> 0 GROUP BY ALL) o ON o.place = p.place AND p.ts >= o.ts")
def _(spark, sf):
    ob = gr.observations(gr.table(spark, sf, "events"))
    facts = ob.filter("event_id % 10 <> 0").groupBy("place", "ts").agg(F.max("toll").alias("toll")).select("place", "ts", F.lit(None).cast("bigint").alias("event_id"), "toll", F.lit(0).alias("asks"))
    asks = ob.filter("event_id % 10 = 0").select("place", "ts", "event_id", F.lit(None).cast("bigint").alias("toll"), F.lit(1).alias("asks"))
    w = Window.partitionBy("place").orderBy("ts", "asks").rowsBetween(Window.unboundedPreceding, 0)
    return facts.union(asks).withColumn("in_force", F.last("toll", ignorenulls=True).over(w)).filter("asks = 1").select("event_id", "in_force")


@query("trip_hourly_cube", f"WITH {TRIP} SELECT place AS zone, CAST(hour(ts) AS INT) AS hour, count(*) AS n, CAST(sum(toll) AS BIGINT) AS toll FROM ob GROUP BY CUBE (place, hour(ts))")
def _(spark, sf):
    ob = gr.observations(gr.table(spark, sf, "events")).select(F.col("place").cast("bigint").alias("zone"), F.hour("ts").alias("hour"), "toll")
    return ob.cube("zone", "hour").agg(F.count("*").alias("n"), F.sum("toll").alias("toll"))


@query("trip_sessions", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOURS THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id AS who, count(*) AS sessions, CAST(max(n) AS BIGINT) AS longest FROM (SELECT user_id, k, count(*) AS n FROM s GROUP BY ALL) GROUP BY user_id")
def _(spark, sf):
    from ..streaming.hops import sessions

    s = sessions(gr.observations(gr.table(spark, sf, "events")))
    return s.groupBy("who").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


@query("topk_routes", f"WITH {TRIP} SELECT u, v, n FROM (SELECT u, v, n, row_number() OVER (PARTITION BY u ORDER BY n DESC, v) AS r FROM (SELECT u, v, count(*) AS n FROM hp GROUP BY ALL)) WHERE r <= 3")
def _(spark, sf):
    n = gr.hops(gr.table(spark, sf, "events")).groupBy("u", "v").agg(F.count("*").alias("n"))
    return n.withColumn("r", F.row_number().over(Window.partitionBy("u").orderBy(F.desc("n"), "v"))).filter("r <= 3").select("u", "v", "n")


@query("route_set_ops", f"WITH {TRIP} SELECT u, v, 'both' AS side FROM (SELECT u, v FROM hp WHERE minute < 720 INTERSECT SELECT u, v FROM hp WHERE minute >= 720) UNION ALL SELECT u, v, 'morning' FROM (SELECT u, v FROM hp WHERE minute < 720 EXCEPT SELECT u, v FROM hp WHERE minute >= 720)")
def _(spark, sf):
    h = gr.hops(gr.table(spark, sf, "events")).select("u", "v", "minute")
    a, b = h.filter("minute < 720").select("u", "v"), h.filter("minute >= 720").select("u", "v")
    return a.intersect(b).withColumn("side", F.lit("both")).union(a.subtract(b).withColumn("side", F.lit("morning")))


@query("stream_hourly_replay", f"WITH {TRIP} SELECT CAST(epoch(date_trunc('hour', ts)) AS BIGINT) AS hour, CAST(place AS INT) AS place, count(*) AS n, CAST(sum(toll) AS BIGINT) AS toll FROM ob GROUP BY ALL")
def _(spark, sf):
    return hourly(gr.observations(gr.table(spark, sf, "events"))).select(F.unix_timestamp("hour").alias("hour"), "place", "n", "toll")


ZONES = "zn AS (SELECT CAST(n_nationkey AS INT) AS place, n_name AS zone FROM nation)"


@query("stream_enriched_replay", f"WITH {TRIP}, {ZONES} SELECT event_id, zone FROM ob LEFT JOIN zn USING (place)")
def _(spark, sf):
    zones = gr.table(spark, sf, "nation").select(F.col("n_nationkey").cast("int").alias("place"), F.col("n_name").alias("zone"))
    return enriched(gr.observations(gr.table(spark, sf, "events")), zones).select("event_id", "zone")


@query("stream_matched_replay", "SELECT a.user_id AS who, a.event_id AS dep_id, b.event_id AS arr_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 6 HOURS")
def _(spark, sf):
    ob = gr.observations(gr.table(spark, sf, "events"))
    return matched(ob, ob).select("who", "dep_id", "arr_id")


@query("trip_pivot", f"WITH {TRIP} SELECT place, CAST(sum(CASE WHEN hour(ts) // 6 = 0 THEN toll END) AS BIGINT) AS q0, CAST(sum(CASE WHEN hour(ts) // 6 = 1 THEN toll END) AS BIGINT) AS q1, CAST(sum(CASE WHEN hour(ts) // 6 = 2 THEN toll END) AS BIGINT) AS q2, CAST(sum(CASE WHEN hour(ts) // 6 = 3 THEN toll END) AS BIGINT) AS q3 FROM ob GROUP BY place")
def _(spark, sf):
    ob = gr.observations(gr.table(spark, sf, "events")).select(F.col("place").cast("bigint").alias("place"), F.concat(F.lit("q"), F.floor(F.hour("ts") / 6)).alias("q"), "toll")
    return ob.groupBy("place").pivot("q", ["q0", "q1", "q2", "q3"]).agg(F.sum("toll"))


RECURSIVE = "WITH RECURSIVE walk AS (SELECT CAST(0 AS BIGINT) AS node, 0 AS hops UNION ALL SELECT a.v, w.hops + 1 FROM walk w JOIN {arcs} a ON a.u = w.node WHERE w.hops < 3) SELECT node, min(hops) AS hops FROM walk GROUP BY node"


@query("sql_recursive_hops", o.sql(o.trade(), "SELECT * FROM (" + RECURSIVE.format(arcs="(SELECT DISTINCT u, v FROM arcs WHERE (v - u + 25) % 25 IN (1, 2))") + ")"))
def _(spark, sf):
    traded(spark, sf).arcs.filter("pmod(v - u, 25) IN (1, 2)").select("u", "v").distinct().createOrReplaceTempView("near_arcs")
    return spark.sql(RECURSIVE.format(arcs="near_arcs"))


ROUTE = ["v0 AS (SELECT CAST(3 AS BIGINT) AS node, CAST(300 AS DOUBLE) AS arr, CAST(0 AS BIGINT) AS wgh, CAST([] AS BIGINT[]) AS path, [{'hop': CAST(-1 AS INT), 'arc': CAST(-1 AS BIGINT), 'node': CAST(3 AS BIGINT), 'arr': CAST(300 AS DOUBLE)}] AS steps)"]
for _i in range(TRADE_HOPS):
    _w = o.wrapped("r.arr", 768)
    ROUTE.append(f"v{_i + 1} AS MATERIALIZED (SELECT node, arr, m.w AS wgh, m.p AS path, m.s AS steps FROM (SELECT node, arr, min({{'w': wgh, 'p': path, 's': steps}}) AS m FROM (SELECT a.v AS node, {o.arrive('r.arr', 768)} AS arr, r.wgh + q.w AS wgh, list_append(r.path, a.arc) AS path, list_append(r.steps, {{'hop': CAST({_i} AS INT), 'arc': a.arc, 'node': a.v, 'arr': {o.arrive('r.arr', 768)}}}) AS steps FROM v{_i} r JOIN arcs a ON a.u = r.node AND r.node <> 11 JOIN tp p ON p.arc = a.arc AND {_w} >= p.lo AND {_w} < p.hi JOIN wp q ON q.arc = a.arc AND {_w} >= q.lo AND {_w} < q.hi) WHERE wgh <= 12 GROUP BY node, arr))")
ROUTE.append("vb AS (SELECT unnest(m.s) AS x FROM (SELECT min({'a': arr, 'w': wgh, 'p': path, 's': steps}) AS m FROM (" + " UNION ALL ".join(f"SELECT * FROM v{i}" for i in range(TRADE_HOPS + 1)) + ") WHERE node = 11))")


@query("sql_udtf_route", o.sql([*o.trade(), *ROUTE], f"SELECT x.hop, x.arc, x.node, {o.milli('x.arr')} AS arr FROM vb WHERE x.hop >= 0"))
def _(spark, sf):
    from ..sqlapi import register

    register(traded(spark, sf), "trade_arcs")
    return spark.sql("SELECT hop, arc, node, CAST(floor(arr * 1000 + 0.5) AS BIGINT) AS arr FROM route(3L, 11L, 300D, 12L)")


@query("sql_udf_eval", o.sql(o.trade(), f"SELECT p.arc, {o.milli('p.f0 + (p.f1 - p.f0) * (20 - p.lo) / (p.hi - p.lo)')} AS f, q.w FROM tp p JOIN wp q ON q.arc = p.arc AND 20 >= q.lo AND 20 < q.hi WHERE 20 >= p.lo AND 20 < p.hi"))
def _(spark, sf):
    from ..sqlapi import register

    register(traded(spark, sf), "trade_arcs")
    return spark.sql("SELECT arc, CAST(floor(tf_eval(tf, 20D) * 1000 + 0.5) AS BIGINT) AS f, toll_eval(wf, 20D) AS w FROM trade_arcs")


@query("fig_latest_departure", o.sql([*TRIP20, *o.backward("SELECT CAST(1 AS BIGINT) AS task, CAST(3 AS BIGINT) AS node, CAST(900 AS DOUBLE) AS dep", 6, 1440)], f"SELECT node, {o.milli('dep')} AS dep FROM b6"))
def _(spark, sf):
    return search.latest_start(gr.trip_graph(spark, sf), tasks(spark, ((1, 3, 900.0),)), engine="frames").select("node", milli(F.col("dep")).alias("dep"))


#: What Pareto pruning keeps: at each node the labels that no other kept one beats; rounds run until nothing changes.
PARETO = ["k0 AS MATERIALIZED (SELECT query, s AS node, t1 AS arr, CAST(0 AS BIGINT) AS wgh, d, delta FROM qq)"]
for _i in range(8):
    _w = o.wrapped("r.arr", 768)
    PARETO.append(f"x{_i + 1} AS MATERIALIZED (SELECT DISTINCT * FROM (SELECT * FROM k0 UNION ALL SELECT r.query, a.v AS node, {o.arrive('r.arr', 768)} AS arr, r.wgh + q.w AS wgh, r.d, r.delta FROM k{_i} r JOIN arcs a ON a.u = r.node AND r.node <> r.d JOIN tp p ON p.arc = a.arc AND {_w} >= p.lo AND {_w} < p.hi JOIN wp q ON q.arc = a.arc AND {_w} >= q.lo AND {_w} < q.hi) WHERE wgh <= delta)")
    PARETO.append(f"k{_i + 1} AS MATERIALIZED (SELECT * FROM x{_i + 1} a WHERE NOT EXISTS (SELECT 1 FROM x{_i + 1} b WHERE b.query = a.query AND b.node = a.node AND b.arr <= a.arr AND b.wgh <= a.wgh AND (b.arr < a.arr OR b.wgh < a.wgh)))")
PRUNED = [*TRADE[:-1], "qq AS (SELECT arc AS query, u AS s, v AS d, CAST(150 AS DOUBLE) AS t1, CAST(8 AS BIGINT) AS delta FROM arcs)"]
BOTH = [*PRUNED, *PARETO, *o.labels("SELECT query AS task, s AS node, t1 AS arr, CAST(0 AS BIGINT) AS wgh, delta FROM qq", 4, 768)]


# Pareto pruning is no longer exact where tolls change in time: it can arrive later than the exact search, never earlier.
@query("prune_counterexample", o.sql(BOTH, f"SELECT 'pareto' AS pruning, query, {o.milli('min(arr)')} AS arr FROM k8 WHERE node = d GROUP BY query UNION ALL SELECT 'same_arrival', task, {o.milli('min(arr)')} FROM lab JOIN qq ON query = task AND node = d GROUP BY task"))
def _(spark, sf):
    g = traded(spark, sf)
    q = g.arcs.select(F.col("arc").alias("query"), F.col("u").alias("s"), F.col("v").alias("d"), F.lit(150.0).alias("t1"), F.lit(8).cast("bigint").alias("delta"))
    both = [point_csp(g, q, p).filter("arr IS NOT NULL").select(F.lit(p).alias("pruning"), "query", milli(F.col("arr")).alias("arr")) for p in ("pareto", "same_arrival")]
    return both[0].unionByName(both[1])


TRIP100 = [HOPS_SQL.replace("AS INT) / 5)", "AS INT) / 1)"), *o.trip(100)]


@query("trip_arrivals_on_map", o.sql(TRIP100, f"SELECT p.arc, {o.milli(o.arrive('CAST(480 AS DOUBLE)', 1440))} AS arr, q.w FROM tp p JOIN wp q ON q.arc = p.arc AND 480 >= q.lo AND 480 < q.hi WHERE 480 >= p.lo AND 480 < p.hi"))
def _(spark, sf):
    g = gr.trip_graph(spark, sf, 100)
    return g.arcs.select("arc", milli(arrival(F.col("tf"), F.lit(480.0), g.period)).alias("arr"), step_eval(F.col("wf"), F.lit(480.0), g.period).alias("w"))
