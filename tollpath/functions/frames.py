"""DataFrame functions over edge functions: flat pieces, checks, repair, composition, envelopes, skylines."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .pwl import hi_time, lo_time


def time_pieces(arcs: DataFrame) -> DataFrame:
    """(arc, seq, lo, hi, alpha, beta): time = alpha * t + beta on [lo, hi)."""
    p = arcs.select("arc", F.posexplode(F.zip_with(F.slice(F.col("tf"), F.lit(1), F.size("tf") - 1), F.slice(F.col("tf"), F.lit(2), F.size("tf") - 1), lambda a, b: F.struct(a["t"].alias("lo"), b["t"].alias("hi"), a["f"].alias("f0"), b["f"].alias("f1")))).alias("seq", "p"))
    slope = (F.col("p.f1") - F.col("p.f0")) / (F.col("p.hi") - F.col("p.lo"))
    return p.select("arc", "seq", "p.lo", "p.hi", slope.alias("alpha"), (F.col("p.f0") - slope * F.col("p.lo")).alias("beta"))


def arrival_pieces(arcs: DataFrame) -> DataFrame:
    """Usable forward (range on dep_*) and backward (range on arr_*); flat pieces keep zero height."""
    at = lambda x: x + F.col("alpha") * x + F.col("beta")
    return time_pieces(arcs).select("arc", "seq", F.col("lo").alias("dep_lo"), F.col("hi").alias("dep_hi"), at(F.col("lo")).alias("arr_lo"), at(F.col("hi")).alias("arr_hi"), (F.col("alpha") + 1).alias("slope"))


def toll_pieces(arcs: DataFrame, period: float) -> DataFrame:
    """(arc, seq, lo, hi, w): half-open steps."""
    p = arcs.select("arc", F.col("wf"), F.posexplode("wf").alias("seq", "p"))
    return p.select("arc", "seq", F.col("p.t").alias("lo"), F.coalesce(F.get("wf", F.col("seq") + 1)["t"], F.lit(float(period))).alias("hi"), F.col("p.w").alias("w"))


def compress(pieces: DataFrame) -> DataFrame:
    """Join neighbouring linear pieces of equal slope and intercept."""
    w = Window.partitionBy("arc").orderBy("seq")
    fresh = (F.lag("alpha").over(w).isNull() | (F.lag("alpha").over(w) != F.col("alpha")) | (F.lag("beta").over(w) != F.col("beta"))).cast("int")
    run = pieces.withColumn("fresh", fresh).withColumn("run", F.sum("fresh").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    out = run.groupBy("arc", "run").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.first("alpha").alias("alpha"), F.first("beta").alias("beta"))
    return out.select("arc", (F.col("run") - 1).cast("int").alias("seq"), "lo", "hi", "alpha", "beta")


def fit_pwl(samples: DataFrame, n: int, period: float) -> DataFrame:
    """(arc, tf) from samples(arc, t, f): means of n equal buckets at the buckets' starts, closed on the first.

    An empty bucket takes the arc's mean.
    """
    width = period / n
    got = samples.groupBy("arc", F.floor(F.pmod(F.col("t"), F.lit(float(period))) / width).cast("int").alias("b")).agg(F.avg("f").alias("f"), F.count("f").alias("k"))
    per = got.groupBy("arc").agg(F.map_from_entries(F.collect_list(F.struct("b", "f"))).alias("m"), (F.sum(F.col("f") * F.col("k")) / F.sum("k")).alias("mean"))
    value = lambda b: F.coalesce(F.col("m")[b], F.col("mean"))
    points = F.transform(F.sequence(F.lit(0), F.lit(n)), lambda b: F.struct((b * F.lit(width)).cast("double").alias("t"), value((b % n).cast("int")).alias("f")))
    return per.select("arc", points.alias("tf"))


def fifo_repair(points: DataFrame, period: float) -> DataFrame:
    """Raise f as little as needed so that later departures never arrive earlier; points(arc, t, f) over one period.

    The running maximum of t + f goes over two periods, so the wrap is covered.
    """
    twice = points.select("arc", "t", "f", F.explode(F.array(F.lit(0), F.lit(1))).alias("k"))
    w = Window.partitionBy("arc").orderBy(F.col("t") + F.col("k") * period).rowsBetween(Window.unboundedPreceding, 0)
    out = twice.withColumn("best", F.max(F.col("t") + F.col("k") * period + F.col("f")).over(w)).filter("k = 1")
    return out.select("arc", "t", (F.col("best") - F.col("t") - period).alias("f"))


def nest_points(points: DataFrame, period: float) -> DataFrame:
    """(arc, tf) from points(arc, t, f), closed at the period on the first value."""
    per = points.groupBy("arc").agg(F.array_sort(F.collect_list(F.struct("t", "f"))).alias("p"))
    close = F.array(F.struct(F.lit(float(period)).alias("t"), F.col("p")[0]["f"].alias("f")))
    return per.select("arc", F.concat("p", close).alias("tf"))


def validate(arcs: DataFrame, period: float, min_time: float = 0.0) -> DataFrame:
    """(arc, rule, detail): every way in which an arc's functions break the model; empty when all is well."""
    tf, wf = F.col("tf"), F.col("wf")
    n = F.size(tf)
    steps = F.zip_with(F.slice(tf, F.lit(1), n - 1), F.slice(tf, F.lit(2), n - 1), lambda a, b: F.struct((b["t"] - a["t"]).alias("dt"), (b["f"] - a["f"]).alias("df")))
    rules = {
        "domain": (F.get(tf, F.lit(0))["t"] != 0) | (F.element_at(tf, -1)["t"] != float(period)),
        "closure": F.get(tf, F.lit(0))["f"] != F.element_at(tf, -1)["f"],
        "range": F.exists(tf, lambda p: p["f"] < min_time),
        "order": F.exists(steps, lambda s: s["dt"] <= 0),
        "fifo": F.exists(steps, lambda s: s["df"] < -s["dt"]),
        "toll_domain": (F.get(wf, F.lit(0))["t"] != 0) | F.exists(wf, lambda p: (p["t"] >= float(period)) | (p["w"] < 0)),
        "loop": F.col("u") == F.col("v"),
    }
    rows = F.filter(F.array(*[F.struct(F.lit(k).alias("rule"), F.coalesce(c, F.lit(True)).alias("bad")) for k, c in rules.items()]), lambda r: r["bad"])
    single = arcs.select("arc", F.explode(rows).alias("r")).select("arc", "r.rule", F.lit("function").alias("detail"))
    double = arcs.groupBy("u", "v").agg(F.count("*").alias("n"), F.min("arc").alias("arc")).filter("n > 1").select("arc", F.lit("simple").alias("rule"), F.concat(F.col("n").cast("string"), F.lit(" arcs")).alias("detail"))
    return single.union(double)


def static_bounds(arcs: DataFrame) -> DataFrame:
    """Each arc's largest and smallest travel time: the two static graphs that bracket the dynamic one."""
    return arcs.withColumn("hi_time", hi_time(F.col("tf"))).withColumn("lo_time", lo_time(F.col("tf")))


def arc_load(arcs: DataFrame) -> DataFrame:
    """Work an arc stands for: its time pieces and toll steps."""
    return arcs.select("arc", "u", "v", (F.size("tf") - 1 + F.size("wf")).alias("load"))


def split_interval(queries: DataFrame, n: int) -> DataFrame:
    """n equal slices of each query's departure window."""
    width = (F.col("t2") - F.col("t1")) / n
    return queries.withColumn("slice", F.explode(F.sequence(F.lit(0), F.lit(n - 1)))).withColumn("lo", F.col("t1") + width * F.col("slice")).withColumn("hi", F.col("t1") + width * (F.col("slice") + 1))


def first_hop(arcs: DataFrame, period: float, periods: int = 2) -> DataFrame:
    """(arc, lo, hi, arr_lo, arr_hi, wgh): an arc alone as linear pieces of constant toll, over some periods."""
    a, w = arrival_pieces(arcs), toll_pieces(arcs, period)
    both = a.join(w.withColumnRenamed("seq", "wseq"), "arc").filter("lo < dep_hi AND hi > dep_lo")
    lo, hi = F.greatest("lo", "dep_lo"), F.least("hi", "dep_hi")
    at = lambda x: F.col("arr_lo") + F.col("slope") * (x - F.col("dep_lo"))
    one = both.select("arc", lo.alias("lo"), hi.alias("hi"), at(lo).alias("arr_lo"), at(hi).alias("arr_hi"), F.col("w").alias("wgh"))
    shift = F.col("k") * float(period)
    return one.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(periods - 1)))).select("arc", (F.col("lo") + shift).alias("lo"), (F.col("hi") + shift).alias("hi"), (F.col("arr_lo") + shift).alias("arr_lo"), (F.col("arr_hi") + shift).alias("arr_hi"), "wgh")


def compose(paths: DataFrame, hop: DataFrame) -> DataFrame:
    """Extend path pieces(path, next_arc, lo, hi, arr_lo, arr_hi, wgh) by the pieces of next_arc.

    A path piece is cut where its arrival interval crosses a piece end of the
    next arc; flat arrivals take the piece that starts there.
    """
    h = hop.select(F.col("arc").alias("next_arc"), *(F.col(c).alias(f"h_{c}") for c in ("lo", "hi", "arr_lo", "arr_hi", "wgh")))
    flat = F.col("arr_lo") == F.col("arr_hi")
    both = paths.join(h, "next_arc").filter((flat & (F.col("h_lo") <= F.col("arr_lo")) & (F.col("arr_lo") < F.col("h_hi"))) | (~flat & (F.col("h_lo") < F.col("arr_hi")) & (F.col("h_hi") > F.col("arr_lo"))))
    rise = F.try_divide(F.col("arr_hi") - F.col("arr_lo"), F.col("hi") - F.col("lo"))
    back = lambda x: F.col("lo") + F.try_divide(x - F.col("arr_lo"), rise)
    lo = F.when(flat | (F.col("h_lo") <= F.col("arr_lo")), F.col("lo")).otherwise(back(F.col("h_lo")))
    hi = F.when(flat | (F.col("h_hi") >= F.col("arr_hi")), F.col("hi")).otherwise(back(F.col("h_hi")))
    climb = (F.col("h_arr_hi") - F.col("h_arr_lo")) / (F.col("h_hi") - F.col("h_lo"))
    on = lambda x: F.col("h_arr_lo") + climb * (x - F.col("h_lo"))
    a, b = F.greatest("arr_lo", F.when(flat, F.col("arr_lo")).otherwise(F.col("h_lo"))), F.least("arr_hi", F.when(flat, F.col("arr_hi")).otherwise(F.col("h_hi")))
    return both.select("path", "next_arc", lo.alias("lo"), hi.alias("hi"), on(a).alias("arr_lo"), on(b).alias("arr_hi"), (F.col("wgh") + F.col("h_wgh")).alias("wgh"))


def lower_envelope(pieces: DataFrame, key: str = "query") -> DataFrame:
    """Pointwise minimum of pieces(key, grp, lo, hi, arr_lo, arr_hi, wgh), cut at piece ends and crossings.

    Ties take the smaller toll, then the smaller group.  `cross` marks an interval that another group takes over where pieces cross.
    A key whose pieces are all single instants keeps the best piece of each instant.
    `piece` is the uncut piece, from which `evaluate` computes without the rounding of the cuts.
    """
    whole = F.struct("lo", "hi", "arr_lo", "arr_hi").alias("piece")
    p = pieces.filter("hi > lo").withColumn("slope", F.try_divide(F.col("arr_hi") - F.col("arr_lo"), F.col("hi") - F.col("lo")))
    a, b = p.alias("a"), p.alias("b")
    x = F.col("a.lo") + F.try_divide(F.col("b.arr_lo") + F.col("b.slope") * (F.col("a.lo") - F.col("b.lo")) - F.col("a.arr_lo"), F.col("a.slope") - F.col("b.slope"))
    meets = a.join(b, (F.col(f"a.{key}") == F.col(f"b.{key}")) & (F.col("a.slope") > F.col("b.slope")) & (F.col("a.lo") < F.col("b.hi")) & (F.col("b.lo") < F.col("a.hi")))
    meets = meets.select(F.col(f"a.{key}").alias(key), x.alias("t"), F.greatest("a.lo", "b.lo").alias("l"), F.least("a.hi", "b.hi").alias("h")).filter("t > l AND t < h").select(key, "t", F.lit(1).alias("cross"))
    ends = p.select(key, F.explode(F.array("lo", "hi")).alias("t"), F.lit(0).alias("cross"))
    marks = ends.union(meets).groupBy(key, "t").agg(F.max("cross").alias("cross"))
    cells = marks.select(key, F.col("t").alias("lo"), F.lead("t").over(Window.partitionBy(key).orderBy("t")).alias("hi"), "cross").filter("hi IS NOT NULL")
    c = cells.withColumnRenamed("lo", "x0").withColumnRenamed("hi", "x1")
    mid = (F.col("x0") + F.col("x1")) / 2
    at = lambda t: F.col("arr_lo") + F.col("slope") * (t - F.col("lo"))
    over = c.join(p, key).filter((F.col("lo") <= F.col("x0")) & (F.col("hi") >= F.col("x1")))
    best = over.groupBy(key, "x0", "x1").agg(F.max("cross").alias("cross"), F.min_by(F.struct(at(F.col("x0")).alias("arr_lo"), at(F.col("x1")).alias("arr_hi"), "wgh", "grp", whole), F.struct(at(mid), "wgh", "grp")).alias("v"))
    out = best.select(key, F.col("x0").alias("lo"), F.col("x1").alias("hi"), "v.arr_lo", "v.arr_hi", "v.wgh", "v.grp", "cross", "v.piece")
    out = out.withColumn("cross", F.when(F.lag("grp").over(Window.partitionBy(key).orderBy("lo")) != F.col("grp"), F.col("cross")).otherwise(F.lit(0)))
    instant = pieces.filter("hi = lo").groupBy(key, "lo").agg(F.min_by(F.struct("hi", "arr_lo", "arr_hi", "wgh", "grp", whole), F.struct("arr_lo", "wgh", "grp")).alias("v")).select(key, "lo", "v.*", F.lit(0).alias("cross"))
    return out.unionByName(instant.join(p.select(key).distinct(), key, "left_anti"))


def evaluate(function: DataFrame, times: DataFrame, key: str = "query") -> DataFrame:
    """(key, t, arr, wgh) of a piece-wise function at times(key, t): left-closed pieces, the last one closed; cheaper piece at shared ends."""
    t = times.select(F.col(key).alias("k_"), F.col("t"))
    # Estimates do not see that times are exploded rows, so neither side is broadcast.
    both = t.hint("merge").join(function, (F.col("k_") == F.col(key)) & (F.col("lo") <= F.col("t")) & (F.col("t") <= F.col("hi")))
    p = "piece." if "piece" in function.columns else ""
    arr = F.col(f"{p}arr_lo") + F.try_divide((F.col(f"{p}arr_hi") - F.col(f"{p}arr_lo")) * (F.col("t") - F.col(f"{p}lo")), F.col(f"{p}hi") - F.col(f"{p}lo"))
    # At a shared end the piece that starts there holds.
    return both.groupBy(key, "t").agg(F.min_by(F.struct(arr.alias("arr"), "wgh"), F.struct((F.col("hi") == F.col("t")).cast("int"), arr, "wgh")).alias("v")).select(key, "t", "v.arr", "v.wgh")


def skyline(points: DataFrame, keys: list[str], strict: bool = False) -> DataFrame:
    """Points(keys..., arr, wgh) that no other one dominates; one sort per key, no self-join.

    Dominance: no later and no dearer, and better in one; `strict` asks for better in both.
    """
    cheapest = points.groupBy(*keys, "arr").agg(F.min("wgh").alias("m_"))
    before = Window.partitionBy(*keys).orderBy("arr").rowsBetween(Window.unboundedPreceding, -1)
    ranked = points.join(cheapest.withColumn("low_", F.min("m_").over(before)), [*keys, "arr"])
    if strict:
        return ranked.filter("low_ IS NULL OR low_ >= wgh").drop("m_", "low_")
    return ranked.filter("wgh = m_ AND (low_ IS NULL OR low_ > wgh)").drop("m_", "low_")


def point_kinds(function: DataFrame, key: str = "query") -> DataFrame:
    """(key, kind, n): own breakpoints (O), crossings (I) and toll steps (W) of a result function."""
    w = Window.partitionBy(key).orderBy("lo")
    f = function.withColumn("pw", F.lag("wgh").over(w)).withColumn("pg", F.lag("grp").over(w)).filter("pg IS NOT NULL")
    kind = F.when(F.col("cross") == 1, "I").when((F.col("pg") == F.col("grp")) & (F.col("pw") != F.col("wgh")), "W").otherwise("O")
    return f.select(key, kind.alias("kind")).groupBy(key, "kind").agg(F.count("*").alias("n"))


