"""Function generators in integer hash arithmetic, so that any SQL engine can repeat them exactly.

`hashed` takes a linear form of its arguments modulo a prime, squares it and
reduces again; it never leaves the range of BIGINT.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.frames import fifo_repair, nest_points

PRIME = 1_000_003
WEIGHTS = (7_919, 104_729, 130_363, 155_863)


def hashed(a, b, c, seed: int) -> Column:
    parts = [x if isinstance(x, Column) else F.lit(x) for x in (a, b, c, seed)]
    line = sum((F.pmod(p.cast("bigint"), F.lit(PRIME)) * w for p, w in zip(parts, WEIGHTS)), F.lit(0).cast("bigint"))
    m = F.pmod(line, F.lit(PRIME))
    return F.pmod(m * m + m, F.lit(PRIME))


def hashed_sql(a: str, b: str, c: str, seed: int) -> str:
    """The same number as SQL text (arguments must not be negative)."""
    line = " + ".join(f"(CAST({x} AS BIGINT) % {PRIME}) * {w}" for x, w in zip((a, b, c, str(seed)), WEIGHTS))
    return f"(((({line}) % {PRIME}) * (({line}) % {PRIME}) + (({line}) % {PRIME})) % {PRIME})"


def dyadic_time(arcs: DataFrame, bumps: int = 4, period: int = 2048, seed: int = 1, factor: float = 1.0) -> DataFrame:
    """Add tf: base time plus `bumps` rises of slope 1 and falls of slope -1/2, in equal slots.

    Arrival slopes are then 2, 1 and 1/2, so evaluation is exact in DOUBLE both
    ways over many hops.  arcs must have `base`; `factor` scales the bumps of
    arcs where `busy` is true, if there is such a column.
    """
    slot = period // bumps
    scale = F.when(F.col("busy"), F.lit(int(factor))).otherwise(F.lit(1)) if "busy" in arcs.columns else F.lit(1)

    point = lambda t, f: F.struct(t.cast("double").alias("t"), f.cast("double").alias("f"))

    def bump(b: int) -> list[Column]:
        start = F.lit(b * slot + 1) + F.pmod(hashed(F.col("arc"), b, 1, seed), F.lit(slot // 4))
        rise = (4 + F.pmod(hashed(F.col("arc"), b, 2, seed), F.lit(slot // 8 - 4))) * scale
        rise = F.least(rise, F.lit(slot // 4 - 1))
        return [point(start, F.col("base")), point(start + rise, F.col("base") + rise), point(start + 3 * rise, F.col("base"))]

    # Written out bump by bump: a lambda over a sequence is not compiled, and works out each hash at each use.
    points = [point(F.lit(0), F.col("base")), *(p for b in range(bumps) for p in bump(b)), point(F.lit(period), F.col("base"))]
    return arcs.withColumn("tf", F.array(*points))


def random_points(arcs: DataFrame, k: int = 15, cap: int = 60, period: int = 2000, seed: int = 2) -> DataFrame:
    """(arc, seq, t, f): k random sub-intervals with values uniform up to `cap`, before the FIFO repair."""
    slot = period // k
    p = arcs.select("arc", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("seq"))
    t = F.when(F.col("seq") == 0, 0).otherwise(F.col("seq") * slot + F.pmod(hashed(F.col("arc"), F.col("seq"), 3, seed), F.lit(slot // 2)))
    return p.select("arc", "seq", t.cast("double").alias("t"), (1 + F.pmod(hashed(F.col("arc"), F.col("seq"), 4, seed), F.lit(cap))).cast("double").alias("f"))


def random_time(arcs: DataFrame, k: int = 15, cap: int = 60, period: int = 2000, seed: int = 2) -> DataFrame:
    """Add tf: random values, closed on the first, raised where a later departure would arrive earlier."""
    fixed = nest_points(fifo_repair(random_points(arcs, k, cap, period, seed).select("arc", "t", "f"), period), period)
    return arcs.join(fixed, "arc")


def chained_points(arcs: DataFrame, k: int = 15, cap: int = 60, period: int = 2000, seed: int = 2) -> DataFrame:
    """(arc, seq, t, f): k random sub-intervals; the first value is uniform up to `cap`, every other one uniform from its
    predecessor less the time between them (0 at least) up to `cap`, so that no later departure overtakes inside the period."""
    slot = period // k
    t = lambda j: F.when(j == 0, 0).otherwise(j * slot + F.pmod(hashed(F.col("arc"), j, 3, seed), F.lit(slot // 2))).cast("bigint")

    def after(have: Column, j: Column) -> Column:
        last = F.element_at(have, -1)
        low = F.greatest(F.lit(0).cast("bigint"), last["f"] - (t(j) - last["t"]))
        return F.concat(have, F.array(F.struct(t(j).alias("t"), (low + F.pmod(hashed(F.col("arc"), j, 4, seed), F.lit(cap + 1) - low)).alias("f"))))

    zero = F.lit(0).cast("bigint")
    first = F.array(F.struct(zero.alias("t"), F.pmod(hashed(F.col("arc"), 0, 4, seed), F.lit(cap + 1)).cast("bigint").alias("f")))
    made = arcs.select("arc", F.aggregate(F.expr(f"sequence(1L, {k - 1}L)") if k > 1 else F.expr("CAST(array() AS array<bigint>)"), first, after).alias("p"))
    return made.select("arc", F.posexplode("p").alias("seq", "p")).select("arc", "seq", F.col("p.t").cast("double").alias("t"), F.col("p.f").cast("double").alias("f"))


def chained_time(arcs: DataFrame, k: int = 15, cap: int = 60, period: int = 2000, seed: int = 2) -> DataFrame:
    """Add tf: chained values, closed on the first and raised where the wrap would let a later departure overtake."""
    fixed = nest_points(fifo_repair(chained_points(arcs, k, cap, period, seed).select("arc", "t", "f"), period), period)
    return arcs.join(fixed, "arc")


def edge_case_time(arcs: DataFrame, period: int = 64) -> DataFrame:
    """Add tf by arc number: slope -1, zero time, constant, a single bump."""
    mk = lambda pts: F.array(*[F.struct(F.lit(float(t)).alias("t"), F.lit(float(f)).alias("f")) for t, f in pts])
    kinds = [mk([(0, 8), (8, 0), (16, 8), (period, 8)]), mk([(0, 0), (period, 0)]), mk([(0, 5), (period, 5)]), mk([(0, 2), (8, 10), (24, 2), (period, 2)])]
    return arcs.withColumn("tf", F.element_at(F.array(*kinds), (F.pmod(F.col("arc"), F.lit(4)) + 1).cast("int")))


def random_toll(arcs: DataFrame, k: int = 4, cap: int = 20, period: int = 2048, seed: int = 5) -> DataFrame:
    """Add wf: k steps at hashed starts with hashed constants from 1 to `cap`."""
    slot = period // k

    def step(j: int) -> Column:
        t = F.lit(j * slot) + F.pmod(hashed(F.col("arc"), j, 5, seed), F.lit(slot // 2)) if j else F.lit(0)
        return F.struct(t.cast("double").alias("t"), (1 + F.pmod(hashed(F.col("arc"), j, 6, seed), F.lit(cap))).cast("bigint").alias("w"))

    return arcs.withColumn("wf", F.array(*map(step, range(k))))


def congest(arcs: DataFrame, central: DataFrame, top_share: float = 0.1) -> DataFrame:
    """Mark the arcs of the highest betweenness as `busy`; generators then widen their bumps."""
    cut = central.select(F.percentile_approx("score", F.lit(1 - top_share), F.lit(10_000))).first()[0]
    return arcs.join(central.select("arc", "score"), "arc", "left").withColumn("busy", F.coalesce(F.col("score") >= F.lit(cut), F.lit(False))).drop("score")
