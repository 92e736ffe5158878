"""Column functions over nested edge functions.

``tf`` is ARRAY<STRUCT<t, f>> with t from 0 to the period, f(period) = f(0);
``wf`` is ARRAY<STRUCT<t, w>>, each step holding from its t (inclusive) to the
next.  All of them wrap modulo the period and stay on the row: no join, no shuffle.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _c(x) -> Column:
    return x if isinstance(x, Column) else F.lit(float(x))


def wrap(t: Column, period: float) -> Column:
    """Time within the period."""
    return F.pmod(t, F.lit(float(period)))


def pwl_eval(tf: Column, t: Column, period: float) -> Column:
    """Travel time of an edge when leaving at t."""
    x = wrap(t, period)
    return F.aggregate(
        F.slice(tf, F.greatest(F.size(F.filter(tf, lambda p: p["t"] <= x)), F.lit(1)), 2),
        F.struct(F.lit(None).cast("double").alias("t"), F.lit(None).cast("double").alias("f")),
        lambda a, p: F.struct(
            F.coalesce(a["t"], p["t"]).alias("t"),
            F.when(a["t"].isNull(), p["f"]).otherwise(a["f"] + F.try_divide((p["f"] - a["f"]) * (x - a["t"]), p["t"] - a["t"])).alias("f"),
        ),
        lambda a: a["f"],
    )


def arrival(tf: Column, t: Column, period: float) -> Column:
    return t + pwl_eval(tf, t, period)


def latest_departure(tf: Column, tau: Column, period: float) -> Column:
    """The latest departure that arrives at tau; the right end where arrival is flat."""
    T = F.lit(float(period))
    most = F.array_max(F.transform(tf, lambda p: p["f"]))
    n = F.size(tf)
    # Departures lie in [tau - most, tau]: at most this many periods back, latest first.
    ks = F.sequence(F.floor(tau / T), F.floor((tau - most) / T) - 1)

    def in_period(k: Column) -> Column:
        y = tau - k * T
        i = F.size(F.filter(tf, lambda p: p["t"] + p["f"] <= y))
        a, b = F.get(tf, i - 1), F.get(tf, i)
        at = a["t"] + F.try_divide((y - a["t"] - a["f"]) * (b["t"] - a["t"]), b["t"] + b["f"] - a["t"] - a["f"])
        return F.when((i > 0) & (i < n), k * T + at)

    return F.array_max(F.transform(ks, in_period))


def step_eval(wf: Column, t: Column, period: float) -> Column:
    """Toll of an edge when leaving at t; steps are closed on the left."""
    x = wrap(t, period)
    return F.element_at(F.filter(wf, lambda p: p["t"] <= x), -1)["w"]


def hi_time(tf: Column) -> Column:
    return F.array_max(F.transform(tf, lambda p: p["f"]))


def lo_time(tf: Column) -> Column:
    return F.array_min(F.transform(tf, lambda p: p["f"]))


def milli(x: Column) -> Column:
    """Thousandths as BIGINT, halves up: comparable between engines."""
    return F.floor(x * 1000 + 0.5).cast("long")


def loss_to_toll(p: Column) -> Column:
    """A loss share as an additive integer toll in parts per million: -ln(1 - p)."""
    return F.round(-F.log1p(-p) * 1_000_000).cast("long")


def constant_tf(value: Column, period: float) -> Column:
    v = value.cast("double")
    return F.array(F.struct(F.lit(0.0).alias("t"), v.alias("f")), F.struct(F.lit(float(period)).alias("t"), v.alias("f")))


def constant_wf(value: Column) -> Column:
    return F.array(F.struct(F.lit(0.0).alias("t"), value.cast("long").alias("w")))
