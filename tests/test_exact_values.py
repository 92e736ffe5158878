"""Values that must not depend on where functions are cut."""

from tollpath.functions import frames as fx
from tollpath.functions.pwl import milli

#: (grp, lo, hi, arr_lo, arr_hi): pieces whose crossings are no binary fractions; at 53.3125 the answer ends on half a thousandth.
PIECES = [
    (2128, 28.0, 58.0, 192.0, 282.0),
    (2129, 29.0, 60.0, 132.0, 256.0),
    (2130, 30.0, 62.0, 175.0, 175.0),
    (2131, 31.0, 64.0, 125.0, 158.0),
    (2132, 32.0, 66.0, 160.0, 228.0),
    (2133, 33.0, 68.0, 107.0, 212.0),
    (2134, 34.0, 70.0, 125.0, 269.0),
    (2135, 35.0, 72.0, 168.0, 168.0),
]


def test_an_envelope_has_the_values_of_its_pieces(spark):
    pieces = spark.createDataFrame([(1, g, *p, 0) for g, *p in PIECES], "query bigint, grp bigint, lo double, hi double, arr_lo double, arr_hi double, wgh bigint")
    times = spark.createDataFrame([(1, 53.3125)], "query bigint, t double")
    assert fx.evaluate(fx.lower_envelope(pieces), times).select(milli(fx.F.col("arr"))).first()[0] == 147313
