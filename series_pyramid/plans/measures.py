"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SIDE = 8


def ssim(a: DataFrame, b: DataFrame, w: int, h: int) -> DataFrame:
    """Structural similarity of two binary images given as lit pixels, as one number in [0, 1].

    Blocks of 8 x 8 pixels; mean, variance and covariance follow from the numbers
    of lit pixels in a, in b and in both.  Blank blocks are alike (1).
    """
    both = a.select("x", "y").withColumn("a", F.lit(1)).join(b.select("x", "y").withColumn("b", F.lit(1)), ["x", "y"], "full")
    blocks = both.groupBy(F.expr(f"x div {SIDE}").alias("bx"), F.expr(f"y div {SIDE}").alias("by")).agg(F.sum(F.coalesce("a", F.lit(0))).alias("na"), F.sum(F.coalesce("b", F.lit(0))).alias("nb"), F.sum(F.coalesce("a", F.lit(0)) * F.coalesce("b", F.lit(0))).alias("nab"))
    area = F.least(F.lit(SIDE), F.lit(w) - F.col("bx") * SIDE) * F.least(F.lit(SIDE), F.lit(h) - F.col("by") * SIDE)
    ma, mb, mab = F.col("na") / area, F.col("nb") / area, F.col("nab") / area
    c1, c2 = 0.0001, 0.0009
    score = ((2 * ma * mb + c1) * (2 * (mab - ma * mb) + c2)) / ((ma * ma + mb * mb + c1) * (ma - ma * ma + mb - mb * mb + c2))
    total = -(-w // SIDE) * -(-h // SIDE)
    return blocks.select(score.alias("s")).agg(F.round(((F.coalesce(F.sum("s"), F.lit(0.0)) + (total - F.count("s"))) / total + 1) / 2, 6).alias("ssim"))


def reduction(transferred: int, n: int) -> float:
    """Part of the 2n numbers of a series (times and values) that is not moved."""
    return round(1 - transferred / (2 * n), 6)


def speedup(before: float, after: float) -> float:
    return before / after if after else float("inf")


def modelled_response(compute: float, rounds: int, round_trip: float) -> float:
    """Response time with a given network round trip."""
    return compute + rounds * round_trip
