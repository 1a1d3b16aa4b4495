"""Baselines over trees: averages with differences, and absolute ranges at every node."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans import forward
from ..plans import series as prep


def sums(series: DataFrame, deepest: int | None = None) -> DataFrame:
    """(series_id, level, k, total, n): sums and counts of the present samples of all nodes."""
    m = prep.meta(series).select("series_id", "levels")
    now = series.where("v IS NOT NULL").join(F.broadcast(m), "series_id").select("series_id", F.col("levels").alias("level"), F.col("i").alias("k"), F.col("v").alias("total"), F.lit(1).cast("bigint").alias("n"))
    out = now
    for _ in range(deepest if deepest is not None else (m.agg(F.max("levels")).first()[0] or 0)):
        now = now.where("level > 0").groupBy("series_id", (F.col("level") - 1).alias("level"), F.shiftright("k", 1).alias("k")).agg(F.sum("total").alias("total"), F.sum("n").alias("n"))
        out = out.unionByName(now)
    return out


def wavelet_forward(series: DataFrame) -> DataFrame:
    """Average-difference coefficients: half the difference of the children's means (the sole child's mean less itself, 0, where one is missing)."""
    child = sums(series).where("level >= 1")
    side = lambda bit: F.max(F.when(F.col("k") % 2 == bit, F.col("total") / F.col("n")))
    found = child.groupBy("series_id", (F.col("level") - 1).alias("level"), F.shiftright("k", 1).alias("k")).agg(side(0).alias("l"), side(1).alias("r"))
    return found.select("series_id", (F.expr("shiftleft(1L, level)") + F.col("k")).alias("id"), F.round(F.coalesce((F.col("l") - F.col("r")) / 2, F.lit(0.0)), 6).alias("difference"))


def wavelet_view(series: DataFrame, w: int) -> DataFrame:
    """Means of the nodes of level ceil(log2 w), with the column their middle falls in: one point each, not exact."""
    p = max(0, (w - 1).bit_length())
    m = prep.meta(series).select("series_id", "n", "levels")
    node = series.where("v IS NOT NULL").join(F.broadcast(m), "series_id").groupBy("series_id", "n", "levels", F.expr(f"shiftright(i, levels - least({p}, levels))").alias("k")).agg(F.sum("v").alias("total"), F.count("v").alias("many"))
    size = F.expr(f"shiftleft(1L, levels - least({p}, levels))")
    middle = F.least(F.col("k") * size + F.expr(f"shiftleft(1L, levels - least({p}, levels)) div 2"), F.col("n") - 1)
    return node.select("series_id", "k", middle.alias("i"), F.expr("total div many").alias("v"), (F.lit(w).cast("bigint") * middle).alias("wm"), "n").select("series_id", "k", "i", F.expr("wm div n").alias("col"), "v")


def wavelet_lines(series: DataFrame, w: int) -> DataFrame:
    """The line from each of ``wavelet_view``'s points to the next: (series_id, c1, v1, c2, v2), the first point by itself too."""
    before = Window.partitionBy("series_id").orderBy("k")  # at most 2 w points a series
    point = wavelet_view(series, w)
    return point.select("series_id", F.coalesce(F.lag("col").over(before), "col").alias("c1"), F.coalesce(F.lag("v").over(before), "v").alias("v1"), F.col("col").alias("c2"), F.col("v").alias("v2"))


def plain_nodes(series: DataFrame) -> DataFrame:
    """Absolute ranges of all inner nodes."""
    found = forward.nodes(series).where("level < levels")
    return found.select("series_id", (F.expr("shiftleft(1L, level)") + F.col("k")).alias("id"), "vmin", "vmax")


def coarse_only(series: DataFrame, w: int) -> DataFrame:
    """Ranges of the 2**p nodes put on w columns as they are: quick, and wrong unless w is a power of two."""
    p = max(0, (w - 1).bit_length())
    m = prep.meta(series).select("series_id", "n", "levels")
    placed = series.where("v IS NOT NULL").join(F.broadcast(m), "series_id")
    node = placed.groupBy("series_id", "n", "levels", F.expr(f"shiftright(i, levels - least({p}, levels))").alias("k")).agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"))
    start = F.expr(f"shiftleft(k, levels - least({p}, levels))")
    return node.select("series_id", start.alias("start"), "n", "vmin", "vmax").select("series_id", F.expr(f"({w} * start) div n").alias("col"), "vmin", "vmax").groupBy("series_id", "col").agg(F.min("vmin").alias("vmin"), F.max("vmax").alias("vmax"))
