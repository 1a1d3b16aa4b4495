"""Baselines that scan all samples: extremes only, four points a column, raw, sampling, filled grids."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

KEY = ["view_id", "series_id"]


def minmax_only(placed: DataFrame) -> DataFrame:
    """Two samples a column: the first with the least and the first with the greatest value."""
    found = placed.groupBy(*KEY, "col").agg(F.min(F.struct("v", "i")).alias("lo"), F.max(F.struct(F.col("v"), (-F.col("i")).alias("i"))).alias("hi"))
    both = F.array(F.struct(F.col("lo.i").alias("i"), F.col("lo.v").alias("v")), F.struct((-F.col("hi.i")).alias("i"), F.col("hi.v").alias("v")))
    return found.select(*KEY, "col", F.explode(F.array_distinct(both)).alias("s")).select(*KEY, "col", "s.i", "s.v")


def polyline(samples: DataFrame) -> DataFrame:
    """Line rows between the given samples, in order."""
    q = Window.partitionBy(*KEY).orderBy("i")
    return samples.select(*KEY, F.lit("link").alias("kind"), F.lag("col", 1).over(q).alias("c1"), F.lag("i", 1).over(q).alias("i1"), F.lag("v", 1).over(q).alias("v1"), F.col("col").alias("c2"), F.col("i").alias("i2"), F.col("v").alias("v2")).where("c1 IS NOT NULL")


def four_point_join(placed: DataFrame) -> DataFrame:
    """First, last, least and greatest of each column, joined back to the rows: every sample that equals an extreme comes along."""
    found = placed.groupBy(*KEY, "col").agg(F.min("i").alias("i0"), F.max("i").alias("i1"), F.min("v").alias("v0"), F.max("v").alias("v1"))
    return placed.join(F.broadcast(found), [*KEY, "col"]).where("i = i0 OR i = i1 OR v = v0 OR v = v1").select(*KEY, "col", "i", "v")


def four_point_direct(placed: DataFrame) -> DataFrame:
    """At most four samples a column, without a join; of equal extremes the earliest."""
    s = F.struct("i", "v")
    found = placed.groupBy(*KEY, "col").agg(F.min(s).alias("a"), F.max(s).alias("b"), F.min(F.struct("v", "i")).alias("c"), F.max(F.struct(F.col("v"), (-F.col("i")).alias("i"))).alias("d"))
    four = F.array("a", "b", F.struct(F.col("c.i").alias("i"), F.col("c.v").alias("v")), F.struct((-F.col("d.i")).alias("i"), F.col("d.v").alias("v")))
    return found.select(*KEY, "col", F.explode(F.array_distinct(four)).alias("s")).select(*KEY, "col", "s.i", "s.v")


def raw(placed: DataFrame) -> DataFrame:
    return placed.select(*KEY, "col", "i", "v")


def sampling(placed: DataFrame, rounds: int = 8) -> DataFrame:
    """Means of the columns from growing samples: round r takes r of ``rounds`` parts; the last is exact."""
    part = F.expr(f"pmod(i * 2654435761, {rounds})")
    each = placed.withColumn("part", part).select(*KEY, "col", "v", F.explode(F.sequence(F.col("part") + 1, F.lit(rounds).cast("bigint"))).alias("round"))
    return each.groupBy(*KEY, "round", "col").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("v"), 6).alias("mean"))


def filled(series: DataFrame, how: str = "zero") -> DataFrame:
    """Missing samples filled with 0 or with the series' (floored) mean: what a complete grid would cost in truth."""
    m = series.where("v IS NOT NULL").groupBy("series_id").agg((F.max("i") + 1).alias("n"), F.expr("cast(floor(avg(v)) as bigint)").alias("mean"))
    grid = m.select("series_id", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("n") - 1)).alias("i"), (F.lit(0).cast("bigint") if how == "zero" else F.col("mean")).alias("fill"))
    return grid.join(series, ["series_id", "i"], "left").select("series_id", "i", F.coalesce("v", "fill").alias("v"))
