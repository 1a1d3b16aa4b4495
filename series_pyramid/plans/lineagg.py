"""Line-segment aggregation: column ranges, and the links between columns that show.

A chart is fixed by the value range of each column and by those links between
neighbouring columns that the two ranges do not cover.  Everything here is one
hash aggregate to at most w rows a view, and a window over those rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def ranges(placed: DataFrame) -> DataFrame:
    return placed.groupBy("view_id", "series_id", "col").agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"), F.count(F.lit(1)).alias("n"))


def columns(placed: DataFrame) -> DataFrame:
    """Ranges with the first and last sample of each column."""
    first, last = F.min(F.struct("i", "v")), F.max(F.struct("i", "v"))
    found = placed.groupBy("view_id", "series_id", "col").agg(F.min("v").alias("vmin"), F.max("v").alias("vmax"), F.count(F.lit(1)).alias("n"), first.alias("f"), last.alias("l"))
    return found.select("view_id", "series_id", "col", "vmin", "vmax", "n", F.col("f.i").alias("i0"), F.col("f.v").alias("v0"), F.col("l.i").alias("i1"), F.col("l.v").alias("v1"))


def links_of(cols: DataFrame) -> DataFrame:
    """Last sample of each column to the first of the next column that has any."""
    q = Window.partitionBy("view_id", "series_id").orderBy("col")
    following = cols.select("view_id", "series_id", F.col("col").alias("c1"), "i1", "v1", *(F.lead(x).over(q).alias(y) for x, y in (("col", "c2"), ("i0", "i2"), ("v0", "v2"), ("vmin", "vmin2"), ("vmax", "vmax2"))), "vmin", "vmax")
    return following.where("c2 IS NOT NULL")


def needed(links: DataFrame) -> DataFrame:
    """Links over empty columns, and links that reach out of either column's range."""
    covered = (F.least("v1", "v2") >= F.greatest("vmin", "vmin2")) & (F.greatest("v1", "v2") <= F.least("vmax", "vmax2"))
    return links.where((F.col("c2") > F.col("c1") + 1) | ~covered).select("view_id", "series_id", "c1", "i1", "v1", "c2", "i2", "v2")


def links(placed: DataFrame) -> DataFrame:
    return links_of(columns(placed)).select("view_id", "series_id", "c1", "i1", "v1", "c2", "i2", "v2")


def required_links(placed: DataFrame) -> DataFrame:
    return needed(links_of(columns(placed)))


def segments(ranged: DataFrame, linked: DataFrame) -> DataFrame:
    none = F.lit(None).cast("bigint")
    inside = ranged.select("view_id", "series_id", F.lit("range").alias("kind"), F.col("col").alias("c1"), none.alias("i1"), F.col("vmin").alias("v1"), F.col("col").alias("c2"), none.alias("i2"), F.col("vmax").alias("v2"))
    return inside.unionByName(linked.withColumn("kind", F.lit("link")))


def aggregate(placed: DataFrame) -> DataFrame:
    """Ranges and required links as rows of one table."""
    cols = columns(placed)
    return segments(cols, needed(links_of(cols)))
