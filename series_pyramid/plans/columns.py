"""Views and their pixel columns."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

VIEWS = "view_id int, sid string, a bigint, b0 bigint, w bigint, h bigint"
#: Views that one job answers by a broadcast join; more are answered in groups.
MOST_VIEWS = 10_000


@dataclass(frozen=True)
class View:
    """Samples [a, b) of a series (None: all series; b None: to the end) on w columns and h rows."""

    view_id: int
    series_id: str | None
    a: int
    b: int | None
    w: int
    h: int = 600

    def row(self) -> tuple:
        return (self.view_id, self.series_id, self.a, self.b, self.w, self.h)


def table(spark: SparkSession, views: Iterable[View], ends: DataFrame) -> DataFrame:
    """One row for each view and series; ``ends`` has (series_id, n)."""
    rows = [v.row() for v in views]
    if len(rows) > MOST_VIEWS:
        raise ValueError(f"{len(rows)} views at once; split them into groups of {MOST_VIEWS}")
    asked = spark.createDataFrame(rows, VIEWS)
    named = asked.where("sid IS NOT NULL").join(ends, F.col("sid") == F.col("series_id"))
    every = asked.where("sid IS NULL")
    if any(v.series_id is None for v in views):
        named = named.unionByName(F.broadcast(every).crossJoin(ends))
    return named.select("view_id", "series_id", "a", F.coalesce("b0", "n").alias("b"), "w", "h")


def ends_of(series: DataFrame) -> DataFrame:
    return series.groupBy("series_id").agg((F.max("i") + 1).alias("n"))


def column_of(rule: str = "floor"):
    """Column of sample i: by equal shares of the view, or by groups of a rounded length with the last one clamped."""
    if rule == "floor":
        return F.expr("(w * (i - a)) div (b - a)")
    return F.expr("least((i - a) div greatest(cast(round((b - a) / w) as bigint), 1L), w - 1)")


def place(series: DataFrame, views: list[View], rule: str = "floor", ends: DataFrame | None = None) -> DataFrame:
    """Samples of each view with their column.

    A few views of one series become literals, so that the scan gets the index
    range; more are a broadcast join on the series with the range as residual.
    """
    spark = series.sparkSession
    if len(views) == 1 and views[0].series_id is not None and views[0].b is not None:
        v = views[0]
        own = series.where((F.col("series_id") == v.series_id) & (F.col("i") >= v.a) & (F.col("i") < v.b) & F.col("v").isNotNull())
        own = own.select(F.lit(v.view_id).alias("view_id"), "series_id", "i", "v", *(F.lit(x).cast("bigint").alias(k) for k, x in (("a", v.a), ("b", v.b), ("w", v.w), ("h", v.h))))
    else:
        asked = F.broadcast(table(spark, views, ends if ends is not None else ends_of(series)))
        own = series.where("v IS NOT NULL").join(asked, "series_id").where("i >= a AND i < b").select("view_id", "series_id", "i", "v", "a", "b", "w", "h")
    return own.withColumn("col", column_of(rule))


def boundaries(a: int, b: int, w: int) -> list[int]:
    """First samples of columns 1 to w - 1, distinct and strictly inside (a, b)."""
    return sorted({a + -(-c * (b - a) // w) for c in range(1, w)} - {a, b})
