"""Scans, sinks, joins with ranges and times, and samples."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, step: int) -> DataFrame:
    """Points in half-open spans by an equi-join on buckets of ``step``; the range stays as a residual.

    A span is repeated for each bucket it touches, so ``step`` should be near the
    usual length of a span.
    """
    cells = spans.withColumn("cell", F.explode(F.sequence(F.expr(f"{low} div {step}"), F.expr(f"({high} - 1) div {step}"))))
    return points.withColumn("cell", F.expr(f"{at} div {step}")).join(cells, "cell").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("cell")


def asof(left: DataFrame, right: DataFrame, at: str, value: str, by: str) -> DataFrame:
    """Each left row with the last right value at or before its time: both sides in one order, the value carried along."""
    rows = left.select(by, at, F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("side")).unionByName(right.select(by, at, value, F.lit(0).alias("side")))
    q = Window.partitionBy(by).orderBy(at, "side").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn(value, F.last(value, ignorenulls=True).over(q)).where("side = 1").drop("side")


def latest(df: DataFrame, keys: list[str], order: list[Column]) -> DataFrame:
    """One row of each key: the last in order."""
    q = Window.partitionBy(*keys).orderBy(*order)
    return df.withColumn("_n", F.row_number().over(q)).where("_n = 1").drop("_n")


def hashed_sample(df: DataFrame, key: str, part: int, of: int) -> DataFrame:
    """The same rows at every run: those whose key falls in the first ``part`` of ``of`` parts."""
    return df.where(F.expr(f"pmod({key} * 2654435761, {of})") < part)
