"""Pixels of ranges and links, in integers only."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def extremes(placed: DataFrame) -> DataFrame:
    """Value axis of each view: its least and greatest sample."""
    return placed.groupBy("view_id", "series_id").agg(F.min("v").alias("vlo"), F.max("v").alias("vhi"), F.first("h").alias("h"))


def _row(v: str) -> str:
    return f"(({v} - vlo) * (h - 1)) div greatest(1L, vhi - vlo)"


def lines(drawn: DataFrame) -> DataFrame:
    """Pixels of straight lines (x1, y1) to (x2, y2), each end included; x2 >= x1."""
    steps = F.expr("greatest(x2 - x1, abs(y2 - y1))")
    dots = drawn.withColumn("steps", steps).withColumn("k", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("steps"))))
    x = F.expr("if(steps = 0, x1, x1 + (2 * k * (x2 - x1) + steps) div (2 * steps))")
    y = F.expr("if(steps = 0, y1, y1 + cast(signum(y2 - y1) as bigint) * ((2 * k * abs(y2 - y1) + steps) div (2 * steps)))")
    return dots.select("view_id", "series_id", x.alias("x"), y.alias("y"))


def pixels(segments: DataFrame, axis: DataFrame) -> DataFrame:
    """Lit pixels of range rows (a column from its least to its greatest value) and link rows."""
    scaled = segments.join(F.broadcast(axis), ["view_id", "series_id"]).select("view_id", "series_id", F.col("c1").alias("x1"), F.expr(_row("v1")).alias("y1"), F.col("c2").alias("x2"), F.expr(_row("v2")).alias("y2"))
    return lines(scaled).distinct()


def pixels_full(placed: DataFrame, axis: DataFrame, block: int = 14) -> DataFrame:
    """Lit pixels of drawing every sample: each to the one before it.

    The one before comes from a window over blocks of the index, and for the
    first of a block from the last of the block before that has any: no window
    spans the series.
    """
    by = ["view_id", "series_id"]
    own = placed.withColumn("block", F.shiftright("i", block))
    q = Window.partitionBy(*by, "block").orderBy("i")
    inner = own.withColumn("before", F.lag(F.struct("col", "v")).over(q))
    last = own.groupBy(*by, "block").agg(F.max(F.struct("i", "col", "v")).alias("l"))
    carried = last.select(*by, "block", F.lag("l").over(Window.partitionBy(*by).orderBy("block")).alias("carried"))
    joined = inner.join(carried, [*by, "block"]).select(*by, "col", "v", F.coalesce("before", F.when(F.col("carried").isNotNull(), F.struct(F.col("carried.col").alias("col"), F.col("carried.v").alias("v"))), F.struct("col", "v")).alias("p"))
    scaled = joined.join(F.broadcast(axis), by).select(*by, F.col("p.col").alias("x1"), F.expr(_row("p.v")).alias("y1"), F.col("col").alias("x2"), F.expr(_row("v")).alias("y2")).distinct()
    return lines(scaled).distinct()


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Pixels of one drawing only: ``missing`` in b, or ``false`` in b."""
    key = ["view_id", "series_id", "x", "y"]
    both = a.withColumn("in_a", F.lit(True)).join(b.withColumn("in_b", F.lit(True)), key, "full")
    return both.where("in_a IS NULL OR in_b IS NULL").select(*key, F.when(F.col("in_b").isNull(), "missing").otherwise("false").alias("error"))


def density(placed: DataFrame, axis: DataFrame) -> DataFrame:
    """Samples of all series that fall on each pixel."""
    top = axis.groupBy("view_id").agg(F.min("vlo").alias("vlo"), F.max("vhi").alias("vhi"), F.max("h").alias("h"))
    return placed.drop("h").join(F.broadcast(top), "view_id").select("view_id", F.col("col").alias("x"), F.expr(_row("v")).alias("y")).groupBy("view_id", "x", "y").agg(F.count(F.lit(1)).alias("n"))
