"""Functions for SQL: Arrow-batched scalars and aggregates, and table functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructType


@F.pandas_udf(IntegerType())
def node_level(ids: pd.Series) -> pd.Series:
    """Level of a node: binary digits of its id, less one (exact for all 64-bit ids)."""
    return ids.map(lambda x: int(x).bit_length() - 1)


@F.pandas_udf(LongType())
def column_extent(values: pd.Series) -> int:
    """Greatest less least value."""
    return int(values.max() - values.min())


@F.udtf(returnType=StructType().add("id", LongType()).add("up", LongType()).add("steps", IntegerType()))
class Ancestors:
    """All ancestors of a node, nearest first."""

    def eval(self, node: int):
        x, steps = node, 0
        while x > 1:
            x, steps = x >> 1, steps + 1
            yield node, x, steps


@F.udtf(returnType=StructType().add("x", LongType()).add("y", LongType()))
class DdaLine:
    """Pixels of a line, each end included."""

    def eval(self, x1: int, y1: int, x2: int, y2: int):
        dx, dy = x2 - x1, abs(y2 - y1)
        steps, sign = max(dx, dy), 1 if y2 > y1 else -1
        if steps == 0:
            yield x1, y1
            return
        for k in range(steps + 1):
            yield x1 + (2 * k * dx + steps) // (2 * steps), y1 + sign * ((2 * k * dy + steps) // (2 * steps))


def register(spark: SparkSession) -> None:
    spark.udf.register("node_level", node_level)
    spark.udf.register("column_extent", column_extent)
    spark.udtf.register("ancestors", Ancestors)
    spark.udtf.register("dda_line", DdaLine)
