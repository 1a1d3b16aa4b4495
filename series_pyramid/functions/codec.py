"""Value codecs: exact integers for differences, or pairs that lose nothing for any ordered type."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def encode(value: Column, kind: str = "scaled_int", scale: int = 100) -> Column:
    """Exact integers from doubles with few decimals, or from decimals."""
    if kind == "scaled_int":
        return F.round(value * scale).cast("bigint")
    if kind == "decimal":
        return (value * F.lit(scale)).cast("bigint")
    raise ValueError(kind)


def decode(value: Column, kind: str = "scaled_int", scale: int = 100) -> Column:
    if kind == "scaled_int":
        return value / F.lit(float(scale))
    if kind == "decimal":
        return (value / F.lit(scale)).cast("decimal(18,2)")
    raise ValueError(kind)


def encode_pair(left: Column, right: Column) -> Column:
    """The greater of two values, and whether it is the left one: with their least value, both are known."""
    return F.struct(F.greatest(left, right).alias("loser"), (left > right).alias("left_loses"), left.isNull().alias("no_left"), right.isNull().alias("no_right"))


def decode_pair(least: Column, pair: Column) -> Column:
    left = F.when(pair["no_left"], None).when(pair["left_loses"], pair["loser"]).otherwise(least)
    right = F.when(pair["no_right"], None).when(pair["left_loses"] | pair["no_left"], least).otherwise(pair["loser"])
    return F.struct(left.alias("l"), right.alias("r"))
