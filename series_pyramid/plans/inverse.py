"""Inverse transform: ranges of nodes, and the samples themselves, from a pyramid."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def children(lo, hi, dmin, dmax):
    """Ranges of left and right children from a parent's range and details (0 for null)."""
    left = (lo + np.maximum(dmin, 0), hi + np.minimum(dmax, 0))
    right = (lo + np.maximum(-dmin, 0), hi + np.minimum(-dmax, 0))
    return left, right


def node_values(apex: DataFrame, detail: DataFrame, wanted: DataFrame) -> DataFrame:
    """(series_id, id, vmin, vmax) of the wanted (series_id, id): one join, no iteration.

    The range of a node is the apex plus, for each ancestor, an increment that
    depends only on the ancestor's details and on the side the path takes.
    """
    depth = F.length(F.bin("id")) - 1
    path = wanted.where("id > 1").select("series_id", "id", F.explode(F.sequence(F.lit(1), depth)).alias("k"))
    steps = path.select("series_id", "id", F.expr("shiftright(id, k)").alias("up"), F.expr("shiftright(id, k - 1) & 1").alias("side"))
    d = detail.select("series_id", F.col("id").alias("up"), F.coalesce("dmin", F.lit(0)).alias("dmin"), F.coalesce("dmax", F.lit(0)).alias("dmax"))
    sign = F.when(F.col("side") == 0, 1).otherwise(-1)
    sums = steps.join(d, ["series_id", "up"], "left").groupBy("series_id", "id").agg(
        F.sum(F.greatest(sign * F.coalesce("dmin", F.lit(0)), F.lit(0))).alias("up_min"),
        F.sum(F.least(sign * F.coalesce("dmax", F.lit(0)), F.lit(0))).alias("up_max"),
    )
    every = wanted.select("series_id", "id").join(sums, ["series_id", "id"], "left").join(apex, "series_id")
    return every.select("series_id", "id", (F.col("vmin") + F.coalesce("up_min", F.lit(0))).cast("bigint").alias("vmin"), (F.col("vmax") + F.coalesce("up_max", F.lit(0))).cast("bigint").alias("vmax"))


def present(detail: DataFrame, order: DataFrame) -> DataFrame:
    """Ids of all nodes that have samples: inner nodes and leaf pairs."""
    return detail.select("series_id", "id").unionByName(order.select("series_id", "id"))


def to_level(apex: DataFrame, detail: DataFrame, order: DataFrame, level: int) -> DataFrame:
    """Ranges of the nodes of one level: a window of 2**level columns."""
    low, high = 1 << level, (1 << (level + 1)) - 1
    return node_values(apex, detail.where(f"id < {low}"), present(detail, order).where(f"id BETWEEN {low} AND {high}"))


def samples(apex: DataFrame, detail: DataFrame, order: DataFrame, block: int = 12) -> DataFrame:
    """Every sample (series_id, i, v), in blocks of leaf pairs.

    A block's root gets its range by path sums; below it details and codes of
    the block are enough, so one shuffle by (series, block) recovers everything.
    """
    top = order.groupBy("series_id").agg(F.min("id").alias("any")).select("series_id", (F.length(F.bin("any")) - 1).alias("pairs"))
    level = F.length(F.bin("id")) - 1
    root_level = F.greatest(F.col("pairs") - block, F.lit(0))
    coded = order.join(F.broadcast(top), "series_id").select("series_id", "pairs", "id", F.lit(1).alias("leaf"), F.col("code").cast("bigint").alias("x"), F.lit(None).cast("bigint").alias("y"))
    inner = detail.join(F.broadcast(top), "series_id").where(level >= root_level).select("series_id", "pairs", "id", F.lit(0).alias("leaf"), F.col("dmin").alias("x"), F.col("dmax").alias("y"))
    rows = coded.unionByName(inner).withColumn("root", F.expr("shiftright(id, cast(length(bin(id)) - 1 - greatest(pairs - %d, 0) as int))" % block))
    roots = rows.select("series_id", F.col("root").alias("id")).distinct()
    above = detail.join(F.broadcast(top), "series_id").where(level < root_level).select("series_id", "id", "dmin", "dmax")
    valued = node_values(apex, above, roots).select("series_id", F.col("id").alias("root"), "vmin", "vmax")
    return rows.join(valued, ["series_id", "root"]).groupBy("series_id", "root").applyInArrow(_leaves, "series_id string, i bigint, v bigint")


def _leaves(key, rows):
    series_id, root = key[0].as_py(), key[1].as_py()
    pairs = rows["pairs"][0].as_py()
    ids, leaf = rows["id"].to_numpy(), rows["leaf"].to_numpy() == 1
    x, y = (pc.fill_null(rows[c], 0).to_numpy() if rows[c].null_count else rows[c].to_numpy() for c in ("x", "y"))
    depth = root.bit_length() - 1
    lo, hi = np.array([rows["vmin"][0].as_py()]), np.array([rows["vmax"][0].as_py()])
    for level in range(depth, pairs):
        base = root << (level - depth)
        own = ~leaf & (ids >= base) & (ids < base + len(lo))
        dmin, dmax = np.zeros(len(lo), np.int64), np.zeros(len(lo), np.int64)
        dmin[ids[own] - base], dmax[ids[own] - base] = x[own], y[own]
        left, right = children(lo, hi, dmin, dmax)
        lo, hi = np.stack([left[0], right[0]], axis=1).ravel(), np.stack([left[1], right[1]], axis=1).ravel()
    base = root << (pairs - depth)
    at, code = ids[leaf] - base, x[leaf]
    m, big = lo[at], hi[at]
    first = 2 * (ids[leaf] - (1 << pairs))
    i = np.concatenate([first[code != 1], first[code != 2] + 1])
    v = np.concatenate([np.where(code == 3, big, m)[code != 1], np.where(code == 3, m, np.where(code == 1, m, big))[code != 2]])
    return pa.table({"series_id": pa.array([series_id] * len(i), pa.string()), "i": pa.array(i, pa.int64()), "v": pa.array(v, pa.int64())})
