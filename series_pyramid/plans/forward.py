"""Forward transform: the ordered extrema pyramid of a series.

Samples are padded in thought to 2**levels; node 1 is the root, node x has the
children 2x and 2x + 1.  A node's range is the least and greatest sample below
it.  Stored are the root's range (apex), for each inner node above the leaf
pairs the differences of its children's ranges (detail: left less right), and
for each leaf pair which of its two samples is the smaller, or missing (order).
A node without samples has no row; a node with samples on one side only has a
0 for that side and a null for the other.

Two builds give the same rows: ``build`` works on whole blocks of the leaf level
with array kernels (one shuffle, whatever the number of levels), ``build_sql``
goes level by level with aggregates.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.scratch import written
from . import series as prep

BLOCK = 16
FAR = np.iinfo(np.int64).max
_NAMES = ("series_id", "kind", "id", "x", "y")
_OUT = "series_id string, kind string, id bigint, x bigint, y bigint"


def kernel(lo: np.ndarray, hi: np.ndarray, has: np.ndarray):
    """Ranges of the parents of neighbouring nodes, and the children's differences.

    Returns (lo, hi, has) one level up, and dmin, dmax with masks of null: one-sided
    parents have the difference 0 on their side, in the place of left or right.
    """
    l, r = has[0::2], has[1::2]
    both = l & r
    dmin = np.where(both, lo[0::2] - lo[1::2], 0)
    dmax = np.where(both, hi[0::2] - hi[1::2], 0)
    up_lo = np.minimum(np.where(l, lo[0::2], FAR), np.where(r, lo[1::2], FAR))
    up_hi = np.maximum(np.where(l, hi[0::2], -FAR), np.where(r, hi[1::2], -FAR))
    return up_lo, up_hi, l | r, dmin, dmax, r & ~l, l & ~r


def order_codes(v: np.ndarray, has: np.ndarray) -> np.ndarray:
    """0: left is not greater; 3: left is greater; 1: left is missing; 2: right is missing; -1: both are."""
    l, r = has[0::2], has[1::2]
    return np.where(l & r, np.where(v[0::2] > v[1::2], 3, 0), np.where(r, 1, np.where(l, 2, -1)))


def _block_rows(series_id: str, block: int, lo, hi, has, top: int, size: int, leaf: bool):
    """Rows of one block of 2**size nodes of level ``top + size``, and its root's range.

    ``top``: level of the block's root; at the leaf level pairs give order codes, not details.
    """
    out = []
    level, first = top + size, leaf
    while len(lo) > 1:
        values = lo
        lo, hi, present, dmin, dmax, no_left, no_right = kernel(lo, hi, has)
        level -= 1
        base = (1 << level) + block * len(lo)
        at = np.flatnonzero(present)
        if first:
            out.append(("order", base + at, order_codes(values, has)[at], None, None, None))
        else:
            out.append(("detail", base + at, dmin[at], dmax[at], no_left[at], no_right[at]))
        has, first = present, False
    tables = []
    for kind, ids, x, y, no_left, no_right in out:
        n = len(ids)
        xs = pa.array(x, pa.int64()) if no_left is None else pa.array(np.where(no_right, 0, x), pa.int64(), mask=no_left)
        ys = pa.nulls(n, pa.int64()) if y is None else pa.array(np.where(no_left, 0, y), pa.int64(), mask=no_right)
        tables.append(pa.table({"series_id": pa.array([series_id] * n), "kind": pa.array([kind] * n), "id": pa.array(ids, pa.int64()), "x": xs, "y": ys}))
    root = pa.table({"series_id": [series_id], "kind": ["root"], "id": pa.array([block], pa.int64()), "x": pa.array([int(lo[0])], pa.int64()), "y": pa.array([int(hi[0])], pa.int64())})
    return [*tables, *([root] if has[0] else [])]


def build(series: DataFrame, block: int = BLOCK) -> DataFrame:
    """All rows of the pyramids: (series_id, kind, id, x, y).

    kind ``apex``: id 0, least and greatest; ``detail``: dmin, dmax; ``order``: code.
    Blocks of 2**block samples are transformed on their own, then the block roots
    as a second, far smaller series.  Beyond 2**block blocks the upper tree has
    several blocks itself, so the passes repeat until one is left.  What a pass
    makes is written once, by kind: its rows and its roots are read from there.
    """
    present = series.where("v IS NOT NULL").select("series_id", "i", "v")
    info = present.groupBy("series_id").agg((F.max("i") + 1).alias("n")).select("series_id", prep.levels(F.col("n")).alias("levels"))
    deepest = info.agg(F.max("levels")).first()[0] or 0
    # Each pass turns rows (series, position, least, greatest) of level `bottom` into those of level `bottom - size`.
    now = present.join(F.broadcast(info) if deepest else info, "series_id").select("series_id", "levels", F.col("levels").alias("bottom"), F.col("i").alias("k"), F.col("v").alias("lo"), F.col("v").alias("hi"))
    whole = None
    for part in climb(now, info, deepest, block, 0, True):
        whole = part if whole is None else whole.unionByName(part)
    return whole


def climb(now: DataFrame, info: DataFrame, deepest: int, block: int, passes: int, leaf: bool) -> list[DataFrame]:
    """Rows of the passes above (series_id, levels, bottom, k, lo, hi) rows, after so many passes of ``block`` levels."""
    out = []
    while True:
        passes += 1
        size = F.least(F.col("bottom"), F.lit(block))
        dealt = now.withColumn("size", size).withColumn("block", F.expr("shiftright(k, size)"))
        done = written(dealt.groupBy("series_id", "bottom", "size", "block").applyInArrow(_pass(leaf), _OUT), "kind")
        out.append(done.where("kind <> 'root'").select(*_NAMES))
        roots = done.where("kind = 'root'").join(F.broadcast(info), "series_id").withColumn("passed", F.lit(passes * block))
        out.append(roots.where("levels <= passed").select("series_id", F.lit("apex").alias("kind"), F.lit(0).cast("bigint").alias("id"), "x", "y"))
        passed = passes * block
        if deepest <= passed:
            return out
        now = roots.where(F.col("levels") > passed).select("series_id", "levels", (F.col("levels") - passed).alias("bottom"), F.col("id").alias("k"), F.col("x").alias("lo"), F.col("y").alias("hi"))
        leaf = False


def _pass(leaf: bool):
    def run(key, rows):
        series_id, bottom, size, block = (k.as_py() for k in key)
        n = 1 << size
        at = rows["k"].to_numpy() - (block << size)
        lo, hi, has = np.full(n, 0, np.int64), np.full(n, 0, np.int64), np.zeros(n, bool)
        lo[at], hi[at], has[at] = rows["lo"].to_numpy(), rows["hi"].to_numpy(), True
        return pa.concat_tables(_block_rows(series_id, block, lo, hi, has, bottom - size, size, leaf))

    return run


def part(pyramid: DataFrame, kind: str) -> DataFrame:
    """apex (vmin, vmax), detail (dmin, dmax) or order (code) rows."""
    x, y = {"apex": ("vmin", "vmax"), "detail": ("dmin", "dmax"), "order": ("code", None)}[kind]
    own = pyramid.where(F.col("kind") == kind)
    names = [F.col("x").alias(x)] + ([F.col("y").alias(y)] if y else [])
    if kind == "order":
        names = [F.col("x").cast("tinyint").alias("code")]
    return own.select("series_id", *(["id"] if kind != "apex" else []), *names)


def nodes(series: DataFrame, deepest: int | None = None) -> DataFrame:
    """Absolute ranges of all nodes, level by level: (series_id, level, k, vmin, vmax, levels); samples included.

    One repartition by series and block keeps all levels inside a block in place.
    """
    m = prep.meta(series).select("series_id", "levels")
    now = series.where("v IS NOT NULL").join(F.broadcast(m), "series_id").select("series_id", "levels", F.col("levels").alias("level"), F.col("i").alias("k"), F.col("v").alias("vmin"), F.col("v").alias("vmax"))
    top = deepest if deepest is not None else (m.agg(F.max("levels")).first()[0] or 0)
    out = now
    for _ in range(top):
        now = now.where("level > 0").groupBy("series_id", "levels", (F.col("level") - 1).alias("level"), F.shiftright("k", 1).alias("k")).agg(F.min("vmin").alias("vmin"), F.max("vmax").alias("vmax"))
        out = out.unionByName(now)
    return out


def build_sql(series: DataFrame) -> DataFrame:
    """Detail rows by aggregates: the children of each node above the leaf pairs, side by side."""
    child = nodes(series).where("level >= 1 AND level < levels")
    side = lambda name, bit: F.max(F.when(F.col("k") % 2 == bit, F.col(name)))
    found = child.groupBy("series_id", (F.col("level") - 1).alias("level"), F.shiftright("k", 1).alias("k")).agg(side("vmin", 0).alias("l0"), side("vmin", 1).alias("r0"), side("vmax", 0).alias("l1"), side("vmax", 1).alias("r1"))
    return found.select(
        "series_id",
        (F.expr("shiftleft(1L, level)") + F.col("k")).alias("id"),
        F.when(F.col("l0").isNull(), F.lit(None)).when(F.col("r0").isNull(), F.lit(0)).otherwise(F.col("l0") - F.col("r0")).cast("bigint").alias("dmin"),
        F.when(F.col("r1").isNull(), F.lit(None)).when(F.col("l1").isNull(), F.lit(0)).otherwise(F.col("l1") - F.col("r1")).cast("bigint").alias("dmax"),
    )


def order_rows(series: DataFrame, bits: int = 2) -> DataFrame:
    """Order codes by an aggregate: two bits with missing samples, or one bit (left is smaller) for complete series."""
    m = prep.meta(series).select("series_id", "levels")
    pairs = series.where("v IS NOT NULL").join(F.broadcast(m), "series_id").groupBy("series_id", "levels", F.shiftright("i", 1).alias("k")).agg(F.max(F.when(F.col("i") % 2 == 0, F.col("v"))).alias("l"), F.max(F.when(F.col("i") % 2 == 1, F.col("v"))).alias("r"))
    node = (F.expr("shiftleft(1L, levels - 1)") + F.col("k")).alias("id")
    if bits == 1:
        return pairs.select("series_id", node, F.coalesce(F.col("l") < F.col("r"), F.lit(False)).alias("smaller"))
    code = F.when(F.col("l").isNull(), 1).when(F.col("r").isNull(), 2).when(F.col("l") > F.col("r"), 3).otherwise(0)
    return pairs.select("series_id", node, code.cast("tinyint").alias("code"))
