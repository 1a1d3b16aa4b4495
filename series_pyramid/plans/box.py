"""Box queries: series that stay inside a range of values during a range of time."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.store import PyramidStore
from . import inverse


def cover(a: int, b: int, levels: int) -> list[int]:
    """Fewest node ids of a tree of 2**levels samples that make up [a, b); at most two a level.

    Ids from 2**levels on are samples.
    """
    lo, hi, out = a + (1 << levels), b + (1 << levels), []
    while lo < hi:
        if lo & 1:
            out.append(lo)
            lo += 1
        if hi & 1:
            hi -= 1
            out.append(hi)
        lo >>= 1
        hi >>= 1
    return sorted(out)


def extents(store: PyramidStore, a: int, b: int) -> DataFrame:
    """(series_id, vmin, vmax) over [a, b) of all series that have a sample there.

    Series of equal depth have the same cover; there are as many covers as
    depths (at most 62), each of at most twice as many ids, so they are literals.
    """
    info = store.meta.select("series_id", "n", "levels")
    depths = [r["levels"] for r in info.select("levels").distinct().collect()]
    inner, leaves = [], []
    for depth in depths:
        for x in cover(a, min(b, 1 << depth), depth):
            (leaves if x >= 1 << depth else inner).append((depth, x))
    spark = store.spark
    ids = F.broadcast(spark.createDataFrame(inner, "levels int, id bigint"))
    present = inverse.present(store.detail, store.order)
    wanted = present.join(F.broadcast(info.select("series_id", "levels")), "series_id").join(ids, ["levels", "id"]).select("series_id", "id")
    found = inverse.node_values(store.apex, store.detail, wanted)
    if leaves:
        single = F.broadcast(spark.createDataFrame([(d, x >> 1, x & 1) for d, x in leaves], "levels int, id bigint, side int"))
        coded = store.order.join(F.broadcast(info.select("series_id", "levels")), "series_id").join(single, ["levels", "id"])
        pair = inverse.node_values(store.apex, store.detail, coded.select("series_id", "id").distinct())
        small, great = F.col("vmin"), F.col("vmax")
        left = F.when(F.col("code") == 1, None).when(F.col("code") == 3, great).otherwise(small)
        right = F.when(F.col("code") == 2, None).when(F.col("code") == 0, great).otherwise(small)
        value = F.when(F.col("side") == 0, left).otherwise(right)
        found = found.unionByName(coded.join(pair, ["series_id", "id"]).select("series_id", "id", value.alias("vmin"), value.alias("vmax")).where("vmin IS NOT NULL"))
    return found.groupBy("series_id").agg(F.min("vmin").alias("vmin"), F.max("vmax").alias("vmax"))


def select(store: PyramidStore, a: int, b: int, lo: int, hi: int) -> DataFrame:
    """Ids of the series whose samples in [a, b) are all within [lo, hi]; a series without any is not selected."""
    return extents(store, a, b).where((F.col("vmin") >= lo) & (F.col("vmax") <= hi)).select("series_id")


def select_all(store: PyramidStore, boxes: list[tuple[int, int, int, int]]) -> DataFrame:
    """Series inside every box."""
    found = None
    for box in boxes:
        one = select(store, *box)
        found = one if found is None else found.join(one, "series_id", "left_semi")
    return found


def descend(node, children, span, a: int, b: int, lo: int, hi: int) -> tuple[bool, int]:
    """One series by descent from its root: (inside, nodes looked at).

    A node out of time is passed over; one within the value range is accepted
    whole; one that lies in time and leaves the value range rejects the series;
    others are decided by their children.
    """
    looked, stack = 0, [node]
    while stack:
        x = stack.pop()
        i0, i1 = span(x[0])
        if i1 < a or i0 >= b:
            continue
        looked += 1
        if x[1] >= lo and x[2] <= hi:
            continue
        if i0 >= a and i1 < b:
            return False, looked
        stack += [c for c in children(x) if c is not None]
    return True, looked
