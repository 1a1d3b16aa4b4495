"""Stored pyramids: Parquet by band and kind, sorted by id, read by id ranges.

Layout: ``kind=apex|detail|order`` directories; rows are range-partitioned by
(kind, band, series_id, id) and sorted by them, so that a file holds one run of
ids and the statistics of files and row groups let a query for a few id ranges
skip nearly all of them.  Nodes of the upper levels (``band`` 0) are kept apart
from those below, since every query reads the former and few rows of the latter.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import forward
from ..plans import series as prep
from .scratch import scratch

#: Levels of the upper band.
BAND = 12
#: Ranges that one filter names; more are bounded by so many groups and told apart by a set of their ids, which takes no code to compile.
MOST_RANGES, GROUPS = 100, 12


def merge_ranges(ids) -> list[tuple[int, int]]:
    """Sorted ids as maximal runs of consecutive ones."""
    out: list[list[int]] = []
    for x in sorted(set(ids)):
        if out and x == out[-1][1] + 1:
            out[-1][1] = x
        else:
            out.append([x, x])
    return [(a, b) for a, b in out]


class Counters:
    def __init__(self):
        self.rounds = self.jobs = self.ranges = self.rows = self.requested = 0

    def as_dict(self) -> dict:
        return dict(vars(self))


class PyramidStore:
    """A stored pyramid of one or more series."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path, self._nodes = spark, path, None

    @classmethod
    def write(cls, series: DataFrame, path: str | None = None, block: int = forward.BLOCK, codec: str = "zstd") -> PyramidStore:
        return cls.write_rows(series, forward.build(series, block), path, codec)

    @classmethod
    def write_rows(cls, series: DataFrame, built: DataFrame, path: str | None = None, codec: str = "zstd") -> PyramidStore:
        spark = series.sparkSession
        path = path or scratch(spark)
        band = F.when(F.length(F.bin("id")) <= BAND, 0).otherwise(1)
        order = ("kind", "band", "series_id", "id")
        rows = built.withColumn("band", band).repartitionByRange(*order).sortWithinPartitions(*order)
        rows.write.option("compression", codec).option("parquet.block.size", str(1 << 20)).partitionBy("kind", "band").parquet(f"{path}/nodes")
        prep.meta(series).write.parquet(f"{path}/meta")
        return cls(spark, path)

    def nodes(self, kind: str) -> DataFrame:
        if self._nodes is None:  # files are listed once
            self._nodes = self.spark.read.schema("series_id string, id bigint, x bigint, y bigint, kind string, band int").parquet(f"{self.path}/nodes")
        return self._nodes.where(F.col("kind") == kind)

    @property
    def meta(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/meta")

    @property
    def apex(self) -> DataFrame:
        return forward.part(self.nodes("apex"), "apex")

    @property
    def detail(self) -> DataFrame:
        return forward.part(self.nodes("detail"), "detail")

    @property
    def order(self) -> DataFrame:
        return forward.part(self.nodes("order"), "order")

    def select(self, kind: str, series_id: str, ranges: list[tuple[int, int]]) -> DataFrame:
        """Rows of the sorted id ranges, by a filter that reaches the scan."""
        own = self.nodes(kind).where(F.col("series_id") == series_id)
        top = (1 << BAND) - 1
        bands = {0 if lo <= top else 1 for lo, _ in ranges} | {0 if hi <= top else 1 for _, hi in ranges}
        if len(bands) == 1:
            own = own.where(F.col("band") == bands.pop())
        each = 1 if len(ranges) <= MOST_RANGES else -(-len(ranges) // GROUPS)
        groups = [(ranges[i][0], ranges[min(i + each, len(ranges)) - 1][1]) for i in range(0, len(ranges), each)]
        own = own.where(" OR ".join(f"id BETWEEN {lo} AND {hi}" for lo, hi in groups))
        if each > 1:
            own = own.where(f"id IN ({', '.join(str(x) for lo, hi in ranges for x in range(lo, hi + 1))})")
        return own

    def fetch(self, kind: str, series_id: str, ids, counters: Counters | None = None, merge: bool = True) -> dict[int, tuple]:
        return self.fetch_all({kind: set(ids)}, series_id, counters, merge).get(kind, {})

    def fetch_all(self, wanted: dict[str, set[int]], series_id: str, counters: Counters | None = None, merge: bool = True) -> dict[str, dict[int, tuple]]:
        """Rows of the ids of each kind (absent nodes have none), as {id: (x, y)}.

        One job for all.  Ids are asked for in runs; unmerged, each one is a range of its own.
        """
        asked = [(kind, merge_ranges(ids) if merge else [(x, x) for x in sorted(ids)]) for kind, ids in wanted.items() if ids]
        found: dict[str, dict[int, tuple]] = {kind: {} for kind, _ in asked}
        frame = None
        for kind, ranges in asked:
            one = self.select(kind, series_id, ranges).select("kind", "id", "x", "y")
            frame = one if frame is None else frame.unionByName(one)
        if frame is None:
            return found
        rows = frame.toArrow()
        for kind, x, a, b in zip(*(rows[c].to_pylist() for c in ("kind", "id", "x", "y")), strict=True):
            found[kind][x] = (a, b)
        if counters is not None:
            counters.jobs += 1
            counters.ranges += sum(len(ranges) for _, ranges in asked)
            counters.rows += rows.num_rows
            counters.requested += sum(map(len, wanted.values()))
        return found


class PlainStore(PyramidStore):
    """A stored plain pyramid: absolute ranges of all nodes, samples included (kind ``node``)."""

    @classmethod
    def write(cls, series: DataFrame, path: str | None = None, block: int = forward.BLOCK, codec: str = "zstd") -> PlainStore:
        found = forward.nodes(series)
        rows = found.select("series_id", F.lit("node").alias("kind"), (F.expr("shiftleft(1L, level)") + F.col("k")).alias("id"), F.col("vmin").alias("x"), F.col("vmax").alias("y"))
        return cls.write_rows(series, rows, path, codec)
