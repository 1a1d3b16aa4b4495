"""Structured Streaming: windows, sessions, deduplication, upkeep of a stored pyramid, running state."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans import forward
from ..plans import series as prep
from ..sources.scratch import scratch, written


def events_stream(spark: SparkSession, sf_dir: str, files: int = 4, closing: bool = False, late: bool = False) -> DataFrame:
    """The events as a stream of files in order of their ids, one a trigger.

    ``closing``: a last row far in the future, which lets every window before it
    close.  ``late``: each file also repeats the last tenth of the file before.
    """
    path = scratch(spark)
    source = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    n = source.agg(F.max("event_id")).first()[0] + 1
    for k in range(files):
        first = n * k // files - (n // files // 10 if late and k else 0)
        part = source.where((F.col("event_id") >= first) & (F.col("event_id") < n * (k + 1) // files))
        part.coalesce(1).write.mode("append").parquet(path)
    if closing:
        last = source.agg(F.max("ts").alias("ts"))
        after = [(F.col("ts") + F.expr("INTERVAL 30 DAYS") if c == "ts" else F.lit(-1) if c in ("event_id", "user_id") else F.lit(None)).cast(source.schema[c].dataType).alias(c) for c in source.columns]
        last.select(*after).coalesce(1).write.mode("append").parquet(path)
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame) -> DataFrame:
    """Run a stream of final rows to the end of its input, into files, and read them."""
    spark, out = stream.sparkSession, scratch(stream.sparkSession)
    stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", scratch(spark)).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def drain_latest(stream: DataFrame, *keys: str) -> DataFrame:
    """Run a stream of changing rows: each trigger's updates are a folder of their own (a repeated trigger replaces it), and the latest of each key counts."""
    spark, out = stream.sparkSession, scratch(stream.sparkSession)

    def keep(batch: DataFrame, epoch: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/epoch={epoch}")

    stream.writeStream.foreachBatch(keep).option("checkpointLocation", scratch(spark)).outputMode("update").trigger(availableNow=True).start().awaitTermination()
    own = [f.name for f in stream.schema.fields if f.name not in keys]
    rows = spark.read.schema(f"{', '.join(f'{f.name} {f.dataType.simpleString()}' for f in stream.schema.fields)}, epoch bigint").parquet(out)
    return rows.groupBy(*keys).agg(F.max_by(F.struct(*own), "epoch").alias("r")).select(*keys, "r.*")


def extrema(stream: DataFrame, window) -> DataFrame:
    """Least, greatest, first and last value of each window."""
    value = prep.cents("value")
    return stream.groupBy(window.alias("w")).agg(F.min(value).alias("vmin"), F.max(value).alias("vmax"), F.min_by(value, "event_id").alias("first_v"), F.max_by(value, "event_id").alias("last_v"), F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "vmin", "vmax", "first_v", "last_v", "n")


#: Levels of the trees that blocks are kept for: ids of nodes don't change as a series grows.
NOMINAL = 48


class Upkeep:
    """A stored pyramid that a stream keeps up to date.

    Samples and the nodes of each block of 2**block samples are kept by block; a
    batch works out only the blocks it touches and replaces each as a whole, so
    that a repeated batch changes nothing.  Nodes inside blocks are named for a
    tree of ``NOMINAL`` levels; ``pyramid`` renames them for the present length
    (``grown_id`` for each new root) and builds what lies above the blocks from
    their roots, one row a block.
    """

    def __init__(self, spark: SparkSession, block: int = 10):
        self.spark, self.block, self.path = spark, block, scratch(spark)

    def ingest(self, batch: DataFrame, _epoch: int = 0) -> None:
        new = batch.select("series_id", "i", "v", F.shiftright("i", self.block).alias("block")).persist()
        touched = new.select("block").distinct()
        rows = new
        if self._present():
            old = self.read().join(touched, "block", "left_semi").join(new.select("series_id", "i"), ["series_id", "i"], "left_anti")
            rows = new.unionByName(old.select("series_id", "i", "v", "block"))
        # The blocks are read before their folders are replaced: by way of a folder of their own.
        now = written(rows.dropDuplicates(["series_id", "i"]))
        new.unpersist()
        self._replace(now, "samples")
        present = now.where("v IS NOT NULL").select("series_id", F.lit(NOMINAL).alias("bottom"), F.lit(self.block).alias("size"), "block", F.col("i").alias("k"), F.col("v").alias("lo"), F.col("v").alias("hi"))
        nodes = present.groupBy("series_id", "bottom", "size", "block").applyInArrow(forward._pass(True), forward._OUT)
        height = F.lit(NOMINAL + 1) - F.length(F.bin("id"))
        # A node's block: the part of its place that is above its own height.
        at = F.when(F.col("kind") == "root", F.col("id")).otherwise(F.expr(f"shiftright(id - shiftleft(1L, length(bin(id)) - 1), {self.block} - ({NOMINAL + 1} - length(bin(id))))"))
        last = now.where("v IS NOT NULL").groupBy("series_id", "block").agg(F.max("i").alias("x")).select("series_id", F.lit("last").alias("kind"), F.col("block").alias("id"), "x", F.lit(None).cast("bigint").alias("y"), "block", F.lit(0).alias("height"))
        self._replace(nodes.withColumn("block", at).withColumn("height", F.when(F.col("kind") == "root", F.lit(self.block)).otherwise(height)).unionByName(last), "nodes")

    def _replace(self, rows: DataFrame, what: str) -> None:
        rows.repartition("block").write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("block").parquet(f"{self.path}/{what}")

    def _present(self) -> bool:
        hadoop = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/samples")
        return hadoop.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(hadoop)

    def read(self) -> DataFrame:
        return self.spark.read.schema("series_id string, i bigint, v bigint, block bigint").parquet(f"{self.path}/samples")

    def pyramid(self) -> DataFrame:
        kept = self.spark.read.schema("series_id string, kind string, id bigint, x bigint, y bigint, height int, block bigint").parquet(f"{self.path}/nodes")
        info = kept.where("kind = 'last'").groupBy("series_id").agg((F.max("x") + 1).alias("n")).select("series_id", prep.levels(F.col("n")).alias("levels"))
        deepest = info.agg(F.max("levels")).first()[0] or 0
        own = kept.where("kind IN ('detail', 'order')").join(info, "series_id").where("height <= levels")
        here = own.select("series_id", "kind", F.expr("shiftleft(1L, levels - height) + id - shiftleft(1L, length(bin(id)) - 1)").alias("id"), "x", "y")
        roots = kept.where("kind = 'root'").join(info, "series_id")
        low = roots.where(F.col("levels") <= self.block).select("series_id", F.lit("apex").alias("kind"), F.lit(0).cast("bigint").alias("id"), "x", "y")
        out = here.unionByName(low)
        if deepest > self.block:
            now = roots.where(F.col("levels") > self.block).select("series_id", "levels", (F.col("levels") - self.block).alias("bottom"), F.col("id").alias("k"), F.col("x").alias("lo"), F.col("y").alias("hi"))
            for part in forward.climb(now, info, deepest, self.block, 1, False):
                out = out.unionByName(part)
        return out


def grown_id(node: int) -> int:
    """Id of a node after its tree got a new root, with the old tree on the left."""
    return node + (1 << (node.bit_length() - 1))


def running_extent(stream: DataFrame) -> DataFrame:
    """Running least and greatest value of each event type, held as state."""
    schema = "event_type string, vmin bigint, vmax bigint, n bigint"

    def step(key, frames, state):
        lo, hi, n = state.get if state.exists else (np.iinfo(np.int64).max, np.iinfo(np.int64).min, 0)
        for f in frames:
            lo, hi, n = min(lo, int(f["v"].min())), max(hi, int(f["v"].max())), n + len(f)
        state.update((int(lo), int(hi), int(n)))
        yield pd.DataFrame({"event_type": [key[0]], "vmin": [int(lo)], "vmax": [int(hi)], "n": [int(n)]})

    return stream.select("event_type", prep.cents("value").alias("v")).groupBy("event_type").applyInPandasWithState(step, schema, "vmin bigint, vmax bigint, n bigint", "update", "NoTimeout")
