"""Shared pieces of the training-data operators: tables, checkpoints, Arrow blocks."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """Keep the shared folder of ``spark.checkpoint.dir``; where none is set, only a local master gets one."""
    context = spark.sparkContext
    if context.getConf().get("spark.checkpoint.dir") or context._jsc.sc().getCheckpointDir().isDefined():
        return
    if not context.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    context.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoint-"))


def bound_batches(spark: SparkSession) -> None:
    """Arrow batches of at most 8 MB, so that long texts do not pile up 10,000 to a batch."""
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20))


def buckets(spark: SparkSession) -> int:
    """Number of reduce-side buckets: follows the session's shuffle width, which follows the input."""
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def utf8_block(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts of an Arrow string column and the n+1 offsets; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    column = pc.fill_null(column.cast(pa.large_string()), "")
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def column(block: pa.Table, name: str, kind=None) -> pa.Array:
    """A column of an Arrow table as one array."""
    whole = block[name].combine_chunks()
    whole = pa.concat_arrays(whole.chunks) if isinstance(whole, pa.ChunkedArray) else whole
    return whole.cast(kind) if kind is not None else whole


def sized_batches(batches, column: str, limit: int):
    """Arrow tables of about ``limit`` text bytes: large batches are cut by rows, small ones joined; a longer text is a table of its own."""
    held, size = [], 0
    for batch in batches:
        at = batch.schema.get_field_index(column)
        lengths = pc.fill_null(pc.binary_length(batch.column(at)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        done = 0
        while done < batch.num_rows:
            room = np.cumsum(lengths[done:])
            take = max(1 if not held else 0, int(np.searchsorted(room, limit - size, "right")))
            if take:
                held.append(batch.slice(done, take))
                size += int(room[take - 1])
                done += take
            if done < batch.num_rows or size >= limit:
                yield pa.Table.from_batches(held)
                held, size = [], 0
    if held:
        yield pa.Table.from_batches(held)


#: Stands for a null doc_id: such rows count as one document, the first.
NO_ID = -(1 << 63)


def row_keys(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id (never null), row (a hash of the text), text and more columns: rows of one doc_id with other texts are told apart."""
    return docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NO_ID)).alias("doc_id"), F.xxhash64("text").alias("row"), "text", *more)


def real_id(doc_id="doc_id"):
    """The doc_id that ``row_keys`` took: null again where it was."""
    return F.when(F.col(doc_id) != NO_ID, F.col(doc_id))


def positional(docs: DataFrame, prefix: str = "c") -> DataFrame:
    """The columns under names by place, so that an operator's own names clash with none."""
    return docs.toDF(*(f"{prefix}{i}" for i in range(len(docs.columns))))


def materialise(df: DataFrame) -> DataFrame:
    """Cut the lineage: write to the shared checkpoint folder as Parquet and read it back. The driver's JVM deletes it when it ends."""
    spark = df.sparkSession
    ensure_checkpoint_dir(spark)
    path = f"{spark.sparkContext._jsc.sc().getCheckpointDir().get()}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(where)
    return spark.read.schema(df.schema).parquet(path)
