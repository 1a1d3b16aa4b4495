"""Series preparation: (series_id, i, v) rows from tables, with integer values.

A series is a set of rows; its order is the column ``i``, never the order of
rows.  Missing samples are absent rows.  Values are scaled integers, so that
differences of values are exact.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources.scratch import written
from ..sources.tables import read

EPOCH = "2024-01-01"
FIRST_DAY = "1995-01-02"


def cents(value, scale: int = 100) -> Column:
    """Exact integer of a value that has at most two decimals."""
    return F.round(F.col(value) * scale).cast("bigint") if isinstance(value, str) else F.round(value * scale).cast("bigint")


def from_table(df: DataFrame, order, value, series=None, scale: int = 100) -> DataFrame:
    """Dense series of a keyed table: i is the key, v the scaled value."""
    i = F.col(order) if isinstance(order, str) else order
    return df.select((series if series is not None else F.lit("all")).cast("string").alias("series_id"), i.cast("bigint").alias("i"), cents(value, scale).alias("v"))


def index_by(df: DataFrame, order: list[str], series: str | None = None, partitions: int | None = None) -> DataFrame:
    """Adds ``i``: the rank (from 0) of each row in its series.

    With a series column a window per series does it.  One huge series has no
    such key: rows are range-partitioned and sorted by the order, written once
    with their place in their partition (so that counts and rows are of the same
    cut, and equal rows stay where they are), and shifted by the counts of the
    partitions before (one row a partition, broadcast).
    """
    if series is not None:
        return df.withColumn("i", F.row_number().over(Window.partitionBy(series).orderBy(*order)).cast("bigint") - 1)
    spark = df.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    placed = written(dealt(df, order, n))
    part, place = F.shiftright("at", 33), F.col("at").bitwiseAND(F.lit((1 << 33) - 1))
    counts = placed.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("many"))
    before = counts.withColumn("base", F.coalesce(F.sum("many").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("part", "base")
    return placed.withColumn("part", part).join(F.broadcast(before), "part").withColumn("i", F.col("base") + place).drop("part", "at", "base")


def dealt(df: DataFrame, order: list[str], n: int) -> DataFrame:
    """Rows in n ranges of the order, with ``at``: the number of the range in the upper bits, the place in it in the lower 33."""
    return df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("at", F.monotonically_increasing_id())


def to_grid(df: DataFrame, slot: Column, value: Column, series: Column | None = None, how=F.max) -> DataFrame:
    """Regular grid: one sample a cell, absent cells stay absent."""
    return df.select((series if series is not None else F.lit("all")).alias("series_id"), slot.cast("bigint").alias("i"), value.alias("v")).groupBy("series_id", "i").agg(how("v").alias("v"))


def meta(series: DataFrame) -> DataFrame:
    """Length n (last index + 1), present samples, levels, padded length and extremes of each series."""
    found = series.where("v IS NOT NULL").groupBy("series_id").agg((F.max("i") + 1).alias("n"), F.count("v").alias("present"), F.min("v").alias("vmin"), F.max("v").alias("vmax"))
    return found.withColumn("levels", levels(F.col("n"))).withColumn("padded", F.expr("shiftleft(1L, levels)"))


def levels(n: Column) -> Column:
    """max(1, ceil(log2 n)), from the binary digits of n - 1."""
    return F.greatest(F.lit(1), F.when(n > 1, F.length(F.bin(n - 1))).otherwise(F.lit(0))).cast("int")


def rebase(series: DataFrame) -> DataFrame:
    """Values relative to the first present one, in hundredths of a percent."""
    first = series.where("v IS NOT NULL").groupBy("series_id").agg(F.min_by("v", "i").alias("v0"))
    return series.join(first, "series_id").select("series_id", "i", F.expr("(v * 10000) div v0").alias("v"))


# The catalogue of series on the given tables.


def events(spark, sf_dir) -> DataFrame:
    return from_table(read(spark, sf_dir, "events", "event_id", "value"), "event_id", "value", F.lit("ev"))


def orders(spark, sf_dir) -> DataFrame:
    return from_table(read(spark, sf_dir, "orders", "o_orderkey", "o_totalprice"), "o_orderkey", "o_totalprice", F.lit("ord"))


def quantity(spark, sf_dir) -> DataFrame:
    order = ["l_shipdate", "l_orderkey", "l_linenumber", "l_extendedprice", "l_quantity"]
    ranked = index_by(read(spark, sf_dir, "lineitem", *order), order)
    return ranked.select(F.lit("qty").alias("series_id"), "i", F.col("l_quantity").cast("bigint").alias("v"))


def minutes(spark, sf_dir) -> DataFrame:
    slot = F.expr(f"(unix_micros(cast(ts as timestamp)) - unix_micros(timestamp'{EPOCH}')) div 60000000")
    return to_grid(read(spark, sf_dir, "events", "ts", "value"), slot, cents("value"), F.lit("min"))


def hours(spark, sf_dir) -> DataFrame:
    slot = F.expr(f"(unix_micros(cast(ts as timestamp)) - unix_micros(timestamp'{EPOCH}')) div 3600000000")
    return to_grid(read(spark, sf_dir, "events", "ts", "value", "event_type"), slot, cents("value"), F.col("event_type"))


def nation_prices(spark, sf_dir) -> DataFrame:
    """Greatest extended price (cents) of each nation's suppliers on each ship day."""
    line = read(spark, sf_dir, "lineitem", "l_suppkey", "l_shipdate", "l_extendedprice")
    where = read(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey").join(read(spark, sf_dir, "nation", "n_nationkey", "n_name"), F.col("s_nationkey") == F.col("n_nationkey"))
    joined = line.join(where, F.col("l_suppkey") == F.col("s_suppkey"))
    return to_grid(joined, F.datediff(F.to_date("l_shipdate"), F.lit(FIRST_DAY).cast("date")), cents("l_extendedprice"), F.col("n_name"))


def nations(spark, sf_dir) -> DataFrame:
    return rebase(nation_prices(spark, sf_dir))


def users(spark, sf_dir) -> DataFrame:
    ranked = index_by(read(spark, sf_dir, "events", "user_id", "ts", "event_id", "value"), ["ts", "event_id"], "user_id")
    return ranked.select(F.col("user_id").cast("string").alias("series_id"), "i", cents("value").alias("v"))


def segments(spark, sf_dir) -> DataFrame:
    o = read(spark, sf_dir, "orders", "o_custkey", "o_orderdate", "o_totalprice")
    c = read(spark, sf_dir, "customer", "c_custkey", "c_mktsegment")
    joined = o.join(c, F.col("o_custkey") == F.col("c_custkey"))
    return to_grid(joined, F.datediff(F.to_date("o_orderdate"), F.lit(FIRST_DAY).cast("date")), cents("o_totalprice"), F.col("c_mktsegment"), F.sum)


def walk(spark, sf_dir) -> DataFrame:
    """Running sum of the events' values less their mean: in blocks, so that no task holds the whole."""
    ev = events(spark, sf_dir)
    mean = ev.agg(F.expr("cast(floor(avg(v)) as bigint)").alias("m"))
    block = ev.crossJoin(F.broadcast(mean)).select("i", (F.col("v") - F.col("m")).alias("v"), F.shiftright("i", 14).alias("block"))
    sums = block.groupBy("block").agg(F.sum("v").alias("s"))
    before = sums.select("block", F.coalesce(F.sum("s").over(Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("base"))
    running = F.sum("v").over(Window.partitionBy("block").orderBy("i").rowsBetween(Window.unboundedPreceding, 0))
    return block.join(F.broadcast(before), "block").select(F.lit("cum").alias("series_id"), "i", (F.col("base") + running).alias("v"))


def vectors(spark, sf_dir) -> DataFrame:
    e = read(spark, sf_dir, "embeddings", "vec_id", "embedding").select("vec_id", F.posexplode("embedding").alias("i", "x"))
    return e.select(F.col("vec_id").cast("string").alias("series_id"), F.col("i").cast("bigint").alias("i"), F.round(F.col("x").cast("double") * 1000000).cast("bigint").alias("v"))


def documents(spark, sf_dir) -> DataFrame:
    return read(spark, sf_dir, "documents", "doc_id", "n_chars").select(F.lit("doc").alias("series_id"), F.col("doc_id").alias("i"), F.col("n_chars").alias("v"))


def conversations(spark, sf_dir) -> DataFrame:
    ranked = index_by(read(spark, sf_dir, "conversations", "conv_id", "turn", "text"), ["conv_id", "turn"])
    return ranked.select(F.lit("conv").alias("series_id"), "i", F.length("text").cast("bigint").alias("v"))


def pages(spark, sf_dir) -> DataFrame:
    return read(spark, sf_dir, "pages", "page_id", "html").select(F.lit("page").alias("series_id"), F.col("page_id").alias("i"), F.length("html").cast("bigint").alias("v"))


CATALOGUE = {"ev": events, "ord": orders, "qty": quantity, "min": minutes, "hour": hours, "price": nation_prices, "nat": nations, "user": users, "seg": segments, "cum": walk, "vec": vectors, "doc": documents, "conv": conversations, "page": pages}
