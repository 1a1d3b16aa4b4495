"""Ranks of one huge series: a column beyond the order is kept, and every rank occurs once."""

from pyspark.sql import functions as F


def test_ranks_with_another_column(spark):
    from series_pyramid.plans.series import index_by

    n = 1_200_000
    rows = spark.range(n).select((F.xxhash64("id") % 1000).alias("a"), (F.xxhash64("id", F.lit(1)) % 100_000).alias("b"), F.concat(F.lit("kept"), F.col("id")).alias("other"))
    got = index_by(rows, ["a", "b"], partitions=8).persist()
    facts = got.agg(F.count(F.lit(1)), F.count_distinct("i"), F.min("i"), F.max("i"), F.count_distinct("other")).first()
    assert tuple(facts) == (n, n, 0, n - 1, n)
    step = got.select(F.struct("a", "b").alias("x"), "i")
    later = step.join(step.select((F.col("i") - 1).alias("i"), F.col("x").alias("next")), "i")
    assert later.where("x > next").count() == 0
    got.unpersist()
