"""Synthetic series: a trend, a sine and noise taken from the events."""

from __future__ import annotations

from math import tau

from pyspark.sql import functions as F

from ..plans import series

TREND = {"const": "cast(0 as bigint)", "linear": "i", "quadratic": "(i * i) {div} {n}"}


def build(spark, sf_dir: str, kind: str, alpha: int, beta: int, k: int, period: int = 256):
    """2**k samples: trend + round(alpha * sine) + beta * (event at i mod count - mean)."""
    n = 1 << k
    ev = series.events(spark, sf_dir)
    facts = ev.agg(F.count(F.lit(1)).alias("many"), F.expr("cast(floor(avg(v)) as bigint)").alias("mean"))
    base = spark.range(n).select(F.col("id").alias("i")).crossJoin(F.broadcast(facts)).withColumn("j", F.col("i") % F.col("many"))
    noise = ev.select(F.col("i").alias("j"), F.col("v").alias("e"))
    value = F.expr(TREND[kind].format(div="div", n=n)) + F.round(F.lit(alpha) * F.sin(F.lit(tau) * F.col("i") / F.lit(period))).cast("bigint") + F.lit(beta) * (F.col("e") - F.col("mean"))
    return base.join(noise, "j").select(F.lit(kind).alias("series_id"), "i", value.cast("bigint").alias("v"))


def oracle(kind: str, alpha: int, beta: int, k: int, period: int = 256) -> str:
    n = 1 << k
    return f"""WITH e AS (SELECT event_id AS j, cast(round(value * 100) AS bigint) AS e FROM events), f AS (SELECT count(*) AS many, cast(floor(avg(e)) AS bigint) AS mean FROM e)
SELECT '{kind}' AS series_id, i, cast({TREND[kind].format(div='//', n=n)} + cast(round({alpha} * sin({tau!r} * i / {period})) AS bigint) + {beta} * (e - mean) AS bigint) AS v
FROM (SELECT range AS i FROM range(0, {n})) t, f JOIN e ON e.j = t.i % f.many"""
