"""Queries of the pyramid: forward and inverse transforms."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans import forward, inverse, series
from ..registry import query
from . import sql



def tree(name: str, cut: str = "") -> str:
    """CTEs: nodes (level, k, vmin, vmax) of all levels by brute force over the samples."""
    return f"""raw AS (SELECT * FROM ({sql.SERIES[name]}) {cut}),
m AS (SELECT series_id, max(i) + 1 AS n, cast(greatest(1, ceil(log2(max(i) + 1))) AS integer) AS lv FROM raw WHERE v IS NOT NULL GROUP BY 1),
nodes AS (SELECT raw.series_id, lv, level, i >> (lv - level) AS k, min(v) AS vmin, max(v) AS vmax FROM raw JOIN m USING (series_id), (SELECT cast(range AS integer) AS level FROM range(0, 40)) t WHERE level <= lv AND v IS NOT NULL GROUP BY ALL)"""


DETAIL = """detail AS (SELECT coalesce(l.series_id, r.series_id) AS series_id, (1::bigint << coalesce(l.level, r.level) - 1) + (coalesce(l.k, r.k) >> 1) AS id,
CASE WHEN l.k IS NULL THEN NULL WHEN r.k IS NULL THEN 0 ELSE l.vmin - r.vmin END AS dmin, CASE WHEN r.k IS NULL THEN NULL WHEN l.k IS NULL THEN 0 ELSE l.vmax - r.vmax END AS dmax
FROM (SELECT * FROM nodes WHERE k % 2 = 0 AND level BETWEEN 1 AND lv - 1) l FULL JOIN (SELECT * FROM nodes WHERE k % 2 = 1 AND level BETWEEN 1 AND lv - 1) r ON l.series_id = r.series_id AND l.level = r.level AND l.k = r.k - 1)"""
ORDER = """pairs AS (SELECT series_id, lv, i >> 1 AS k, max(v) FILTER (i % 2 = 0) AS l, max(v) FILTER (i % 2 = 1) AS r FROM raw JOIN m USING (series_id) WHERE v IS NOT NULL GROUP BY ALL),
codes AS (SELECT series_id, (1::bigint << lv - 1) + k AS id, cast(CASE WHEN l IS NULL THEN 1 WHEN r IS NULL THEN 2 WHEN l > r THEN 3 ELSE 0 END AS tinyint) AS code, coalesce(l < r, false) AS smaller FROM pairs)"""


def _forward():
    query("pyramid_apex", f"SELECT series_id, min(v) AS vmin, max(v) AS vmax FROM ({sql.SERIES['hour']}) GROUP BY 1")(lambda s, p: forward.part(forward.build(series.hours(s, p), 4), "apex"))
    query("pyramid_detail_sparse", f"WITH {tree('min')}, {DETAIL} SELECT * FROM detail")(lambda s, p: forward.part(forward.build(series.minutes(s, p), 6), "detail"))
    query("pyramid_order_sparse", f"WITH {tree('min')}, {ORDER} SELECT series_id, id, code FROM codes")(lambda s, p: forward.part(forward.build(series.minutes(s, p), 6), "order"))
    query("pyramid_detail_multi", f"WITH {tree('hour')}, {DETAIL} SELECT * FROM detail")(lambda s, p: forward.part(forward.build(series.hours(s, p), 4), "detail"))


_forward()


def _events():
    """Blocks, declarative plan and codes over the whole series, whatever its length."""
    d, o = f"WITH {tree('ev')}, {DETAIL} SELECT * FROM detail", f"WITH {tree('ev')}, {ORDER} SELECT series_id, id, code FROM codes"
    query("pyramid_detail", d)(lambda s, p: forward.part(forward.build(series.events(s, p)), "detail"))
    query("pyramid_order", o)(lambda s, p: forward.part(forward.build(series.events(s, p)), "order"))
    query("pyramid_detail_sql", d)(lambda s, p: forward.build_sql(series.events(s, p)))
    query("order_codes_2bit", o)(lambda s, p: forward.order_rows(series.events(s, p)))
    query("order_codes_1bit", f"WITH {tree('ev')}, {ORDER} SELECT series_id, id, smaller FROM codes")(lambda s, p: forward.order_rows(series.events(s, p), 1))


_events()


def parts(df, block=8):
    built = forward.build(df, block)
    return forward.part(built, "apex"), forward.part(built, "detail"), forward.part(built, "order")


@query("inverse_w64", f"WITH {tree('ev')} SELECT series_id, (1::bigint << level) + k AS id, vmin, vmax FROM nodes WHERE level = 6")
def inverse_w64(spark, sf_dir):
    return inverse.to_level(*parts(series.events(spark, sf_dir)), 6)


@query("inverse_pathsum", f"WITH {tree('min')} SELECT series_id, (1::bigint << level) + k AS id, vmin, vmax FROM nodes WHERE level < lv")
def inverse_pathsum(spark, sf_dir):
    apex, detail, order = parts(series.minutes(spark, sf_dir))
    return inverse.node_values(apex, detail, inverse.present(detail, order))


def _roundtrip(key, name):
    query(key, f"SELECT series_id, i, v FROM ({sql.SERIES[name]}) WHERE v IS NOT NULL")(lambda s, p: inverse.samples(*parts(series.CATALOGUE[name](s, p)), block=5))


for _key, _name in (("roundtrip_events", "ev"), ("roundtrip_sparse", "min"), ("roundtrip_multi", "hour"), ("roundtrip_vectors", "vec")):
    _roundtrip(_key, _name)


SPAN = "SELECT series_id, (1::bigint << level) + k AS id, k << (lv - level) AS i0, least(((k + 1) << (lv - level)) - 1, n - 1) AS i1 FROM nodes JOIN m USING (series_id, lv)"


@query("node_spans", f"WITH {tree('ev')}, spans AS ({SPAN} WHERE level BETWEEN 1 AND 8) SELECT series_id, id, i0, i1, (100 * i0) // n AS c1, (100 * i1) // n AS c2 FROM spans JOIN m USING (series_id)")
def node_spans(spark, sf_dir):
    ev = series.events(spark, sf_dir)
    info = series.meta(ev).select("series_id", "n", "levels")
    node = forward.part(forward.build(ev, 8), "detail").select("series_id", "id").where("id BETWEEN 2 AND 511").join(F.broadcast(info), "series_id")
    own = node.withColumn("level", F.length(F.bin("id")) - 1).withColumn("k", F.expr("id - shiftleft(1L, level)"))
    spans = own.withColumn("i0", F.expr("shiftleft(k, levels - level)")).withColumn("i1", F.expr("least(shiftleft(k + 1, levels - level) - 1, n - 1)"))
    return spans.select("series_id", "id", "i0", "i1", F.expr("(100 * i0) div n").alias("c1"), F.expr("(100 * i1) div n").alias("c2"))
