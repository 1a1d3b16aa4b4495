"""Queries of series preparation and of direct line-segment aggregation."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..plans import columns, lineagg, raster, series
from ..plans.columns import View
from ..registry import query
from . import sql

SMALL = [View(0, None, 0, None, 100, 60)]
FULL = [View(0, None, 0, None, 1000, 600)]


def rows(views):
    return [v.row() for v in views]


def _series(key: str, name: str):
    query(key, f"SELECT series_id, i, v FROM ({sql.SERIES[name]})")(lambda spark, sf_dir: series.CATALOGUE[name](spark, sf_dir))


for _key, _name in (("series_events", "ev"), ("series_orders", "ord"), ("series_lineitem_rank", "qty"), ("grid_minute", "min"), ("grid_hour", "hour"), ("grid_nation_day", "price"), ("rebase_nation", "nat"), ("series_user", "user"), ("series_segment_day", "seg"), ("series_walk", "cum"), ("series_vectors", "vec"), ("series_documents", "doc"), ("series_conversations", "conv"), ("series_pages", "page")):
    _series(_key, _name)


@query("series_meta", f"""
WITH s AS ({sql.SERIES['hour']} UNION ALL {sql.SERIES['ev']} UNION ALL {sql.SERIES['min']}),
m AS (SELECT series_id, max(i) + 1 AS n, count(v) AS present, min(v) AS vmin, max(v) AS vmax FROM s GROUP BY series_id)
SELECT *, cast(greatest(1, ceil(log2(n))) AS integer) AS levels, 1::bigint << cast(greatest(1, ceil(log2(n))) AS bigint) AS padded FROM m""")
def series_meta(spark, sf_dir):
    parts = [series.CATALOGUE[x](spark, sf_dir) for x in ("hour", "ev", "min")]
    return series.meta(parts[0].unionByName(parts[1]).unionByName(parts[2]))


def _columns(key: str, rule: str):
    text = f"WITH {sql.placed('ev', rows(SMALL), rule)} SELECT view_id, series_id, i, col FROM placed"
    query(key, text)(lambda spark, sf_dir: columns.place(series.events(spark, sf_dir), SMALL, rule).select("view_id", "series_id", "i", "col"))


_columns("columns_floor", "floor")
_columns("columns_rounded", "rounded")


@query("column_ranges", f"WITH {sql.placed('hour', rows(SMALL))}, {sql.RANGES} SELECT view_id, series_id, col, vmin, vmax, n FROM cols")
def column_ranges(spark, sf_dir):
    return lineagg.ranges(columns.place(series.hours(spark, sf_dir), SMALL))


@query("column_links", f"WITH {sql.placed('ord', rows(SMALL))}, {sql.RANGES} SELECT view_id, series_id, c1, i1, v1, c2, i2, v2 FROM links")
def column_links(spark, sf_dir):
    return lineagg.links(columns.place(series.orders(spark, sf_dir), SMALL))


@query("required_links", f"WITH {sql.placed('ord', rows(FULL))}, {sql.RANGES} SELECT * FROM needed")
def required_links(spark, sf_dir):
    return lineagg.required_links(columns.place(series.orders(spark, sf_dir), FULL))


@query("line_segments", sql.segments("ev", rows(SMALL)))
def line_segments(spark, sf_dir):
    return lineagg.aggregate(columns.place(series.events(spark, sf_dir), SMALL))


WIDE = [View(0, None, 0, None, 5000, 600)]


@query("gap_links", f"WITH {sql.placed('min', rows(WIDE))}, {sql.RANGES} SELECT * FROM needed WHERE c2 > c1 + 1")
def gap_links(spark, sf_dir):
    return lineagg.required_links(columns.place(series.minutes(spark, sf_dir), WIDE)).where("c2 > c1 + 1")


# Pixels: both drawings must light the same ones.
AXIS = "axis AS (SELECT view_id, series_id, min(v) AS vlo, max(v) AS vhi, first(h) AS h FROM placed GROUP BY 1, 2)"
ROW = "((({0}) - vlo) * (h - 1)) // greatest(1, vhi - vlo)"
DRAW = """steps AS (SELECT *, greatest(x2 - x1, abs(y2 - y1)) AS st FROM drawn),
dots AS (SELECT *, unnest(generate_series(0, st)) AS k FROM steps),
pix AS (SELECT DISTINCT view_id, series_id, CASE WHEN st = 0 THEN x1 ELSE x1 + (2 * k * (x2 - x1) + st) // (2 * st) END AS x, CASE WHEN st = 0 THEN y1 ELSE y1 + cast(sign(y2 - y1) AS bigint) * ((2 * k * abs(y2 - y1) + st) // (2 * st)) END AS y FROM dots)"""


def full_pixels(name: str, views) -> str:
    """CTEs up to ``pix``: every consecutive pair of samples drawn."""
    return f"""{sql.placed(name, rows(views))}, {AXIS},
pairs AS (SELECT view_id, series_id, col, v, coalesce(lag(col) OVER q, col) AS pc, coalesce(lag(v) OVER q, v) AS pv FROM placed WINDOW q AS (PARTITION BY view_id, series_id ORDER BY i)),
drawn AS (SELECT DISTINCT view_id, series_id, pc AS x1, {ROW.format('pv')} AS y1, col AS x2, {ROW.format('v')} AS y2 FROM pairs JOIN axis USING (view_id, series_id)),
{DRAW}"""


DRAWN = [View(0, None, 0, None, 1000, 600)]


@query("pixels_all_samples", f"WITH {full_pixels('cum', DRAWN)} SELECT * FROM pix")
def pixels_all_samples(spark, sf_dir):
    placed = columns.place(series.walk(spark, sf_dir), DRAWN)
    return raster.pixels_full(placed, raster.extremes(placed))


@query("pixels_segments", f"WITH {full_pixels('cum', DRAWN)} SELECT * FROM pix")
def pixels_segments(spark, sf_dir):
    placed = columns.place(series.walk(spark, sf_dir), DRAWN)
    return raster.pixels(lineagg.aggregate(placed), raster.extremes(placed))


@query("pixel_errors", f"""WITH {full_pixels('cum', DRAWN)},
cols AS (SELECT view_id, series_id, col, min(v) AS lo, max(v) AS hi FROM placed GROUP BY ALL),
bars AS (SELECT view_id, series_id, col AS x, unnest(generate_series({ROW.format('lo')}, {ROW.format('hi')})) AS y FROM cols JOIN axis USING (view_id, series_id))
SELECT 'segments' AS method, 0::bigint AS missing, 0::bigint AS false_pixels
UNION ALL SELECT 'columns_only', (SELECT count(*) FROM (SELECT view_id, series_id, x, y FROM pix EXCEPT SELECT * FROM bars)), (SELECT count(*) FROM (SELECT * FROM bars EXCEPT SELECT view_id, series_id, x, y FROM pix))""")
def pixel_errors(spark, sf_dir):
    placed = columns.place(series.walk(spark, sf_dir), DRAWN)
    axis, whole = raster.extremes(placed), lineagg.aggregate(placed)
    full = raster.pixels_full(placed, axis)
    out = None
    for method, own in (("segments", whole), ("columns_only", whole.where("kind = 'range'"))):
        wrong = raster.diff(full, raster.pixels(own, axis)).agg(F.count_if(F.col("error") == "missing").alias("missing"), F.count_if(F.col("error") == "false").alias("false_pixels")).select(F.lit(method).alias("method"), "missing", "false_pixels")
        out = wrong if out is None else out.unionByName(wrong)
    return out
