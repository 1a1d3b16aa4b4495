"""Queries of the incremental search: views, visited nodes, interactions, boxes, accelerations."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..baselines import trees
from ..plans import box, columns, frontier, interact, lineagg, raster, series
from ..plans.acceleration import TreeCache
from ..plans.columns import View
from ..registry import query
from ..sources.store import PyramidStore, merge_ranges
from . import sql
from .prep import AXIS, DRAW, DRAWN, ROW, full_pixels, rows
from .tree import tree

_SIZES = {"ev": 10_000}


def stored(spark, sf_dir, name: str, block: int = 12) -> PyramidStore:
    return PyramidStore.write(series.CATALOGUE[name](spark, sf_dir), block=block)


def answers(spark, store, views, **settings):
    found: list[tuple] = []
    for v in views:
        found += frontier.to_rows(v, frontier.query(store, v, **settings))
    return spark.createDataFrame(found, frontier.SEGMENTS)


def _tree_query(key, name, views, **settings):
    query(key, sql.segments(name, rows(views)))(lambda spark, sf_dir: answers(spark, stored(spark, sf_dir, name), views, **settings))


for _key, _name in (("tree_query_events", "ev"), ("tree_query_orders", "ord"), ("tree_query_qty", "qty"), ("tree_query_sparse", "min"), ("tree_query_walk", "cum")):
    _tree_query(_key, _name, [View(0, _name, 0, None, 100, 60)])
_tree_query("tree_query_events_w1000", "ev", [View(0, "ev", 0, None, 1000, 600)])
_tree_query("tree_query_sparse_w5000", "min", [View(0, "min", 0, None, 5000, 600)], reach=4)
_tree_query("tree_query_noprune", "ev", [View(0, "ev", 0, None, 100, 60)], prune=False)
_tree_query("view_resize", "ev", [View(0, "ev", 0, None, 300), View(1, "ev", 0, None, 77), View(2, "ev", 0, None, 1024)])
_tree_query("view_zoom", "ev", [View(0, "ev", 1000, 3000, 100), View(1, "ev", 4097, 4500, 300), View(2, "ev", 9000, 10000, 64)])
_tree_query("view_pan", "ev", [View(k, "ev", 700 * k, 700 * k + 5000, 100) for k in range(4)])


@query("pixels_tree", f"WITH {full_pixels('cum', DRAWN)} SELECT * FROM pix")
def pixels_tree(spark, sf_dir):
    walk = series.walk(spark, sf_dir)
    view = View(0, "cum", 0, None, 1000, 600)
    return raster.pixels(answers(spark, PyramidStore.write(walk), [view]), raster.extremes(columns.place(walk, DRAWN)))


def _session(spark, sf_dir, steps, name="ev", w=200):
    chart = interact.Session(stored(spark, sf_dir, name), name, w, cache=TreeCache())
    out = None
    for k, step in enumerate(steps):
        answer = step(chart)
        one = frontier.to_frame(spark, View(k, name, chart.view.a, chart.view.b, chart.view.w), answer)
        out = one if out is None else out.unionByName(one)
    return out


@query("view_zoom_out", sql.segments("ev", [(0, "ev", 2000, 6000, 200, 600), (1, "ev", 2500, 3000, 200, 600), (2, "ev", 2000, 6000, 200, 600), (3, "ev", 0, None, 200, 600)]))
def view_zoom_out(spark, sf_dir):
    return _session(spark, sf_dir, [lambda c: c.zoom(2000, 6000), lambda c: c.zoom(2500, 3000), lambda c: c.back(), lambda c: c.back()])


@query("zoom_levels", """
WITH v(view_id, a, b, w) AS (VALUES (0, 1000, 3000, 100), (1, 4097, 4500, 300), (2, 9000, 10000, 64), (3, 0, 10000, 1000)),
m AS (SELECT cast(ceil(log2(count(*))) AS integer) AS lv FROM events), p AS (SELECT v.*, lv, cast(ceil(log2(w)) AS integer) AS p FROM v, m),
s AS (SELECT *, a >> (lv - p) AS first_node, (b - 1) >> (lv - p) AS last_node FROM p)
SELECT view_id, cast(first_node AS bigint) AS first_node, cast(last_node AS bigint) AS last_node, cast((SELECT min(e) FROM range(0, 40) t(e) WHERE ((last_node - first_node + 1) << e) >= w OR p + e >= lv) AS bigint) AS more FROM s""")
def zoom_levels(spark, sf_dir):
    lv = series.meta(series.events(spark, sf_dir)).first()["levels"]
    views = [(0, 1000, 3000, 100), (1, 4097, 4500, 300), (2, 9000, 10000, 64), (3, 0, 10000, 1000)]
    return spark.createDataFrame([(k, *interact.zoom_level(a, b, w, lv)) for k, a, b, w in views], "view_id int, first_node bigint, last_node bigint, more bigint")


# Visited nodes: the search's own count against a closed form over all samples.


def visited(name: str, w: int) -> str:
    """CTE ``seen``: (level, k, covered) of the nodes that each boundary keeps, by brute force."""
    return f"""{tree(name)},
w AS (SELECT {w}::bigint AS w, cast(ceil(log2({w})) AS integer) AS p, n, lv FROM m),
found AS (SELECT level, k, vmin, vmax, k << (lv - level) AS i0, least(((k + 1) << (lv - level)) - 1, n - 1) AS i1 FROM nodes JOIN m USING (series_id, lv)),
placed AS (SELECT f.*, (w * i0) // n AS c0, (w * i1) // n AS c1 FROM found f, w),
settled AS (SELECT c0 AS c, level, min(vmin) AS lo, max(vmax) AS hi FROM placed WHERE c0 = c1 GROUP BY ALL),
levels AS (SELECT cast(range AS integer) AS level FROM range(0, 40), w WHERE range < lv),
known AS (SELECT l.level, c, min(lo) AS lo, max(hi) AS hi FROM levels l JOIN settled s ON s.level <= l.level GROUP BY ALL),
bounds AS (SELECT DISTINCT (c * n + w - 1) // w AS b FROM (SELECT unnest(range(1, w)) AS c, n, w FROM w) WHERE (c * n + w - 1) // w BETWEEN 1 AND n - 1),
spots AS (SELECT b, level, w, p, n, lv, (b - 1) >> (lv - level) AS kl, b >> (lv - level) AS kr FROM bounds, levels, w),
mid AS (SELECT spots.*, s.k AS ks, s.vmin AS slo, s.vmax AS shi, s.c0 AS sc0, s.c1 AS sc1 FROM spots LEFT JOIN placed s ON s.level = spots.level AND kl = kr AND s.k = kl),
lefts AS (SELECT mid.*, l.k AS ku, l.vmin AS ulo, l.vmax AS uhi, l.c0 AS uc0 FROM (SELECT *, CASE WHEN kl = kr THEN kl - 1 ELSE kl END AS below FROM mid) mid ASOF LEFT JOIN placed l ON l.level = mid.level AND mid.below >= l.k),
trios AS (SELECT lefts.*, r.k AS kq, r.vmin AS rlo, r.vmax AS rhi, r.c1 AS rc1 FROM (SELECT *, CASE WHEN kl = kr THEN kr + 1 ELSE kr END AS above FROM lefts) lefts ASOF LEFT JOIN placed r ON r.level = lefts.level AND lefts.above <= r.k),
tested AS (SELECT t.*, coalesce(t.level > p AND least(ulo, slo, rlo) >= greatest(x.lo, y.lo) AND greatest(uhi, shi, rhi) <= least(x.hi, y.hi) AND coalesce(uc0, (w * (b - 1)) // n) = (w * (b - 1)) // n AND coalesce(rc1, (w * b) // n) = (w * b) // n AND coalesce(sc0, (w * (b - 1)) // n) >= (w * (b - 1)) // n AND coalesce(sc1, (w * b) // n) <= (w * b) // n, false) AS covered
  FROM trios t LEFT JOIN known x ON x.level = t.level AND x.c = (w * (b - 1)) // n LEFT JOIN known y ON y.level = t.level AND y.c = (w * b) // n),
seen AS (SELECT DISTINCT level, k, covered FROM tested, LATERAL (SELECT unnest([ku, ks, kq]) AS k) WHERE k IS NOT NULL)"""


def count_visited(name, w):
    return f"WITH {visited(name, w)} SELECT '{name}' AS series_id, {w}::bigint AS w, (SELECT count(*) FROM (SELECT DISTINCT level, k FROM seen WHERE NOT covered)) AS pruned, (SELECT count(*) FROM (SELECT DISTINCT level, k FROM seen)) AS exhaustive"


def _visited(spark, sf_dir, name, w):
    store = stored(spark, sf_dir, name)
    both = [frontier.query(store, View(0, name, 0, None, w), prune=x).visited for x in (True, False)]
    return spark.createDataFrame([(name, w, *both)], "series_id string, w bigint, pruned bigint, exhaustive bigint")


for _key, _name, _w in (("visited_nodes_events", "ev", 100), ("visited_nodes_orders", "ord", 200), ("visited_nodes_sparse", "min", 100)):
    query(_key, count_visited(_name, _w))(lambda spark, sf_dir, name=_name, w=_w: _visited(spark, sf_dir, name, w))


@query("pruning_ratio", f"SELECT series_id, w, round(1 - pruned / exhaustive, 6) AS ratio FROM ({count_visited('ord', 1000)})")
def pruning_ratio(spark, sf_dir):
    return _visited(spark, sf_dir, "ord", 1000).select("series_id", "w", F.round(1 - F.col("pruned") / F.col("exhaustive"), 6).alias("ratio"))


@query("visited_nodes_naive", f"WITH {tree('ev')} SELECT count(*) AS nodes FROM nodes WHERE level BETWEEN 0 AND lv - 2 AND k << (lv - level) < 3000 AND ((k + 1) << (lv - level)) > 1000")
def visited_nodes_naive(spark, sf_dir):
    store = stored(spark, sf_dir, "ev")
    lv = frontier.info_of(store, "ev")["levels"]
    spans = store.detail.withColumn("level", F.length(F.bin("id")) - 1).withColumn("k", F.expr("id - shiftleft(1L, level)"))
    return spans.where(f"shiftleft(k, {lv} - level) < 3000 AND shiftleft(k + 1, {lv} - level) > 1000").agg(F.count(F.lit(1)).alias("nodes"))


@query("coarse_only_ranges", f"""WITH {tree('ev')} SELECT series_id, (100 * (k << (lv - level))) // n AS col, min(vmin) AS vmin, max(vmax) AS vmax FROM nodes JOIN m USING (series_id, lv) WHERE level = 7 GROUP BY ALL""")
def coarse_only_ranges(spark, sf_dir):
    return trees.coarse_only(series.events(spark, sf_dir), 100)


@query("progressive_ranges", f"""WITH {tree('ev')}, found AS (SELECT level, vmin, vmax, (100 * (k << (lv - level))) // n AS c0, (100 * least(((k + 1) << (lv - level)) - 1, n - 1)) // n AS c1 FROM nodes JOIN m USING (series_id, lv)),
levels AS (SELECT DISTINCT level FROM nodes WHERE level >= 7)
SELECT cast(l.level AS bigint) AS level, c0 AS col, min(vmin) AS vmin, max(vmax) AS vmax FROM levels l JOIN found f ON f.level <= l.level AND c0 = c1 GROUP BY ALL""")
def progressive_ranges(spark, sf_dir):
    answer = frontier.query(stored(spark, sf_dir, "ev"), View(0, "ev", 0, None, 100))
    return spark.createDataFrame([(level, c, lo, hi) for level, known in answer.by_level.items() if level >= 7 for c, (lo, hi) in known.items()], "level bigint, col bigint, vmin bigint, vmax bigint")


def _ranges_read(spark, sf_dir, low, high):
    return stored(spark, sf_dir, "ev").select("detail", "ev", [(low, high)]).agg(F.count(F.lit(1)).alias("n"))


query("seed_rows", f"WITH {tree('ev')} SELECT count(*) AS n FROM nodes WHERE level < 7")(lambda s, p: _ranges_read(s, p, 1, 127))
query("prefetch_rows", f"WITH {tree('ev')} SELECT count(*) AS n FROM nodes WHERE level BETWEEN 7 AND 8")(lambda s, p: _ranges_read(s, p, 128, 511))


@query("merged_ranges", "WITH ids AS (SELECT DISTINCT user_id AS id FROM events), g AS (SELECT id, id - row_number() OVER (ORDER BY id) AS g FROM ids) SELECT min(id) AS lo, max(id) AS hi FROM g GROUP BY g")
def merged_ranges(spark, sf_dir):
    ids = [r[0] for r in spark.read.parquet(f"{sf_dir}/events.parquet").select("user_id").distinct().collect()]
    return spark.createDataFrame(merge_ranges(ids), "lo bigint, hi bigint")


# Boxes.


def in_boxes(boxes, name="nat"):
    parts = [f"SELECT series_id FROM s WHERE i >= {a} AND i < {b} GROUP BY 1 HAVING min(v) >= {lo} AND max(v) <= {hi}" for a, b, lo, hi in boxes]
    return f"WITH s AS ({sql.SERIES[name]}) " + " INTERSECT ".join(parts)


def _box(key, boxes, name="nat"):
    query(key, in_boxes(boxes, name))(lambda spark, sf_dir: box.select_all(stored(spark, sf_dir, name, 8), boxes))


_box("box_select_nation", [(0, 2500, 0, 20000)])
_box("box_select_narrow", [(0, 700, 0, 16000)])
_box("box_select_sparse", [(1100, 1160, 0, 40000)])
_box("box_then_zoom", [(0, 2500, 0, 20000), (1100, 1900, 0, 14000)])
_box("box_select_hours", [(100, 500, 0, 60000)], "hour")


@query("multi_view_user", sql.segments("user", [(0, None, 0, None, 8, 60), (1, None, 10, 60, 4, 60)]))
def multi_view_user(spark, sf_dir):
    return lineagg.aggregate(columns.place(series.users(spark, sf_dir), [View(0, None, 0, None, 8, 60), View(1, None, 10, 60, 4, 60)]))


__all__ = ["AXIS", "DRAW", "ROW"]
