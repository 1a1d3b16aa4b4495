"""What the incremental search costs: requests, rows and visited nodes by setting, storage, reduction, drawings by level."""

from __future__ import annotations

from pyspark.sql import functions as F

from .. import experiments
from ..baselines import trees
from ..plans import columns, frontier, lineagg, measures, raster, series
from ..plans.acceleration import SETTINGS, TreeCache
from ..plans.columns import View
from ..registry import query
from ..sources.store import PlainStore, PyramidStore
from . import sql
from .prep import AXIS, DRAW, DRAWN, ROW, full_pixels, rows
from .tree import tree
from .views import answers, stored, visited

OPEN = "open AS (SELECT DISTINCT level, k FROM seen WHERE NOT covered)"


def cost_sql(name: str, w: int, settings: list[tuple]) -> str:
    """Visited nodes, rounds, ranges and rows of a view of a whole series, by (setting, pruned, prefetched levels, merged), one level a round.

    The levels above ceil(log2 w), and so many more, come in one request; then each level's visited nodes do.
    """
    asked = ", ".join(f"({s!r}, {prune}, {more}, {merged})" for s, prune, more, merged in settings)
    return f"""WITH {visited(name, w)}, asked(setting, pruned, more, merged) AS (VALUES {asked}),
each AS (SELECT DISTINCT setting, merged, p + more AS s, level, k FROM asked, w, seen WHERE NOT (pruned AND covered)),
runs AS (SELECT *, k - row_number() OVER (PARTITION BY setting, level ORDER BY k) AS run FROM each),
total AS (SELECT setting, merged, s, count(*) AS visited, count(*) FILTER (level >= s) AS below, count(DISTINCT level) FILTER (level >= s) AS deep, count(DISTINCT {{'l': level, 'r': run}}) FILTER (level >= s) AS joined FROM runs GROUP BY ALL)
SELECT setting, visited, 1 + deep AS rounds, CASE WHEN merged THEN 1 + joined ELSE (1::bigint << s) - 1 + below END AS ranges, below + (SELECT count(*) FROM nodes WHERE level < s) AS rows FROM total"""


def _costs(spark, store, view, settings, **more):
    out = []
    for name, on in settings.items():
        cache = TreeCache() if on.get("cache") else None
        a = frontier.query(store, view, prune=on["prune"], prefetch=on["prefetch"], merge=on["merge"], cache=cache, reach=1, **more)
        out.append((name, a.visited, a.counters.rounds, a.counters.ranges, a.counters.rows))
    return spark.createDataFrame(out, "setting string, visited bigint, rounds bigint, ranges bigint, rows bigint")


@query("w8_ablation_nodes", cost_sql("ev", 200, [(s, on["prune"], 2 * on["prefetch"], on["merge"]) for s, on in SETTINGS.items()]))
def w8_ablation_nodes(spark, sf_dir):
    """Each ablation setting's visited nodes, rounds, requested ranges and rows."""
    return _costs(spark, stored(spark, sf_dir, "ev"), View(0, "ev", 0, None, 200), SETTINGS)


@query("round_trips", cost_sql("ord", 200, [("merged", True, 0, True), ("single", True, 0, False)]))
def round_trips(spark, sf_dir):
    """Round trips of one view with ranges merged and each node asked for by itself."""
    on = {"prune": True, "prefetch": False}
    return _costs(spark, stored(spark, sf_dir, "ord"), View(0, "ord", 0, None, 200), {"merged": on | {"merge": True}, "single": on | {"merge": False}})


@query("rtt_model", f"SELECT network, ms AS round_trip_ms, rounds, 30 + ms * rounds AS response_ms FROM (SELECT rounds FROM ({cost_sql('ord', 200, [('merged', True, 0, True)])})), (VALUES ('lan', 2::bigint), ('cloud', 12::bigint)) t(network, ms)")
def rtt_model(spark, sf_dir):
    """Modelled response by round trip, with the counted rounds and 30 ms of work."""
    rounds = frontier.query(stored(spark, sf_dir, "ord"), View(0, "ord", 0, None, 200), reach=1).counters.rounds
    return spark.createDataFrame([(k, ms, rounds, int(measures.modelled_response(30, rounds, ms))) for k, ms in (("lan", 2), ("cloud", 12))], "network string, round_trip_ms bigint, rounds bigint, response_ms bigint")


@query("two_threads", f"SELECT visited, rounds, true AS same_answer FROM ({cost_sql('ord', 200, [('one', True, 0, True)])})")
def two_threads(spark, sf_dir):
    """The search whose rows below are fetched while a level is worked on: the same nodes, rounds and answer."""
    store, view = stored(spark, sf_dir, "ord"), View(0, "ord", 0, None, 200)
    one, two = (frontier.query(store, view, reach=1, threads=x) for x in (False, True))
    return spark.createDataFrame([(two.visited, one.counters.rounds, (one.ranges, one.links) == (two.ranges, two.links))], "visited bigint, rounds bigint, same_answer boolean")


@query("cache_trace", f"WITH {visited('ev', 200)}, {OPEN}, t AS (SELECT count(*) AS visited, count(*) FILTER (level >= p) AS below FROM open, w) SELECT 1::bigint AS pass, 0::bigint AS hits, 1 + below AS misses FROM t UNION ALL SELECT 2, visited, 0 FROM t")
def cache_trace(spark, sf_dir):
    """Hits and misses of a view and of the same view again, with room for all rows."""
    store, cache, out = stored(spark, sf_dir, "ev"), TreeCache(1 << 30), []
    for n in (1, 2):
        before = cache.hits, cache.misses
        frontier.query(store, View(0, "ev", 0, None, 200), cache=cache, reach=1)
        out.append((n, cache.hits - before[0], cache.misses - before[1]))
    return spark.createDataFrame(out, "pass bigint, hits bigint, misses bigint")


# The plain pyramid: the same search over absolute ranges.


def plain(spark, sf_dir, name) -> PlainStore:
    return PlainStore.write(series.CATALOGUE[name](spark, sf_dir))


for _key, _view in (("tree_query_plain", View(0, "ev", 0, None, 100, 60)), ("tree_query_plain_sparse", View(0, "min", 0, None, 300, 60)), ("tree_query_plain_zoom", View(0, "ord", 1000, 3000, 64, 60))):
    query(_key, sql.segments(_view.series_id, [_view.row()]))(lambda spark, sf_dir, v=_view: answers(spark, plain(spark, sf_dir, v.series_id), [v]))


def reduction_sql(name: str, w: int) -> str:
    """Parts of a series' 2 n numbers that pyramid and plain pyramid do not move, each row being two numbers."""
    return f"""SELECT * FROM (WITH {visited(name, w)}, {OPEN}, size AS (SELECT p, n, lv FROM w)
SELECT {w}::bigint AS w, 'pyramid' AS method, round(1 - ((SELECT count(*) FROM open, size WHERE level >= p) + (SELECT count(*) FROM nodes, size WHERE level < p)) / n, 6) AS ratio FROM size
UNION ALL SELECT {w}, 'plain', round(1 - ((SELECT count(*) FROM nodes c JOIN open o ON c.level = o.level + 1 AND c.k >> 1 = o.k, size WHERE o.level >= p) + (SELECT count(*) FROM nodes, size WHERE level BETWEEN 1 AND p)) / n, 6) FROM size)"""


def _reduction(spark, sf_dir, name, widths):
    out = []
    for method, store in (("pyramid", stored(spark, sf_dir, name)), ("plain", plain(spark, sf_dir, name))):
        n = frontier.info_of(store, name)["n"]
        for w in widths:
            moved = 2 * frontier.query(store, View(0, name, 0, None, w), reach=1).counters.rows
            out.append((w, method, measures.reduction(moved, n)))
    return spark.createDataFrame(out, "w bigint, method string, ratio double")


query("reduction_pyramid", reduction_sql("ord", 100))(lambda spark, sf_dir: _reduction(spark, sf_dir, "ord", (100,)))
SWEPT = (200, 400, 600, 800, 1000, 1200)
query("w3_width_sweep_tree", " UNION ALL ".join(reduction_sql("ord", w) for w in SWEPT))(lambda spark, sf_dir: _reduction(spark, sf_dir, "ord", SWEPT))


@query("storage_rows", " UNION ALL ".join(f"SELECT * FROM (WITH {tree(name)} SELECT series_id, CASE WHEN level = lv - 1 THEN 'order' ELSE 'detail' END AS kind, count(*) AS rows FROM nodes WHERE level < lv GROUP BY ALL UNION ALL SELECT series_id, 'apex', 1 FROM m UNION ALL SELECT series_id, 'node', count(*) FROM nodes GROUP BY 1)" for name in ("ev", "min")))
def storage_rows(spark, sf_dir):
    """Stored rows of pyramid (apex, detail, order) and plain pyramid (node)."""
    out = None
    for name in ("ev", "min"):
        a, b = stored(spark, sf_dir, name), plain(spark, sf_dir, name)
        for store, kinds in ((a, ("apex", "detail", "order")), (b, ("node",))):
            for kind in kinds:
                one = store.nodes(kind).groupBy("series_id").agg(F.count(F.lit(1)).alias("rows")).select("series_id", F.lit(kind).alias("kind"), "rows")
                out = one if out is None else out.unionByName(one)
    return out


# Drawings.

def likeness(own: str, names: str | None = None) -> str:
    """SSIM by method (of all ``names``) of the drawings in a CTE (method, x, y) to ``pix``."""
    return f"""names AS ({names or f'SELECT DISTINCT method FROM {own}'}),
both_ AS (SELECT method, x, y, sum(a) AS a, sum(b) AS b FROM (SELECT method, x, y, 1 AS a, 0 AS b FROM names, pix UNION ALL SELECT method, x, y, 0, 1 FROM {own}) GROUP BY ALL),
blocks AS (SELECT method, x // 8 AS bx, y // 8 AS by_, sum(a) / 64::double AS a, sum(b) / 64::double AS b, sum(a * b) / 64::double AS ab FROM both_ GROUP BY ALL),
scores AS (SELECT method, (2 * a * b + 0.0001::double) * (2 * (ab - a * b) + 0.0009::double) / ((a * a + b * b + 0.0001::double) * (a - a * a + b - b * b + 0.0009::double)) AS s FROM blocks)
SELECT method, round(((coalesce(sum(s), 0) + 9375 - count(s)) / 9375 + 1) / 2, 6) AS ssim FROM scores GROUP BY 1"""


def bars(text: str) -> str:
    """Pixels of (method, col, lo, hi) rows."""
    return f"SELECT DISTINCT method, col AS x, unnest(generate_series({ROW.format('lo')}, {ROW.format('hi')})) AS y FROM ({text}), axis"


def coarse_sql(w: int) -> str:
    p = max(0, (w - 1).bit_length())
    return f"SELECT 'coarse_only' AS method, ({w} * (k << (lv - level))) // n AS col, min(vmin) AS lo, max(vmax) AS hi FROM nodes JOIN m USING (series_id, lv) WHERE level = least({p}, lv) GROUP BY ALL"


def wave_sql(w: int) -> str:
    """CTEs of the lines between the means of the nodes of level ceil(log2 w): ``wave_pix``."""
    p = max(0, (w - 1).bit_length())
    lines = DRAW.replace("steps AS", "wave_steps AS").replace("FROM drawn", "FROM wave").replace("dots AS", "wave_dots AS").replace("FROM steps", "FROM wave_steps").replace("pix AS", "wave_pix AS").replace("FROM dots", "FROM wave_dots")
    return f"""means AS (SELECT i >> (lv - least({p}, lv)) AS k, sum(v)::bigint // count(*) AS v, any_value(n) AS n, any_value(lv) AS lv FROM raw JOIN m USING (series_id) WHERE v IS NOT NULL GROUP BY 1),
points AS (SELECT k, v, ({w} * least(k * (1::bigint << (lv - least({p}, lv))) + (1::bigint << (lv - least({p}, lv))) // 2, n - 1)) // n AS col FROM means),
wave AS (SELECT 0 AS view_id, 'cum' AS series_id, coalesce(lag(col) OVER q, col) AS x1, ((coalesce(lag(v) OVER q, v) - vlo) * (h - 1)) // greatest(1, vhi - vlo) AS y1, col AS x2, ((v - vlo) * (h - 1)) // greatest(1, vhi - vlo) AS y2 FROM points, axis WINDOW q AS (ORDER BY k)),
{lines}"""


SHOWN = f"""shown AS (SELECT 'pyramid' AS method, x, y FROM pix UNION ALL SELECT 'plain', x, y FROM pix
UNION ALL SELECT 'average_wavelet', x, y FROM wave_pix
UNION ALL {bars("SELECT 'columns_only' AS method, col, min(v) AS lo, max(v) AS hi FROM placed GROUP BY ALL")}
UNION ALL {bars(coarse_sql(1000))})"""


@query("ssim_methods", f"WITH {full_pixels('cum', DRAWN)}, {tree('cum')}, {wave_sql(1000)}, {SHOWN}, {likeness('shown')}")
def ssim_methods(spark, sf_dir):
    """Likeness of each method's drawing to that of all samples; both pyramids are stored and searched."""
    walk, view = series.walk(spark, sf_dir).persist(), View(0, "cum", 0, None, 1000, 600)
    placed = columns.place(walk, DRAWN)
    axis, full = raster.extremes(placed), raster.pixels_full(placed, raster.extremes(placed))
    drawings = {"pyramid": raster.pixels(answers(spark, PyramidStore.write(walk), [view]), axis), "plain": raster.pixels(answers(spark, PlainStore.write(walk), [view]), axis)}
    drawings["columns_only"] = raster.pixels(lineagg.ranges(placed).select("view_id", "series_id", F.col("col").alias("c1"), F.col("vmin").alias("v1"), F.col("col").alias("c2"), F.col("vmax").alias("v2")), axis)
    drawings["coarse_only"] = coarse_drawing(walk, axis, 1000)
    drawings["average_wavelet"] = raster.pixels(trees.wavelet_lines(walk, 1000).withColumn("view_id", F.lit(0)), axis)
    out = None
    for name, drawn in drawings.items():
        one = measures.ssim(full, drawn, 1000, 600).select(F.lit(name).alias("method"), "ssim")
        out = one if out is None else out.unionByName(one)
    return out


def coarse_drawing(walk, axis, w):
    own = trees.coarse_only(walk, w).select(F.lit(0).alias("view_id"), "series_id", F.col("col").alias("c1"), F.col("vmin").alias("v1"), F.col("col").alias("c2"), F.col("vmax").alias("v2"))
    return raster.pixels(own, axis)


@query("coarse_only_pixels", f"WITH {sql.placed('cum', rows(DRAWN))}, {AXIS}, {tree('cum')} SELECT x, y FROM ({bars(coarse_sql(1000))})")
def coarse_only_pixels(spark, sf_dir):
    walk = series.walk(spark, sf_dir)
    return coarse_drawing(walk, raster.extremes(columns.place(walk, DRAWN)), 1000).select("x", "y")


@query("ssim_by_level", f"""WITH {full_pixels('cum', DRAWN)}, {tree('cum')},
spans AS (SELECT level, vmin, vmax, (1000 * (k << (lv - level))) // n AS c0, (1000 * least(((k + 1) << (lv - level)) - 1, n - 1)) // n AS c1 FROM nodes JOIN m USING (series_id, lv)),
stages AS (SELECT cast(range AS integer) AS stage FROM range(1, 40), m WHERE range <= lv),
shown AS ({bars("SELECT stage AS method, c0 AS col, min(vmin) AS lo, max(vmax) AS hi FROM stages JOIN spans ON level <= stage AND c0 = c1 GROUP BY ALL")}
  UNION SELECT lv, x, y FROM pix, m),
{likeness('shown', 'SELECT stage AS method FROM stages').replace('SELECT method, round', 'SELECT method AS level, round')}""")
def ssim_by_level(spark, sf_dir):
    """Likeness of what can be drawn after each level of the search, as soon as it is known: grows to 1."""
    walk = series.walk(spark, sf_dir).persist()
    placed = columns.place(walk, DRAWN)
    axis = raster.extremes(placed)
    full, out = raster.pixels_full(placed, axis).persist(), None
    view = View(0, "cum", 0, None, 1000, 600)
    for answer in frontier.progressive(PyramidStore.write(walk), view):
        drawn = raster.pixels(frontier.to_frame(spark, view, answer), axis)
        one = measures.ssim(full, drawn, 1000, 600).select(F.lit(answer.level).alias("level"), "ssim")
        out = one if out is None else out.unionByName(one)
    return out


# Times and sizes: no oracle can know them. Longer experiments are in ``experiments``.


@query("quality_over_time")
def quality_over_time(spark, sf_dir):
    """When each level's answer was there, the part of the columns it knows, and the rows moved by then."""
    return experiments.quality(spark, stored(spark, sf_dir, "ev", 16), View(0, "ev", 0, None, 1000))


@query("w10_scaling")
def w10_scaling(spark, sf_dir):
    """Synthetic series of 2^10 to 2^16 samples: build time, stored bytes, and a view's time, rows and reduction."""
    return experiments.scaling(spark, sf_dir, range(10, 17, 3))
