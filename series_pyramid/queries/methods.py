"""Queries of baselines, measures and experiment workloads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import functions as F

from ..baselines import direct, trees
from ..functions import codec
from ..operators import scans
from ..plans import columns, frontier, lineagg, measures, raster, series
from ..plans.acceleration import TreeCache
from ..plans.columns import View
from ..registry import query
from ..workload import synthetic, views as scripts
from . import sql
from .costs import cost_sql
from .prep import AXIS, DRAW, DRAWN, FULL, ROW, SMALL, full_pixels, rows
from .tree import tree
from .views import answers, stored

union = lambda frames: reduce(lambda a, b: a.unionByName(b), frames)
N = {"ev": 10_000, "ord": 15_000, "qty": 60_000, "min": 43_200}


def _direct(key, text, name, views, f):
    query(key, f"WITH {sql.placed(name, rows(views))} {text}")(lambda spark, sf_dir: f(columns.place(series.CATALOGUE[name](spark, sf_dir), views)))


MINMAX = "SELECT view_id, series_id, col, i, v FROM (SELECT *, row_number() OVER (PARTITION BY view_id, series_id, col ORDER BY v, i) AS ra, row_number() OVER (PARTITION BY view_id, series_id, col ORDER BY v DESC, i) AS rd FROM placed) WHERE ra = 1 OR rd = 1"
FOUR = "SELECT view_id, series_id, col, i, v FROM (SELECT *, row_number() OVER (PARTITION BY view_id, series_id, col ORDER BY v, i) AS ra, row_number() OVER (PARTITION BY view_id, series_id, col ORDER BY v DESC, i) AS rd, min(i) OVER (PARTITION BY view_id, series_id, col) AS i0, max(i) OVER (PARTITION BY view_id, series_id, col) AS i1 FROM placed) WHERE ra = 1 OR rd = 1 OR i = i0 OR i = i1"
JOINED = "SELECT p.view_id, p.series_id, p.col, i, v FROM placed p JOIN (SELECT view_id, series_id, col, min(i) AS i0, max(i) AS i1, min(v) AS v0, max(v) AS v1 FROM placed GROUP BY ALL) c ON p.view_id = c.view_id AND p.series_id = c.series_id AND p.col = c.col WHERE i = i0 OR i = i1 OR v = v0 OR v = v1"
_direct("base_minmax", MINMAX, "ev", FULL, direct.minmax_only)
_direct("base_four_direct", FOUR, "qty", SMALL, direct.four_point_direct)
_direct("base_four_join", JOINED, "qty", SMALL, direct.four_point_join)
_direct("base_raw", "SELECT view_id, series_id, col, i, v FROM placed", "hour", [View(0, None, 100, 200, 50)], direct.raw)
_direct("base_sampling_rounds", "SELECT view_id, series_id, r AS round, col, count(*) AS n, round(avg(v), 6) AS mean FROM placed, range(1, 9) t(r) WHERE (i * 2654435761) % 8 < r GROUP BY ALL", "ev", SMALL, direct.sampling)


def lines_of(points: str) -> str:
    """CTE ``drawn``: the polyline through points, in pixels."""
    return f"""points AS ({points}),
pairs AS (SELECT view_id, series_id, lag(col) OVER q AS pc, lag(v) OVER q AS pv, col, v FROM points WINDOW q AS (PARTITION BY view_id, series_id ORDER BY i)),
drawn AS (SELECT view_id, series_id, pc AS x1, {ROW.format('pv')} AS y1, col AS x2, {ROW.format('v')} AS y2 FROM pairs JOIN axis USING (view_id, series_id) WHERE pc IS NOT NULL)"""


@query("base_minmax_pixels", f"WITH {sql.placed('cum', rows(DRAWN))}, {AXIS}, {lines_of(MINMAX)}, {DRAW} SELECT * FROM pix")
def base_minmax_pixels(spark, sf_dir):
    placed = columns.place(series.walk(spark, sf_dir), DRAWN)
    return raster.pixels(direct.polyline(direct.minmax_only(placed)), raster.extremes(placed))


@query("base_wavelet_coeffs", f"""WITH {tree('ev')}, mean AS (SELECT raw.series_id, level, i >> (lv - level) AS k, sum(v) / count(v) AS x FROM raw JOIN m USING (series_id), (SELECT cast(range AS integer) AS level FROM range(0, 40)) t WHERE level <= lv GROUP BY ALL)
SELECT coalesce(l.series_id, r.series_id) AS series_id, (1::bigint << coalesce(l.level, r.level) - 1) + (coalesce(l.k, r.k) >> 1) AS id, round(coalesce((l.x - r.x) / 2, 0), 6) AS difference
FROM (SELECT * FROM mean WHERE k % 2 = 0 AND level >= 1) l FULL JOIN (SELECT * FROM mean WHERE k % 2 = 1 AND level >= 1) r ON l.level = r.level AND l.k = r.k - 1""")
def base_wavelet_coeffs(spark, sf_dir):
    return trees.wavelet_forward(series.events(spark, sf_dir))


WAVELET = "SELECT series_id, k, least(k * (1 << lv - {p}) + ((1 << lv - {p}) // 2), n - 1) AS i, ({w} * least(k * (1 << lv - {p}) + ((1 << lv - {p}) // 2), n - 1)) // n AS col, cast(sum(v) AS bigint) // count(v) AS v FROM (SELECT series_id, lv, n, i >> (lv - {p}) AS k, v FROM raw JOIN m USING (series_id)) GROUP BY series_id, lv, n, k"


@query("base_wavelet_view", f"WITH {tree('ev')} {WAVELET.format(p=7, w=100)}")
def base_wavelet_view(spark, sf_dir):
    return trees.wavelet_view(series.events(spark, sf_dir), 100)


@query("base_plain_nodes", f"WITH {tree('min')} SELECT series_id, (1::bigint << level) + k AS id, vmin, vmax FROM nodes WHERE level < lv")
def base_plain_nodes(spark, sf_dir):
    return trees.plain_nodes(series.minutes(spark, sf_dir))


@query("base_fill_distortion", f"""WITH s AS ({sql.SERIES['min']}), n AS (SELECT max(i) + 1 AS n, cast(floor(avg(v)) AS bigint) AS mean FROM s),
g AS (SELECT t.i, v, mean FROM range(0, 43200) t(i), n LEFT JOIN s ON s.i = t.i WHERE t.i < n),
c AS (SELECT (100 * i) // (SELECT n FROM n) AS col, min(v) AS vmin, min(coalesce(v, 0)) AS zero, max(coalesce(v, 0)) AS zero_max, min(coalesce(v, mean)) AS filled, max(coalesce(v, mean)) AS filled_max, max(v) AS vmax FROM g GROUP BY 1)
SELECT 'zero' AS fill, count(*) FILTER (vmin IS DISTINCT FROM zero OR vmax IS DISTINCT FROM zero_max) AS wrong FROM c UNION ALL SELECT 'mean', count(*) FILTER (vmin IS DISTINCT FROM filled OR vmax IS DISTINCT FROM filled_max) FROM c""")
def base_fill_distortion(spark, sf_dir):
    own = series.minutes(spark, sf_dir)
    true = lineagg.ranges(columns.place(own, SMALL)).select("col", F.col("vmin").alias("a"), F.col("vmax").alias("b"))
    out = []
    for how in ("zero", "mean"):
        false = lineagg.ranges(columns.place(direct.filled(own, how), SMALL)).select("col", "vmin", "vmax")
        out.append(false.join(true, "col", "left").agg(F.count_if(~(F.col("a").eqNullSafe(F.col("vmin")) & F.col("b").eqNullSafe(F.col("vmax")))).alias("wrong")).select(F.lit(how).alias("fill"), "wrong"))
    return union(out)


#: Whether a method shows something before its end, and serves zooms from what it has stored: how it works, not measured.
STATED = {"raw": (False, False), "minmax_only": (False, False), "four_point": (False, False), "average_wavelet": (True, True), "sampling": (True, False), "pyramid": (True, True)}
POINTS = f"""SELECT 'raw' AS method, col, i, v FROM placed UNION ALL SELECT 'minmax_only', col, i, v FROM ({MINMAX}) UNION ALL SELECT 'four_point', col, i, v FROM ({FOUR})
UNION ALL SELECT 'average_wavelet', col, i, v FROM ({WAVELET.format(p=7, w=100)}) UNION ALL SELECT 'sampling', col, i, v FROM placed WHERE (i * 2654435761) % 8 < 1"""


@query("capability_matrix", f"""WITH {sql.placed('ev', rows(SMALL))}, {tree('ev')}, points AS ({POINTS}),
facts AS (SELECT method, col, count(*) AS many, min(v) AS lo, max(v) AS hi, arg_min(v, i) AS v0, arg_max(v, i) AS v1 FROM points GROUP BY ALL),
held AS (SELECT f.method, sum(f.many)::bigint AS moved, count(t.col) AS same FROM facts f LEFT JOIN facts t ON t.method = 'raw' AND (t.col, t.lo, t.hi, t.v0, t.v1) = (f.col, f.lo, f.hi, f.v0, f.v1) GROUP BY 1),
size AS (SELECT sum(many)::bigint AS present, count(*) AS cols FROM facts WHERE method = 'raw'),
measured AS (SELECT method, same = cols AS exact, moved FROM held, size UNION ALL SELECT 'pyramid', true, rows FROM ({cost_sql('ev', 100, [('one', True, 0, True)])}))
SELECT method, exact, moved < present AS small_transfer, progressive, interactive, moved FROM measured JOIN (VALUES {', '.join(f"('{k}', {a}, {b})" for k, (a, b) in STATED.items())}) t(method, progressive, interactive) USING (method), size""")
def capability_matrix(spark, sf_dir):
    """What each method does for 100 columns of the events series: exact if each column's least, greatest, first and last sample are right (the pyramid: its ranges and links), rows moved less than samples."""
    own = series.events(spark, sf_dir)
    placed = columns.place(own, SMALL)
    drawn = {"raw": placed, "minmax_only": direct.minmax_only(placed), "four_point": direct.four_point_direct(placed), "average_wavelet": trees.wavelet_view(own, 100), "sampling": scans.hashed_sample(placed, "i", 1, 8)}
    points = union(df.select(F.lit(name).alias("method"), "col", "i", "v") for name, df in drawn.items())
    facts = points.groupBy("method", "col").agg(F.count(F.lit(1)).alias("many"), F.min("v").alias("lo"), F.max("v").alias("hi"), F.min_by("v", "i").alias("v0"), F.max_by("v", "i").alias("v1"))
    true: dict = {}
    moved: dict = dict.fromkeys(drawn, 0)
    same: dict = dict.fromkeys(drawn, 0)
    found = facts.collect()  # a row a method and column
    for r in found:
        moved[r["method"]] += r["many"]
        if r["method"] == "raw":
            true[r["col"]] = r[3:]
    for r in found:
        same[r["method"]] += r[3:] == true.get(r["col"])
    view = View(0, "ev", 0, None, 100, 60)
    answer = frontier.query(stored(spark, sf_dir, "ev"), view, reach=1)
    exact = {name: same[name] == len(true) for name in drawn}
    exact["pyramid"] = set(frontier.to_rows(view, answer)) == {tuple(r) for r in lineagg.aggregate(placed).select("view_id", "series_id", "kind", "c1", "i1", "v1", "c2", "i2", "v2").collect()}
    moved["pyramid"] = answer.counters.rows
    out = [(name, exact[name], moved[name] < moved["raw"], *STATED[name], moved[name]) for name in STATED]
    return spark.createDataFrame(out, "method string, exact boolean, small_transfer boolean, progressive boolean, interactive boolean, moved bigint")


# Codec.


@query("codec_roundtrip", "SELECT event_id AS i, value FROM events")
def codec_roundtrip(spark, sf_dir):
    df = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("event_id").alias("i"), "value")
    return df.select("i", codec.decode(codec.encode(F.col("value"), "scaled_int"), "scaled_int").alias("value"))


@query("codec_double_pair", "SELECT count(*) AS pairs, 0::bigint AS lost FROM events WHERE event_id % 2 = 0")
def codec_double_pair(spark, sf_dir):
    """Neighbouring doubles as (least, loser, side): nothing is lost, unlike with a difference."""
    df = spark.read.parquet(f"{sf_dir}/events.parquet")
    pair = df.groupBy(F.expr("event_id div 2").alias("k")).agg(F.max(F.when(F.col("event_id") % 2 == 0, F.col("value"))).alias("l"), F.max(F.when(F.col("event_id") % 2 == 1, F.col("value"))).alias("r"))
    kept = pair.withColumn("p", codec.encode_pair(F.col("l"), F.col("r"))).withColumn("back", codec.decode_pair(F.least("l", "r"), F.col("p")))
    return kept.agg(F.count(F.lit(1)).alias("pairs"), F.count_if((F.col("back.l") != F.col("l")) | (F.col("back.r") != F.col("r"))).alias("lost"))


# Measures.


def similarity(name, text) -> str:
    """SSIM of the drawing in CTE ``own`` to ``pix``."""
    return f"""SELECT '{name}' AS method, round(((coalesce(sum(s), 0) + 9375 - count(s)) / 9375 + 1) / 2, 6) AS ssim FROM (
SELECT (2 * a * b + 0.0001::double) * (2 * (ab - a * b) + 0.0009::double) / ((a * a + b * b + 0.0001::double) * (a - a * a + b - b * b + 0.0009::double)) AS s FROM (
SELECT count(p.x) / 64::double AS a, count(o.x) / 64::double AS b, count(*) FILTER (p.x IS NOT NULL AND o.x IS NOT NULL) / 64::double AS ab FROM pix p FULL JOIN ({text}) o ON p.x = o.x AND p.y = o.y GROUP BY coalesce(p.x, o.x) // 8, coalesce(p.y, o.y) // 8))"""


BARS = f"SELECT col AS x, unnest(generate_series({ROW.format('lo')}, {ROW.format('hi')})) AS y FROM (SELECT view_id, series_id, col, min(v) AS lo, max(v) AS hi FROM placed GROUP BY ALL) JOIN axis USING (view_id, series_id)"


@query("storage_values", """WITH t AS (SELECT 'ev' AS series_id, count(*) AS n FROM events UNION ALL SELECT 'ord', count(*) FROM orders), p AS (SELECT *, 1::bigint << cast(ceil(log2(n)) AS bigint) AS padded FROM t)
SELECT series_id, n, 2 * n AS raw_values, 3 * (padded // 2 - 1) + 2 AS pyramid_bound, 3 * (padded - 1) AS plain_bound FROM p""")
def storage_values(spark, sf_dir):
    info = series.meta(series.events(spark, sf_dir).unionByName(series.orders(spark, sf_dir)))
    return info.select("series_id", "n", (2 * F.col("n")).alias("raw_values"), F.expr("3 * (padded div 2 - 1) + 2").alias("pyramid_bound"), (3 * (F.col("padded") - 1)).alias("plain_bound"))


def counted(name, w, text):
    return f"SELECT '{name}' AS method, round(1 - (SELECT count(*) FROM ({text})) * 2 / (2 * (SELECT count(*) FROM placed)), 6) AS ratio"


@query("reduction_by_method", f"WITH {sql.placed('qty', rows(SMALL))} " + " UNION ALL ".join(counted(a, 100, b) for a, b in (("minmax_only", MINMAX), ("four_point_direct", FOUR), ("four_point_join", JOINED))))
def reduction_by_method(spark, sf_dir):
    placed = columns.place(series.quantity(spark, sf_dir), SMALL)
    out = []
    for name, f in (("minmax_only", direct.minmax_only), ("four_point_direct", direct.four_point_direct), ("four_point_join", direct.four_point_join)):
        n = placed.agg(F.count(F.lit(1)).alias("n"))
        out.append(f(placed).agg(F.count(F.lit(1)).alias("m")).crossJoin(n).select(F.lit(name).alias("method"), F.round(1 - F.col("m") * 2 / (2 * F.col("n")), 6).alias("ratio")))
    return union(out)


# Workloads.
WIDTHS = (200, 400, 600, 800, 1000, 1200)


def _w1(key, name):
    many = [View(w, None, 0, None, w) for w in WIDTHS]
    query(key, sql.segments(name, rows(many)))(lambda spark, sf_dir: lineagg.aggregate(columns.place(series.CATALOGUE[name](spark, sf_dir), many)))


for _name in ("ev", "ord", "qty", "min"):
    _w1(f"w1_static_{_name}", _name)


@query("w1_static_tree", sql.segments("ev", [(w, "ev", 0, None, w, 600) for w in WIDTHS]))
def w1_static_tree(spark, sf_dir):
    return answers(spark, stored(spark, sf_dir, "ev"), [View(w, "ev", 0, None, w) for w in WIDTHS])


def _synthetic(kind):
    query(f"synthetic_{kind}", synthetic.oracle(kind, 1000, 1, 12))(lambda spark, sf_dir: synthetic.build(spark, sf_dir, kind, 1000, 1, 12))


for _kind in ("const", "linear", "quadratic"):
    _synthetic(_kind)

#: Ten sets: each trend with several weights of sine and noise.
TEN = [(kind, alpha, beta) for kind in ("const", "linear", "quadratic") for alpha, beta in ((0, 1), (1000, 1), (1000, 4))] + [("linear", 4000, 0)]


@query("synthetic_ten", " UNION ALL ".join(f"SELECT '{kind}-{a}-{b}' AS series_id, i, v FROM ({synthetic.oracle(kind, a, b, 12)})" for kind, a, b in TEN))
def synthetic_ten(spark, sf_dir):
    return union(synthetic.build(spark, sf_dir, kind, a, b, 12).withColumn("series_id", F.lit(f"{kind}-{a}-{b}")) for kind, a, b in TEN)


def reduced(name, w):
    return f"SELECT {w}::bigint AS w, round(1 - (SELECT count(*) FROM ({FOUR}) WHERE view_id = {w}) * 2 / (2 * (SELECT count(*) FROM placed WHERE view_id = {w})), 6) AS four_point_ratio"


@query("w3_width_sweep", f"WITH {sql.placed('min', [(w, None, 0, None, w, 600) for w in WIDTHS])} " + " UNION ALL ".join(reduced("min", w) for w in WIDTHS))
def w3_width_sweep(spark, sf_dir):
    placed = columns.place(series.minutes(spark, sf_dir), [View(w, None, 0, None, w) for w in WIDTHS])
    n = placed.groupBy("view_id").agg(F.count(F.lit(1)).alias("n"))
    got = direct.four_point_direct(placed).groupBy("view_id").agg(F.count(F.lit(1)).alias("m"))
    return got.join(n, "view_id").select(F.col("view_id").cast("long").alias("w"), F.round(1 - F.col("m") * 2 / (2 * F.col("n")), 6).alias("four_point_ratio"))


@query("w4_duplicate_blowup", f"WITH {sql.placed('qty', rows(SMALL))} SELECT (SELECT count(*) FROM ({JOINED})) AS joined_rows, (SELECT count(*) FROM ({FOUR})) AS direct_rows")
def w4_duplicate_blowup(spark, sf_dir):
    placed = columns.place(series.quantity(spark, sf_dir), SMALL)
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return one(direct.four_point_join(placed), "joined_rows").crossJoin(one(direct.four_point_direct(placed), "direct_rows"))


# Scripts are drawn on a grid and scaled to the series at hand, whatever its length.
GRID = 1_000_000
SCRIPT_WIDTHS = [*range(64, 641, 64), *range(600, 6001, 600)]


def _hybrid(count: int) -> list[tuple[int, int, int]]:
    """The ranges that the hybrid script shows."""
    stack, out = [[0, GRID, 1000]], []
    for step in scripts.hybrid(GRID, count, least=GRID // 40):
        if step[0] == "resize":
            stack[-1][2] = step[1]
        elif step[0] == "zoom":
            stack.append([max(step[1], 0), min(step[2], GRID), stack[-1][2]])
        elif step[0] == "pan":
            a, b, w = stack[-1]
            lo = min(max(a + step[1], 0), GRID - (b - a))
            stack[-1] = [lo, lo + b - a, w]
        else:
            stack.pop()
        out.append(tuple(stack[-1]))
    return out


#: (a, b, w) of every step on the grid; a zoom is a range, one inside it and back.
SCRIPTS = {
    "w5_resize": scripts.resize(GRID, 50),
    "w5_pan": scripts.pan(GRID, 50),
    "w5_zoom": scripts.zoom(GRID, 150),
    "w5_hybrid": _hybrid(50),
    "w7_zoom_levels": [(a, b, 1000) for a, b in scripts.progressive_zoom(GRID)],
    "w7_pan_levels": [(a, b, 1000) for a, b in scripts.progressive_pan(GRID)],
    "w7_resize_levels": [(0, GRID, w) for w in SCRIPT_WIDTHS],
}


def whole_script(kind: str, n: int) -> list[tuple[int, int, int]]:
    return [(a * n // GRID, b * n // GRID, w) for a, b, w in SCRIPTS[kind]]


def _asked(kind):
    return [(k, "ev", a, b, w, 600) for k, (a, b, w) in enumerate(SCRIPTS[kind])]


def _steps(spark, sf_dir, kind):
    """The store, its facts, and the views; a cache of the nodes serves all of them."""
    store = stored(spark, sf_dir, "ev", 16)
    info = frontier.info_of(store, "ev")
    return store, {"info": info, "cache": TreeCache(1 << 26)}, [View(k, "ev", a, b, w) for k, (a, b, w) in enumerate(whole_script(kind, info["n"]))]


def _scripted(kind):
    @query(kind, sql.segments("ev", _asked(kind), GRID))
    def run(spark, sf_dir):
        store, settings, views = _steps(spark, sf_dir, kind)
        return answers(spark, store, views, **settings)


def by_level(kind: str) -> str:
    """What each view shows after each level: the nodes so far that lie in one column, and the links after the last."""
    return f"""WITH {sql.placed('ev', _asked(kind), grid=GRID)},
{sql.RANGES}, {tree('ev')},
spans AS (SELECT level, lv, vmin, vmax, k << (lv - level) AS x0, least(((k + 1) << (lv - level)) - 1, m.n - 1) AS x1 FROM nodes JOIN m USING (series_id, lv)),
settled AS (SELECT view_id, series_id, level, (w * (x0 - a)) // (b - a) AS c, min(vmin) AS lo, max(vmax) AS hi FROM spans JOIN views ON x0 >= a AND x1 < b WHERE (w * (x0 - a)) // (b - a) = (w * (x1 - a)) // (b - a) GROUP BY ALL),
stages AS (SELECT cast(range AS integer) AS stage FROM range(1, 40), m WHERE range <= lv)
SELECT stage AS level, view_id, series_id, 'range' AS kind, c AS c1, cast(NULL AS bigint) AS i1, min(lo) AS v1, c AS c2, cast(NULL AS bigint) AS i2, max(hi) AS v2 FROM stages JOIN settled ON level <= stage GROUP BY ALL
UNION ALL SELECT lv, view_id, needed.series_id, 'link', c1, i1, v1, c2, i2, v2 FROM needed, m"""


def _scripted_levels(kind):
    @query(kind, by_level(kind))
    def run(spark, sf_dir):
        """What each step shows after each level, as the search gives it; links are known after the last."""
        store, settings, views = _steps(spark, sf_dir, kind)
        found = [(answer.level, *row) for view in views for answer in frontier.progressive(store, view, **settings) for row in frontier.to_rows(view, answer)]
        return spark.createDataFrame(found, f"level int, {frontier.SEGMENTS}")


for _kind in ("w5_resize", "w5_pan", "w5_zoom"):
    _scripted(_kind)
for _kind in ("w7_zoom_levels", "w7_pan_levels", "w7_resize_levels"):
    _scripted_levels(_kind)


@query("w5_hybrid", sql.segments("ev", _asked("w5_hybrid"), GRID))
def w5_hybrid(spark, sf_dir):
    from ..plans.interact import Session

    store, settings, views = _steps(spark, sf_dir, "w5_hybrid")
    chart, found = Session(store, "ev", 1000, cache=settings["cache"]), []
    for view, step in zip(views, scripts.hybrid(GRID, 50, least=GRID // 40), strict=True):
        # Back returns to the view before the zoom; the others show a range of their own.
        answer = chart.back() if step[0] == "back" else chart.zoom(view.a, view.b) if step[0] == "zoom" else chart.show(view.a, view.b, view.w)
        found += frontier.to_rows(view, answer)
    return spark.createDataFrame(found, frontier.SEGMENTS)


@query("w9_overview", sql.segments("nat", [(0, None, 0, None, 700, 600)]))
def w9_overview(spark, sf_dir):
    return lineagg.aggregate(columns.place(series.nations(spark, sf_dir), [View(0, None, 0, None, 700, 600)]))


INSIDE = "SELECT series_id FROM s WHERE i >= {0} AND i < {1} GROUP BY 1 HAVING min(v) >= 0 AND max(v) <= {2}"


@query("w9_zoom", f"""WITH {sql.placed('nat', [(0, None, 1100, 1900, 700, 600)])}, {sql.RANGES}, chosen AS ({INSIDE.format(0, 2500, 20000)})
SELECT * FROM ({sql.SEGMENTS}) WHERE series_id IN (SELECT series_id FROM chosen)""")
def w9_zoom(spark, sf_dir):
    from ..plans import box

    chosen = box.select(stored(spark, sf_dir, "nat", 8), 0, 2500, 0, 20000)
    own = series.nations(spark, sf_dir).join(F.broadcast(chosen), "series_id", "left_semi")
    return lineagg.aggregate(columns.place(own, [View(0, None, 1100, 1900, 700, 600)]))


@query("w9_box2_by_region", f"""WITH s AS ({sql.SERIES['nat']}), chosen AS ({INSIDE.format(0, 2500, 20000)} INTERSECT {INSIDE.format(1100, 1900, 14000)})
SELECT r_name, count(*) AS nations FROM chosen JOIN nation ON n_name = series_id JOIN region ON n_regionkey = r_regionkey GROUP BY 1""")
def w9_box2_by_region(spark, sf_dir):
    from ..plans import box

    chosen = box.select_all(stored(spark, sf_dir, "nat", 8), [(0, 2500, 0, 20000), (1100, 1900, 0, 14000)])
    n, r = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("nation", "region"))
    return chosen.join(n, F.col("n_name") == F.col("series_id")).join(r, F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("nations"))


DENSE = [View(0, None, 0, None, 200, 60)]


@query("density_nation", f"""WITH {sql.placed('nat', rows(DENSE))}, top AS (SELECT min(v) AS vlo, max(v) AS vhi FROM placed)
SELECT view_id, col AS x, ((v - vlo) * (h - 1)) // greatest(1, vhi - vlo) AS y, count(*) AS n FROM placed, top GROUP BY ALL""")
def density_nation(spark, sf_dir):
    placed = columns.place(series.nations(spark, sf_dir), DENSE)
    return raster.density(placed, raster.extremes(placed))


@query("trendline_nation", f"SELECT series_id, round(regr_slope(v, i), 6) AS slope, round(regr_intercept(v, i), 6) AS intercept FROM ({sql.SERIES['nat']}) GROUP BY 1")
def trendline_nation(spark, sf_dir):
    return series.nations(spark, sf_dir).groupBy("series_id").agg(F.round(F.regr_slope("v", "i"), 6).alias("slope"), F.round(F.regr_intercept("v", "i"), 6).alias("intercept"))


__all__ = ["N"]
