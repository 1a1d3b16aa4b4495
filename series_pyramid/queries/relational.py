"""Queries of the operators and functions around the methods: scans, joins, aggregates, windows, sets, functions."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..functions import udfs
from ..operators import scans
from ..plans import series
from ..registry import query
from ..sources.store import scratch
from ..sources.tables import read
from . import sql
from .tree import tree
from .views import stored

EV, ORD, NAT = (f"({sql.SERIES[x]})" for x in ("ev", "ord", "nat"))


def sparksql(key: str, duck: str, spark_text: str | None = None, tables: tuple[str, ...] = ("events",)):
    """A query whose Spark side is SQL text over temporary views."""

    def run(spark, sf_dir):
        for t in tables:
            read(spark, sf_dir, t).createOrReplaceTempView(t)
        return spark.sql(spark_text or duck)

    query(key, duck)(run)


@query("scan_pruned", "SELECT event_id, value FROM events WHERE event_id BETWEEN 1000 AND 1999")
def scan_pruned(spark, sf_dir):
    return read(spark, sf_dir, "events", "event_id", "value").where("event_id BETWEEN 1000 AND 1999")


@query("sink_roundtrip", f"SELECT fmt, series_id, i, v FROM {EV} s, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) t(fmt)")
def sink_roundtrip(spark, sf_dir):
    return _sinks(spark, series.events(spark, sf_dir))


def _sinks(spark, own):
    out, path = [], scratch(spark)
    for fmt in ("csv", "json", "orc", "parquet"):
        own.write.format(fmt).save(f"{path}/{fmt}")
        out.append(spark.read.schema(own.schema).format(fmt).load(f"{path}/{fmt}").select(F.lit(fmt).alias("fmt"), "series_id", "i", "v"))
    return reduce(lambda a, b: a.unionByName(b), out)


@query("source_pyramid", f"WITH {tree('ev')} SELECT count(*) AS n FROM nodes WHERE level BETWEEN 6 AND 8")
def source_pyramid(spark, sf_dir):
    from ..sources.datasource import register

    register(spark)
    return spark.read.format("series_pyramid").load(stored(spark, sf_dir, "ev").path).where("id >= 64 AND id <= 511").agg(F.count(F.lit(1)).alias("n"))


sparksql("filter_time_window", "SELECT event_id, value FROM events WHERE ts >= TIMESTAMP '2024-01-05 00:00:00' AND ts < TIMESTAMP '2024-01-06 00:00:00' AND value BETWEEN 1 AND 20")
query("filter_props", "SELECT event_id, cast(json_extract(props, '$.k') AS bigint) AS k FROM events WHERE cast(json_extract(props, '$.k') AS bigint) > 50")(lambda s, p: read(s, p, "events", "event_id", "props").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k")).where("k > 50"))


@query("join_broadcast_ids", f"SELECT series_id, i, v FROM {EV} JOIN (SELECT event_id FROM events) ON event_id = i")
def join_broadcast_ids(spark, sf_dir):
    """All ids: too many to broadcast, so the planner chooses."""
    ids = read(spark, sf_dir, "events", "event_id").select(F.col("event_id").alias("i"))
    return series.events(spark, sf_dir).join(ids, "i").select("series_id", "i", "v")


@query("join_aligned_series", f"SELECT e.i, e.v AS left_v, o.v AS right_v FROM {EV} e JOIN {ORD} o ON e.i = o.i")
def join_aligned_series(spark, sf_dir):
    a, b = series.events(spark, sf_dir).select("i", F.col("v").alias("left_v")), series.orders(spark, sf_dir).select("i", F.col("v").alias("right_v"))
    return a.hint("merge").join(b, "i").select("i", "left_v", "right_v")


@query("join_shuffle_hash", f"SELECT s.series_id, s.i, s.v - m.lo AS above FROM ({sql.SERIES['user']}) s JOIN (SELECT series_id, min(v) AS lo FROM ({sql.SERIES['user']}) GROUP BY 1) m USING (series_id)")
def join_shuffle_hash(spark, sf_dir):
    own = series.users(spark, sf_dir)
    return own.join(own.groupBy("series_id").agg(F.min("v").alias("lo")).hint("shuffle_hash"), "series_id").select("series_id", "i", (F.col("v") - F.col("lo")).alias("above"))


SIZED = f"e AS {EV}, m AS (SELECT max(i) + 1 AS n, cast(greatest(1, ceil(log2(max(i) + 1))) AS integer) AS lv, min(v) AS lo, max(v) AS hi FROM e)"


def sized(spark, sf_dir):
    """Samples of the events series, each with its length and levels, and extremes."""
    own = series.events(spark, sf_dir)
    info = series.meta(own).select("n", "levels", "vmin", "vmax")
    return own.crossJoin(F.broadcast(info)), info


@query("join_theta_span", f"WITH {SIZED}, b AS (SELECT c * n // 16 AS edge FROM range(1, 16) t(c), m), n AS (SELECT DISTINCT 64 + (i >> greatest(lv - 6, 0)) AS id, i >> greatest(lv - 6, 0) << greatest(lv - 6, 0) AS i0, (((i >> greatest(lv - 6, 0)) + 1) << greatest(lv - 6, 0)) - 1 AS i1 FROM e, m) SELECT id, edge FROM n JOIN b ON i0 < edge AND edge <= i1")
def join_theta_span(spark, sf_dir):
    """Nodes of level 6 of the events series that an edge of 16 columns cuts."""
    own, info = sized(spark, sf_dir)
    b = info.select(F.explode(F.expr("transform(sequence(1L, 15L), c -> c * n div 16)")).alias("edge"))
    k = own.select(F.expr("shiftright(i, greatest(levels - 6, 0))").alias("k"), F.expr("greatest(levels - 6, 0)").alias("size")).distinct()
    n = k.select((F.col("k") + 64).alias("id"), F.expr("shiftleft(k, size)").alias("i0"), F.expr("shiftleft(k + 1, size) - 1").alias("i1"))
    return n.join(F.broadcast(b), (F.col("i0") < F.col("edge")) & (F.col("edge") <= F.col("i1"))).select("id", "edge")


SPANS = "(VALUES (0, 100, 900), (1, 850, 4000), (2, 9000, 9100)) t(view_id, a, b)"


@query("join_range_views", f"SELECT cast(view_id AS bigint) AS view_id, i, v FROM {EV} JOIN {SPANS} ON i >= a AND i < b")
def join_range_views(spark, sf_dir):
    spans = spark.createDataFrame([(0, 100, 900), (1, 850, 4000), (2, 9000, 9100)], "view_id bigint, a bigint, b bigint")
    return scans.range_join(series.events(spark, sf_dir), spans, "i", "a", "b", 1024).select("view_id", "i", "v")


@query("join_asof", "SELECT o.user_id, o.event_id, e.value FROM (SELECT * FROM events WHERE event_type = 'purchase') o ASOF LEFT JOIN (SELECT user_id, event_id, value FROM events WHERE event_type = 'click') e ON o.user_id = e.user_id AND o.event_id >= e.event_id")
def join_asof(spark, sf_dir):
    e = read(spark, sf_dir, "events", "user_id", "event_id", "value", "event_type")
    return scans.asof(e.where("event_type = 'purchase'"), e.where("event_type = 'click'"), "event_id", "value", "user_id").select("user_id", "event_id", "value")


@query("join_interval", "SELECT o.event_id, count(e.event_id) AS near FROM events o JOIN events e ON e.event_id BETWEEN o.event_id - 20 AND o.event_id + 20 GROUP BY 1")
def join_interval(spark, sf_dir):
    e = read(spark, sf_dir, "events", "event_id")
    return _near(e, e)


def _near(e, centres):
    spans = centres.select(F.col("event_id").alias("centre"), F.greatest(F.col("event_id") - 20, F.lit(0)).alias("a"), (F.col("event_id") + 21).alias("b"))
    return scans.range_join(e, spans, "event_id", "a", "b", 64).groupBy(F.col("centre").alias("event_id")).agg(F.count(F.lit(1)).alias("near"))


@query("join_grid_left", f"WITH s AS ({sql.SERIES['hour']}), t AS (SELECT DISTINCT series_id FROM s) SELECT t.series_id, g.i, s.v FROM t CROSS JOIN range(0, 720) g(i) LEFT JOIN s ON s.series_id = t.series_id AND s.i = g.i")
def join_grid_left(spark, sf_dir):
    s = series.hours(spark, sf_dir)
    grid = s.select("series_id").distinct().select("series_id", F.explode(F.expr("sequence(0L, 719L)")).alias("i"))
    return grid.join(s, ["series_id", "i"], "left").select("series_id", "i", "v")


@query("semi_box", f"SELECT series_id, i, v FROM {NAT} s WHERE series_id IN (SELECT series_id FROM {NAT} t GROUP BY 1 HAVING max(v) <= 20000)")
def semi_box(spark, sf_dir):
    s = series.nations(spark, sf_dir)
    return s.join(s.groupBy("series_id").agg(F.max("v").alias("m")).where("m <= 20000"), "series_id", "left_semi").select("series_id", "i", "v")


@query("anti_missing_cells", f"WITH s AS ({sql.SERIES['hour']}), t AS (SELECT DISTINCT series_id FROM s) SELECT t.series_id, g.i FROM t CROSS JOIN range(0, 720) g(i) WHERE NOT EXISTS (SELECT 1 FROM s WHERE s.series_id = t.series_id AND s.i = g.i)")
def anti_missing_cells(spark, sf_dir):
    s = series.hours(spark, sf_dir)
    grid = s.select("series_id").distinct().select("series_id", F.explode(F.expr("sequence(0L, 719L)")).alias("i"))
    return grid.join(s, ["series_id", "i"], "left_anti").select("series_id", "i")


@query("join_parent_child", f"WITH {tree('ev')}, a AS (SELECT (1::bigint << level) + k AS id, vmin FROM nodes WHERE level < lv) SELECT c.id, c.vmin - p.vmin AS above FROM a c JOIN a p ON p.id = c.id // 2")
def join_parent_child(spark, sf_dir):
    from ..baselines.trees import plain_nodes

    n = plain_nodes(series.events(spark, sf_dir)).select("id", "vmin")
    p = n.select(F.col("id").alias("up"), F.col("vmin").alias("upper"))
    return n.join(p, F.shiftright("id", 1) == F.col("up")).select("id", (F.col("vmin") - F.col("upper")).alias("above"))


CENTS_EV = "cast(round(value * 100) AS bigint)"
sparksql("agg_column_stats", f"SELECT event_type, count(*) AS n, min({CENTS_EV}) AS lo, max({CENTS_EV}) AS hi, round(avg({CENTS_EV}), 4) AS mean, round(stddev_samp({CENTS_EV}), 4) AS sd, cast(sum({CENTS_EV}) AS bigint) AS total FROM events GROUP BY event_type")
sparksql("agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT value) AS prices FROM events GROUP BY event_type")
GEO = "SELECT {0} count(*) AS n, min(s_suppkey) AS lo, max(s_suppkey) AS hi FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY {1}"
GEO_TABLES = ("supplier", "nation", "region")
sparksql("agg_rollup", GEO.format("r_name, n_name,", "ROLLUP (r_name, n_name)"), tables=GEO_TABLES)
sparksql("agg_cube", GEO.format("r_name, s_suppkey % 3 AS part,", "CUBE (r_name, s_suppkey % 3)"), tables=GEO_TABLES)
sparksql("agg_grouping_sets", GEO.format("r_name, n_name,", "GROUPING SETS ((r_name), (n_name), ())"), tables=GEO_TABLES)
query("approx_distinct", None)(lambda s, p: read(s, p, "events", "event_type", "user_id", "value").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("users"), F.percentile_approx("value", [0.5, 0.95]).alias("parts")))
sparksql("win_rank", "SELECT event_id, rank() OVER (PARTITION BY event_type ORDER BY value, event_id) AS r, dense_rank() OVER (PARTITION BY event_type ORDER BY user_id) AS d, ntile(4) OVER (PARTITION BY event_type ORDER BY event_id) AS t FROM events")
sparksql("win_lag_lead", "SELECT event_id, lag(value) OVER (PARTITION BY user_id ORDER BY event_id) AS before, lead(value, 2) OVER (PARTITION BY user_id ORDER BY event_id) AS after FROM events")
sparksql("win_moving_extrema", f"SELECT event_id, min({CENTS_EV}) OVER w AS lo, max({CENTS_EV}) OVER w AS hi FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING)")
sparksql("win_range_frame", f"SELECT event_id, cast(sum({CENTS_EV}) OVER (PARTITION BY event_type ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW) AS bigint) AS near FROM events")
sparksql("topk_ranges", f"SELECT user_id, max({CENTS_EV}) - min({CENTS_EV}) AS extent FROM events GROUP BY user_id ORDER BY extent DESC, user_id LIMIT 10")
sparksql("set_union", "SELECT user_id FROM events WHERE event_type = 'click' UNION SELECT user_id FROM events WHERE event_type = 'purchase'")
sparksql("set_intersect", "SELECT user_id FROM events WHERE event_id < 500 INTERSECT SELECT user_id FROM events WHERE event_id >= 9500")
sparksql("set_except", "SELECT user_id, event_type FROM events WHERE event_id < 5000 EXCEPT SELECT user_id, event_type FROM events WHERE event_id >= 5000")
sparksql("sub_scalar", "SELECT event_id FROM events WHERE value > (SELECT 3 * avg(value) FROM events)")
sparksql("sub_exists", "SELECT s_suppkey FROM supplier WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_suppkey = s_suppkey AND l_quantity = 50)", tables=("supplier", "lineitem"))
sparksql("fn_string", "SELECT doc_id, lower(substr(text, 1, 12)) AS head, length(text) AS n, concat_ws('-', lang, source) AS tag FROM documents", tables=("documents",))
sparksql("fn_math", "SELECT event_id, floor(value) AS f, ceil(value) AS c, round(sqrt(abs(value)), 6) AS r, greatest(value, 10) AS g, round(power(value, 2), 4) AS p FROM events", "SELECT event_id, floor(value) AS f, ceil(value) AS c, round(sqrt(abs(value)), 6) AS r, greatest(value, 10) AS g, round(power(value, 2), 4) AS p FROM events")
sparksql("fn_bits", "SELECT event_id, event_id & 255 AS low, event_id | 1024 AS up, event_id >> 3 AS r, event_id << 2 AS l, xor(event_id, 5) AS x, event_id // 7 AS d FROM events", "SELECT event_id, event_id & 255 AS low, event_id | 1024 AS up, shiftright(event_id, 3) AS r, shiftleft(event_id, 2) AS l, event_id ^ 5 AS x, event_id div 7 AS d FROM events")
sparksql("fn_nulls", "SELECT event_id, nullif(event_type, 'click') AS kind, coalesce(nullif(event_type, 'click'), 'none') AS named FROM events")
query("fn_date", "SELECT event_id, date_trunc('hour', ts) AS h, year(ts) AS y, date_diff('day', DATE '2024-01-01', cast(ts AS date)) AS d, epoch_us(ts) AS us FROM events")(lambda s, p: read(s, p, "events", "event_id", "ts").select("event_id", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("h"), F.year("ts").alias("y"), F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date")).alias("d"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us")))
query("fn_array_series", f"SELECT series_id, min(v) AS lo, max(v) AS hi, cast(sum(v) AS bigint) AS total FROM ({sql.SERIES['vec']}) GROUP BY 1")(lambda s, p: read(s, p, "embeddings", "vec_id", "embedding").select(F.col("vec_id").cast("string").alias("series_id"), F.transform("embedding", lambda x: F.round(x.cast("double") * 1000000).cast("bigint")).alias("v")).select("series_id", F.array_min("v").alias("lo"), F.array_max("v").alias("hi"), F.aggregate("v", F.lit(0).cast("bigint"), lambda a, x: a + x).alias("total")))
query("fn_json_props", "SELECT event_id, cast(json_extract(props, '$.k') AS bigint) AS k FROM events")(lambda s, p: read(s, p, "events", "event_id", "props").select("event_id", F.from_json("props", "k bigint")["k"].alias("k")))
query("pivot_event_types", "SELECT event_id // 1000 AS col, max(cast(round(value * 100) AS bigint)) FILTER (event_type = 'click') AS click, max(cast(round(value * 100) AS bigint)) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY 1")(lambda s, p: read(s, p, "events", "event_id", "event_type", "value").groupBy(F.expr("event_id div 1000").alias("col")).pivot("event_type", ["click", "purchase"]).agg(F.max(series.cents("value"))))
query("unpivot_extents", f"WITH s AS ({sql.SERIES['hour']}) SELECT series_id, 'lo' AS what, min(v) AS v FROM s GROUP BY 1 UNION ALL SELECT series_id, 'hi', max(v) FROM s GROUP BY 1")(lambda s, p: series.hours(s, p).groupBy("series_id").agg(F.min("v").alias("lo"), F.max("v").alias("hi")).unpivot(["series_id"], ["lo", "hi"], "what", "v"))
query("dedup_series", "SELECT user_id, max(event_id) AS event_id FROM events GROUP BY 1")(lambda s, p: scans.latest(read(s, p, "events", "user_id", "event_id"), ["user_id"], [F.col("event_id").desc()]))
query("hashed_sample", "SELECT event_id FROM events WHERE (event_id * 2654435761) % 16 < 3")(lambda s, p: scans.hashed_sample(read(s, p, "events", "event_id"), "event_id", 3, 16))
query("udf_level", f"WITH {tree('ev')} SELECT (1::bigint << level) + k AS id, level FROM nodes WHERE level BETWEEN 0 AND lv - 2")(lambda s, p: stored(s, p, "ev").detail.select("id", udfs.node_level("id").alias("level")))
query("udaf_extent", f"SELECT series_id, max(v) - min(v) AS extent FROM ({sql.SERIES['hour']}) GROUP BY 1")(lambda s, p: series.hours(s, p).groupBy("series_id").agg(udfs.column_extent("v").alias("extent")))


@query("udtf_line", f"WITH {SIZED}, p AS (SELECT i, (100 * i) // n AS col, (1000 * i) // n AS x, ((v - lo) * 599) // greatest(1, hi - lo) AS y FROM e, m), l AS (SELECT min(x) AS x1, arg_min(y, i) AS y1, max(x) AS x2, arg_max(y, i) AS y2 FROM p GROUP BY col), s AS (SELECT *, greatest(x2 - x1, abs(y2 - y1)) AS st FROM l), d AS (SELECT *, unnest(generate_series(0, st)) AS k FROM s) SELECT cast(CASE WHEN st = 0 THEN x1 ELSE x1 + (2 * k * (x2 - x1) + st) // (2 * st) END AS bigint) AS x, cast(CASE WHEN st = 0 THEN y1 ELSE y1 + sign(y2 - y1) * ((2 * k * abs(y2 - y1) + st) // (2 * st)) END AS bigint) AS y FROM d")
def udtf_line(spark, sf_dir):
    """Pixels, on 1000 by 600, of the line from the first to the last sample of each of 100 columns of the events series."""
    udfs.register(spark)
    own, _ = sized(spark, sf_dir)
    p = own.select("i", F.expr("100 * i div n").alias("col"), F.expr("1000 * i div n").alias("x"), F.expr("(v - vmin) * 599 div greatest(1L, vmax - vmin)").alias("y"))
    p.groupBy("col").agg(F.min("x").alias("x1"), F.min_by("y", "i").alias("y1"), F.max("x").alias("x2"), F.max_by("y", "i").alias("y2")).createOrReplaceTempView("column_lines")
    return spark.sql("SELECT d.x, d.y FROM column_lines, LATERAL dda_line(x1, y1, x2, y2) d")


@query("udtf_ancestors", f"WITH {SIZED}, f AS (SELECT (1::bigint << lv) + min(i) AS id, lv FROM e, m GROUP BY (100 * i) // n, lv) SELECT id, id >> k AS up, cast(k AS integer) AS steps FROM f, range(1, 40) t(k) WHERE k <= lv")
def udtf_ancestors(spark, sf_dir):
    """All nodes above the first sample of each of 100 columns of the events series."""
    udfs.register(spark)
    own, _ = sized(spark, sf_dir)
    own.groupBy(F.expr("100 * i div n").alias("col"), "levels").agg(F.min("i").alias("i")).select(F.expr("shiftleft(1L, levels) + i").alias("node")).createOrReplaceTempView("column_firsts")
    return spark.sql("SELECT a.id, a.up, a.steps FROM column_firsts, LATERAL ancestors(node) a")


@query("sql_surface", f"SELECT (100 * i) // 10000 AS col, min(v) AS vmin, max(v) AS vmax FROM {EV} GROUP BY 1")
def sql_surface(spark, sf_dir):
    udfs.register(spark)
    series.events(spark, sf_dir).createOrReplaceTempView("series")
    return spark.sql("SELECT (100 * i) div 10000 AS col, min(v) AS vmin, max(v) AS vmax FROM series GROUP BY 1")
