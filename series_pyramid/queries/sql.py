"""DuckDB text of the series and of brute-force answers over raw samples."""

from __future__ import annotations

CENTS = "cast(round({0} * 100) as bigint)"
_PRICE = "SELECT n_name AS series_id, date_diff('day', DATE '1995-01-02', cast(l_shipdate AS date)) AS i, max(cast(round(l_extendedprice * 100) AS bigint)) AS v FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY 1, 2"
SERIES = {
    "ev": "SELECT 'ev' AS series_id, event_id AS i, cast(round(value * 100) AS bigint) AS v FROM events",
    "ord": "SELECT 'ord' AS series_id, o_orderkey AS i, cast(round(o_totalprice * 100) AS bigint) AS v FROM orders",
    "qty": "SELECT 'qty' AS series_id, row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_extendedprice, l_quantity) - 1 AS i, cast(l_quantity AS bigint) AS v FROM lineitem",
    "min": "SELECT 'min' AS series_id, (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) // 60000000 AS i, max(cast(round(value * 100) AS bigint)) AS v FROM events GROUP BY 2",
    "hour": "SELECT event_type AS series_id, (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) // 3600000000 AS i, max(cast(round(value * 100) AS bigint)) AS v FROM events GROUP BY 1, 2",
    "price": _PRICE,
    "nat": f"SELECT series_id, i, (v * 10000) // first_value(v) OVER (PARTITION BY series_id ORDER BY i) AS v FROM ({_PRICE})",
    "user": "SELECT cast(user_id AS varchar) AS series_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS i, cast(round(value * 100) AS bigint) AS v FROM events",
    "seg": "SELECT c_mktsegment AS series_id, date_diff('day', DATE '1995-01-02', cast(o_orderdate AS date)) AS i, cast(sum(cast(round(o_totalprice * 100) AS bigint)) AS bigint) AS v FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2",
    "cum": "SELECT 'cum' AS series_id, i, cast(sum(v - m) OVER (ORDER BY i) AS bigint) AS v FROM (SELECT event_id AS i, cast(round(value * 100) AS bigint) AS v, cast(floor(avg(cast(round(value * 100) AS bigint)) OVER ()) AS bigint) AS m FROM events)",
    "vec": "SELECT cast(vec_id AS varchar) AS series_id, cast(i AS bigint) AS i, cast(round(cast(embedding[i + 1] AS double) * 1000000) AS bigint) AS v FROM embeddings, range(0, 64) t(i)",
    "doc": "SELECT 'doc' AS series_id, doc_id AS i, n_chars AS v FROM documents",
    "conv": "SELECT 'conv' AS series_id, row_number() OVER (ORDER BY conv_id, turn) - 1 AS i, length(text)::bigint AS v FROM conversations",
    "page": "SELECT 'page' AS series_id, page_id AS i, length(html)::bigint AS v FROM pages",
}


def placed(name: str, views: list[tuple], rule: str = "floor", grid: int | None = None) -> str:
    """CTEs ``s`` (samples), ``views`` and ``placed`` (samples of each view with their column).

    A view is (view_id, series_id or None for all, a, b or None for the end, w, h);
    a and b are parts of ``grid``, where given, of the series' length.
    """
    rows = ", ".join(f"({x[0]}, {'NULL' if x[1] is None else repr(x[1])}, {x[2]}, {'NULL' if x[3] is None else x[3]}, {x[4]}, {x[5]})" for x in views)
    col = "(w * (i - a)) // (b - a)" if rule == "floor" else "least((i - a) // greatest(cast(round((b - a) / w) AS bigint), 1), w - 1)"
    scaled = (lambda x: f"{x} * e.n // {grid}") if grid else (lambda x: x)
    return f"""s AS ({SERIES[name]}),
ends AS (SELECT series_id, max(i) + 1 AS n FROM s GROUP BY series_id),
asked(view_id, sid, a, b0, w, h) AS (VALUES {rows}),
views AS (SELECT cast(view_id AS integer) AS view_id, e.series_id, cast({scaled('a::bigint')} AS bigint) AS a, cast(coalesce({scaled('b0::bigint')}, e.n) AS bigint) AS b, cast(w AS bigint) AS w, cast(h AS bigint) AS h FROM asked JOIN ends e ON sid IS NULL OR sid = e.series_id),
placed AS (SELECT view_id, s.series_id, i, v, a, b, w, h, {col} AS col FROM views JOIN s ON s.series_id = views.series_id AND i >= a AND i < b)"""


RANGES = """cols AS (SELECT view_id, series_id, col, min(v) AS vmin, max(v) AS vmax, count(*) AS n, min(i) AS i0, max(i) AS i1 FROM placed GROUP BY ALL),
edges AS (SELECT c.*, x.v AS v0, y.v AS v1 FROM cols c JOIN placed x ON x.view_id = c.view_id AND x.series_id = c.series_id AND x.i = c.i0 JOIN placed y ON y.view_id = c.view_id AND y.series_id = c.series_id AND y.i = c.i1),
following AS (SELECT *, lead(col) OVER q AS c2, lead(i0) OVER q AS i2, lead(v0) OVER q AS v2, lead(vmin) OVER q AS vmin2, lead(vmax) OVER q AS vmax2 FROM edges WINDOW q AS (PARTITION BY view_id, series_id ORDER BY col)),
links AS (SELECT view_id, series_id, col AS c1, i1, v1, c2, i2, v2, vmin, vmax, vmin2, vmax2 FROM following WHERE c2 IS NOT NULL),
needed AS (SELECT view_id, series_id, c1, i1, v1, c2, i2, v2 FROM links WHERE c2 > c1 + 1 OR NOT (least(v1, v2) >= greatest(vmin, vmin2) AND greatest(v1, v2) <= least(vmax, vmax2)))"""

SEGMENTS = """SELECT view_id, series_id, 'range' AS kind, col AS c1, cast(NULL AS bigint) AS i1, vmin AS v1, col AS c2, cast(NULL AS bigint) AS i2, vmax AS v2 FROM cols
UNION ALL SELECT view_id, series_id, 'link', c1, i1, v1, c2, i2, v2 FROM needed"""


def segments(name: str, views: list[tuple], grid: int | None = None) -> str:
    return f"WITH {placed(name, views, grid=grid)},\n{RANGES}\n{SEGMENTS}"
