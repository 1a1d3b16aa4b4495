"""What only shows on series far longer than the view is wide: rows held by a search, and levels after it has ended."""

import pytest

from .compare import compare, duck

SF = "/root/testdata/sf0.01"


@pytest.mark.parametrize("key, w", [("visited_nodes_events", 100), ("visited_nodes_orders", 200), ("pruning_ratio", 1000)])
def test_a_request_is_bounded_by_the_view(spark, monkeypatch, key, w):
    from series_pyramid import catalogue
    from series_pyramid.sources.store import PyramidStore

    asked, plain = [], PyramidStore.fetch_all

    def fetch_all(self, wanted, *args, **more):
        asked.append(sum(map(len, wanted.values())))
        return plain(self, wanted, *args, **more)

    monkeypatch.setattr(PyramidStore, "fetch_all", fetch_all)
    assert compare(spark, duck(SF), key, SF, catalogue.QUERIES, catalogue.ORACLES).startswith("equal")
    # Three nodes a boundary and their children, not all that is below them.
    assert max(asked) <= 9 * w


#: Each column's extremes lie in its middle, so that few levels settle all boundaries.
def bumps(spark, path: str, columns: int, size: int) -> int:
    n = columns * size
    value = f"CASE id % {size} WHEN {size // 2 - 1} THEN 9.0D WHEN {size // 2} THEN 1.0D ELSE 5.0D END"
    rows = spark.range(n).selectExpr("id AS event_id", f"{value} AS value")
    rows.write.parquet(f"{path}/events.parquet")
    return n


def held_against_its_sql(spark, key: str, path: str) -> str:
    import duckdb

    from series_pyramid import catalogue

    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{path}/events.parquet/*.parquet'")
    return compare(spark, con, key, path, catalogue.QUERIES, catalogue.ORACLES)


def ends_early(spark, path: str, w: int) -> bool:
    from series_pyramid.plans import frontier
    from series_pyramid.plans.columns import View
    from series_pyramid.queries.views import stored

    store = stored(spark, path, "ev")
    answer = frontier.query(store, View(0, "ev", 0, None, w))
    return max(x.bit_length() for x in answer.expanded) < frontier.info_of(store, "ev")["levels"]


def test_progressive_ranges_of_a_search_that_ends_early(spark, tmp_path):
    bumps(spark, str(tmp_path), 100, 128)
    assert ends_early(spark, str(tmp_path), 100)
    assert held_against_its_sql(spark, "progressive_ranges", str(tmp_path)).startswith("equal")


@pytest.mark.parametrize("kind", ["w7_resize_levels", "w7_zoom_levels"])
def test_every_view_of_a_script_has_every_level(kind):
    from series_pyramid.plans.columns import View
    from series_pyramid.plans.frontier import progressive
    from series_pyramid.queries.methods import whole_script

    from .test_frontier import Memory, brute

    values = {i: {7: 9, 8: 1}.get(i % 16, 5) for i in range(1 << 16)}
    store, early = Memory(values), 0
    for a, b, w in whole_script(kind, len(values)):
        shown = list(progressive(store, View(0, "x", a, b, w), info=store.info))
        assert [x.level for x in shown] == list(range(1, store.info["levels"] + 1))
        assert (shown[-1].ranges, shown[-1].links) == brute(values, a, b, w)
        early += max(x.bit_length() for x in shown[-1].expanded) < store.info["levels"]
    assert early


def levels_by_brute_force(values, levels: int, n: int, a: int, b: int, w: int) -> list[dict]:
    """After each level from 1: the ranges of columns by all nodes so far that lie in one."""
    found: dict = {}
    for level in range(levels + 1):
        found[level] = {}
        for i, v in values.items():
            lo, hi = found[level].get(i >> (levels - level), (v, v))
            found[level][i >> (levels - level)] = min(lo, v), max(hi, v)
    known: dict = {}
    out = []
    for level, nodes in found.items():
        for k, (lo, hi) in nodes.items():
            i0, i1 = k << (levels - level), min(((k + 1) << (levels - level)) - 1, n - 1)
            c = w * (i0 - a) // (b - a)
            if i0 >= a and i1 < b and c == w * (i1 - a) // (b - a):
                have = known.get(c, (lo, hi))
                known[c] = min(have[0], lo), max(have[1], hi)
        out.append(dict(known))
    return out[1:]


#: Samples of bumps as above, of six copies end to end, of each sample six times, and of copies far apart.
LONG = {
    "bumps": {i: {7: 9, 8: 1}.get(i % 16, 5) for i in range(1 << 15)},
    "copies": {i: i % 700 * 37 % 101 for i in range(4200)},
    "repeated": {i: i // 6 * 37 % 101 for i in range(4200)},
    "apart": {i + c * 1500: i * 37 % 101 for c in range(6) for i in range(300)},
}


@pytest.mark.parametrize("kind", ["w7_resize_levels", "w7_zoom_levels"])
@pytest.mark.parametrize("name", LONG)
def test_every_level_shows_all_that_is_known(kind, name):
    from series_pyramid.plans.columns import View
    from series_pyramid.plans.frontier import progressive
    from series_pyramid.queries.methods import whole_script

    from .test_frontier import Memory

    values, store = LONG[name], Memory(LONG[name])
    n, levels = store.info["n"], store.info["levels"]
    for a, b, w in whole_script(kind, n)[::3]:
        shown = {x.level: x.ranges for x in progressive(store, View(0, "x", a, b, w), info=store.info)}
        want = levels_by_brute_force(values, levels, n, a, b, w)
        assert [shown.get(level) for level in range(1, levels + 1)] == want


@pytest.mark.parametrize("key", ["capability_matrix", "join_theta_span", "udtf_ancestors", "udtf_line"])
def test_reads_events(spark, key):
    from series_pyramid import catalogue

    assert compare(spark, duck(SF), key, SF, catalogue.QUERIES, catalogue.ORACLES).startswith("equal")
    df = catalogue.QUERIES[key](spark, SF)
    if "moved" in df.columns:  # rows of the raw method are all events
        assert df.where("method = 'raw'").first()["moved"] == spark.read.parquet(f"{SF}/events.parquet").count()
    else:
        assert any("events" in x for x in df.inputFiles())
