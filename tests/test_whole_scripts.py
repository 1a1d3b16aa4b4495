"""Whole scripts of interactions against brute force over the series at hand."""

import pytest

from .compare import duck, normal

SF = "/root/testdata/sf0.001"


def test_scripts_are_whole():
    from series_pyramid.queries.methods import whole_script

    sizes = {"w5_resize": 50, "w5_pan": 50, "w5_zoom": 150, "w5_hybrid": 50, "w7_zoom_levels": 20, "w7_pan_levels": 20, "w7_resize_levels": 20}
    for n in (1000, 100_000):
        assert {k: len(whole_script(k, n)) for k in sizes} == sizes
        assert max(b for k in sizes for _, b, _ in whole_script(k, n)) == n


@pytest.mark.parametrize("kind", ["w5_hybrid", "w7_resize_levels"])
def test_equals_brute_force(spark, kind):
    from series_pyramid import catalogue
    from series_pyramid.queries import sql
    from series_pyramid.queries.methods import whole_script

    n = spark.read.parquet(f"{SF}/events.parquet").count()
    views = [(k, "ev", a, b, w, 600) for k, (a, b, w) in enumerate(whole_script(kind, n))]
    want = duck(SF).sql(sql.segments("ev", views))
    df = catalogue.QUERIES[kind](spark, SF)
    got = df.toPandas().astype(object)
    if "level" in df.columns:
        assert got.groupby("view_id")["level"].nunique().max() > 1
        got = got[got["level"] == got.groupby("view_id")["level"].transform("max")].drop(columns="level")
    got = got.where(got.notna(), None)
    plain = [tuple(None if x is None else x if isinstance(x, str) else int(x) for x in r) for r in got.itertuples(index=False)]
    assert normal(list(got.columns), plain) == normal(want.columns, want.fetchall())


def test_every_level(spark):
    from series_pyramid import catalogue

    shown = [r["ssim"] for r in catalogue.QUERIES["ssim_by_level"](spark, SF).orderBy("level").collect()]
    assert len(shown) > 4 and shown[-1] == 1
