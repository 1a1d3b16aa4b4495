"""A kept-up pyramid equals one built from all samples, as the series grows across powers of two and samples change."""


def test_growth(spark):
    from series_pyramid.plans import forward
    from series_pyramid.streaming.streams import Upkeep, grown_id

    kept, samples = Upkeep(spark, 4), {}
    schema = "series_id string, i bigint, v bigint"
    batches = [[("a", i, i * 7 % 11) for i in range(10)], [("a", i, i * 5 % 13) for i in range(8, 31)] + [("b", 3, 5)], [("a", 40, 1), ("a", 300, -4), ("b", 17, 2)], [("a", 5, 99)]]
    for rows in batches:
        samples |= {(s, i): v for s, i, v in rows}
        kept.ingest(spark.createDataFrame(rows, schema))
        kept.ingest(spark.createDataFrame(rows, schema))  # a repeated batch changes nothing
        whole = forward.build(spark.createDataFrame([(s, i, v) for (s, i), v in samples.items()], schema), 4)
        form = lambda df: sorted(map(tuple, df.select("series_id", "kind", "id", "x", "y").collect()), key=repr)
        assert form(kept.pyramid()) == form(whole)
    assert [grown_id(x) for x in (1, 2, 3, 5)] == [2, 4, 5, 9]
