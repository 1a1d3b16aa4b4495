"""The pipeline's stages against brute force, each on its own input, with odd rows and clashing columns."""

import zlib

import corpus_pipeline
import pytest

from .conftest import texts
from .plain import Nearest, contaminated, groups, without_repeated_lines

STAGES = dict(corpus_pipeline.STAGES)
CLASH = ("score", "lang_pred", "rejected", "has_letter", "lines", "starts", "walked", "n_lines", "kept", "row", "key", "spans", "own", "c0", "component_id")


@pytest.fixture(scope="module")
def odd(spark, sf):
    """Rows with null and repeated ids, passages and copies among them, and columns that operators use names of."""
    rows, passage = texts()
    made = [(i, t) for i, t in enumerate(rows)]
    made += [(None, rows[0]), (None, rows[1]), (None, rows[1]), (None, None), (None, f"before {passage} after"), (3, rows[3]), (3, "another text of document three\nbe ri no\nla la\nvu"), (2, passage), (77, "Все люди рождаются свободными и равными в своем достоинстве"), (78, "x\ny\nz\nw"), (78, "x\ny\nz\nw"), (79, "x\ny\nz\nv")]
    schema = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{c} string" for c in CLASH)
    return spark.createDataFrame([(d, t, ("en", "de", None)[i % 3], "s", None if t is None else len(t), *(f"{c}{i}" for c in CLASH)) for i, (d, t) in enumerate(made)], schema).repartition(3).cache()


def rows(df):
    return sorted(map(repr, df.collect()))


def stage(spark, sf, odd, name):
    out = STAGES[name](spark, odd, sf)
    assert out.columns == odd.columns
    return rows(out), odd.collect()


def test_order():
    assert list(STAGES) == ["language", "lines", "near", "benchmark", "packing"]


def test_language(spark, sf, odd):
    from pyspark.sql import functions as F

    got, base = stage(spark, sf, odd, "language")
    order = odd.select("text", "lang", F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(1 << 30)).alias("h"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("id")).collect()
    model = Nearest([(r["text"], r["lang"]) for r in order], [(r["h"], r["id"], i) for i, r in enumerate(order)])
    want = [repr(r) for r in base if not model.judge(r["text"])[2]]
    assert got == sorted(want) and len(want) < len(base)


def test_lines(spark, sf, odd):
    got, base = stage(spark, sf, odd, "lines")
    new = without_repeated_lines([(r["doc_id"], r["text"]) for r in base])
    assert any(t != r["text"] for t, r in zip(new, base, strict=True))
    assert got == sorted(repr(type(r)(**(r.asDict() | {"text": t, "n_chars": None if t is None else len(t)}))) for t, r in zip(new, base, strict=True))


def test_near(spark, sf, odd):
    got, base = stage(spark, sf, odd, "near")
    keys = sorted({(r["doc_id"] is None, r["doc_id"] or 0, r["text"] or "", r["text"] is None) for r in base})
    number = groups([t for _, _, t, _ in keys])
    # Of each group the least id stays; of equal ids with different texts any one.
    best = {}
    for k, g in zip(keys, number, strict=True):
        best.setdefault(g, k[:2])
    sizes = {}
    for line in STAGES["near"](spark, odd, sf).select("doc_id", "text").collect():
        k = (line["doc_id"] is None, line["doc_id"] or 0, line["text"] or "", line["text"] is None)
        g = number[keys.index(k)]
        assert k[:2] == best[g]
        sizes.setdefault(g, set()).add(k)
    assert set(sizes) == set(number) and all(len(x) == 1 for x in sizes.values()) and len(sizes) < len(keys)


def test_benchmark(spark, sf, odd):
    got, base = stage(spark, sf, odd, "benchmark")
    hit = contaminated([r["text"] for r in base], [r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()])
    assert any(hit) and got == sorted(repr(r) for r, x in zip(base, hit, strict=True) if not x)


def test_packing(spark, sf, odd):
    import numpy as np
    from series_pyramid._tokenizer_assets import path
    from tokenizers import Tokenizer

    reference, want = Tokenizer.from_file(path("byte_bpe_50k.json")), []
    for r in odd.collect():
        ids = np.array(reference.encode(r["text"] or "", add_special_tokens=False).ids + [2], "<u4")
        at, piece, size = 0, 0, (len(ids) - 1) % 1024 + 1
        while at < len(ids):
            want.append((r["doc_id"], piece, at, size, zlib.crc32(ids[at : at + size].tobytes())))
            at, piece, size = at + size, piece + 1, 1024
    got = STAGES["packing"](spark, odd, sf).collect()
    assert sorted(map(repr, want)) == sorted(repr((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])) for r in got)
    by = {}
    for r in got:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        parts.sort()
        assert parts[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(parts, parts[1:], strict=False)) and sum(parts[-1]) <= 1024


def test_run(spark, sf):
    assert corpus_pipeline.run(spark, sf).count() > 10


def test_empty(spark, empty):
    assert corpus_pipeline.run(spark, empty).count() == 0
