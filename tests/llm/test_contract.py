"""The verdicts of op2 and op4 against plain counts, and texts of several MB."""

import math
import zlib
from collections import Counter

import pytest

from series_pyramid import llm

from .plain import SPACED, Nearest


def test_language_equals_plain(spark, sf, docs):
    from pyspark.sql import functions as F

    from series_pyramid.llm.op2_language import fit, held_out, identify

    base = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang")
    learn = base.where(~held_out())
    rows = learn.select("text", "lang", F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(1 << 30)).alias("h"), "doc_id").collect()
    model = Nearest([(r["text"], r["lang"]) for r in rows], [(r["h"], str(r["doc_id"])) for r in rows])
    odd = [(1000, "Все люди рождаются свободными и равными в своем достоинстве и правах"), (1001, "人人生而自由,在尊严和权利上一律平等"), (1002, "12 !? 3"), (1003, None)]
    asked = base.select("doc_id", "text").unionByName(spark.createDataFrame(odd, "doc_id long, text string"))
    got = identify(asked, fit(learn)).collect()
    for r in got:
        lang, score, rejected = model.judge(r["text"])
        assert (r["lang_pred"], r["rejected"]) == (lang, rejected)
        assert abs(r["score"] - score) < 2e-6
    assert all(r["rejected"] for r in got if r["doc_id"] >= 1000) and not all(r["rejected"] for r in got)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in llm.QUERIES["op2_language"](spark, sf).collect())


def test_quality_equals_plain(spark, sf, docs):
    import xxhash

    from series_pyramid.llm.op4_quality import N_BUCKETS, SMOOTHING, THRESHOLD, fit, quality

    def signed(x, bits=64):
        return x - (1 << bits) if x >> (bits - 1) else x

    def buckets(text):
        h = [signed(xxhash.xxh64(w.encode(), seed=42).intdigest()) for w in SPACED.findall(text or "")]
        pairs = [signed((a << 5) & (1 << 64) - 1) ^ b for a, b in zip(h, h[1:], strict=False)]
        return [x % N_BUCKETS for x in h + pairs]

    labels = {}
    for r in spark.read.parquet(f"{sf}/labels.parquet").collect():
        labels.setdefault(r["doc_id"], []).append((r["quality"], r["toxic"]))
    trusted = {d for d, own in labels.items() if min(q for q, _ in own) == 1 and max(t for _, t in own) == 0}
    raw, target = Counter(), Counter()
    for d, t in docs:
        raw.update(buckets(t))
        target.update(buckets(t) if d in trusted else [])
    all_raw, all_target = sum(raw.values()) + SMOOTHING * N_BUCKETS, sum(target.values()) + SMOOTHING * N_BUCKETS
    weight = lambda b: round(math.log((target[b] + SMOOTHING) / all_target) - math.log((raw[b] + SMOOTHING) / all_raw), 9)
    scores = [sum(map(weight, own)) / len(own) if (own := buckets(t)) else 0.0 for _, t in docs]
    base, marks = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    middle = sorted(scores)[len(scores) // 3] + 1e-5
    for threshold, rows in ((THRESHOLD, llm.QUERIES["op4_quality"](spark, sf)), (middle, quality(base, fit(base, marks), middle))):
        got = sorted(((r["doc_id"], r["score"], r["kept"], r["base_failed"]) for r in rows.collect()), key=lambda r: r[0])
        for (d, _), want, (e, score, kept, failed) in zip(docs, scores, got, strict=True):
            assert d == e and abs(score - want) < 2e-6
            assert kept == (not failed and score >= threshold)
    assert len({r[2] for r in got}) == 2


@pytest.fixture(scope="module")
def long_sf(spark, tmp_path_factory):
    """Few documents, two of several MB that are alike but for some words."""
    import random

    out, r = str(tmp_path_factory.mktemp("long")), random.Random(9)
    words = [f"{a}{b}" for a in "bcdfglmnprst" for b in ("a", "er", "in", "on", "ul")]
    big = [r.choice(words) + ("\n" if r.random() < 0.05 else "") for _ in range(700_000)]
    other = list(big)
    for i in range(0, len(other), 50_000):
        other[i] = "changed"
    rows = [(1, " ".join(big), "en"), (2, " ".join(other), "en"), (3, "a short text of one line", "en"), (4, None, None)]
    spark.createDataFrame([(d, t, lang, "s", None) for d, t, lang in rows], "doc_id long, text string, lang string, source string, n_chars long").repartition(2).write.parquet(f"{out}/documents.parquet")
    spark.createDataFrame([(1, " ".join(big[1000:1030])), (2, "nowhere to be seen at all in any of these texts")], "item_id long, text string").write.parquet(f"{out}/benchmark.parquet")
    spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{out}/labels.parquet")
    return out


@pytest.mark.parametrize("name", sorted(set(llm.QUERIES) - {"op7_chat"}))
def test_texts_of_several_mb(spark, long_sf, name):
    got = {}
    for r in llm.QUERIES[name](spark, long_sf).collect():
        got.setdefault(r["doc_id"], []).append(r)
    assert sorted(got) == [1, 2, 3, 4]
    if name in ("op1_phrases", "op3_suffix"):
        assert got[1][0]["n_removed"] < 2000 < got[2][0]["n_removed"]
    if name == "op10_jaccard":
        assert got[2][0]["component_id"] == 1
    if name == "op8_decontaminate":
        assert [got[d][0]["contaminated"] for d in (1, 2, 3, 4)] == [True, True, False, False]
