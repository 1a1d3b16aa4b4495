r"""Quality by a hashed n-gram log-likelihood ratio (DataFrame functions only).

Two multinomials over hashed word uni- and bigrams are counted over all rows: the
trusted target (a bounded sample, ``TRUSTED``, of the documents labelled quality 1
and not toxic) and the raw corpus (all documents).  A document's score is the mean, over its n-grams, of
log p_target(bucket) - log p_raw(bucket), with additive smoothing; it is kept
when the score reaches a threshold, the same for every document, and the base
rules pass.  Counts are hash-aggregated map-side to at most ``n_buckets`` rows a
task; the model is ``n_buckets`` numbers whatever the size of the corpus.

Base rules: fewer than 20 words, or more than 30 % of the words inside 8-word
windows that occur twice or more in the text, fail.

Edge cases: null or empty text has no words (base_failed, not kept, score 0);
no trusted rows make every score 0; a repeated doc_id row gives a row each;
labels of one document count once (its least quality and greatest toxicity).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table

N_BUCKETS = 8192
THRESHOLD = -0.1
SMOOTHING = 1.0
#: Bound on the labelled rows that the target multinomial is fitted on; the raw corpus is counted whole.
TRUSTED = 20_000
WINDOW, LEAST_WORDS, MOST_REPEATED = 8, 20, 30
SPACE = r"[\x20\x09-\x0D]+"


def words_of(text):
    return F.filter(F.split(F.coalesce(text, F.lit("")), SPACE), lambda w: w != "")


def ngram_buckets(hashes, n_buckets: int):
    """Buckets of all words and all adjacent word pairs, from the words' hashes."""
    pairs = F.zip_with(F.slice(hashes, 1, F.greatest(F.size(hashes) - 1, F.lit(0))), F.slice(hashes, 2, F.greatest(F.size(hashes), F.lit(1))), lambda a, b: F.pmod(F.shiftleft(a, 5).bitwiseXOR(b), F.lit(n_buckets)).cast("int"))
    return F.concat(F.transform(hashes, lambda h: F.pmod(h, F.lit(n_buckets)).cast("int")), pairs)


def fit(docs: DataFrame, labels: DataFrame, n_buckets: int = N_BUCKETS, smoothing: float = SMOOTHING, sample: int = TRUSTED) -> list[float]:
    """Log ratio of each bucket, from counts over all documents."""
    good = labels.groupBy("doc_id").agg(F.min("quality").alias("q"), F.max("toxic").alias("t")).where("q = 1 AND coalesce(t, 0) = 0").select("doc_id")
    # At most about `sample` ids, by a threshold on their hash: small enough to broadcast at any size, so no text is shuffled.
    part = min(1.0, sample / max(good.count(), 1))
    trusted = good.where(F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(1 << 30)) < int(part * (1 << 30))).select("doc_id", F.lit(1).alias("trusted"))
    flagged = docs.select("doc_id", "text").join(F.broadcast(trusted), "doc_id", "left")
    grams = flagged.select(F.coalesce("trusted", F.lit(0)).alias("t"), F.explode(ngram_buckets(F.transform(words_of(F.col("text")), lambda w: F.xxhash64(w)), n_buckets)).alias("b"))
    counted = grams.groupBy("b").agg(F.count(F.lit(1)).alias("raw"), F.sum("t").alias("target"))
    raw, target = [0] * n_buckets, [0] * n_buckets
    for r in counted.toLocalIterator():  # at most n_buckets rows
        raw[r["b"]], target[r["b"]] = r["raw"], r["target"]
    if not sum(target):
        return [0.0] * n_buckets
    from math import log

    all_raw, all_target = sum(raw) + smoothing * n_buckets, sum(target) + smoothing * n_buckets
    return [round(log((t + smoothing) / all_target) - log((r + smoothing) / all_raw), 9) for r, t in zip(raw, target, strict=True)]


def window_keys(hashes, window: int):
    """Hash of each window of words, by its start."""
    n = F.size(hashes)
    starts = F.sequence(F.lit(1), n - window + 1)
    keys = F.transform(starts, lambda i: F.xxhash64(*[F.get(hashes, i + (j - 1)) for j in range(window)]))
    return F.when(n < window, F.array().cast("array<bigint>")).otherwise(keys)


def quality(docs: DataFrame, weights: list[float], threshold: float = THRESHOLD, n_buckets: int = N_BUCKETS) -> DataFrame:
    """All documents with base measures, score and verdict."""
    text = F.coalesce("text", F.lit(""))
    base = docs.select("doc_id", text.alias("text")).withColumn("words", words_of(F.col("text"))).withColumn("hashes", F.transform("words", lambda w: F.xxhash64(w)))
    lines = F.filter(F.split("text", "\n", -1), lambda line: line.rlike(r"[^\x20\x09-\x0D]"))
    measured = base.select(
        "doc_id",
        F.size("words").cast("long").alias("n_words"),
        F.char_length(F.array_join("words", "")).cast("long").alias("word_chars"),
        (F.char_length("text") - F.char_length(F.regexp_replace("text", r"[#*$%&|<>]", ""))).cast("long").alias("n_symbols"),
        F.transform(F.array(lines), lambda a: F.size(a) - F.size(F.array_distinct(a)))[0].cast("long").alias("n_dup_lines"),
        window_keys(F.col("hashes"), WINDOW).alias("keys"),
        _mean_weight(F.col("hashes"), weights, n_buckets).alias("score"),
    )
    # Most texts repeat no window; only the others sort theirs.
    repeats = F.transform(F.array("keys"), lambda k: F.when(F.size(F.array_distinct(k)) == F.size(k), F.lit(0)).otherwise(_cover(k, WINDOW)))[0].cast("long")
    scored = measured.withColumn("n_repeat_words", repeats).drop("keys")
    failed = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words"))
    return scored.withColumn("base_failed", failed).withColumn("kept", ~F.col("base_failed") & (F.col("score") >= threshold))


def _cover(keys, window: int):
    """Size of the union of the windows whose key is not alone: sort by key, keep those with an equal neighbour, then walk their starts in order."""
    marked = F.array_sort(F.transform(keys, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

    def alone(sorted_marks):
        shift = F.zip_with(sorted_marks, F.slice(sorted_marks, 2, F.greatest(F.size(sorted_marks), F.lit(1))), lambda a, b: F.struct(a.alias("a"), b.alias("b")))
        same = F.filter(shift, lambda p: p["a"]["h"] == p["b"]["h"])
        return F.array_sort(F.array_distinct(F.flatten(F.transform(same, lambda p: F.array(p["a"]["i"], p["b"]["i"])))))

    starts = F.transform(F.array(marked), alone)[0]
    walk = lambda s: F.aggregate(s, F.struct(F.lit(0).alias("n"), F.lit(0).alias("stop")), lambda acc, i: F.struct((acc["n"] + i + window - F.greatest(i, acc["stop"])).alias("n"), (i + window).alias("stop")))["n"]
    return F.transform(F.array(starts), walk)[0]


def _mean_weight(hashes, weights: list[float], n_buckets: int):
    model = F.lit([float(w) for w in weights])
    total = F.aggregate(ngram_buckets(hashes, n_buckets), F.lit(0.0), lambda acc, b: acc + F.get(model, b))
    return F.coalesce(F.round(total / F.nullif(2 * F.size(hashes) - 1, F.lit(-1)), 6), F.lit(0.0))


def op4_quality(spark, sf_dir) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    weights = fit(docs, table(spark, sf_dir, "labels"))
    return quality(docs, weights).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "score")
