"""Language by nearest centroid of TF-IDF n-gram vectors.

Texts are folded (A-Z to lower case, digits to 0, everything else but letters
to a space) and counted into hashed one- to three-byte grams; counts are weighted with inverse
document frequencies and brought to length one.  Each language has several
centroids, found by spherical k-means; a text takes the language of the
centroid with the greatest cosine, and is marked rejected when that cosine
is below the language's threshold for texts of as many distinct grams.

A threshold is a part of the cosine to expect, since short texts have low
cosines in any language.  Both come from the sample: each half is held against
centroids of the other half, the medians of these cosines by number of grams
give the curve to expect, and a low quantile of a language's ratios to the
curve gives its part.

Document frequencies come from all rows to learn from.  The centroids and
thresholds are fitted on at most ``SAMPLE`` rows a language, those with the
least hash of their id: a bounded, documented sample.

A language with a single row rejects nothing.  Strings that labelled rows hold
too, such as hex digits, are near the centroids of those rows and stay.

Edge cases: null text or text without a letter is ``und`` with score 0 and
rejected; nothing to learn from makes every text ``und``; repeated rows give
a row each; ties of cosine go to the first language in order.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, column, positional, sized_batches, table, utf8_block

DIMENSIONS, CLUSTERS, SAMPLE, ROUNDS = 2048, 4, 400, 12
#: A text is rejected when its cosine, over the one to expect, is under this quantile of its language; points of the curve.
QUANTILE, KNOTS = 0.01, 16
BATCH, ROWS = 1 << 20, 1024
UNKNOWN = "und"

_FOLD = np.full(256, 0x20, np.uint8)
_FOLD[0x30:0x3A] = 0x30
_FOLD[0x61:0x7B] = np.arange(0x61, 0x7B)
_FOLD[0x41:0x5B] = np.arange(0x61, 0x7B)
_FOLD[0x80:] = np.arange(0x80, 0x100)


def grams(data: np.ndarray, offsets: np.ndarray, dimensions: int = DIMENSIONS) -> np.ndarray:
    """Counts of hashed grams: a row for each text."""
    n = len(offsets) - 1
    counts = np.zeros(n * dimensions)
    if not len(data):
        return counts.reshape(n, dimensions)
    folded = _FOLD[data].astype(np.uint32)
    row = np.repeat(np.arange(n, dtype=np.int64) * dimensions, np.diff(offsets))
    key = np.zeros(len(data), np.uint32)
    for size in (1, 2, 3):
        key = key[: len(data) - size + 1] * np.uint32(0x01000193) ^ folded[size - 1 :]
        if not len(key):
            break
        slot = ((key * np.uint32(0x9E3779B1)) >> np.uint32(16)) % np.uint32(dimensions)
        whole = row[: len(key)] == row[size - 1 :]
        counts += np.bincount((row[: len(key)] + slot)[whole], minlength=n * dimensions)
    return counts.reshape(n, dimensions)


def vectors(data: np.ndarray, offsets: np.ndarray, idf: np.ndarray) -> np.ndarray:
    x = np.log1p(grams(data, offsets, len(idf))) * idf
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)


def _centroids(x: np.ndarray, k: int, rounds: int) -> np.ndarray:
    """Spherical k-means; starts from texts that are far from each other."""
    centres = [x.mean(axis=0)]
    far = x @ (centres[0] / max(np.linalg.norm(centres[0]), 1e-12))
    chosen = []
    for _ in range(min(k, len(x))):
        chosen.append(int(np.argmin(far)) if chosen else int(np.argmax(far)))
        far = np.maximum(far, x @ x[chosen[-1]]) if len(chosen) > 1 else x @ x[chosen[-1]]
    c = x[chosen]
    for _ in range(rounds):
        own = np.argmax(x @ c.T, axis=1)
        c = np.stack([x[own == j].mean(axis=0) if (own == j).any() else c[j] for j in range(len(c))])
        c /= np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-12)
    return c


def _apart(x: np.ndarray, k: int, rounds: int) -> np.ndarray:
    """Greatest cosine of each text to the centroids of the half that it is not in."""
    half = np.arange(len(x)) % 2 == 0
    score = np.zeros(len(x))
    for own in (half, ~half):
        score[own] = (x[own] @ _centroids(x[~own], k, rounds).T).max(axis=1)
    return score


def _curve(many: np.ndarray, score: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Logarithm of the number of distinct grams and the cosine to expect there."""
    parts = [p for p in np.array_split(np.argsort(many, kind="stable"), KNOTS) if len(p)]
    at = [np.log(max(np.median(many[p]), 1)) for p in parts]
    return np.array([0.0, *at]), np.array([0.0, *(np.median(score[p]) for p in parts)])


class Model:
    def __init__(self, languages, centroids, of, idf, least, curve):
        self.languages, self.centroids, self.of, self.idf, self.least, self.curve = languages, centroids, of, idf, least, curve

    def expected(self, many: np.ndarray) -> np.ndarray:
        return np.interp(np.log(np.maximum(many, 1)), *self.curve)

    def predict(self, data: np.ndarray, offsets: np.ndarray):
        """Index of the language, cosine and rejection of each text."""
        if not len(self.languages):
            n = len(offsets) - 1
            return np.full(n, -1), np.zeros(n), np.ones(n, bool)
        x = vectors(data, offsets, self.idf)
        near = x @ self.centroids.T
        best = np.argmax(near, axis=1)
        score = np.clip(near[np.arange(len(near)), best], 0, 1)
        return self.of[best], score, score < self.least[self.of[best]] * self.expected((x > 0).sum(axis=1))


def fit(rows: DataFrame, dimensions: int = DIMENSIONS, clusters: int = CLUSTERS, sample: int = SAMPLE, rounds: int = ROUNDS) -> Model:
    """Learn from (doc_id, text, lang) rows; those without text or language are left out."""
    rows = rows.where("text IS NOT NULL AND lang IS NOT NULL").select("doc_id", "text", "lang")
    spread = F.pmod(F.xxhash64(F.col("doc_id").cast("string")), F.lit(1 << 30))

    def count(batches):
        df, n = np.zeros(dimensions, np.int64), 0
        for block in sized_batches(batches, "text", BATCH):
            for at in range(0, len(block), ROWS):
                g = grams(*utf8_block(block["text"].slice(at, ROWS)), dimensions)
                df += (g > 0).sum(axis=0)
                n += len(g)
        yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([df.astype("<i8").tobytes()], pa.binary())], names=["n", "df"])

    # One row of fixed size a task, added up in groups of tasks before the driver adds the groups.
    def add(batches):
        df, n = np.zeros(dimensions, np.int64), 0
        for batch in batches:
            for one, many in zip(batch.column("n").to_pylist(), batch.column("df").to_pylist(), strict=True):
                df += np.frombuffer(many, "<i8")
                n += one
        yield pa.RecordBatch.from_arrays([pa.array([n]), pa.array([df.astype("<i8").tobytes()], pa.binary())], names=["n", "df"])

    parts = rows.select("text").mapInArrow(count, "n long, df binary").repartition(64).mapInArrow(add, "n long, df binary").collect()
    n = sum(r["n"] for r in parts)
    df = sum((np.frombuffer(r["df"], "<i8") for r in parts), np.zeros(dimensions, np.int64))
    idf = np.log((1 + n) / (1 + df)) + 1
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not sizes:
        return Model([], np.zeros((0, dimensions)), np.zeros(0, int), idf, np.zeros(0), (np.zeros(1), np.zeros(1)))
    # A little more than the sample by a threshold on the hash, then the least hashes of each language; they come as vectors, whose size is fixed.
    part = F.create_map(*[x for lang, many in sizes.items() for x in (F.lit(lang), F.lit(min(1.0, (sample + 4 * sample**0.5) / many)))])

    def weigh(batches):
        for whole in sized_batches(batches, "text", BATCH):
            for at in range(0, len(whole), ROWS):
                block = whole.slice(at, ROWS)
                x = vectors(*utf8_block(block["text"]), idf).astype("<f8")
                yield pa.RecordBatch.from_arrays([*(column(block, c) for c in ("lang", "h", "id")), pa.array([v.tobytes() for v in x], pa.binary())], names=["lang", "h", "id", "x"])

    chosen = rows.withColumn("h", spread).where(F.col("h") < part[F.col("lang")] * float(1 << 30))
    picked: dict[str, list] = {}
    for r in chosen.select("lang", "h", F.col("doc_id").cast("string").alias("id"), "text").mapInArrow(weigh, "lang string, h long, id string, x binary").toLocalIterator():
        picked.setdefault(r["lang"], []).append((r["h"], r["id"] or "", bytes(r["x"])))
    languages, centres, of, apart = sorted(picked), [], [], []
    for i, lang in enumerate(languages):
        x = np.stack([np.frombuffer(v, "<f8") for _, _, v in sorted(picked[lang])[:sample]])
        c = _centroids(x, clusters, rounds)
        centres.append(c)
        of += [i] * len(c)
        apart.append(((x > 0).sum(axis=1), _apart(x, clusters, rounds)) if len(x) > 1 else (np.zeros(0, int), np.zeros(0)))
    model = Model(languages, np.concatenate(centres), np.array(of), idf, np.zeros(len(languages)), _curve(*(np.concatenate(a) for a in zip(*apart, strict=True))))
    for i, (many, score) in enumerate(apart):
        if len(many):
            model.least[i] = np.quantile(score / np.maximum(model.expected(many), 1e-9), QUANTILE)
    return model


def _judged(docs: DataFrame, model: Model) -> DataFrame:
    """The rows with columns by place (``positional``), then lang_pred, score and rejected."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    bound_batches(docs.sparkSession)
    base = positional(docs)
    own, text = base.columns, f"c{docs.columns.index('text')}"
    added = ["lang_pred", "score", "rejected"]
    schema = ", ".join(f"{c} {base.schema[c].dataType.simpleString()}" for c in own) + ", lang_pred string, score double, rejected boolean"

    def run(batches):
        model = shared.value
        names = np.array([*model.languages, UNKNOWN], object)
        for whole in sized_batches(batches, text, BATCH):
            for at in range(0, len(whole), ROWS):
                block = whole.slice(at, ROWS)
                which, score, rejected = model.predict(*utf8_block(block[text]))
                letters = column(block, "has_letter").to_numpy(zero_copy_only=False)
                which, score, rejected = np.where(letters, which, -1), np.where(letters, score, 0.0), np.where(letters, rejected, True)
                yield pa.RecordBatch.from_arrays([*(column(block, c) for c in own), pa.array(names[which].tolist(), pa.string()), pa.array(np.round(score, 6)), pa.array(rejected)], names=[*own, *added])

    return base.withColumn("has_letter", F.coalesce(F.col(text).rlike(r"\p{L}"), F.lit(False))).mapInArrow(run, schema)


def identify(docs: DataFrame, model: Model) -> DataFrame:
    """All rows with lang_pred, score and rejected added (in place of columns of these names)."""
    added = ("lang_pred", "score", "rejected")
    own = [F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns) if c not in added]
    return _judged(docs, model).select(*own, *added)


def known(docs: DataFrame, model: Model) -> DataFrame:
    """The rows that are not rejected, with their own columns."""
    return _judged(docs, model).where("NOT rejected").select(*(F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)))


def held_out():
    return F.crc32(F.col("doc_id").cast("string")) % 4 == 2


def op2_language(spark, sf_dir) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = fit(docs.where(~held_out()))
    return identify(docs.select("doc_id", "text"), model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "rejected")
