"""Line deduplication over windows of three lines (DataFrame functions only).

A document's lines are hashed; every three consecutive lines make a window, and a
window that also starts earlier (smaller document, or same document and earlier
line) is a repeat.  Lines covered by a repeated window are removed; windows are
judged on the input.  The first place of each window comes from a hash
aggregate (combined map-side, so that a passage which a third of all documents
share is at most a row for each task), and only windows that occur twice or more
are joined back to their places; that join splits hot keys (adaptive skew join).

Edge cases: null or empty text stays as it is, as do documents of fewer than
three lines; windows of three empty lines are no passages and stay; repeated rows
of one doc_id are the same document (their windows are not earlier than each
other), rows of it with other texts are cleaned each by its own; a null doc_id
comes before all others; other columns pass through untouched.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import positional, row_keys, table

WINDOW = 3


def _windows(docs: DataFrame, window: int) -> DataFrame:
    """(doc_id, row, i, key): windows with a line that is not empty, by first line from 0."""
    hashes = F.transform(F.split("text", "\n", -1), lambda line: F.xxhash64(line))
    # The hash of a window is that of its lines' hashes; windows of blank lines only are left alone.
    blank = F.xxhash64(F.lit(""))
    keys = F.transform(F.slice("h", 1, F.greatest(F.size("h") - (window - 1), F.lit(0))), lambda x, i: F.when(_all_blank(F.col("h"), i, window, blank), F.lit(None)).otherwise(F.xxhash64(*[F.get(F.col("h"), i + j) for j in range(window)])))
    own = docs.where("text IS NOT NULL").select("doc_id", "row", hashes.alias("h"))
    return own.select("doc_id", "row", F.posexplode(keys).alias("i", "key")).where("key IS NOT NULL")


def _all_blank(h, i, window, blank):
    same = F.get(h, i) == blank
    for j in range(1, window):
        same &= F.get(h, i + j) == blank
    return same


def repeated_lines(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc_id, row, starts): first lines of the windows that also start earlier, of documents as ``row_keys`` gives them."""
    places = _windows(docs, window)
    first = places.groupBy("key").agg(F.min(F.struct("doc_id", "i")).alias("first"), F.max(F.struct("doc_id", "i")).alias("last")).where("first < last").select("key", "first")
    later = places.join(first, "key").where(F.struct("doc_id", "i") > F.col("first"))
    return later.groupBy("doc_id", "row").agg(F.array_sort(F.collect_set("i")).alias("starts"))


def _cleaned(docs: DataFrame, window: int) -> tuple[DataFrame, dict]:
    """The rows with columns by place (``positional``) and the texts, numbers of lines and of removed lines as columns of their own."""
    named = positional(docs)
    place = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    base = row_keys(named.withColumn("doc_id", F.col(place["doc_id"])).withColumn("text", F.col(place["text"])), *named.columns)
    # What lies between the end of a covered window and the start of the next one; as an argument of a lambda, an array is made once.
    between = lambda lines, places: F.flatten(F.transform(places, lambda p: F.slice(lines, p["stop"] + 1, F.greatest(p["next"] - p["stop"], F.lit(0)))))
    places = F.arrays_zip(F.concat(F.array(F.lit(0)), F.transform("starts", lambda i: i + window)).alias("stop"), F.concat("starts", F.array(F.size(F.split("text", "\n", -1)))).alias("next"))
    kept = F.transform(F.array(F.split("text", "\n", -1)), lambda lines: between(lines, places))[0]
    joined = base.join(repeated_lines(base, window), ["doc_id", "row"], "left")
    found = joined.withColumn("n", F.size(F.split("text", "\n", -1))).withColumn("kept", F.when(F.col("starts").isNotNull(), kept))
    text = F.when(F.col("kept").isNull(), F.col("text")).otherwise(F.array_join("kept", "\n"))
    n_lines = F.greatest(F.coalesce("n", F.lit(0)), F.lit(0)).cast("long")
    removed = F.when(F.col("kept").isNull(), F.lit(0)).otherwise(F.col("n") - F.size("kept")).cast("long")
    return found, {c: (text if c == "text" else F.col(p)).alias(c) for c, p in place.items()} | {" n_lines": n_lines, " n_removed": removed}


def clean_lines(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """All rows and their columns; text without its repeated lines."""
    found, out = _cleaned(docs, window)
    return found.select(*(out[c] for c in docs.columns))


def dedup_lines(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """All rows; text without its repeated lines, and n_lines and n_removed (in place of columns of these names)."""
    found, out = _cleaned(docs, window)
    own = [c for c in docs.columns if c not in ("n_lines", "n_removed")]
    return found.select(*(out[c] for c in own), out[" n_lines"].alias("n_lines"), out[" n_removed"].alias("n_removed"))


def op5_lines(spark, sf_dir) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return dedup_lines(docs).select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


ORACLE = """
WITH lines AS (
  SELECT doc_id, string_split(text, chr(10)) AS l FROM documents WHERE text IS NOT NULL),
spots AS (
  SELECT doc_id, unnest(range(len(l) - 2)) AS i, l FROM lines WHERE len(l) >= 3),
windows AS (
  SELECT doc_id, i, l[i + 1] || chr(10) || l[i + 2] || chr(10) || l[i + 3] AS w FROM spots
  WHERE l[i + 1] <> '' OR l[i + 2] <> '' OR l[i + 3] <> ''),
ranked AS (
  SELECT doc_id, i, rank() OVER (PARTITION BY w ORDER BY doc_id, i) AS r FROM windows),
gone AS (
  SELECT DISTINCT doc_id, i + d AS n FROM ranked, (VALUES (0), (1), (2)) t(d) WHERE r > 1),
each AS (
  SELECT doc_id, unnest(range(len(l))) AS n, unnest(l) AS line FROM lines),
kept AS (
  SELECT e.doc_id, count(*) AS n_lines, count(g.n) AS n_removed,
    coalesce(string_agg(line, chr(10) ORDER BY e.n) FILTER (g.n IS NULL), '') AS t
  FROM each e LEFT JOIN gone g ON e.doc_id = g.doc_id AND e.n = g.n GROUP BY e.doc_id)
SELECT d.doc_id, coalesce(n_lines, 0)::BIGINT AS n_lines, coalesce(n_removed, 0)::BIGINT AS n_removed,
  sha256(coalesce(t, '')) AS kept_sha256
FROM documents d LEFT JOIN kept k ON d.doc_id = k.doc_id
"""
