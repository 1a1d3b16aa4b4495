"""A corpus pipeline of five stages over ``documents``: language, lines, near duplicates, benchmark, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; all but the last
return the columns of documents, whatever their names.  Near duplicates follow the
join's own contract: word shingles of three, and nine tenths in common.

Where a stage tells documents apart, a row's key is a hash of its doc_id (null
or not) and its text: rows with the same id and text stay or go together, rows
of one id with different texts are different documents, and null ids lose no
row.  Null and empty texts have no language and go in the first stage; the
later stages pass them.  Empty tables give empty results in every stage.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from series_pyramid.llm.common import materialise, table
from series_pyramid.llm.op2_language import fit, known
from series_pyramid.llm.op5_lines import clean_lines
from series_pyramid.llm.op6_packing import pack
from series_pyramid.llm.op8_decontaminate import contamination
from series_pyramid.llm.op10_jaccard import near_duplicates


def language(spark, docs, sf_dir):
    """Documents whose language is known: those that the classifier rejects go."""
    return known(docs, fit(docs))


def lines(spark, docs, sf_dir):
    """All documents, without the lines of repeated three-line windows; n_chars follows the text."""
    return clean_lines(docs).select(*(F.char_length("text").cast("long").alias(c) if c == "n_chars" else F.col(f"`{c}`") for c in docs.columns))


def _keyed(docs):
    """key, doc_id and text of each row, and the row's own columns as a struct."""
    return docs.select(F.xxhash64("doc_id", F.col("doc_id").isNull(), "text").alias("key"), F.col("doc_id").cast("long").alias("doc_id"), "text", F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("own"))


def near(spark, docs, sf_dir):
    """Of each group of near duplicates, the document with the least id (null after all others)."""
    keyed = _keyed(docs)
    found = near_duplicates(keyed.select(F.col("key").alias("doc_id"), "text")).select(F.col("doc_id").alias("key"), "component_id")
    ids = keyed.select("key", "doc_id").distinct()
    least = F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "key")).alias("least")
    stay = found.distinct().join(ids, "key").groupBy("component_id").agg(least).select("least.key")
    return keyed.join(stay, "key", "left_semi").select("own.*")


def benchmark(spark, docs, sf_dir):
    """Documents without any window of a benchmark item."""
    keyed = _keyed(docs)
    found = contamination(keyed.select(F.col("key").alias("doc_id"), "text"), table(spark, sf_dir, "benchmark")).where(F.size("spans") > 0).select(F.col("doc_id").alias("key")).distinct()
    return keyed.join(found, "key", "left_anti").select("own.*")


def packing(spark, docs, sf_dir):
    """Token pieces of all documents with their places in sequences of at most 1024."""
    return pack(docs, digest=True).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [("language", language), ("lines", lines), ("near", near), ("benchmark", benchmark), ("packing", packing)]

#: Tokens and clusters are beyond SQL; tests/llm/test_pipeline.py holds each stage's rows against a brute-force version.
ORACLE_SQL = None


def run(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
