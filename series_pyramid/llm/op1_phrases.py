"""Repeated phrases by sharded word automata.

Recurring passages of ``length`` words are confirmed corpus-wide (see
``repeats``); the passages of each bucket of anchors are compiled into an
Aho-Corasick automaton over word numbers, one shard for each bucket, and every
document's text that can hold one of them is streamed through its shard, which
reports each occurrence.  The earliest stays, the words of all others go.

Edge cases: null or empty text has no words; documents shorter than a window
keep all words; rows of one doc_id are the same document, each
with its own text (a window at an earlier place in any of them comes first); other
columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table, utf8_block
from .repeats import Kind, repeated_spans, without_spans
from .textscan import RangeHash

LENGTH, GRAM = 20, 6
WORDS = Kind(True, LENGTH, GRAM)


def automaton_finder(kind: Kind):
    """Windows that several parts have, by a compiled automaton: every occurrence of each."""

    def find(parts: list[bytes]):
        data, offsets = utf8_block(pa.array(parts, pa.binary()).cast(pa.string()))
        hashes, bounds, _, _ = kind.symbols(data, offsets)
        _, numbers = np.unique(hashes, return_inverse=True)
        keys = RangeHash(hashes).windows(kind.length)
        start = np.arange(len(keys))
        part = np.searchsorted(bounds, start, "right") - 1
        inside = start + kind.length <= bounds[part + 1]
        start, part, keys = start[inside], part[inside], keys[inside]
        # Confirmed: windows that two parts or more have.
        _, first, inverse, counts = np.unique(keys, return_index=True, return_inverse=True, return_counts=True)
        confirmed = np.flatnonzero(counts > 1)
        none = np.zeros(0, np.int64)
        if not len(confirmed):
            return none, none, none
        shard = ahocorasick.Automaton(ahocorasick.STORE_INTS, ahocorasick.KEY_SEQUENCE)
        words = numbers.tolist()
        for n, i in enumerate(start[first[confirmed]].tolist()):
            shard.add_word(tuple(words[i : i + kind.length]), n)
        shard.make_automaton()
        has = np.unique(part[(counts > 1)[inverse]])
        at, of, which = [], [], []
        for p in has.tolist():
            for end, n in shard.iter(tuple(words[bounds[p] : bounds[p + 1]])):
                of.append(p)
                at.append(end - kind.length + 1)
                which.append(n)
        return np.array(of, np.int64), np.array(at, np.int64), np.array(which, np.int64)

    return find


def dedup_phrases(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, **bounds: int) -> DataFrame:
    """Every document: n_symbols and n_removed (words), n_spans and the kept words joined by spaces."""
    kind = Kind(True, length, gram, **bounds)
    return without_spans(docs, repeated_spans(docs, kind, automaton_finder(kind)), kind, "string")


def op1_phrases(spark, sf_dir) -> DataFrame:
    kept = dedup_phrases(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", F.col("n_symbols").alias("n_words"), "n_removed", F.sha2("kept", 256).alias("kept_sha256"))
