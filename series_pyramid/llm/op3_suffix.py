"""Repeated byte strings by merging shard Burrows-Wheeler transforms.

The texts that can share a string (see ``repeats``) are dealt to buckets; in a
bucket they form shards, each with its own Burrows-Wheeler transform.  The
transforms are merged by refining their interleaving: from the order by k
symbols, one stable counting pass by the transform's next two symbols gives the
order by k + 2, without any suffix of the merged text being sorted.  The passes
also carry along which neighbours still agree, that is, common prefixes, and let
go what agrees with nothing: at ``length`` symbols the runs of agreeing
neighbours are the repeated strings.

Edge cases: null text is empty; texts shorter than ``length`` bytes keep all;
rows of one doc_id are the same document, each with its own text (a string at an
earlier place in any of them comes first); other columns are ignored;
cuts may fall inside a character, so what is kept is binary.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table
from .repeats import Kind, repeated_spans, without_spans

LENGTH, GRAM = 100, 24
SHARD = 1 << 17


class Transform:
    """Burrows-Wheeler transform of several strings, each ended by symbol 0."""

    def __init__(self, strings: list[bytes]):
        sizes = np.array([len(s) + 1 for s in strings])
        stops = np.cumsum(sizes)
        raw = np.frombuffer(b"\0".join(strings) + b"\0", np.uint8).astype(np.uint16) + 1
        raw[stops - 1] = 0
        n = len(raw)
        left = np.repeat(stops, sizes) - np.arange(n)  # symbols up to and with the end
        rank = self._ranks(raw, left, int(sizes.max()))
        self.places = np.argsort(rank, kind="stable")  # suffixes in order; equal ones by string
        self.begins = (stops - sizes).repeat(sizes)[self.places]  # of each one's string
        before = np.empty(n, np.uint16)
        before[1:] = raw[:-1]
        before[stops - sizes] = 0
        self.symbols = before[self.places]
        # Row of the suffix one symbol longer; whole strings lead to the ends, in any order.
        self.longer = np.empty(n, np.int64)
        self.longer[np.argsort(self.symbols, kind="stable")] = np.arange(n)
        self.ends = len(strings)

    @staticmethod
    def _ranks(raw, left, longest):
        """Ranks by prefix doubling, from six symbols on."""
        n, step = len(raw), 6
        padded = np.concatenate([raw, np.zeros(step, np.uint16)])
        key = np.zeros(n, np.int64)
        for i in range(step):
            key = key * 512 + np.where(left > i, padded[i : i + n], 0)
        order = np.argsort(key, kind="stable")
        rank = np.empty(n, np.int64)
        group = np.zeros(n, np.int64)  # of rows in order: where the rows that agree with them begin
        key = key[order]
        while True:
            place = np.arange(len(order))
            new = np.append(True, key[1:] != key[:-1])
            old = np.append(True, group[1:] != group[:-1])
            head = np.maximum.accumulate(np.where(new, place, 0))
            group = group + head - np.maximum.accumulate(np.where(old, place, 0))
            rank[order] = group
            # Suffixes that agree with no other are in their place already.
            alone = new & np.append(new[1:], True)
            order, group = order[~alone], group[~alone]
            if step >= longest or not len(order):
                return rank
            more = left[order] > step
            key = group * (n + 1) + np.where(more, rank[np.where(more, order + step, 0)] + 1, 0)
            sort = np.argsort(key, kind="stable")
            order, group, key = order[sort], group[sort], key[sort]
            step *= 2


def merge(transforms: list[Transform], depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows of all transforms whose suffixes share their first ``depth`` symbols with others, and the number of each one's run.

    A pass takes two symbols.  Rows alone in their run leave at once: no longer
    suffix of theirs can have company again.  Rows nearer to the start of their
    string than ``depth`` could not go on to the end and take no part.
    """
    at = np.cumsum([0, *(len(t.symbols) for t in transforms)])
    symbols = np.concatenate([t.symbols for t in transforms])
    index = np.int32 if at[-1] < 1 << 31 else np.int64
    longer = np.concatenate([(t.longer + a).astype(index) for t, a in zip(transforms, at, strict=False)])
    used, small = np.unique(symbols, return_inverse=True)
    width = len(used)
    twice = longer[longer]
    # Two symbols in 16 bits, as UTF-8 has at most 243 different bytes: numpy then sorts them by counting.
    pair = (small[longer] * width + small).astype(np.uint16 if width * width <= 1 << 16 else np.int64)
    order = np.flatnonzero(np.concatenate([t.places for t in transforms]) - np.concatenate([t.begins for t in transforms]) >= depth).astype(index)
    run = np.zeros(len(order), np.int32)
    steps = [(pair, twice)] * (depth // 2) + [(small.astype(np.uint16), longer)] * (depth % 2)
    for by, onward in steps:
        key = by[order]
        sort = np.argsort(key, kind="stable")
        key, run, order = key[sort], run[sort], onward[order[sort]]
        new = np.ones(len(run) + 1, bool)
        new[1:-1] = (key[1:] != key[:-1]) | (run[1:] != run[:-1])
        shared = ~(new[:-1] & new[1:])
        order, run = order[shared], np.cumsum(new[:-1], dtype=np.int32)[shared]
    return order, run


def merge_finder(length: int):
    """Strings of ``length`` bytes that several parts have, from merged transforms."""

    def find(parts: list[bytes]):
        # Texts with the same anchor follow each other, so dealing them in turn keeps copies in different shards.
        many = max(2, -(-sum(map(len, parts)) // SHARD))
        shards = [own for own in (range(i, len(parts), many) for i in range(many)) if len(own)]
        transforms = [Transform([parts[i] for i in own]) for own in shards]
        order, run = merge(transforms, length)
        dealt = np.concatenate([np.array(own) for own in shards])
        sizes = np.array([len(parts[i]) + 1 for i in dealt])
        begins = np.cumsum(sizes) - sizes
        base = np.cumsum([0, *(len(t.symbols) for t in transforms)])
        place = np.concatenate([t.places + b for t, b in zip(transforms, base, strict=False)])[order]
        part = np.searchsorted(begins, place, "right") - 1
        return dealt[part], place - begins[part], run.astype(np.int64)

    return find


def dedup_bytes(docs: DataFrame, length: int = LENGTH, gram: int = GRAM, **bounds: int) -> DataFrame:
    """Every document: n_symbols and n_removed (bytes), n_spans and the kept bytes."""
    kind = Kind(False, length, gram, **bounds)
    return without_spans(docs, repeated_spans(docs, kind, merge_finder(length)), kind, "binary")


def op3_suffix(spark, sf_dir) -> DataFrame:
    kept = dedup_bytes(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", F.col("n_symbols").alias("n_bytes"), "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
