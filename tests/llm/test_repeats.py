"""Repeats where ids repeat with other texts, and where one anchor is in very many places."""

import random

import numpy as np
import pytest

from series_pyramid.llm.op1_phrases import dedup_phrases
from series_pyramid.llm.op3_suffix import Transform, dedup_bytes
from series_pyramid.llm.repeats import Kind, repeated_spans

SCHEMA = "doc_id long, text string"


def made():
    r = random.Random(3)
    make = lambda n: " ".join(str(r.randrange(10**6)) for _ in range(n))
    p, u, z = make(60), make(10), make(90)
    head = make(4)
    rows = [(1, p), (2, p), (2, u), (3, z), (4, f"{u} {make(5)} {p} {make(3)}"), (4, f"{p} {u}"), (4, f"{p} {u}"), (None, z), (None, make(30) + " " + p), (9, None), (9, "")]
    # One phrase with many surroundings, some of which are shared by a few.
    common = make(8)
    sides = [make(9) for _ in range(6)]
    rows += [(100 + i, f"{r.choice(sides)} {common} {r.choice(sides)} {head if i % 3 else make(4)}") for i in range(60)]
    return rows


def brute(rows, symbols, length):
    split = [(-(10**18) if d is None else d, symbols(t)) for d, t in rows]
    first = {}
    for d, s in split:
        for p in range(len(s) - length + 1):
            k = s[p : p + length]
            first[k] = min(first.get(k, (d, p)), (d, p))
    out = []
    for (d, s), (own, _) in zip(split, rows, strict=True):
        gone = [False] * len(s)
        for p in range(len(s) - length + 1):
            if first[s[p : p + length]] < (d, p):
                gone[p : p + length] = [True] * length
        out.append((own, len(s), sum(gone), [c for c, g in zip(s, gone, strict=True) if not g]))
    return out


@pytest.mark.parametrize("bounds", [{}, {"hot": 3, "part": 200}])
def test_words(spark, bounds):
    rows = made()
    want = sorted(((d, n, m, " ".join(k)) for d, n, m, k in brute(rows, lambda t: tuple((t or "").split()), 20)), key=repr)
    got = dedup_phrases(spark.createDataFrame(rows, SCHEMA).repartition(3), **bounds).select("doc_id", "n_symbols", "n_removed", "kept").collect()
    assert sorted(map(tuple, got), key=repr) == want


@pytest.mark.parametrize("bounds", [{}, {"hot": 3, "part": 200}])
def test_bytes(spark, bounds):
    rows = made()
    want = sorted(((d, n, m, bytes(k)) for d, n, m, k in brute(rows, lambda t: (t or "").encode(), 100)), key=repr)
    got = dedup_bytes(spark.createDataFrame(rows, SCHEMA).repartition(3), **bounds).select("doc_id", "n_symbols", "n_removed", "kept").collect()
    assert sorted(((d, n, m, bytes(k)) for d, n, m, k in got), key=repr) == want


@pytest.mark.parametrize("kind", [Kind(True, 20, 6), Kind(False, 100, 24)])
def test_second_copies_are_judged_by_the_method(spark, kind):
    """Without a method nothing of two tasks' copies is marked, of three tasks' only the last is."""
    r = random.Random(5)
    twice, thrice = (" ".join(str(r.randrange(10**6)) for _ in range(200)) for _ in range(2))
    none = np.zeros(0, np.int64)
    docs = spark.createDataFrame([(1, twice), (2, twice), (3, thrice), (4, thrice), (5, thrice)], SCHEMA).repartitionByRange(5, "doc_id")
    assert [row["doc_id"] for row in repeated_spans(docs, kind, lambda _: (none, none, none)).where("size(spans) > 0").collect()] == [5]


def test_transform_sorts_suffixes():
    r = random.Random(7)
    for _ in range(30):
        strings = [bytes(r.choice(b"ab") for _ in range(r.randrange(40))) for _ in range(r.randrange(1, 6))]
        strings += strings[:1]
        begins = np.cumsum([0, *(len(s) + 1 for s in strings)])
        suffixes = sorted((s[i:], begins[j] + i) for j, s in enumerate(strings) for i in range(len(s) + 1))
        assert Transform(strings).places.tolist() == [p for _, p in suffixes]
