"""The incremental search against brute force over random series, views and gaps; worked examples."""

import random

import numpy as np
import pytest

from series_pyramid.plans import forward, inverse
from series_pyramid.plans.box import cover, descend
from series_pyramid.plans.columns import View, boundaries
from series_pyramid.plans.frontier import precision, query
from series_pyramid.plans.interact import zoom_level
from series_pyramid.sources.store import merge_ranges
from series_pyramid.streaming.streams import grown_id


class Memory:
    """A store of one series in dicts."""

    def __init__(self, values):
        n = max(values) + 1
        levels = max(1, (n - 1).bit_length())
        self.info = {"n": n, "levels": levels, "vmin": min(values.values()), "vmax": max(values.values())}
        lo, hi, has = (np.zeros(1 << levels, t) for t in (np.int64, np.int64, bool))
        for i, v in values.items():
            lo[i] = hi[i] = v
            has[i] = True
        self.rows = {"detail": {}, "order": {}, "root": {}}
        for t in forward._block_rows("x", 0, lo, hi, has, 0, levels, True):
            for kind, i, x, y in zip(*(t[c].to_pylist() for c in ("kind", "id", "x", "y")), strict=True):
                self.rows[kind][i] = (x, y)

    def fetch(self, kind, series_id, ids, counters=None, merge=True):
        return {i: self.rows[kind][i] for i in ids if i in self.rows[kind]}

    def fetch_all(self, wanted, series_id, counters=None, merge=True):
        return {kind: self.fetch(kind, series_id, ids) for kind, ids in wanted.items()}


def brute(values, a, b, w):
    cols = {}
    for i, v in sorted(values.items()):
        if a <= i < b:
            cols.setdefault(w * (i - a) // (b - a), []).append((i, v))
    ranges = {c: (min(v for _, v in x), max(v for _, v in x)) for c, x in cols.items()}
    links = []
    for c1, c2 in zip(sorted(cols), sorted(cols)[1:], strict=False):
        (i1, v1), (i2, v2) = cols[c1][-1], cols[c2][0]
        inside = min(v1, v2) >= max(ranges[c1][0], ranges[c2][0]) and max(v1, v2) <= min(ranges[c1][1], ranges[c2][1])
        if c2 > c1 + 1 or not inside:
            links.append((c1, i1, v1, c2, i2, v2))
    return ranges, links


@pytest.mark.parametrize("seed", range(4))
def test_search_equals_brute_force(seed):
    r = random.Random(seed)
    visited = [0, 0]
    for _ in range(400):
        n, gap, mode = r.randint(1, 200), r.choice([0, 0, 0.1, 0.5, 0.9]), r.choice([3, 20, 1000])
        values = {i: (r.randint(-mode, mode) if r.random() < 0.7 else 3 * i) for i in range(n) if r.random() >= gap}
        if not values:
            continue
        n = max(values) + 1
        a, b = (0, n) if r.random() < 0.5 else (lambda x: (x, r.randint(x + 1, n)))(r.randrange(n))
        w = r.choice([1, 2, 3, 4, 8, r.randint(1, 2 * n)])
        store = Memory(values)
        for prune in (False, True):
            answer = query(store, View(0, "x", a, b, w), prune=prune, reach=r.choice([1, 2, 3]), info=store.info)
            assert (answer.ranges, answer.links) == brute(values, a, b, w)
            visited[prune] += answer.visited
    assert visited[True] < visited[False]


def test_sixteen_samples():
    values = dict(enumerate([5, 3, 8, 8, -1, 0, 7, 2, 9, 4, 4, 6, 1, 1, 0, 12]))
    store = Memory(values)
    assert len(store.rows["detail"]) == 7 and sorted(store.rows["detail"]) == list(range(1, 8))
    assert len(store.rows["order"]) == 8 and store.info["levels"] == 4
    assert query(store, View(0, "x", 0, 16, 4), info=store.info).ranges == brute(values, 0, 16, 4)[0]


def test_gaps_have_no_rows_and_one_sided_rows():
    values = {0: 5, 1: 2, 3: 7, 8: 1, 9: 1}
    store = Memory(values)
    assert store.rows["order"] == {8: (3, None), 9: (1, None), 12: (0, None)}
    assert store.rows["detail"][3] == (0, None) and 7 not in store.rows["detail"]


@pytest.mark.parametrize("values", [{0: 4}, {0: 1, 1: 1}, {0: -5, 1: -5, 2: -5}, {7: 3}])
def test_degenerate(values):
    store = Memory(values)
    n = store.info["n"]
    for w in (1, 2, 5):
        answer = query(store, View(0, "x", 0, n, w), info=store.info)
        assert (answer.ranges, answer.links) == brute(values, 0, n, w)


def test_children_invert_differences():
    r = np.random.default_rng(1)
    lo, hi = r.integers(-9, 9, 64), r.integers(-9, 9, 64)
    lo, hi = np.minimum(lo, hi), np.maximum(lo, hi)
    up_lo, up_hi, _, dmin, dmax, _, _ = forward.kernel(lo, hi, np.ones(64, bool))
    left, right = inverse.children(up_lo, up_hi, dmin, dmax)
    assert (left[0] == lo[0::2]).all() and (right[0] == lo[1::2]).all() and (left[1] == hi[0::2]).all() and (right[1] == hi[1::2]).all()


def test_cover_and_descent():
    r = random.Random(2)
    for _ in range(200):
        a, b = sorted(r.sample(range(65), 2))
        ids = cover(a, b, 6)
        spans = sorted((x << (7 - x.bit_length()), (x + 1) << (7 - x.bit_length())) for x in ids)
        assert spans[0][0] == 64 + a and spans[-1][1] == 64 + b and all(p[1] == q[0] for p, q in zip(spans, spans[1:], strict=False))
        assert len(ids) <= 12
    values = {i: r.randint(0, 20) for i in range(50)}
    store = Memory(values)
    from series_pyramid.plans.frontier import Rows

    from series_pyramid.sources.store import Counters

    rows = Rows(store, "x", store.info["levels"], Counters(), 20)
    rows.seed(store.info["levels"])
    levels = store.info["levels"]

    def span(x):
        size = levels + 1 - x.bit_length()
        k = x - (1 << (x.bit_length() - 1))
        return k << size, ((k + 1) << size) - 1

    def below(node):
        return (None, None) if node[0] >= 1 << levels else rows.children(node)

    for _ in range(100):
        a, b = sorted(r.sample(range(51), 2))
        lo, hi = r.randint(0, 6), r.randint(14, 20)
        inside, looked = descend((1, store.info["vmin"], store.info["vmax"]), below, span, a, b, lo, hi)
        assert inside == all(lo <= values[i] <= hi for i in range(a, min(b, 50)))
        assert looked >= 1


def test_small_parts():
    assert merge_ranges([5, 1, 2, 3, 9, 10]) == [(1, 3), (5, 5), (9, 10)]
    assert [precision(w) for w in (1, 2, 3, 4, 5, 1000)] == [0, 1, 2, 2, 3, 10]
    assert boundaries(0, 10, 4) == [3, 5, 8] and boundaries(0, 2, 5) == [1]
    assert zoom_level(1000, 3000, 100, 14) == (7, 23, 3)
    assert [grown_id(x) for x in (1, 2, 3, 4, 7)] == [2, 4, 5, 8, 11]
    assert any(0.1 * a - (0.1 * a - 0.1 * b) != 0.1 * b for a in range(50) for b in range(50))  # why differences of doubles are not used
