"""Vectorised scanning of UTF-8 text blocks: words, rolling hashes, window minima.

Everything works on the raw Arrow buffers of many documents at once; no Python
string is made.  Hashes are polynomials modulo 2**64 over randomised symbols,
read from prefix sums, so that the hash of any range costs O(1).
"""

from __future__ import annotations

import numpy as np

U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    have = _powers.get(base)
    if have is None or len(have) < n:
        have = np.full(max(n, 1 << 16) * 5 // 4, U(base), U)
        have[0] = 1
        _powers[base] = have = np.multiply.accumulate(have)
    return have[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads all bits (a bijection on 64-bit values)."""
    x = x ^ (x >> U(30))
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


_BYTE = mix(np.arange(1, 257, dtype=U) * U(0xD6E8FEB86659FD93))


class RangeHash:
    """Hash of any range of a sequence of 64-bit symbols."""

    def __init__(self, symbols: np.ndarray):
        n = len(symbols)
        self.sums = np.zeros(n + 1, U)
        np.cumsum(symbols * _power(_BASE, n), out=self.sums[1:])

    def of(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        return mix((self.sums[ends] - self.sums[starts]) * _power(_INVERSE, len(self.sums))[starts])

    def windows(self, k: int) -> np.ndarray:
        """Hash of each window of k symbols, by its start."""
        n = len(self.sums) - k
        return mix((self.sums[k:] - self.sums[:-k]) * _power(_INVERSE, n)) if n > 0 else np.zeros(0, U)


def byte_symbols(data: np.ndarray) -> np.ndarray:
    return _BYTE[data]


#: Bytes of words that white space (space, tab to carriage return) parts.
SPACED = np.ones(256, bool)
SPACED[[0x20, *range(0x09, 0x0E)]] = False
#: Bytes of words of digits, lower-case a-z and everything beyond ASCII.
ALNUM = np.zeros(256, bool)
ALNUM[0x30:0x3A] = ALNUM[0x61:0x7B] = ALNUM[0x80:] = True
#: A-Z to a-z.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[0x41:0x5B] += 32


def words(data: np.ndarray, offsets: np.ndarray, kind: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends (bytes) of the words of a block, and the n+1 word offsets of its documents."""
    inside = kind[data]
    first, last = inside.copy(), inside.copy()
    first[1:] &= ~inside[:-1]
    last[:-1] &= ~inside[1:]
    edges = offsets[(offsets > 0) & (offsets < len(data))]
    first[edges] = inside[edges]
    last[edges - 1] = inside[edges - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    return RangeHash(byte_symbols(data)).of(starts, ends) + (ends - starts).astype(U)


def sliding_min(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum of each w consecutive values, by doubling."""
    if len(h) < w:
        return h[:0]
    m, have = h, 1
    while have < w:
        step = min(have, w - have)
        m = np.minimum(m[: len(m) - step], m[step:])
        have += step
    return m


def zones(grams: np.ndarray, bounds: np.ndarray, length: int, k: int):
    """Runs of windows that share their anchor.

    ``grams``: hash of each k-gram of a block by start; ``bounds``: n+1 offsets of
    its documents.  A window is ``length`` symbols of one document; its anchor is
    the leftmost of its k-grams with the least hash, so that equal windows have
    the same anchor at the same place.  Returns (document, first window, last
    window, anchor) of each maximal run, in order.
    """
    w = length - k + 1
    none = np.zeros(0, np.int64)
    counts = np.maximum(bounds[1:] - bounds[:-1] - length + 1, 0)
    least = sliding_min(grams, w)
    if not counts.sum() or not len(least):
        return none, none, none, none
    valid = np.zeros(len(least) + 1, np.int8)
    has = counts > 0
    np.add.at(valid, bounds[:-1][has], 1)
    np.add.at(valid, (bounds[:-1] + counts)[has], -1)
    valid = np.cumsum(valid[:-1]).astype(bool)
    new = valid.copy()
    new[1:] &= (least[1:] != least[:-1]) | ~valid[:-1]
    begins = bounds[:-1][has]
    new[begins] = True
    first = np.flatnonzero(new)
    stop = valid.copy()
    stop[:-1] &= new[1:] | ~valid[1:]
    last = np.flatnonzero(stop)

    def anchors(p: np.ndarray) -> np.ndarray:
        out = np.empty(len(p), np.int64)
        view = np.lib.stride_tricks.sliding_window_view(grams, w)
        for i in range(0, len(p), 1 << 14):
            q = p[i : i + (1 << 14)]
            out[i : i + (1 << 14)] = q + np.argmax(view[q] == least[q][:, None], axis=1)
        return out

    anchor = anchors(first)
    long = last > anchor  # the same least hash again, at a later place of the run
    if long.any():
        spread = [np.arange(a, b + 1) for a, b in zip(first[long], last[long], strict=True)]
        p = np.concatenate(spread)
        a = anchors(p)
        cut = np.ones(len(p), bool)
        cut[1:] = (a[1:] != a[:-1]) | (p[1:] != p[:-1] + 1)
        at = np.flatnonzero(cut)
        first = np.concatenate([first[~long], p[at]])
        last = np.concatenate([last[~long], p[np.append(at[1:], len(p)) - 1]])
        anchor = np.concatenate([anchor[~long], a[at]])
        order = np.argsort(first, kind="stable")
        first, last, anchor = first[order], last[order], anchor[order]
    return np.searchsorted(bounds, first, "right") - 1, first, last, anchor
