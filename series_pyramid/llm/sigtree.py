"""Signature trees over shingle sets: exact similarity links inside one group of texts.

A leaf is a set with its size and a bitmap of its hashed tokens; a node holds
the OR and the AND of its leaves' bitmaps and their range of sizes.  Two nodes
are traversed together only while the greatest overlap that bitmaps and sizes
allow can still reach the threshold, and while they aren't known to be one
component already, which the nodes learn as links are found.
"""

from __future__ import annotations

import numpy as np

BITS, FAN = 1024, 8


class Groups:
    """Labels of sets; joined sets share the least label."""

    def __init__(self, labels: np.ndarray):
        self.labels = labels.copy()
        self.links: list[tuple[int, int]] = []

    def join(self, x: int, others: np.ndarray) -> None:
        for y in others.tolist():
            a, b = self.labels[x], self.labels[y]
            if a != b:
                self.links.append((x, y))
                self.labels[self.labels == max(a, b)] = min(a, b)


def _bitmaps(tokens: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    n = len(bounds) - 1
    bits = np.zeros((n, BITS), bool)
    bits[np.repeat(np.arange(n), np.diff(bounds)), (tokens % np.uint64(BITS)).astype(np.int64)] = True
    return np.packbits(bits, axis=1).view(np.uint64)


def _count(x: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x).sum(axis=-1).astype(np.int64)


def links(tokens: np.ndarray, bounds: np.ndarray, labels: np.ndarray, home: np.ndarray, percent: int = 90, across: bool = False) -> Groups:
    """Links between sets of different labels that join all linked labels, and the labels then.

    ``tokens``: hashes, distinct in each set; ``bounds``: n+1 offsets of the sets;
    ``across``: only pairs of a set at home here and one that is not.  Linked:
    percent of the union is in common, or more.
    """
    n, sizes = len(bounds) - 1, np.diff(bounds)
    if n < 2:
        return Groups(labels)
    _, ids = np.unique(tokens, return_inverse=True)
    groups, mark = Groups(labels), np.zeros(int(ids.max()) + 1 if len(ids) else 1, bool)

    def linked(x: int, others: np.ndarray) -> np.ndarray:
        """Those of the others whose set is linked with that of x, by exact count."""
        if not len(others):
            return others
        mark[ids[bounds[x] : bounds[x + 1]]] = True
        each = sizes[others]
        stops = np.cumsum(each)
        at = np.arange(stops[-1]) + np.repeat(bounds[others] - stops + each, each)
        common = np.add.reduceat(mark[ids[at]].astype(np.int64), stops - each)
        mark[ids[bounds[x] : bounds[x + 1]]] = False
        return others[100 * common >= percent * (sizes[x] + each - common)]

    order = np.lexsort((sizes, groups.labels))
    low = [_bitmaps(tokens, bounds)[order]]
    high = [low[0]]
    least, most, homes, aways = [sizes[order]], [sizes[order]], [home[order]], [~home[order]]
    while len(least[-1]) > 1:
        at = np.arange(0, len(least[-1]), FAN)
        high.append(np.bitwise_or.reduceat(high[-1], at, axis=0))
        low.append(np.bitwise_and.reduceat(low[-1], at, axis=0))
        least.append(np.minimum.reduceat(least[-1], at))
        most.append(np.maximum.reduceat(most[-1], at))
        homes.append(np.logical_or.reduceat(homes[-1], at))
        aways.append(np.logical_or.reduceat(aways[-1], at))

    def named() -> list[np.ndarray]:
        """The label of each node of each level, -1 where its sets have several."""
        out = [groups.labels[order]]
        for above in least[1:]:
            at = np.arange(0, len(out[-1]), FAN)
            a, b = np.minimum.reduceat(out[-1], at), np.maximum.reduceat(out[-1], at)
            out.append(np.where((a == b) & (a >= 0), a, -1))
            assert len(out[-1]) == len(above)
        return out

    label, known = named(), 0

    def possible(level: int, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Pairs of nodes of a level that can still hold a linked pair of sets of different labels."""
        keep = ~((label[level][x] == label[level][y]) & (label[level][x] >= 0))
        if across:
            keep &= (homes[level][x] & aways[level][y]) | (aways[level][x] & homes[level][y])
        keep &= (most[level][x] * 100 >= percent * least[level][y]) & (most[level][y] * 100 >= percent * least[level][x])
        x, y = x[keep], y[keep]
        overlap = np.minimum(most[level][x] - _count(low[level][x] & ~high[level][y]), most[level][y] - _count(low[level][y] & ~high[level][x]))
        # percent of the union: overlap * (100 + percent) >= percent * (both sizes)
        fits = overlap * (100 + percent) >= percent * (least[level][x] + least[level][y])
        return np.stack([x[fits], y[fits]])

    stack = [(len(least) - 1, np.zeros((2, 1), np.int64))]
    while stack:
        level, pairs = stack.pop()
        if len(groups.links) > known:
            label, known = named(), len(groups.links)
        same = (label[level][pairs[0]] == label[level][pairs[1]]) & (label[level][pairs[0]] >= 0)
        pairs = pairs[:, ~same]
        if level == 0:
            x, y = order[pairs[0]], order[pairs[1]]
            for one in np.unique(x):
                others = y[x == one]
                others = others[groups.labels[others] != groups.labels[one]]
                groups.join(int(one), linked(int(one), others))
            continue
        below = len(least[level - 1])
        child = np.arange(FAN)
        x = (pairs[0][:, None, None] * FAN + child[None, :, None] + 0 * child[None, None, :]).ravel()
        y = (pairs[1][:, None, None] * FAN + child[None, None, :] + 0 * child[None, :, None]).ravel()
        inside = (x < below) & (y < below) & ((x < y) if level == 1 else (x <= y))
        pairs = possible(level - 1, x[inside], y[inside])
        for i in range(0, pairs.shape[1], 1024):
            stack.append((level - 1, pairs[:, i : i + 1024]))
    return groups


def central(tokens: np.ndarray, bounds: np.ndarray, count: int) -> np.ndarray:
    """The sets whose tokens are most common among the others': what copies are likely to be copies of."""
    _, ids, often = np.unique(tokens, return_inverse=True, return_counts=True)
    sizes = np.diff(bounds)
    total = np.append(0, np.cumsum(often[ids]))[bounds]
    return np.argsort(-np.diff(total) / np.maximum(sizes, 1), kind="stable")[:count]
