"""Plain Python versions of operators, to hold results against."""

import math
import re

import numpy as np

SPACED, ALNUM = re.compile("[^\x20\x09-\x0d]+"), re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def low(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def folded(text):
    out = []
    for b in (text or "").encode():
        if 0x30 <= b <= 0x39:
            b = 0x30
        elif 0x41 <= b <= 0x5A:
            b += 32
        elif not (0x61 <= b <= 0x7A or b >= 0x80):
            b = 0x20
        out.append(b)
    return out


def gram_counts(text, dimensions):
    f, counts = folded(text), [0] * dimensions
    for size in (1, 2, 3):
        for i in range(len(f) - size + 1):
            key = 0
            for b in f[i : i + size]:
                key = (key * 0x01000193 & 0xFFFFFFFF) ^ b
            counts[(key * 0x9E3779B1 & 0xFFFFFFFF) // 65536 % dimensions] += 1
    return counts


class Nearest:
    """Nearest of several TF-IDF centroids a language, learned from (text, lang) rows: every language below the sample's bound."""

    def __init__(self, rows, order, dimensions=2048, clusters=4, rounds=12, quantile=0.01, knots=16):
        self.dimensions = dimensions
        rows = [(t, lang, k) for (t, lang), k in zip(rows, order, strict=True) if t is not None and lang is not None]
        counts = [gram_counts(t, dimensions) for t, _, _ in rows]
        df = [sum(c[j] > 0 for c in counts) for j in range(dimensions)]
        self.idf = [math.log((1 + len(rows)) / (1 + d)) + 1 for d in df]
        self.centres, halves = {}, []
        for lang in sorted({x for _, x, _ in rows}):
            own = [c for _, c in sorted(((k, self.vector(c)) for (_, x, k), c in zip(rows, counts, strict=True) if x == lang), key=lambda p: p[0])]
            self.centres[lang] = self.cluster(own, clusters, rounds)
            scores = [0.0] * len(own)
            if len(own) > 1:
                for side in (0, 1):
                    other = self.cluster(own[1 - side :: 2], clusters, rounds)
                    for i in range(side, len(own), 2):
                        scores[i] = max(float(own[i] @ c) for c in other)
            halves.append((lang, [int((v > 0).sum()) for v in own], scores))
        many, score = sum((m for _, m, _ in halves), []), sum((s for _, _, s in halves), [])
        by = [p for p in np.array_split(np.argsort(many, kind="stable"), knots) if len(p)]
        self.at = [0.0, *(math.log(max(np.median([many[i] for i in p]), 1)) for p in by)]
        self.usual = [0.0, *(np.median([score[i] for i in p]) for p in by)]
        self.least = {lang: float(np.quantile([s / max(self.expect(n), 1e-9) for n, s in zip(m, sc, strict=True)], quantile)) for lang, m, sc in halves}

    def vector(self, counts):
        v = np.array([math.log1p(c) * w for c, w in zip(counts, self.idf, strict=True)])
        return v / max(math.sqrt(float(v @ v)), 1e-12)

    def expect(self, n):
        return float(np.interp(math.log(max(n, 1)), self.at, self.usual))

    @staticmethod
    def cluster(rows, k, rounds):
        mean = sum(rows) / len(rows)
        near = [float(r @ mean) for r in rows]
        chosen = [near.index(max(near))]
        while len(chosen) < min(k, len(rows)):
            closest = [max(float(r @ rows[c]) for c in chosen) for r in rows]
            chosen.append(closest.index(min(closest)))
        centres = [rows[c] for c in chosen]
        for _ in range(rounds):
            groups = [[] for _ in centres]
            for r in rows:
                cos = [float(r @ c) for c in centres]
                groups[cos.index(max(cos))].append(r)
            centres = [sum(g) / len(g) if g else c for g, c in zip(groups, centres, strict=True)]
            centres = [c / max(math.sqrt(float(c @ c)), 1e-12) for c in centres]
        return centres

    def judge(self, text):
        """(language, cosine, rejected)"""
        if not any(c.isalpha() for c in text or ""):
            return "und", 0.0, True
        v = self.vector(gram_counts(text, self.dimensions))
        cos, lang = max(((float(v @ c), x) for x, own in self.centres.items() for c in own), key=lambda p: p[0])
        return lang, min(max(cos, 0), 1), cos < self.least[lang] * self.expect(int((v > 0).sum()))


def without_repeated_lines(rows, window=3):
    """Texts of (doc_id, text) rows; null ids come first."""
    split = [(-math.inf if d is None else d, None if t is None else t.split("\n")) for d, t in rows]
    first = {}
    for d, s in split:
        for p in range(len(s or ()) - window + 1):
            first[tuple(s[p : p + window])] = min(first.get(tuple(s[p : p + window]), (d, p)), (d, p))
    out = []
    for d, s in split:
        gone = [False] * len(s or ())
        for p in range(len(gone) - window + 1):
            k = tuple(s[p : p + window])
            if any(k) and first[k] < (d, p):
                gone[p : p + window] = [True] * window
        out.append(None if s is None else "\n".join(x for x, g in zip(s, gone, strict=True) if not g))
    return out


def shingles(text):
    w = SPACED.findall(low(text))
    return {tuple(w[p : p + 3]) for p in range(len(w) - 2)} if len(w) >= 3 else ({tuple(w)} if w else set())


def groups(texts, percent=90):
    """A group number for each text."""
    sets, up = [shingles(t) for t in texts], list(range(len(texts)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            common = len(sets[a] & sets[b])
            if common and 100 * common >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    return [find(i) for i in range(len(texts))]


def contaminated(texts, items, span=10):
    windows = set()
    for t in items:
        w = ALNUM.findall(low(t))
        size = min(span, len(w))
        windows |= {tuple(w[p : p + size]) for p in range(len(w) - size + 1)} if w else set()
    out = []
    for t in texts:
        w = ALNUM.findall(low(t))
        out.append(any(tuple(w[p : p + n]) in windows for n in {len(k) for k in windows} for p in range(len(w) - n + 1)))
    return out
