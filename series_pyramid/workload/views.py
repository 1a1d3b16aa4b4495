"""Seeded scripts of interactions: the same views for every method and for the oracles."""

from __future__ import annotations

import random


def resize(n: int, count: int, seed: int = 42) -> list[tuple[int, int, int]]:
    r = random.Random(seed)
    return [(0, n, r.randint(200, 1200)) for _ in range(count)]


def pan(n: int, count: int, w: int = 1000, seed: int = 42) -> list[tuple[int, int, int]]:
    r = random.Random(seed)
    size = n // 2
    return [(a, a + size, w) for a in (r.randint(0, n - size) for _ in range(count))]


def zoom(n: int, count: int, w: int = 1000, seed: int = 42) -> list[tuple[int, int, int]]:
    """A random range, a range inside it, and back."""
    r, out = random.Random(seed), []
    while len(out) < count:
        a = r.randint(0, n - n // 4)
        b = r.randint(a + n // 8, n)
        c = r.randint(a, b - (b - a) // 2)
        out += [(a, b, w), (c, c + (b - a) // 2, w), (a, b, w)]
    return out[:count]


def hybrid(n: int, count: int, seed: int = 42, least: int = 16) -> list[tuple]:
    """Steps for a session: a zoom first, then any of resize, pan, zoom and back."""
    r = random.Random(seed)
    a, b, depth = n // 4, n // 4 + n // 2, 1
    out: list[tuple] = [("zoom", a, b)]
    while len(out) < count:
        kind = r.choice(["resize", "pan", "zoom", "back"])
        if kind == "resize":
            out.append((kind, r.randint(200, 1200)))
        elif kind == "pan":
            out.append((kind, r.randint(-(b - a) // 4, (b - a) // 4)))
        elif kind == "zoom":
            size = max((b - a) // 2, least)
            c = r.randint(a, max(a, b - size))
            a, b, depth = c, c + size, depth + 1
            out.append((kind, a, b))
        elif depth > 1:
            depth -= 1
            a, b = n // 4, n // 4 + n // 2
            out.append((kind,))
    return out


def progressive_zoom(n: int, steps: int = 20) -> list[tuple[int, int]]:
    """Ranges that shrink towards the middle by four percent a step."""
    return [(2 * r * n // 100, n - 2 * r * n // 100) for r in range(1, steps + 1)]


def progressive_pan(n: int, steps: int = 20) -> list[tuple[int, int]]:
    return [(2 * r * n // 100, (50 + 2 * r) * n // 100) for r in range(1, steps + 1)]
