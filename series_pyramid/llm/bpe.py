"""Byte-level BPE ids of whole text blocks, word by word.

The pre-tokeniser's rules (contractions, letters, numbers, other signs, each with
one space before it, white space) are applied to all characters of a block at
once; each distinct piece is encoded once per worker and block ids are put
together by gathers.  Added tokens, such as an end of text, part a text and have
their own ids wherever their string stands in it.  Equal to encoding each text
by itself with the tokenizer's file.
"""

from __future__ import annotations

import base64
import json
import re
import unicodedata

import numpy as np

from .textscan import RangeHash, byte_symbols

#: The code points with the White_Space property.
WHITE = (*range(0x09, 0x0E), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000)
_SPACE, _LETTER, _NUMBER, _OTHER = 0, 1, 2, 3
CACHE = 1 << 18  # distinct pieces that a worker keeps


def default_path(name: str) -> str:
    from series_pyramid import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _classes() -> np.ndarray:
    kinds = {"L": _LETTER, "N": _NUMBER}
    table = np.fromiter((kinds.get(unicodedata.category(chr(i))[0], _OTHER) for i in range(0x110000)), np.uint8, 0x110000)
    table[list(WHITE)] = _SPACE
    return table


def piece_starts(points: np.ndarray, kind: np.ndarray, firsts: np.ndarray) -> np.ndarray:
    """Mask of the characters that start a piece. ``firsts``: mask of characters that start a document."""
    n = len(points)
    before = np.empty(n, np.uint8)
    before[1:] = kind[:-1]
    before[:1] = 9
    before[firsts] = 9
    after = np.empty(n, np.uint8)
    after[:-1] = kind[1:]
    after[-1:] = 9
    ends = np.zeros(n, bool)
    ends[:-1] = firsts[1:]
    ends[-1:] = True
    after[ends] = 9
    start = kind != before
    # White space before a word: all but its last character is one piece, and the last one joins the word if it is a plain space.
    last_white = (kind == _SPACE) & (after != _SPACE) & (after != 9)
    start |= last_white
    joined = np.zeros(n, bool)
    joined[1:] = last_white[:-1] & (points[:-1] == 0x20)
    start &= ~joined
    # Contractions: an apostrophe that starts a piece, with certain letters right after it.
    for q in np.flatnonzero((points == 0x27) & start & (after == _LETTER)):
        nxt = chr(points[q + 1])
        two = nxt + (chr(points[q + 2]) if q + 2 < n and not firsts[q + 2] else "")
        size = 1 if nxt in "stmd" else 2 if two in ("re", "ve", "ll") else 0
        if size:
            start[q + 1] = False
            if q + 1 + size < n:
                start[q + 1 + size] = True
    return start


class BlockEncoder:
    """Ids of many texts at once."""

    def __init__(self, path: str, file: str):
        """``path``: ranks of the vocabulary; ``file``: the tokenizer's file, for its added tokens."""
        import tiktoken

        from series_pyramid._tokenizer_assets import PATTERN

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.bpe = tiktoken.Encoding("block", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.sizes = np.zeros(max(ranks.values()) + 1, np.int64)
        for token, rank in ranks.items():
            self.sizes[rank] = len(token)
        self.kinds = _classes()
        self.newline = ranks[b"\n"]
        with open(file, encoding="utf-8") as f:
            added = json.load(f).get("added_tokens", [])
        assert not any(t.get(k) for t in added for k in ("single_word", "lstrip", "rstrip", "normalized")), "added tokens that take more than their string"
        self.added = {t["content"].encode(): t["id"] for t in added}
        self.literals = re.compile(b"|".join(re.escape(x) for x in sorted(self.added, key=len, reverse=True)) or b"(?!)")
        self._clear()

    def _clear(self):
        self.keys = np.zeros(0, np.uint64)
        self.at = np.zeros(1, np.int64)
        self.ids = np.zeros(0, np.uint32)

    def _learn(self, keys: np.ndarray, pieces: list[bytes]) -> None:
        """Encode new pieces; those that start a word run go together, parted by line ends that are then taken out."""
        found: list[np.ndarray] = [np.zeros(0, np.uint32)] * len(pieces)
        white = b" \n\t\r\x0b\x0c"
        spaced, bare, rest = [], [], []
        for i, p in enumerate(pieces):
            if p in self.added:
                found[i] = np.array([self.added[p]], np.uint32)
                continue
            # Beyond ASCII a piece may start with other white space: such go one by one.
            first = p[1:2] if p[:1] == b" " else p[:1]
            if not first or first in white or first >= b"\x80" and p.decode().lstrip(" ")[:1].isspace() or first == b"'":
                rest.append(i)
            else:
                (spaced if p[:1] == b" " else bare).append(i)
        for group, sep in ((bare, b"\n"), (spaced, b"")):
            if not group:
                continue
            text = b"".join(sep + pieces[i] for i in group).decode()
            ids = np.array(self.bpe.encode_ordinary(text), np.uint32)
            ends = np.cumsum([len(pieces[i]) + len(sep) for i in group])
            stops = np.searchsorted(np.cumsum(self.sizes[ids]), ends) + 1
            for i, a, b in zip(group, np.append(0, stops[:-1]), stops, strict=True):
                found[i] = ids[a + len(sep) : b]
        for i in rest:
            found[i] = np.array(self.bpe.encode_ordinary(pieces[i].decode()), np.uint32)
        order = np.argsort(np.concatenate([self.keys, keys]), kind="stable")
        sizes = np.concatenate([np.diff(self.at), [len(x) for x in found]]).astype(np.int64)
        place = np.concatenate([self.at[:-1], len(self.ids) + np.cumsum([0, *map(len, found)])[:-1]]).astype(np.int64)
        pool = np.concatenate([self.ids, *found])
        self.keys = np.concatenate([self.keys, keys])[order]
        self.ids = pool[_ragged(place[order], sizes[order])]
        self.at = np.append(0, np.cumsum(sizes[order]))

    def _literals(self, raw: bytes, offsets: np.ndarray) -> np.ndarray:
        """Starts and ends of the strings of added tokens that lie within a text."""
        if not any(x in raw for x in self.added):
            return np.zeros((0, 2), np.int64)
        found, at = [], 0
        while match := self.literals.search(raw, at):
            a, b = match.span()
            whole = offsets[np.searchsorted(offsets, a, "right")] >= b
            if whole:
                found.append((a, b))
            at = b if whole else a + 1
        return np.array(found, np.int64).reshape(-1, 2)

    def encode(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of a block of UTF-8 texts, and the n+1 offsets of each text's ids."""
        if not len(data):
            return np.zeros(0, np.uint32), np.zeros(len(offsets), np.int64)
        raw = data.tobytes()
        points = np.frombuffer(raw.decode("utf-8").encode("utf-32-le"), np.uint32)
        lead = np.flatnonzero((data & 0xC0) != 0x80)  # byte of each character
        firsts = np.zeros(len(points), bool)
        firsts[np.searchsorted(lead, offsets[:-1][offsets[:-1] < len(data)])] = True
        literals = self._literals(raw, offsets)
        if len(literals):
            cuts = literals.ravel()
            firsts[np.searchsorted(lead, cuts[cuts < len(data)])] = True
        starts = lead[piece_starts(points, self.kinds[points], firsts)]
        if len(literals):
            # Nothing starts inside the string of an added token.
            starts = starts[np.searchsorted(literals[:, 0], starts, "left") == np.searchsorted(literals[:, 1], starts, "right")]
        ends = np.append(starts[1:], len(data))
        hashes = RangeHash(byte_symbols(data)).of(starts, ends)
        keys, inverse_first, inverse = np.unique(hashes, return_index=True, return_inverse=True)
        if len(self.keys):
            at = np.searchsorted(self.keys, keys)
            at[at == len(self.keys)] = 0
            new = np.flatnonzero(self.keys[at] != keys)
        else:
            new = np.arange(len(keys))
        if len(new):
            if len(self.keys) + len(new) > CACHE:
                self._clear()
                new = np.arange(len(keys))
            self._learn(keys[new], [raw[starts[i] : ends[i]] for i in inverse_first[new]])
        at = np.searchsorted(self.keys, keys)
        size = np.diff(self.at)[at][inverse]
        ids = self.ids[_ragged(self.at[at][inverse], size)]
        before = np.append(0, np.cumsum(size))
        return ids, before[np.searchsorted(starts, offsets)]


def _ragged(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """Positions of consecutive runs: start, start + 1, ... of each, joined."""
    ends = np.cumsum(sizes)
    total = int(ends[-1]) if len(ends) else 0
    return np.arange(total) + np.repeat(starts - ends + sizes, sizes)
