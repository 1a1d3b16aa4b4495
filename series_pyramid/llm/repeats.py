"""Exact repeats of fixed-length windows over a whole corpus: the part that op1 and op3 share.

A window is ``length`` consecutive symbols (words or bytes) of one document; it
is a repeat if it also starts earlier: in a smaller document, or at an earlier
symbol of the same one.  Rows are told apart by doc_id and a hash of the text,
so that rows of one doc_id with different texts each keep their own marks; in
order they are one document.  Finding repeats takes four steps:

1. ``scan``: a window's anchor is its k-gram of least hash, so equal windows
   have equal anchors at equal places.  Runs of windows with one anchor form
   zones (a zone for every 8 words or 35 bytes of text).  Of the zones of one
   content that a task holds, the first goes to the bucket of its anchor; more
   copies are members of the content's class and marked there and then, so
   that a passage of a third of all documents leaves a task once.
2. ``meet``: in each bucket, the first two zones of each content stay, and
   distinct zones that share an anchor and half of its surroundings meet: they
   may share some windows, and not others.  All of these ask for their texts,
   so a content found by two tasks is judged by the operator's method; copies
   inside a task, and those of a third task and later, go by their class.  An anchor that more than ``HOT``
   of them share is split by those halves.
3. ``texts``: one join with the documents cuts those texts out.
4. The operator's own method finds the windows that the texts of a bucket share.

Zones with an anchor of their own can't repeat and stop at step 2.  All marks
travel along as (document, row, start, stop) spans, so the plan is one line.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, buckets, column, real_id, row_keys, sized_batches, utf8_block
from .textscan import SPACED, RangeHash, byte_symbols, mix, word_hashes, words, zones

BATCH = 1 << 20
#: Zones that a task holds before it sends them on.
HELD = 300_000
#: Zones of an anchor, beyond which its texts are dealt by the anchor's surroundings.
HOT = 4096
#: Later zones of equal content that go to the operator's method beside the first.
SHOWN = 1
#: Bytes of texts that the operator's method takes at once, unless one anchor has more.
PART = 1 << 20
_ROW = "bucket int, doc_id long, row long, start long, stop long, body binary"
_NAMES = ["bucket", "doc_id", "row", "start", "stop", "body"]
_TYPES = [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
#: Texts are of less than 2 GB, so places in them have 32 bits.
_FIELDS = (("anchor", "<u8"), ("zone", "<u8"), ("doc", "<i8"), ("row", "<i8"), ("first", "<u4"), ("left", "<u4"), ("right", "<u4"), ("lead", "<u2"), ("windows", "<u2"))


class Kind:
    """Words or bytes as symbols: window length and anchor length; and what bounds the texts taken at once."""

    def __init__(self, by_word: bool, length: int, gram: int, hot: int = HOT, part: int = PART, shown: int = SHOWN):
        self.by_word, self.length, self.gram, self.hot, self.part, self.shown = by_word, length, gram, hot, part, shown

    def symbols(self, data, offsets):
        """Symbol hashes, document bounds in symbols, and (for words) starts and ends in bytes."""
        if self.by_word:
            starts, ends, bounds = words(data, offsets, SPACED)
            return word_hashes(data, starts, ends), bounds, starts, ends
        return byte_symbols(data), offsets, None, None

    def zones(self, data, offsets, docs, rows):
        """A dict of columns, a row for each zone of a block."""
        symbols, bounds, _, _ = self.symbols(data, offsets)
        ranges = RangeHash(symbols)
        grams = ranges.windows(self.gram)
        doc, first, last, anchor = zones(grams, bounds, self.length, self.gram)
        half = -(-(self.length - self.gram) // 2)
        low, high = bounds[doc], bounds[doc + 1]
        lead, count = anchor - first, last - first + 1
        # A window holds half of the rest on one side of its anchor, or on the other; 0: there is not so much text.
        left = np.where(anchor - half >= low, ranges.of(np.maximum(anchor - half, 0), anchor + self.gram) | np.uint64(1), np.uint64(0))
        right = np.where(anchor + self.gram + half <= high, ranges.of(anchor, np.minimum(anchor + self.gram + half, len(symbols))) | np.uint64(1), np.uint64(0))
        return {
            "anchor": grams[anchor] if len(anchor) else np.zeros(0, np.uint64),
            "zone": ranges.of(first, last + self.length) ^ mix((lead * 65536 + count).astype(np.uint64)),
            "doc": docs[doc], "row": rows[doc], "first": first - low,
            "left": (left >> np.uint64(20)).astype(np.uint32), "right": (right >> np.uint64(20)).astype(np.uint32),
            "lead": lead, "windows": count,
        }


def _frame(bucket, doc, row, start, stop, body) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip((bucket, doc, row, start, stop, body), _TYPES, strict=True)], names=_NAMES)


def _spans(doc, row, start, stop, n: int):
    """Span rows, joined where they touch; ordered by row of a document and start. Their bucket is below 0."""
    if not len(doc):
        return
    order = np.lexsort((start, row, doc))
    doc, row, start, stop = doc[order], row[order], start[order], stop[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (row[1:] != row[:-1]) | (start[1:] > stop[:-1])
    at = np.flatnonzero(new)
    stop = np.maximum.reduceat(stop, at)
    for i in range(0, len(at), 50_000):
        own = at[i : i + 50_000]
        yield _frame(-1 - (mix(doc[own].astype(np.uint64)) % np.uint64(n)).astype(np.int32), doc[own], row[own], start[own], stop[i : i + 50_000], [None] * len(own))


def _covered(z: dict, which, length: int):
    """Document, row, start and stop of the symbols of some zones."""
    start = z["first"][which].astype(np.int64)
    return z["doc"][which], z["row"][which], start, start + z["windows"][which].astype(np.int64) + length - 1


def _earlier_whole(z: dict, shown: int = 0):
    """Sort zones by (anchor, zone, place); which stand for their content, and which others repeat it elsewhere.

    The first zone of a content stands for it, and so do the next ``shown`` places.
    """
    order = np.lexsort((z["row"], z["first"], z["doc"], z["zone"], z["anchor"]))
    z = {k: v[order] for k, v in z.items()}
    same = np.zeros(len(order), bool)
    same[1:] = (z["anchor"][1:] == z["anchor"][:-1]) & (z["zone"][1:] == z["zone"][:-1])
    head = np.flatnonzero(~same)
    lead = np.repeat(head, np.diff(np.append(head, len(order))))
    twin = (z["doc"] == z["doc"][lead]) & (z["first"] == z["first"][lead])  # the same place: a repeated row
    repeat = same & ~twin
    if shown:
        seen = np.cumsum(repeat)
        stands = repeat & (seen - seen[lead] <= shown)
        repeat &= ~stands
    else:
        stands = np.zeros(len(order), bool)
    # Another row of the document with the same zone at the same place has marks of its own to find.
    other = same & twin & (z["row"] != z["row"][lead])
    other[1:] &= (z["row"][1:] != z["row"][:-1]) | (z["first"][1:] != z["first"][:-1])
    return z, np.flatnonzero(~same | other | stands), repeat


def _pack(z: dict, at) -> bytes:
    """Columns by planes of bytes: the high bytes of ids and places are mostly equal, and shuffles compress them."""
    return b"".join(z[name][at].astype(kind).view(np.uint8).reshape(len(at), -1).T.tobytes() for name, kind in _FIELDS)


def _unpack(bodies: list[bytes]) -> dict:
    width = sum(np.dtype(k).itemsize for _, k in _FIELDS)
    parts: dict[str, list] = {name: [] for name, _ in _FIELDS}
    for body in bodies:
        n, at = len(body) // width, 0
        for name, kind in _FIELDS:
            size = np.dtype(kind).itemsize
            parts[name].append(np.frombuffer(body, np.uint8, n * size, at).reshape(size, n).T.copy().view(kind)[:, 0])
            at += n * size
    return {name: np.concatenate(p) for name, p in parts.items()}


def scan(docs: DataFrame, kind: Kind, n: int) -> DataFrame:
    def run(batches):
        held, size = [], 0

        def send():
            z = {k: np.concatenate([h[k] for h in held]) for k in held[0]}
            z, head, repeat = _earlier_whole(z)
            yield from _spans(*_covered(z, repeat, kind.length), n)
            bucket = (z["anchor"][head] % np.uint64(n)).astype(np.int32)
            order = np.argsort(bucket, kind="stable")
            head, bucket = head[order], bucket[order]
            cut = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1])) if len(bucket) else np.zeros(0, int)
            stops = np.append(cut[1:], len(bucket))
            for i in range(0, len(cut), 256):
                part = range(i, min(i + 256, len(cut)))
                yield _frame([int(bucket[cut[j]]) for j in part], *[[None] * len(part)] * 4, [_pack(z, head[cut[j] : stops[j]]) for j in part])

        for block in sized_batches(batches, "text", BATCH):
            data, offsets = utf8_block(block["text"])
            z = kind.zones(data, offsets, column(block, "doc_id").to_numpy(), column(block, "row").to_numpy())
            held.append(z)
            size += len(z["doc"])
            if size >= HELD:
                yield from send()
                held, size = [], 0
        if size:
            yield from send()

    return docs.mapInArrow(run, _ROW)


def by_bucket(batches, passes):
    """Rows of sorted batches by bucket, as (bucket, list of row batches); rows of buckets below 0 go to ``passes``."""
    held, now = [], None
    for batch in batches:
        bucket = batch.column(0).to_numpy()
        cut = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1])) if len(bucket) else []
        for a, b in zip(cut, np.append(cut[1:], len(bucket)), strict=True) if len(cut) else ():
            own = int(bucket[a])
            if own < 0:
                passes.append(batch.slice(a, b - a))
                continue
            if own != now:
                if held:
                    yield now, held
                held, now = [], own
            held.append(batch.slice(a, b - a))
    if held:
        yield now, held


def streamed(step):
    """A mapInArrow function for rows sorted by bucket: ``step`` handles a bucket, span rows pass."""

    def run(batches):
        passes: list = []
        for bucket, rows in by_bucket(batches, passes):
            yield from passes
            passes.clear()
            yield from step(bucket, rows)
        yield from passes

    return run


def meet(zoned: DataFrame, kind: Kind, n: int) -> DataFrame:
    def step(bucket, rows):
        z = _unpack([x for r in rows for x in r.column(5).to_pylist()])
        _, inverse, counts = np.unique(z["anchor"], return_inverse=True, return_counts=True)
        some = counts[inverse] > 1
        z, head, repeat = _earlier_whole({k: v[some] for k, v in z.items()}, kind.shown)
        yield from _spans(*_covered(z, repeat, kind.length), n)
        anchor = z["anchor"][head]
        asked = []
        for side in ("left", "right"):
            key = mix(anchor ^ mix(z[side][head].astype(np.uint64)))
            _, inverse, counts = np.unique(key, return_inverse=True, return_counts=True)
            asked.append((key, (counts[inverse] > 1) & (z[side][head] != 0)))
        wanted = asked[0][1] | asked[1][1]
        _, inverse = np.unique(anchor, return_inverse=True)
        hot = np.bincount(inverse[wanted], minlength=len(head))[inverse] > kind.hot if len(head) else wanted
        for key, which in ((anchor, wanted & ~hot), *((k, w & hot) for k, w in asked)):
            at = np.flatnonzero(which)
            for i in range(0, len(at), 50_000):
                own = at[i : i + 50_000]
                # Split anchors leave for buckets of their own.
                to = np.where(hot[own], (key[own] % np.uint64(n)).astype(np.int64), bucket)
                doc, row, start, stop = _covered(z, head[own], kind.length)
                yield _frame(to, doc, row, start, stop, [a.tobytes() for a in key[own].astype("<u8")])

    return zoned.repartition(n, "bucket").sortWithinPartitions("bucket").mapInArrow(streamed(step), _ROW)


def texts(met: DataFrame, docs: DataFrame, kind: Kind, n: int) -> DataFrame:
    """Texts of the zones that ask for them, and one row of all spans so far for each document."""
    asked = met.groupBy("doc_id", "row").agg(F.collect_list(F.struct("bucket", "start", "stop", "body")).alias("rows"))
    joined = docs.join(asked.hint("shuffle_hash"), ["doc_id", "row"])

    def run(batches):
        for block in sized_batches(batches, "text", BATCH):
            data, offsets = utf8_block(block["text"])
            _, bounds, starts, ends = kind.symbols(data, offsets)
            docs, keys = column(block, "doc_id").to_numpy(), column(block, "row").to_numpy()
            rows = column(block, "rows")
            flat = rows.flatten()
            of = np.repeat(np.arange(len(docs)), pc.list_value_length(rows).to_numpy())
            bucket, start, stop = (flat.field(i).to_numpy() for i in range(3))
            done = bucket < 0
            yield from _spans(docs[of[done]], keys[of[done]], start[done], stop[done], n)
            at = np.flatnonzero(~done)
            if not len(at):
                continue
            a, b = bounds[of[at]] + start[at], bounds[of[at]] + stop[at]
            if starts is not None:
                a, b = starts[a], ends[b - 1]
            raw = data.tobytes()
            anchors = flat.field(3).take(pa.array(at)).to_pylist()
            body = [k + raw[x:y] for k, x, y in zip(anchors, a, b, strict=True)]
            for i in range(0, len(at), 20_000):
                own = slice(i, i + 20_000)
                yield _frame(bucket[at][own], docs[of[at]][own], keys[of[at]][own], start[at][own], stop[at][own], body[own])

    return joined.mapInArrow(run, _ROW)


def shared_windows(sent: DataFrame, kind: Kind, n: int, find) -> DataFrame:
    """Apply ``find`` to the texts of each bucket.

    ``find(parts)`` gets the texts of zones, and returns arrays (part, first symbol,
    number of the content) of all windows that several parts have.
    """

    def step(bucket, rows):
        whole = pa.Table.from_batches(rows)
        doc, row, start = (column(whole, c).to_numpy() for c in ("doc_id", "row", "start"))
        body = column(whole, "body").to_pylist()
        key = np.array([int.from_bytes(x[:8], "little") for x in body], np.uint64)
        # Sub-buckets of whole keys, each of bounded size unless one key has more.
        order = np.lexsort((row, start, doc, key))
        # A repeated row of a document has sent the same place again.
        twin = np.zeros(len(order), bool)
        twin[1:] = np.logical_and.reduce([x[order][1:] == x[order][:-1] for x in (doc, row, start, key)])
        order = order[~twin]
        sizes = np.cumsum([len(body[i]) for i in order])
        new = np.append(True, key[order][1:] != key[order][:-1])
        lead = np.flatnonzero(new)
        group = (sizes[lead] - len(body[order[0]])) // kind.part
        cut = lead[np.append(True, group[1:] != group[:-1])]
        for a, b in zip(cut, np.append(cut[1:], len(order)), strict=True):
            own = order[a:b]
            part, at, content = find([body[i][8:] for i in own])
            if not len(part):
                continue
            part = own[part]
            first = start[part] + at
            by = np.lexsort((first, doc[part], content))
            part, first, content = part[by], first[by], content[by]
            head = np.flatnonzero(np.append(True, content[1:] != content[:-1]))
            lead = np.repeat(head, np.diff(np.append(head, len(by))))
            later = (doc[part] != doc[part][lead]) | (first != first[lead])
            part, first = part[later], first[later]
            yield from _spans(doc[part], row[part], first, first + kind.length, n)

    return sent.repartition(n, "bucket").sortWithinPartitions("bucket").mapInArrow(streamed(step), _ROW)


def repeated_spans(docs: DataFrame, kind: Kind, find) -> DataFrame:
    """(doc_id, row, spans): symbols covered by windows that also start earlier, joined and in order.

    Both joins with the documents get the same plan of them, so that one exchange serves both.
    """
    n = buckets(docs.sparkSession)
    bound_batches(docs.sparkSession)
    own = row_keys(docs)
    found = shared_windows(texts(meet(scan(own, kind, n), kind, n), own, kind, n), kind, n, find)
    return found.groupBy("doc_id", "row").agg(F.array_sort(F.collect_list(F.struct("start", "stop"))).alias("spans"))


def without_spans(docs: DataFrame, spans: DataFrame, kind: Kind, text_type: str) -> DataFrame:
    """doc_id, n_symbols, n_removed, n_spans, kept: every document without its repeated symbols."""
    joined = row_keys(docs).join(spans.hint("shuffle_hash"), ["doc_id", "row"], "left")
    as_text = text_type == "string"

    def run(batches):
        for block in sized_batches(batches, "text", BATCH):
            data, offsets = utf8_block(block["text"])
            _, bounds, starts, ends = kind.symbols(data, offsets)
            rows = column(block, "spans")
            lengths = pc.fill_null(pc.list_value_length(rows), 0).to_numpy()
            flat = rows.flatten()
            of = np.repeat(np.arange(len(lengths)), lengths)
            edge = np.zeros(bounds[-1] + 1, np.int64)
            np.add.at(edge, bounds[of] + flat.field(0).to_numpy(), 1)
            np.add.at(edge, bounds[of] + flat.field(1).to_numpy(), -1)
            gone = np.cumsum(edge)[:-1] > 0
            total = np.append(0, np.cumsum(gone))
            head = gone.copy()
            head[1:] &= ~gone[:-1]
            inner = bounds[:-1][(bounds[:-1] < bounds[-1])]
            head[inner] = gone[inner]
            runs = np.append(0, np.cumsum(head))
            if starts is None:
                kept, at = data[~gone], np.append(0, np.cumsum(~gone))[bounds]
            else:
                # Kept words with one space before each but the first of a document.
                live = np.flatnonzero(~gone)
                size = ends[live] - starts[live] + 1
                stop = np.cumsum(size)
                source = np.arange(stop[-1] if len(stop) else 0) + np.repeat(starts[live] - 1 - stop + size, size)
                kept = data[np.maximum(source, 0)]
                kept[stop - size] = 0x20
                at = np.append(0, stop)[np.searchsorted(live, bounds)]
            raw = kept.tobytes()
            out = []
            for a, b in zip(at[:-1], at[1:], strict=True):
                out.append(raw[a + (starts is not None and b > a) : b])
            body = pa.array([x.decode() for x in out], pa.string()) if as_text else pa.array(out, pa.binary())
            yield pa.RecordBatch.from_arrays([column(block, "doc_id", pa.int64()), pa.array(np.diff(bounds)), pa.array(np.diff(total[bounds])), pa.array(np.diff(runs[bounds])), body], names=["doc_id", "n_symbols", "n_removed", "n_spans", "kept"])

    done = joined.mapInArrow(run, f"doc_id long, n_symbols long, n_removed long, n_spans long, kept {text_type}")
    return done.withColumn("doc_id", real_id())
