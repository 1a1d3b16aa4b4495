"""Best-fit packing by non-negative least squares over length patterns.

Documents become token pieces of at most ``limit`` tokens.  The histogram of
piece lengths (at most ``limit`` numbers) is all that planning needs: patterns of
one to three lengths that fill a sequence exactly are given repeat counts by
projected gradient steps on the squared misfit, the counts are rounded to what
the histogram holds, and what is left is packed best-fit-decreasing, length by
length.  Each piece then finds its sequence from its length and its rank among
the pieces of that length: ranks come from per-task counters and sums over
tasks, so that no length is sorted or gathered in one task.

Edge cases: null or empty text is the end token alone; repeated rows give
pieces each; an empty table gives no pieces; other columns are ignored.
Strings of added tokens in a text have those tokens' ids, as the tokenizer's file says.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bpe import BlockEncoder, default_path
from .common import column, materialise, sized_batches, table, utf8_block

LIMIT, END = 1024, 2
BATCH = 2 << 20
_PIECES = "doc_id long, piece int, start long, length long, {ids}, task int, local long"
_encoders: dict[str, BlockEncoder] = {}


def encoder(path: str) -> BlockEncoder:
    if path not in _encoders:
        _encoders[path] = BlockEncoder(path, path.rsplit(".", 1)[0] + ".json")
    return _encoders[path]


def pieces(docs: DataFrame, limit: int = LIMIT, path: str | None = None, digest: bool = False) -> DataFrame:
    """Token pieces: doc_id, piece, start, length, ids (or their crc32), and task and rank for packing."""
    path = path or default_path("byte_bpe_50k.tiktoken")
    kind = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()) if digest else ("ids", pa.list_(pa.int32())), ("task", pa.int32()), ("local", pa.int64())])

    def run(batches):
        from zlib import crc32

        bpe, seen, task = encoder(path), np.zeros(limit + 1, np.int64), TaskContext.get().partitionId()
        for block in sized_batches(batches, "text", BATCH):
            data, offsets = utf8_block(block["text"])
            ids, bounds = bpe.encode(data, offsets)
            ids = np.insert(ids, bounds[1:], END).astype("<u4")
            bounds = bounds + np.arange(len(bounds))
            sizes = np.diff(bounds)
            head = (sizes - 1) % limit + 1
            number = (sizes - head) // limit + 1
            doc = np.repeat(np.arange(len(sizes)), number)
            piece = np.arange(len(doc)) - np.repeat(np.cumsum(number) - number, number)
            start = np.where(piece == 0, 0, head[doc] + (piece - 1) * limit)
            length = np.where(piece == 0, head[doc], limit)
            order = np.argsort(length, kind="stable")
            first = np.searchsorted(length[order], np.arange(limit + 2))
            local = np.empty(len(length), np.int64)
            local[order] = np.arange(len(length)) - first[length[order]] + seen[length[order]]
            seen += np.diff(first)
            at = bounds[:-1][doc] + start
            if digest:
                raw = memoryview(ids.tobytes())
                content = pa.array([crc32(raw[4 * a : 4 * (a + n)]) for a, n in zip(at, length, strict=True)], pa.int64())
            else:
                content = pa.ListArray.from_arrays(pa.array(np.append(at, len(ids)), pa.int32()), pa.array(ids.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([column(block, "doc_id", pa.int64()).take(pa.array(doc)), pa.array(piece, pa.int32()), pa.array(start), pa.array(length), content, pa.array(np.full(len(doc), task), pa.int32()), pa.array(local)], schema=kind)

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, _PIECES.format(ids="ids_crc32 long" if digest else "ids array<int>"))


def fit_patterns(histogram: np.ndarray, steps: int = 300) -> tuple[np.ndarray, np.ndarray]:
    """Patterns (rows of three lengths, 0 for none) that fill a sequence, and their repeat counts."""
    limit = len(histogram) - 1
    have = np.flatnonzero(histogram)
    held = histogram > 0
    a, b = np.meshgrid(have, have, indexing="ij")
    c = limit - a - b
    good = (a >= b) & (b >= c) & (c >= 0)
    good &= held[np.where(c > 0, c, 0)] | (c == 0)
    rows = np.stack([a[good], b[good], c[good]], axis=1)
    if histogram[limit]:
        rows = np.concatenate([rows, [[limit, 0, 0]]])
    if not len(rows):
        return np.zeros((0, 3), int), np.zeros(0, np.int64)
    target = histogram.astype(float)
    target[0] = 0
    scale = 1 / max(target.max(), 1)
    weight = 1 / np.sqrt(np.maximum(target * scale, 1e-6))  # misfits count relative to each length's stock
    weight[0] = 0
    x = np.zeros(len(rows))
    y, t = x.copy(), 1.0
    degree = np.zeros(limit + 1)
    for k in range(3):
        degree += np.bincount(rows[:, k], minlength=limit + 1)
    bound = 3 * max((degree * weight**2)[1:].max(), 1e-9)
    for _ in range(steps):
        fitted = sum(np.bincount(rows[:, k], y, limit + 1) for k in range(3))
        slack = (fitted - target * scale) * weight**2
        slack[0] = 0
        step = sum(slack[rows[:, k]] for k in range(3))
        new = np.maximum(y - step / bound, 0)
        grown = (1 + np.sqrt(1 + 4 * t * t)) / 2
        y = new + (t - 1) / grown * (new - x)
        x, t = new, grown
    counts = np.floor(x / scale + 0.5).astype(np.int64)
    left = histogram.astype(np.int64).copy()
    left[0] = np.iinfo(np.int64).max // 4
    for i in np.argsort(-x, kind="stable"):
        if counts[i] == 0:
            break
        lengths, uses = np.unique(rows[i][rows[i] > 0], return_counts=True)
        counts[i] = min(counts[i], int((left[lengths] // uses).min()))
        left[lengths] -= counts[i] * uses
    keep = counts > 0
    return rows[keep], counts[keep]


def plan(histogram: np.ndarray) -> np.ndarray:
    """Rows (length, first rank, ranks, first sequence, offset): where the pieces of each length go."""
    limit = len(histogram) - 1
    rows, counts = fit_patterns(histogram)
    left = histogram.astype(np.int64).copy()
    groups: list[tuple[tuple[int, ...], int]] = []
    for row, n in zip(rows, counts, strict=True):
        used = tuple(int(x) for x in row if x)
        groups.append((used, int(n)))
        for x in used:
            left[x] -= n
    # The rest, longest first: into the sequences with the least room that is enough, whole groups at a time.
    bins: dict[int, dict[tuple[int, ...], int]] = {}
    for length in range(limit, 0, -1):
        n = int(left[length])
        while n:
            room = next((r for r in range(length, limit) if bins.get(r)), None)
            if room is None:
                each = limit // length
                full, part = divmod(n, each)
                for used, many in (((length,) * each, full), ((length,) * part, int(part > 0))):
                    if many:
                        bins.setdefault(limit - length * len(used), {}).setdefault(used, 0)
                        bins[limit - length * len(used)][used] += many
                n = 0
                continue
            used, many = next(iter(bins[room].items()))
            each = min(room // length, n)
            take = min(many, n // each)
            n -= take * each
            bins[room][used] -= take
            if not bins[room][used]:
                del bins[room][used]
            new = used + (length,) * each
            own = bins.setdefault(room - length * each, {})
            own[new] = own.get(new, 0) + take
    groups += [(used, n) for own in bins.values() for used, n in own.items()]
    out, rank, sequence = [], np.zeros(limit + 1, np.int64), 0
    for used, n in groups:
        offset = 0
        for x in used:
            out.append((x, rank[x], n, sequence, offset))
            rank[x] += n
            offset += x
        sequence += n
    return np.array(sorted(out), np.int64).reshape(-1, 5)


def assign(cut: DataFrame, limit: int = LIMIT) -> DataFrame:
    """Pieces (written: length, task, local must not change) with sequence_id and offset."""
    counts = cut.groupBy("task", "length").agg(F.count(F.lit(1)).alias("n"))
    histogram = np.zeros(limit + 1, np.int64)
    for r in counts.groupBy("length").agg(F.sum("n").alias("n")).toLocalIterator():  # at most `limit` rows
        histogram[r["length"]] = r["n"]
    rows = plan(histogram)
    shared = cut.sparkSession.sparkContext.broadcast(rows)
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("task", "length", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    ranked = cut.join(base, ["task", "length"]).withColumn("rank", F.col("base") + F.col("local")).drop("base", "task", "local")
    names = [n for n in ranked.columns if n != "rank"]
    out = ", ".join(f"{n} {ranked.schema[n].dataType.simpleString()}" for n in names)

    def run(batches):
        rows, far = shared.value, np.int64(1) << 44
        keys = rows[:, 0] * far + rows[:, 1]
        for batch in batches:
            length, rank = batch.column("length").to_numpy(), batch.column("rank").to_numpy()
            at = np.searchsorted(keys, length * far + rank, "right") - 1
            sequence, offset = rows[at, 3] + rank - rows[at, 1], rows[at, 4]
            yield pa.RecordBatch.from_arrays([*(batch.column(n) for n in names), pa.array(sequence), pa.array(offset)], names=[*names, "sequence_id", "offset"])

    return ranked.mapInArrow(run, f"{out}, sequence_id long, offset long")


def pack(docs: DataFrame, limit: int = LIMIT, path: str | None = None, digest: bool = False) -> DataFrame:
    """All documents packed: a row for each piece with its ids, sequence_id and offset."""
    return assign(materialise(pieces(docs, limit, path, digest)), limit)


def sequences(packed: DataFrame) -> DataFrame:
    """Training sequences: the ids of each sequence, joined in order, with the documents in them."""
    parts = F.array_sort(F.collect_list(F.struct("offset", "doc_id", "piece", "ids")))
    return packed.groupBy("sequence_id").agg(parts.alias("parts")).select("sequence_id", F.flatten(F.transform("parts", lambda p: p["ids"])).alias("ids"), F.transform("parts", lambda p: F.struct(p["doc_id"].alias("doc_id"), p["piece"].alias("piece"), p["offset"].alias("offset"))).alias("members"))


def op6_packing(spark, sf_dir) -> DataFrame:
    packed = pack(table(spark, sf_dir, "documents"), digest=True)
    return packed.select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
