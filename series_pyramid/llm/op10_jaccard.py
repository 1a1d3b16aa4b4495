"""Near-duplicate join of shingle sets with signature trees.

1. Each text becomes its set of distinct word shingles; equal sets are one class
   from then on.
2. Partition filter: linked sets of which the smaller has n shingles differ in at
   most d = n (100 - percent) / percent shingles, so of d + 1 + e parts, made by
   the shingles' hashes, at least e + 1 are equal in both.  A set thus needs no
   part of ``WEAK`` shingles or fewer (which strangers would share) as long as it
   has at most e of them; a set with more also takes part in another dealing of
   its shingles, and so on; in the last one all its parts count.  d and e follow
   from the smaller set's size class; a set near the lower end of its class also
   takes part in the class below.  Classes with an equal part form rough groups.
3. Each rough group gets its texts and a signature tree (see ``sigtree``), whose
   dual traversal finds exact links.  Groups beyond ``CHUNK`` sets or
   ``CHUNK_SHINGLES`` shingles are dealt to chunks: links inside chunks, then
   between all chunks and a few central sets of the group (what copies were made
   from), then between the sets outside the group's largest component and all
   chunks; no task holds a group, and none is cut short.
4. Links make components; copies take their class's.

Edge cases: null or empty text has an empty set and is linked with nothing;
fewer words than a shingle make one shingle; repeated rows of a doc_id are
one node; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bound_batches, buckets, column, materialise, sized_batches, table, utf8_block
from .components import components
from .repeats import by_bucket
from .sigtree import central, links
from .textscan import LOWER, SPACED, RangeHash, mix, word_hashes, words

U = np.uint64

SHINGLE, PERCENT = 3, 90
CHUNK, CHUNK_SHINGLES = 1500, 500_000
BATCH, ROWS = 1 << 20, 60_000
#: Keys of parts that a task holds before it sends them on.
HELD = 800_000
#: Ratio of the greatest to the least size of a class.
SPREAD = 1.25
#: Parts of so many shingles or fewer are weak; dealings of a set's shingles to parts, of which the last takes weak parts too.
WEAK, DEALINGS = 2, 12


def shingles(data, offsets, size: int = SHINGLE):
    """Distinct shingle hashes of each text, sorted in each, and the n+1 bounds."""
    data = LOWER[data]
    starts, ends, bounds = words(data, offsets, SPACED)
    ranges = RangeHash(word_hashes(data, starts, ends))
    count = np.diff(bounds)
    number = np.where(count >= size, count - size + 1, np.minimum(count, 1))
    doc = np.repeat(np.arange(len(count)), number)
    first = np.repeat(bounds[:-1], number) + np.arange(len(doc)) - np.repeat(np.cumsum(number) - number, number)
    last = np.minimum(first + size, bounds[1:][doc])
    h = ranges.of(first, last)
    order = np.argsort(h)
    order = order[np.argsort(doc[order].astype(np.uint16), kind="stable")]
    h, doc = h[order], doc[order]
    new = np.append(True, (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])) if len(h) else np.zeros(0, bool)
    h, doc = h[new], doc[new]
    return h, np.searchsorted(doc, np.arange(len(count) + 1))


def blocks(batches):
    for whole in sized_batches(batches, "text", BATCH):
        for at in range(0, len(whole), ROWS):
            yield whole.slice(at, ROWS)


def size_classes(most: int, percent: int) -> np.ndarray:
    """Greatest size of each class, up to one that holds ``most``: sizes alone while linked sets are equal, then growing ranges."""
    tops = [0]
    while tops[-1] < most:
        low = tops[-1] + 1
        tops.append(low if low * (100 - percent) < percent else max(low * 100 // percent, int(low * SPREAD)))
    return np.array(tops)


def part_keys(h: np.ndarray, bounds: np.ndarray, percent: int) -> tuple[np.ndarray, np.ndarray]:
    """Keys of the parts of each set, and the n+1 bounds of the sets' keys."""
    n = np.diff(bounds)
    tops = size_classes(int(n.max()) if len(n) else 0, percent)
    own = np.searchsorted(tops, n)
    doc = np.repeat(np.arange(len(n)), n)
    content = mix(h + U(0x1234567))
    keys, of = [], []
    for below in (0, 1):
        c = np.maximum(own - below, 0)
        differ = tops[c] * (100 - percent) // percent
        spare = np.where(differ > 3, 1 + differ // 4, 0)
        # No difference allowed: linked sets are equal, and those are one class already.
        live = (n > 0) & (differ > 0)
        if below:
            live &= tops[c] * 100 >= percent * n
        for dealing in range(DEALINGS):
            at = np.flatnonzero(live)
            if not len(at):
                break
            width = (differ + 1 + spare)[at]
            base = np.append(0, np.cumsum(width))
            inside = live[doc]
            local = (np.cumsum(live) - 1)[doc[inside]]
            place = base[local] + (mix(h[inside] ^ U(0xA5A5A5A5 + 0x10001 * dealing)) % width[local].astype(U)).astype(np.int64)
            sums = np.zeros(base[-1], U)
            np.add.at(sums, place, content[inside])
            strong = (np.bincount(place, minlength=base[-1]) > WEAK) | (dealing == DEALINGS - 1)
            which = np.repeat(np.arange(len(at)), width)
            number = np.arange(base[-1]) - base[which]
            salt = mix(((c[at][which] * DEALINGS + dealing) * 100_000_007 + number).astype(U))
            keys.append(mix(sums ^ salt)[strong])
            of.append(at[which[strong]])
            again = np.bincount(which, ~strong, len(at)) > spare[at]
            live = np.zeros(len(n), bool)
            live[at[again]] = True
    if not keys:
        return np.zeros(0, U), np.zeros(len(n) + 1, np.int64)
    keys, of = np.concatenate(keys), np.concatenate(of)
    order = np.argsort(of, kind="stable")
    return keys[order], np.searchsorted(of[order], np.arange(len(n) + 1))


def sets(docs: DataFrame, size: int, percent: int) -> DataFrame:
    """doc_id, n_shingles, key of the set, and keys of its parts."""

    def run(batches):
        for block in blocks(batches):
            h, bounds = shingles(*utf8_block(block["text"]), size)
            n = np.diff(bounds)
            sums = lambda x: np.append(U(0), np.cumsum(x))[bounds]
            a, b = np.diff(sums(mix(h))), np.diff(sums(mix(h + U(0x5851F42D4C957F2D))))
            keys, at = part_keys(h, bounds, percent)
            raw = keys.astype("<u8").tobytes()
            body = [raw[8 * x : 8 * y] for x, y in zip(at[:-1], at[1:], strict=True)]
            yield pa.RecordBatch.from_arrays([column(block, "doc_id", pa.int64()), pa.array(n), pa.array(a.view(np.int64)), pa.array(b.view(np.int64)), pa.array(body, pa.binary())], names=["doc_id", "n_shingles", "key_a", "key_b", "parts"])

    return docs.mapInArrow(run, "doc_id long, n_shingles long, key_a long, key_b long, parts binary")


def _stars(key, doc):
    """(key, least document) of each key, and (least, other) pairs."""
    order = np.argsort(key, kind="stable")
    key, doc = key[order], doc[order]
    at = np.flatnonzero(np.append(True, key[1:] != key[:-1]))
    least = np.minimum.reduceat(doc, at)
    centre = np.repeat(least, np.diff(np.append(at, len(key))))
    other = centre != doc
    return key[at], least, np.unique(np.stack([centre[other], doc[other]], axis=1), axis=0)


_ROUGH = "bucket int, a long, b long, body binary"


def rough_edges(classes: DataFrame, n: int) -> DataFrame:
    """(a, b): classes of one rough group, by equal parts. A task sends each key once, whatever the number of sets that have it."""

    def frame(bucket, a, b, body):
        return pa.RecordBatch.from_arrays([pa.array(bucket, pa.int32()), pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(body, pa.binary())], names=["bucket", "a", "b", "body"])

    def pairs_out(pairs):
        for i in range(0, len(pairs), 100_000):
            p = pairs[i : i + 100_000]
            yield frame(-1 - (mix(p[:, 1].astype(U)) % U(n)).astype(np.int32), p[:, 0], p[:, 1], [None] * len(p))

    def send(held):
        key, doc = (np.concatenate(x) for x in zip(*held, strict=True))
        key, doc, pairs = _stars(key, doc)
        yield from pairs_out(pairs)
        bucket = (key % U(n)).astype(np.int32)
        order = np.argsort(bucket, kind="stable")
        key, doc, bucket = key[order].astype("<u8"), doc[order].astype("<i8"), bucket[order]
        cut = np.flatnonzero(np.append(True, bucket[1:] != bucket[:-1]))
        stop = np.append(cut[1:], len(bucket))
        for i in range(0, len(cut), 256):
            own = slice(i, i + 256)
            yield frame(bucket[cut[own]], [None] * len(cut[own]), [None] * len(cut[own]), [key[x:y].tobytes() + doc[x:y].tobytes() for x, y in zip(cut[own], stop[own], strict=True)])

    def run(batches):
        held, many = [], 0
        for batch in batches:
            body = batch.column("parts")
            count = pc.binary_length(body).to_numpy() // 8
            keys = np.frombuffer(b"".join(body.to_pylist()), "<u8")
            if len(keys):
                held.append((keys, np.repeat(batch.column("doc_id").to_numpy(), count)))
                many += len(keys)
            if many >= HELD:
                yield from send(held)
                held, many = [], 0
        if many:
            yield from send(held)

    def meet(batches):
        passes: list = []
        for _, rows in by_bucket(batches, passes):
            yield from passes
            passes.clear()
            bodies = [x for r in rows for x in r.column(3).to_pylist()]
            key = np.concatenate([np.frombuffer(x, "<u8", len(x) // 16) for x in bodies])
            doc = np.concatenate([np.frombuffer(x, "<i8", len(x) // 16, len(x) // 2) for x in bodies])
            yield from pairs_out(_stars(key, doc)[2])
        yield from passes

    sent = classes.select("doc_id", "parts").mapInArrow(run, _ROUGH)
    met = sent.repartition(n, "bucket").sortWithinPartitions("bucket").mapInArrow(meet, _ROUGH)
    return met.select("a", "b")


def tree_links(members: DataFrame, size: int, percent: int, across: bool = False, pivots: int = 0) -> DataFrame:
    """(a, b): what joins the labels of each part of rows part, doc_id, label, home, text.

    Inside a part: each set's least partner by links, direct or not, and so many
    (``pivots``) of the most central sets as (a, a).  ``across``: links between sets
    at home and others only, as pairs of labels.
    """

    def run(whole: pa.Table) -> pa.Table:
        h, bounds = shingles(*utf8_block(whole["text"]), size) if len(whole) <= ROWS else _many(whole, size)
        doc, label = column(whole, "doc_id").to_numpy(), column(whole, "label").to_numpy()
        names, number = np.unique(label, return_inverse=True)
        home = column(whole, "home").to_numpy(zero_copy_only=False)
        groups = links(h, bounds, number.astype(np.int64), home, percent, across=across)
        if across:
            a, b = label[[x for x, _ in groups.links]], label[[y for _, y in groups.links]]
        else:
            least = np.full(len(names), np.iinfo(np.int64).max)
            np.minimum.at(least, groups.labels, doc)
            far = np.flatnonzero(least[groups.labels] != doc)
            best = central(h, bounds, pivots)
            a, b = np.concatenate([least[groups.labels[far]], doc[best]]), np.concatenate([doc[far], doc[best]])
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return members.groupBy("part").applyInArrow(run, "a long, b long")


def _many(whole, size):
    parts = [shingles(*utf8_block(whole["text"].slice(i, ROWS)), size) for i in range(0, len(whole), ROWS)]
    at = np.cumsum([0, *(len(p[0]) for p in parts)])
    return np.concatenate([p[0] for p in parts]), np.concatenate([[0], *(p[1][1:] + a for p, a in zip(parts, at, strict=False))])


def near_duplicates(docs: DataFrame, size: int = SHINGLE, percent: int = PERCENT, chunk: int = CHUNK, shingle_limit: int = CHUNK_SHINGLES) -> DataFrame:
    """doc_id, n_shingles, component_id of every document."""
    spark = docs.sparkSession
    n = buckets(spark)
    bound_batches(spark)
    own = docs.select(F.col("doc_id").cast("long"), "text")
    found = materialise(sets(own, size, percent))
    classes = found.where("n_shingles > 0").groupBy("n_shingles", "key_a", "key_b").agg(F.min("doc_id").alias("class"))
    # A class takes its parts from its first document; a repeated row of that document gives the same again.
    heads = found.join(classes.select(F.col("class").alias("doc_id")), "doc_id", "left_semi").where("n_shingles > 0")
    rough = components(rough_edges(heads, n))
    members = rough.select("component", F.col("node").alias("doc_id")).join(heads.select("doc_id", "n_shingles").distinct(), "doc_id")
    count = members.groupBy("component").agg(F.greatest(F.ceil(F.count(F.lit(1)) / chunk), F.ceil(F.sum("n_shingles") / shingle_limit)).cast("int").alias("chunks"))
    placed = materialise(members.join(count, "component").select("component", "doc_id", "n_shingles", "chunks", F.pmod(F.xxhash64("doc_id"), F.col("chunks")).cast("int").alias("chunk")))
    part = lambda c: F.xxhash64("component", c)
    # The texts of rough groups, cut out of the documents once for all phases.
    texts = materialise(own.join(placed.hint("shuffle_hash"), "doc_id").select("doc_id", "text", "component", "chunk"))
    first = materialise(tree_links(texts.select(part(F.col("chunk")).alias("part"), "doc_id", F.col("doc_id").alias("label"), F.lit(True).alias("home"), "text"), size, percent, pivots=PIVOTS))
    edges = first.where("a <> b")
    big = placed.where("chunks > 1")
    if not big.isEmpty():
        edges = _across_chunks(texts.select("doc_id", "text"), big, first, size, percent, shingle_limit)
    merged = components(edges).select(F.col("node").alias("class"), F.col("component").alias("component_id"))
    named = classes.join(merged, "class", "left").select("n_shingles", "key_a", "key_b", F.coalesce("component_id", "class").alias("component_id"))
    return found.select("doc_id", "n_shingles", "key_a", "key_b").join(named, ["n_shingles", "key_a", "key_b"], "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


#: Most central sets of a chunk that offer themselves, and those of a group that all its chunks are compared with.
PIVOTS, GROUP_PIVOTS = 4, 48


def _across_chunks(own: DataFrame, big: DataFrame, first: DataFrame, size: int, percent: int, shingle_limit: int) -> DataFrame:
    """What joins the sets of rough groups that have several chunks, and of all others."""
    columns = ["component", "doc_id", "label", "chunk", "with", "home"]
    here = lambda df, with_: df.select("component", "doc_id", "label", "chunk", with_.alias("with"), F.lit(True).alias("home"))
    elsewhere = F.explode(F.filter(F.sequence(F.lit(0), F.col("chunks") - 1), lambda c: c != F.col("chunk")))

    def joined(rows):
        spread = own.join(rows.hint("shuffle_hash"), "doc_id")
        return tree_links(spread.select(F.xxhash64("component", "chunk", "with").alias("part"), "doc_id", "label", "home", "text"), size, percent, across=True)

    # Central sets first: copies are linked with what they were made from more often than with each other.
    inside = first.where("a <> b")
    local = materialise(big.join(inside.select(F.col("b").alias("doc_id"), F.col("a").alias("label")), "doc_id", "left").withColumn("label", F.coalesce("label", "doc_id")))
    weight = local.groupBy("component", "label").agg(F.count(F.lit(1)).alias("n"))
    offered = local.join(first.where("a = b").select(F.col("a").alias("doc_id")).distinct(), "doc_id", "left_semi").join(weight, ["component", "label"])
    place = F.row_number().over(Window.partitionBy("component").orderBy(F.desc("n"), "doc_id"))
    pivots = offered.withColumn("place", place).where(F.col("place") <= GROUP_PIVOTS)
    away = pivots.select("component", "doc_id", "label", elsewhere.alias("chunk"), F.lit(-1).alias("with"), F.lit(False).alias("home"))
    edges = materialise(inside.unionByName(joined(here(local, F.lit(-1)).select(columns).unionByName(away.select(columns)))))
    # Then whatever is outside its group's largest component, in chunks of its own, with all chunks.
    named = components(edges).select(F.col("node").alias("label"), F.col("component").alias("joined"))
    now = materialise(local.join(named, "label", "left").withColumn("label", F.coalesce("joined", "label")).drop("joined"))
    sizes = now.groupBy("component", "label").agg(F.count(F.lit(1)).alias("n"))
    largest = sizes.groupBy("component").agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("largest"))
    ranked = now.join(largest, "component").withColumn("rest", F.col("label") != F.col("largest"))
    shares = ranked.groupBy("component").agg(F.ceil(F.sum(F.when(F.col("rest"), F.col("n_shingles")).otherwise(0)) / shingle_limit).cast("int").alias("shares"))
    split = ranked.join(shares, "component").where("shares > 0")
    with_ = F.pmod(F.xxhash64("doc_id", F.lit(1)), F.col("shares")).cast("int")
    home = split.withColumn("share", F.explode(F.sequence(F.lit(0), F.col("shares") - 1)))
    away = split.where("rest").select("component", "doc_id", "label", elsewhere.alias("chunk"), with_.alias("with"), F.lit(False).alias("home"))
    return edges.unionByName(joined(here(home, F.col("share")).select(columns).unionByName(away.select(columns))))


def op10_jaccard(spark, sf_dir) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
