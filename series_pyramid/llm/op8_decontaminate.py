"""Benchmark decontamination by winnowing.

Each document and each benchmark item is reduced to the least k-gram hash of
every sliding window of hashes; any shared span of ``span`` words then has a
fingerprint in common, on both sides.  The benchmark's fingerprints and windows
fill a bit filter of bounded size, which goes to all tasks; a document's
fingerprint that passes it is extended to the windows around it, and those that
pass too are joined with the benchmark's windows on their hashes.  Items of
fewer words than ``span`` are one window of their own length.  The join is the
same for a benchmark of any size; a full filter lets more rows through to it,
and loses none.

Edge cases: null or empty text has no words (zero counts, not contaminated);
repeated rows each give a row, and rows of one doc_id with other texts are
judged each by their own text; an item_id that occurs twice is one item; an
empty benchmark contaminates nothing; other columns of either table are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bound_batches, column, materialise, real_id, row_keys, sized_batches, table, utf8_block
from .textscan import ALNUM, LOWER, RangeHash, mix, sliding_min, word_hashes, words

SPAN, GRAM = 10, 5
BATCH = 1 << 20
#: Bits of the filter for each key of the benchmark, and its greatest number of bits (32 MB).
BITS, MOST_BITS = 16, 1 << 28

U = np.uint64


def _hashed(texts):
    """Word hashes of a block of texts and the n+1 word offsets of its texts."""
    data, offsets = utf8_block(texts)
    data = LOWER[data]
    starts, ends, bounds = words(data, offsets, ALNUM)
    return word_hashes(data, starts, ends), bounds


def _keys(hashes: np.ndarray, length: int) -> np.ndarray:
    """Window hashes as keys that differ by window length; length 0 is for fingerprints."""
    return mix(hashes ^ mix(np.full(1, length + 1, U))[0])


def item_keys(benchmark: DataFrame, span: int = SPAN, gram: int = GRAM) -> DataFrame:
    """(key, length, item) of all windows of the items, and (key, 0, null) of their fingerprints."""

    def run(batches):
        for block in sized_batches(batches, "text", BATCH):
            h, bounds = _hashed(block["text"])
            ids, ranges = column(block, "item"), RangeHash(h)
            count = np.diff(bounds)
            size = np.minimum(count, span)
            number = np.where(count > 0, count - size + 1, 0)
            of = np.repeat(np.arange(len(count)), number)
            first = bounds[of] + np.arange(len(of)) - np.repeat(np.cumsum(number) - number, number)
            hashes = ranges.of(first, first + size[of])
            keys = np.zeros(len(of), U)
            for length in np.unique(size[of]):
                keys[size[of] == length] = _keys(hashes[size[of] == length], int(length))
            yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(size[of], pa.int32()), ids.take(pa.array(of))], names=["key", "length", "item"])
            whole = first[size[of] == span]
            if len(whole):
                prints = np.unique(sliding_min(ranges.windows(gram), span - gram + 1)[whole])
                yield pa.RecordBatch.from_arrays([pa.array(_keys(prints, 0).view(np.int64)), pa.array(np.zeros(len(prints)), pa.int32()), pa.nulls(len(prints), pa.string())], names=["key", "length", "item"])

    return benchmark.select(F.col("item_id").cast("string").alias("item"), "text").mapInArrow(run, "key long, length int, item string").distinct()


def bit_filter(keys: DataFrame) -> np.ndarray:
    """Bits of all keys as 64-bit words: a power of two of them, bounded, whatever the number of keys."""
    wanted = max(keys.count() * BITS, 64)
    bits = min(1 << int(wanted - 1).bit_length(), MOST_BITS)
    at = keys.select(F.pmod("key", F.lit(bits)).alias("b"))
    words = at.groupBy(F.shiftright("b", 6).alias("word")).agg(F.expr("bit_or(shiftleft(1L, CAST(b & 63 AS INT)))").alias("bits")).toArrow()
    out = np.zeros(bits // 64, U)
    out[words["word"].to_numpy()] = words["bits"].to_numpy().view(U)
    return out


def _passes(keys: np.ndarray, bits: np.ndarray) -> np.ndarray:
    at = keys & U(len(bits) * 64 - 1)
    return (bits[(at >> U(6)).astype(np.int64)] >> (at & U(63))) & U(1) == 1


_FOUND = "doc_id long, row long, n_words long, places array<struct<start:long,stop:long,key:long>>"


def candidates(docs: DataFrame, bits: np.ndarray, lengths: list[int], span: int, gram: int) -> DataFrame:
    """Each row's doc_id, row, n_words, and windows that pass the filter."""
    shared = docs.sparkSession.sparkContext.broadcast(bits)

    def run(batches):
        bits = shared.value
        for block in sized_batches(batches, "text", BATCH):
            h, bounds = _hashed(block["text"])
            ranges, parts = RangeHash(h), []
            for length in lengths:
                if len(h) < length:
                    continue
                if length == span:
                    least = sliding_min(ranges.windows(gram), span - gram + 1)
                    maybe = np.flatnonzero(_passes(_keys(least, 0), bits))
                else:
                    maybe = np.arange(len(h) - length + 1)
                doc = np.searchsorted(bounds, maybe, "right") - 1
                inside = maybe + length <= bounds[doc + 1]
                maybe, doc = maybe[inside], doc[inside]
                keys = _keys(ranges.of(maybe, maybe + length), length)
                good = _passes(keys, bits)
                first = maybe[good] - bounds[doc[good]]
                parts.append((doc[good], first, first + length, keys[good].view(np.int64)))
            doc, first, stop, keys = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else [np.zeros(0, np.int64)] * 4
            order = np.argsort(doc, kind="stable")
            places = pa.StructArray.from_arrays([pa.array(x[order]) for x in (first, stop, keys)], names=["start", "stop", "key"])
            at = np.searchsorted(doc[order], np.arange(len(block) + 1))
            yield pa.RecordBatch.from_arrays([column(block, "doc_id"), column(block, "row"), pa.array(np.diff(bounds)), pa.ListArray.from_arrays(pa.array(at, pa.int32()), places)], names=["doc_id", "row", "n_words", "places"])

    return docs.mapInArrow(run, _FOUND)


def contamination(docs: DataFrame, benchmark: DataFrame, span: int = SPAN, gram: int = GRAM) -> DataFrame:
    """Per row: doc_id, row (a hash of its text), n_words, spans of hit words, ids of items with occurring windows."""
    spark = docs.sparkSession
    bound_batches(spark)
    keys = materialise(item_keys(benchmark, span, gram))
    lengths = sorted(r["length"] for r in keys.where("length > 0").select("length").distinct().collect())  # at most `span` rows
    scanned = materialise(candidates(row_keys(docs), bit_filter(keys), lengths, span, gram))
    windows = keys.where("length > 0").select("key", "item")
    # Rows of the same document and text have the same places.
    places = scanned.where(F.size("places") > 0).dropDuplicates(["doc_id", "row"]).select("doc_id", "row", F.inline("places"))
    real = places.join(windows.select("key").distinct(), "key", "left_semi")
    spans = real.groupBy("doc_id", "row").agg(F.array_sort(F.collect_set(F.struct("start", "stop"))).alias("spans"))
    items = places.select("doc_id", "row", "key").distinct().join(windows, "key").groupBy("doc_id", "row").agg(F.collect_set("item").alias("items"))
    found = _merged(spans).join(items, ["doc_id", "row"])
    none = lambda c: F.array().cast(found.schema[c].dataType)
    return scanned.select("doc_id", "row", "n_words").join(found, ["doc_id", "row"], "left").select(real_id().alias("doc_id"), "row", "n_words", F.coalesce("spans", none("spans")).alias("spans"), F.coalesce("items", none("items")).alias("items"))


_SPANS = "array<struct<start:long,stop:long>>"


def _merged(rows: DataFrame) -> DataFrame:
    """doc_id, row, spans: sorted spans joined where they touch."""

    def run(batches):
        for batch in batches:
            spans = batch.column("spans")
            flat, count = spans.flatten(), pc.list_value_length(spans).to_numpy()
            shift = np.repeat(np.arange(len(count)), count) << 40
            start, stop = flat.field(0).to_numpy() + shift, flat.field(1).to_numpy() + shift
            high = np.maximum.accumulate(stop)
            head = np.flatnonzero(np.append(True, start[1:] > high[:-1])) if len(start) else np.zeros(0, np.int64)
            ends = high[np.append(head[1:], len(high)) - 1] if len(head) else head
            at = np.append(0, np.searchsorted(head, np.cumsum(count)))
            own = pa.StructArray.from_arrays([pa.array(start[head] - shift[head]), pa.array(ends - shift[head])], names=["start", "stop"])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("row"), pa.ListArray.from_arrays(pa.array(at, pa.int32()), own)], names=["doc_id", "row", "spans"])

    return rows.select("doc_id", "row", "spans").mapInArrow(run, f"doc_id long, row long, spans {_SPANS}")


def op8_decontaminate(spark, sf_dir) -> DataFrame:
    found = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    hit = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["stop"] - s["start"])
    return found.select("doc_id", "n_words", hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.concat_ws(",", F.array_sort("items")), 256).alias("items_sha256"), (hit > 0).alias("contaminated"))
