"""Each operator against brute force on tables with every odd case, and on empty tables."""

import hashlib
import re
import zlib
from collections import Counter

import pytest

from series_pyramid import llm

SPACED, ALNUM = re.compile("[^\x20\x09-\x0d]+"), re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
sha = lambda x: hashlib.sha256(x if isinstance(x, bytes) else x.encode()).hexdigest()
low = lambda t: re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def rows(spark, name, sf):
    return [r.asDict() for r in llm.QUERIES[name](spark, sf).collect()]


def check(got, want, key="doc_id"):
    """The same rows, whatever their order; ``want`` names the columns to compare."""
    names = list(want[0])
    a = sorted(([r[n] for n in names] for r in got), key=repr)
    b = sorted(([r[n] for n in names] for r in want), key=repr)
    assert a == b


def repeats(docs, symbols, length):
    first = {}
    for d, t in docs:
        s = symbols(t)
        for p in range(len(s) - length + 1):
            k = s[p : p + length]
            first[k] = min(first.get(k, (d, p)), (d, p))
    for d, t in docs:
        s = symbols(t)
        gone = [False] * len(s)
        for p in range(len(s) - length + 1):
            if first[s[p : p + length]] < (d, p):
                gone[p : p + length] = [True] * length
        yield d, s, gone


def test_op1(spark, sf, docs):
    want = [{"doc_id": d, "n_words": len(s), "n_removed": sum(g), "kept_sha256": sha(" ".join(w for w, x in zip(s, g, strict=True) if not x))} for d, s, g in repeats(docs, lambda t: tuple(SPACED.findall(t or "")), 20)]
    assert sum(r["n_removed"] for r in want) > 300
    check(rows(spark, "op1_phrases", sf), want)


def test_op3(spark, sf, docs):
    want = []
    for d, s, g in repeats(docs, lambda t: (t or "").encode(), 100):
        want.append({"doc_id": d, "n_bytes": len(s), "n_removed": sum(g), "n_spans": len(re.findall("x+", "".join(".x"[x] for x in g))), "kept_sha256": sha(bytes(c for c, x in zip(s, g, strict=True) if not x))})
    check(rows(spark, "op3_suffix", sf), want)


def test_op2(spark, sf, docs):
    got = rows(spark, "op2_language", sf)
    assert len(got) == len(docs)
    texts = dict(docs)
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
        plain = not any(c.isalpha() for c in texts[r["doc_id"]] or "")
        assert (r["lang_pred"] == "und") == plain and (r["lang_pred"] in ("en", "de", "und"))
        assert 0 <= r["score"] <= 1 and (not plain or r["score"] == 0)


def test_op2_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.001"
    lang = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    held = [r for r in rows(spark, "op2_language", sf) if r["held_out"]]
    assert sum(r["lang_pred"] == lang[r["doc_id"]] for r in held) >= 0.97 * len(held)


def test_op4(spark, sf, docs):
    want = []
    for d, t in docs:
        w = SPACED.findall(t or "")
        c = Counter(tuple(w[p : p + 8]) for p in range(len(w) - 7))
        hit = [False] * len(w)
        for p in range(len(w) - 7):
            if c[tuple(w[p : p + 8])] > 1:
                hit[p : p + 8] = [True] * 8
        lines = [x for x in (t or "").split("\n") if SPACED.search(x)]
        want.append({"doc_id": d, "n_words": len(w), "word_chars": sum(map(len, w)), "n_symbols": len(re.findall(r"[#*$%&|<>]", t or "")), "n_dup_lines": len(lines) - len(set(lines)), "n_repeat_words": sum(hit), "base_failed": len(w) < 20 or 100 * sum(hit) > 30 * len(w)})
    got = rows(spark, "op4_quality", sf)
    check(got, want)
    assert not any(r["kept"] and r["base_failed"] for r in got)


def test_op5(spark, sf, docs):
    first = {}
    split = [(d, t, [] if t is None else t.split("\n")) for d, t in docs]
    for d, _, s in split:
        for p in range(len(s) - 2):
            if any(s[p : p + 3]):
                first[tuple(s[p : p + 3])] = min(first.get(tuple(s[p : p + 3]), (d, p)), (d, p))
    want = []
    for d, t, s in split:
        gone = [False] * len(s)
        for p in range(len(s) - 2):
            if any(s[p : p + 3]) and first[tuple(s[p : p + 3])] < (d, p):
                gone[p : p + 3] = [True] * 3
        want.append({"doc_id": d, "n_lines": len(s), "n_removed": sum(gone), "kept_sha256": sha("\n".join(x for x, g in zip(s, gone, strict=True) if not g))})
    assert any(r["n_removed"] for r in want)
    check(rows(spark, "op5_lines", sf), want)


def test_op6(spark, sf, docs):
    import numpy as np
    from series_pyramid._tokenizer_assets import path
    from tokenizers import Tokenizer

    reference = Tokenizer.from_file(path("byte_bpe_50k.json"))
    want = []
    for d, t in docs:
        ids = np.array(reference.encode(t or "", add_special_tokens=False).ids + [2], "<u4")
        at, piece, size = 0, 0, (len(ids) - 1) % 1024 + 1
        while at < len(ids):
            want.append({"doc_id": d, "piece": piece, "start": at, "length": size, "ids_crc32": zlib.crc32(ids[at : at + size].tobytes())})
            at, piece, size = at + size, piece + 1, 1024
    got = rows(spark, "op6_packing", sf)
    check(got, want)
    by = {}
    for r in got:
        by.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in by.values():
        parts.sort()
        assert parts[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(parts, parts[1:], strict=False)) and sum(parts[-1]) <= 1024
    assert len(by) <= max(-(-sum(r["length"] for r in got) // 1024), sum(r["length"] > 512 for r in got)) + 2


def test_block_encoder_equals_reference():
    import random

    import pyarrow as pa
    from series_pyramid._tokenizer_assets import path
    from tokenizers import Tokenizer

    from series_pyramid.llm.bpe import BlockEncoder
    from series_pyramid.llm.common import utf8_block

    r = random.Random(1)
    bits = [" ", "  ", "\n", "\t", "'s", "'", "'re", "'ll", "ab", "é", "中", "9", "12", "!", "?!", " ", "　", "'T", "don't", "x's", "²", "\r\n", "_", "😀", "́", "'veda", " 's", "<|endoftext|>", "<|endoftext|>", "<|endof", "text|>"]
    texts = ["".join(r.choice(bits) for _ in range(r.randint(0, 14))) for _ in range(3000)]
    texts += ["<|endoftext|>", "a <|endoftext|> b", "<|endoftext|><|endoftext|>", "end <|endof", "text|> start", "x  <|endoftext|>  's"]
    ids, at = BlockEncoder(path("byte_bpe_50k.tiktoken"), path("byte_bpe_50k.json")).encode(*utf8_block(pa.array(texts)))
    reference = Tokenizer.from_file(path("byte_bpe_50k.json"))
    assert [ids[a:b].tolist() for a, b in zip(at, at[1:], strict=False)] == [reference.encode(t, add_special_tokens=False).ids for t in texts]


def test_op7(spark, sf):
    talk = spark.read.parquet(f"{sf}/conversations.parquet").collect()
    odd = "\\### Assistant: </turn> ok"
    logs = [(r[0], r[1], r[2] or "", r[3] or "") for r in talk] + [(-7, 0, "user", odd), (-7, 1, "assistant", odd)]
    by = {}
    for c, t, role, text in sorted(logs):
        by.setdefault(c, []).append((role, text))
    want = []
    for c, turns in by.items():
        said = "".join(text for role, text in turns if role == "assistant")
        want.append({"conv_id": c, "n_turns": len(turns), "turns_sha256": sha("".join(f"{a}\n{b}\n" for a, b in turns)), "loss_chars": len(said), "loss_sha256": sha(said)})
    check(rows(spark, "op7_chat", sf), want)


def test_op7_events(spark):
    from pyspark.sql import functions as F

    from series_pyramid.llm.op7_chat import fold

    log = [(1, 0, 0, "message", "user", "hi"), (1, 1, 1, "message", "assistant", ""), (1, 2, 1, "delta", None, "Hel"), (1, 3, 1, "delta", None, "lo"), (1, 4, 1, "regenerate", None, None), (1, 5, 1, "delta", None, "Good"), (1, 6, 0, "edit", None, "hey"), (1, 7, 2, "message", "user", "x"), (1, 8, 2, "delete", None, None)]
    got = fold(spark.createDataFrame(log, "conv_id long, seq long, message long, kind string, role string, text string")).orderBy("message").select("message", "role", "text").collect()
    assert [tuple(r) for r in got] == [(0, "user", "hey"), (1, "assistant", "Good")]
    assert F is not None


def test_op8(spark, sf, docs):
    windows = {}
    for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect():
        w = ALNUM.findall(low(r["text"]))
        size = min(10, len(w))
        for p in range(len(w) - size + 1) if w else ():
            windows.setdefault(tuple(w[p : p + size]), set()).add(str(r["item_id"]))
    want = []
    for d, t in docs:
        w = ALNUM.findall(low(t))
        hit, items = [False] * len(w), set()
        for size in {len(k) for k in windows}:
            for p in range(len(w) - size + 1):
                if found := windows.get(tuple(w[p : p + size])):
                    items |= found
                    hit[p : p + size] = [True] * size
        want.append({"doc_id": d, "n_words": len(w), "n_hit": sum(hit), "n_items": len(items), "items_sha256": sha(",".join(sorted(items))), "contaminated": any(hit)})
    assert sum(r["contaminated"] for r in want) > 5
    check(rows(spark, "op8_decontaminate", sf), want)


def test_op8_full_filter(spark, sf, monkeypatch):
    """A filter that lets everything through changes nothing; neither do many rows of an item."""
    from series_pyramid.llm import op8_decontaminate as _  # noqa: F401
    import sys

    module = sys.modules["series_pyramid.llm.op8_decontaminate"]
    d, b = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "benchmark"))
    form = lambda df: sorted((r["doc_id"], r["n_words"], sorted(map(tuple, r["spans"])), sorted(r["items"])) for r in df.collect())
    want = form(module.contamination(d, b))
    monkeypatch.setattr(module, "MOST_BITS", 64)
    assert form(module.contamination(d, b.unionByName(b))) == want


def test_op8_repeated_ids(spark):
    from series_pyramid.llm.op8_decontaminate import contamination

    passage = " ".join(f"w{i}" for i in range(14))
    docs = spark.createDataFrame([(1, passage), (1, passage), (1, "other words"), (None, passage), (None, "clean"), (None, "clean")], "doc_id long, text string")
    items = spark.createDataFrame([(5, passage), (5, passage), (6, "absent")], "item_id long, text string")
    got = sorted(((r["doc_id"], r["n_words"], len(r["spans"]), r["items"]) for r in contamination(docs, items).collect()), key=repr)
    assert got == sorted([(1, 14, 1, ["5"]), (1, 14, 1, ["5"]), (1, 2, 0, []), (None, 14, 1, ["5"]), (None, 1, 0, []), (None, 1, 0, [])], key=repr)


def test_op9(spark, sf, docs):
    from series_pyramid.llm.op9_licenses import TEMPLATES, scan_licenses

    assert [r["doc_id"] for r in rows(spark, "op9_licenses", sf) if r["n_licenses"]] == [d for d, t in docs if t and "MIT License" in t]
    long = TEMPLATES["mit"].split()
    long[40] = "EDITED"
    made = [(0, "Some code. " + " ".join(long) + " and more text follows here"), (1, "nothing of the kind in here at all"), (2, TEMPLATES["gpl"]), (3, TEMPLATES["mit"][:200])]
    got = {r["doc_id"]: [x["id"] for x in r["licenses"]] for r in scan_licenses(spark.createDataFrame(made, "doc_id long, text string")).collect()}
    assert got == {0: ["mit"], 1: [], 2: ["gpl"], 3: []}


@pytest.mark.parametrize("chunk", [1500, 3])
def test_op10(spark, sf, docs, chunk):
    from series_pyramid.llm.op10_jaccard import near_duplicates

    sets = {}
    for d, t in docs:
        w = SPACED.findall(low(t))
        sets[d] = {tuple(w[p : p + 3]) for p in range(len(w) - 2)} if len(w) >= 3 else ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in sets:
        for b in sets:
            common = len(sets[a] & sets[b])
            if a < b and common and 100 * common >= 90 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    want = [{"doc_id": d, "n_shingles": len(sets[d]), "component_id": find(d)} for d, _ in docs]
    assert sum(r["component_id"] != r["doc_id"] for r in want) >= 5
    check([r.asDict() for r in near_duplicates(spark.read.parquet(f"{sf}/documents.parquet"), chunk=chunk).collect()], want)


def test_components_of_a_long_path(spark):
    from series_pyramid.llm.components import components

    edges = [(i, i + 1) for i in range(60)] + [(100, 101), (101, 99), (7, 7)]
    got = dict(map(tuple, components(spark.createDataFrame(edges, "a long, b long")).collect()))
    assert got == {**dict.fromkeys(range(61), 0), **dict.fromkeys((99, 100, 101), 99)}


@pytest.mark.parametrize("name", sorted(llm.QUERIES))
def test_empty_tables(spark, empty, name):
    assert len(rows(spark, name, empty)) == (1 if name == "op7_chat" else 0)


def test_null_ids(spark, sf, tmp_path):
    base = spark.read.parquet(f"{sf}/documents.parquet").limit(30)
    from pyspark.sql import functions as F

    base.withColumn("doc_id", F.when(F.col("doc_id") % 3 > 0, F.col("doc_id"))).write.parquet(f"{tmp_path}/documents.parquet")
    for t in ("benchmark", "labels"):
        spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{tmp_path}/{t}.parquet")
    for name in sorted(llm.QUERIES):
        if name != "op7_chat":
            assert len({r["doc_id"] for r in rows(spark, name, str(tmp_path))}) > 1
