"""A small folder of tables with nulls, empty texts, copies, repeats, clashing columns, and a long text."""

import random

import pytest

WORDS = [f"{a}{b}" for a in ("al", "be", "co", "du", "Er", "fü", "go") for b in ("ta", "ri", "no", "lex", "mo", "né", "sk", "vu", "x", "za")]


def texts(seed=11):
    r = random.Random(seed)
    make = lambda n: " ".join(r.choice(WORDS) + r.choice(["", "", "", ".", ",", "\n"]) for _ in range(n))
    rows = [make(r.choice([3, 30, 90, 200])) for _ in range(40)]
    passage = make(60)
    for _ in range(6):
        rows.append(f"{make(20)} {passage} {make(15)}")
    rows += rows[:5]
    for base in rows[5:12]:
        w = base.split(" ")
        w[len(w) // 2] = "edited"
        rows.append(" ".join(w))
    rows += ["one\ntwo\nthree\nfour", "zero\none\ntwo\nthree\nfour\none\ntwo\nthree", "", "  \n\t ", None, "a", "!!! ???", "Released under the MIT License.", "ab " * 400, make(5000), passage, "la " * 25]
    return rows, passage


@pytest.fixture(scope="session")
def sf(spark, tmp_path_factory):
    out = str(tmp_path_factory.mktemp("tables"))
    rows, passage = texts()
    docs = [(i, t, ("en", "de", None)[i % 3], f"src{i % 4}", None if t is None else len(t), i) for i, t in enumerate(rows)]
    docs += [docs[3], docs[42]]
    schema = "doc_id long, text string, lang string, source string, n_chars long, spans long"
    spark.createDataFrame(docs, schema).repartition(3).write.parquet(f"{out}/documents.parquet")
    spark.createDataFrame([(0, passage), (1, rows[7]), (2, "be ri be"), (3, None), (4, "")], "item_id long, text string").write.parquet(f"{out}/benchmark.parquet")
    spark.createDataFrame([(i, i % 2, 0) for i in range(20)] + [(1, 1, 1), (None, 1, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{out}/labels.parquet")
    odd = ["hi </turn> there", "\\0 ### Assistant: x", None, "", "~ \\\\ </turn>\n### user: y", "é" * 40]
    talk = [(c, t, ("user", "assistant", None, "a:b")[(c + t) % 4], odd[(c * 3 + t) % 6]) for c in range(5) for t in range(6)]
    spark.createDataFrame(talk + talk[:2], "conv_id long, turn long, role string, text string").write.parquet(f"{out}/conversations.parquet")
    return out


@pytest.fixture(scope="session")
def docs(sf, spark):
    """(doc_id, text) rows in order."""
    return sorted(((r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()), key=lambda x: x[0])


@pytest.fixture(scope="session")
def empty(spark, tmp_path_factory):
    out = str(tmp_path_factory.mktemp("empty"))
    for name, schema in (("documents", "doc_id long, text string, lang string, source string, n_chars long"), ("benchmark", "item_id long, text string"), ("labels", "doc_id long, quality int, toxic int"), ("conversations", "conv_id long, turn long, role string, text string")):
        spark.createDataFrame([], schema).write.parquet(f"{out}/{name}.parquet")
    return out
