import re

import pytest

from tests.compare import assert_same
from tests.llm import odd
from weavesample.llm import substrings

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def expected(rows, window):
    first = {}
    words = [WORD.findall(t or "") for _, t in rows]
    for (d, _), w in zip(rows, words, strict=True):
        for i in range(len(w) - window + 1):
            if d is not None:
                k = tuple(w[i : i + window])
                first[k] = min(d, first.get(k, d))
    out = []
    for (d, _), w in zip(rows, words, strict=True):
        gone = set()
        for i in range(len(w) - window + 1):
            if d is not None and first[tuple(w[i : i + window])] < d:
                gone |= set(range(i, i + window))
        out.append((str(d), len(w), len(gone), " ".join(x for i, x in enumerate(w) if i not in gone)))
    return sorted(out)


def run(spark, rows, **limits):
    got = substrings.deduplicated(spark.createDataFrame(rows, "doc_id long, text string"), **limits).collect()
    return sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept) for r in got)


def test_odd_documents(spark):
    rows = [(d, t) for d, t, *_ in odd.ROWS]
    assert run(spark, rows) == expected(rows, 50)
    assert substrings.deduplicated(odd.clashing(spark)).count() == len(rows)
    assert substrings.deduplicated(odd.empty(spark)).count() == 0


@pytest.mark.parametrize("seed", [1, 2, 3, 4])
def test_random_passages(spark, seed):
    """Few kinds of words, shared and cut passages, repeats inside one text."""
    import random

    rnd = random.Random(seed)
    passages = [[rnd.choice("abcdefgh") + str(rnd.randrange(40)) for _ in range(rnd.randrange(10, 70))] for _ in range(12)]
    rows = []
    for d in range(80):
        words = []
        for _ in range(rnd.randrange(0, 6)):
            p = list(rnd.choice(passages))
            if rnd.random() < 0.4 and p:
                p[rnd.randrange(len(p))] = "changed"
            if rnd.random() < 0.3:
                p = p[rnd.randrange(len(p)) :]
            words += p + ["y"] * rnd.randrange(0, 30)
        rows.append((rnd.randrange(60), rnd.choice([" ", "\n", "  ", "\t"]).join(words)))
    assert run(spark, rows, window=12, gram=3) == expected(rows, 12)


def graph(spark, rows, window, gram):
    """The paths of docs(doc_id, text) as repeated_spans() compacts them, and the rounds."""
    seen = {}
    real = substrings.compacted

    def kept(paths):
        seen["paths"] = paths
        out, seen["rounds"] = real(paths)
        seen["units"] = out.collect()
        return out, seen["rounds"]

    substrings.compacted = kept
    try:
        docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "xxhash64(text) text_hash")
        seen["spans"] = substrings.repeated_spans(docs, window, gram).collect()
    finally:
        substrings.compacted = real
    return seen


def test_long_passages_become_one_path(spark):
    """A passage of 1,500 words, whole in three documents: one compacted path, found in a logarithm of its stretches."""
    import math

    passage = [f"p{i * 7919 % 100_003}" for i in range(1_500)]
    rows = [(d, " ".join([f"a{d}x{i}" for i in range(30)] + passage + [f"z{d}x{i}" for i in range(30)])) for d in range(3)]
    got = graph(spark, rows, 50, 8)
    stretches = len(got["units"])
    assert stretches > 20 and len({r.root for r in got["units"]}) == 1
    assert math.log2(stretches) <= got["rounds"] <= math.log2(stretches) + 3
    inner = [r for r in got["spans"] if r.n == got["units"][0].windows]
    assert {(r.doc_id, r.s_doc) for r in inner} == {(1, 0), (2, 0)} and len(got["spans"]) < 12
    assert run(spark, rows) == expected(rows, 50)


def test_paths_end_where_documents_part(spark):
    """A document that has a part of the passage only ends the paths at its ends."""
    passage = [f"p{i * 7919 % 100_003}" for i in range(900)]
    rows = [(0, " ".join(passage)), (1, "x " + " ".join(passage) + " y"), (2, " ".join(["u"] * 3 + passage[200:600] + ["v"] * 3)), (3, " ".join(passage[600:] + passage[:300]))]
    got = graph(spark, rows, 50, 8)
    assert len({r.root for r in got["units"]}) > 1
    assert run(spark, rows) == expected(rows, 50)


def test_spans_are_read_back(spark, monkeypatch):
    """Where the words at the source are others than a hash promises, the span stays."""
    passage = " ".join(f"p{i * 7919 % 100_003}" for i in range(200))
    rows = [(0, passage), (1, passage + " end")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "xxhash64(text) text_hash")
    good = substrings.removable(docs)
    from pyspark.sql import functions as F

    monkeypatch.setattr(substrings, "removable", lambda *a: good.withColumn("digest", F.encode(F.lit("another digest!!"), "utf-8")))
    out = {r.doc_id: r.n_removed for r in substrings.deduplicated(docs.select("doc_id", "text")).collect()}
    assert good.count() > 0 and out == {0: 0, 1: 0}


def test_repeated_rows_stay_linear(spark):
    """Hundreds of equal rows give one list of places, handed to each."""
    passage = " ".join(f"p{i * 7919 % 100_003}" for i in range(120))
    rows = [(0, passage)] + [(1, "x " + passage)] * 300 + [(2, None)] * 5
    docs = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "xxhash64(text) text_hash")
    places = substrings.removable(docs)
    assert 0 < places.count() < 20
    got = run(spark, rows)
    assert got == expected(rows, 50)


def test_query(spark, sf_dir):
    assert_same(substrings.query(spark, sf_dir), substrings.ORACLE, sf_dir)
