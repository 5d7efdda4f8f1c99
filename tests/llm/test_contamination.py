import re

import pytest

from tests.compare import assert_same
from tests.llm import odd
from weavesample.llm import contamination

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def expected(text, items, window=13):
    words = WORD.findall((text or "").translate(FOLD))
    hit, names = set(), set()
    for name, item in items:
        own = WORD.findall((item or "").translate(FOLD))
        n = min(window, len(own))
        windows = {tuple(own[i : i + n]) for i in range(len(own) - n + 1)} if n else set()
        for i in range(len(words) - n + 1):
            if tuple(words[i : i + n]) in windows:
                hit |= set(range(i, i + n))
                names.add(str(name) if name is not None else "null")
    return len(words), len(hit), sorted(names)


ITEMS = [
    (1, " ".join(f"t{i}" for i in range(10, 40))), (2, "One"), (3, None), (4, ""), (5, "漢字 😀"), (6, " ".join(f"t{i}" for i in range(30, 43))),
    (7, " ".join(f"T{i}" for i in range(100, 112))), (8, "x " * 20), (9, "x x"), (None, "text without an id"), (10, "w1x0 w2x0 w3x0 w4x0"),
]


@pytest.mark.parametrize("small", [1 << 20, -1])
def test_odd_documents_against_brute_force(spark, small):
    bench = spark.createDataFrame(ITEMS, "item_id long, text string")
    got = contamination.contamination(odd.clashing(spark), bench, small=small).collect()
    want = sorted((str(d), *expected(t, ITEMS)) for d, t, *_ in odd.ROWS)
    assert sorted((str(r.doc_id), r.n_words, r.n_hit, sorted(r["items"])) for r in got) == want


@pytest.mark.parametrize("small", [1 << 20, -1])
def test_empty_tables(spark, small):
    bench = spark.createDataFrame(ITEMS, "item_id long, text string")
    assert contamination.contamination(odd.empty(spark), bench, small=small).count() == 0
    none = contamination.contamination(odd.docs(spark), bench.limit(0), small=small)
    assert none.where("n_hit > 0 or contaminated").count() == 0 and none.count() == len(odd.ROWS)


def test_both_ways_agree_on_the_tables(spark, sf_dir):
    docs, bench = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "benchmark"))
    a, b = (sorted((r.doc_id, r.n_words, r.n_hit, tuple(r["items"])) for r in contamination.contamination(docs, bench, small=s).collect()) for s in (1 << 25, -1))
    assert a == b and any(x[2] for x in a)


def test_query(spark, sf_dir):
    assert_same(contamination.query(spark, sf_dir), contamination.ORACLE, sf_dir)
