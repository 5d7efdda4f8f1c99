import hashlib
import re

import pytest
from pyspark.sql import functions as F

from tests.compare import assert_same
from tests.llm import odd
from weavesample.llm import exact


def norm(t):
    return re.sub(r"[\x20\x09-\x0D]", "", t or "")


@pytest.mark.parametrize("runs,parts", [(64, 15), (4, 7), (1, 3)])
def test_odd_documents(spark, runs, parts):
    rows = [(d, t) for d, t, *_ in odd.ROWS] + [(1, "a b"), (1, "a b"), (2, "a b"), (3, "ab")]
    want = []
    for d, t in rows:
        same = [(-len(u or ""), e is None, e or 0, e) for e, u in rows if norm(u) == norm(t)]
        want.append((str(d), str(min(same)[3]), len(same), hashlib.sha256(norm(t).encode()).hexdigest()))
    out = exact.exact_groups(spark.createDataFrame(rows, "doc_id long, text string").repartition(parts), runs).collect()
    assert sorted((str(r.doc_id), str(r.keep_id), r.group_size, r.text_sha256) for r in out) == sorted(want)
    for h in {r.text_sha256 for r in out}:
        assert [r.doc_id for r in out if r.text_sha256 == h and r.kept] == [next(r.keep_id for r in out if r.text_sha256 == h)]
    assert exact.exact_groups(odd.clashing(spark)).count() == len(odd.ROWS)
    assert exact.exact_groups(odd.empty(spark)).count() == 0


def test_rounds(spark):
    """Every round halves the runs, and a digest is one row of each run that has it."""
    docs = spark.range(0, 4_000, 1, 16).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 3 == 0, "hot").otherwise((F.col("id") % 1_000).cast("string")).alias("text"))
    level, left = exact.sorted_runs(exact.digests(docs)), 16
    while True:
        hot = level.where(F.col("best.doc_id").isNotNull() & (F.col("check") == F.xxhash64(F.lit("hot")))).collect()
        assert sorted(r.run for r in hot) == list(range(left))
        assert sum(r.group_size for r in hot) == 1_334 and level.agg(F.sum("group_size")).first()[0] == 4_000
        if left == 1:
            break
        level, left = exact.exchanged(level), left // 2
    assert hot[0].best.doc_id == 0


def test_verification(spark):
    """Rows with one digest but another check or size stay apart at every level."""
    rows = [(i, i << 33, 5, bytearray(b"d"), i % 2, 5) for i in range(8)]
    level = exact.sorted_runs(spark.createDataFrame(rows, "doc_id long, row long, n int, digest binary, check long, size int"))
    for _ in range(3):
        level = exact.exchanged(level)
    assert sorted((r.check, r.best.doc_id, r.group_size) for r in level.collect()) == [(0, 0, 4), (1, 1, 4)]


def test_query(spark, sf_dir):
    assert_same(exact.query(spark, sf_dir), exact.ORACLE, sf_dir)
