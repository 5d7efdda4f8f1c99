"""Tokens are placed by doc_id and index, however files and tasks lie."""

import pytest

from tests.compare import assert_same
from weavesample.sources import tokens
from weavesample.workloads import methods


def _texts(spark, folder, rows):
    """Each list of (doc_id, text) becomes a file of its own."""
    for part in rows:
        spark.createDataFrame(part, "doc_id long, text string").coalesce(1).write.mode("append").parquet(f"{folder}/documents.parquet")
    return str(folder)


@pytest.fixture(scope="module")
def mixed_dir(spark, tmp_path_factory):
    """Three files of growing size, whose tasks come largest first; ids go down from file to file and are mixed within one."""
    text = lambda i: " ".join(f"t{i}w{j}" + "x" * (j % 9) for j in range(i % 40))
    parts = [[(i, text(i)) for i in range(900, 920)], [(i * 7919 % 600 - 50, text(i)) for i in range(600)], [(i, text(i)) for i in range(1_000, 3_000)]]
    parts[0] += [(5_000_000_000, "far away"), (920, None), (921, ""), (922, " \t\n")]
    return _texts(spark, tmp_path_factory.mktemp("mixed"), parts)


def _small_tasks(spark, on):
    for k, v in (("maxPartitionBytes", "40k"), ("openCostInBytes", "1k")):
        spark.conf.set(f"spark.sql.files.{k}", v) if on else spark.conf.unset(f"spark.sql.files.{k}")


def test_sample_by_texts_equals_its_sql(spark, mixed_dir):
    assert_same(methods.tokens_sample(spark, mixed_dir), methods.book.sql["tokens_sample"], mixed_dir)
    _small_tasks(spark, True)
    try:
        assert_same(methods.tokens_sample(spark, mixed_dir), methods.book.sql["tokens_sample"], mixed_dir)
    finally:
        _small_tasks(spark, False)


def test_places_over_blocks(spark, mixed_dir, monkeypatch):
    monkeypatch.setattr(tokens, "BLOCK_TEXTS", 16)
    assert_same(methods.tokens_sample(spark, mixed_dir), methods.book.sql["tokens_sample"], mixed_dir)


def test_no_text_has_tokens(spark, tmp_path):
    folder = _texts(spark, tmp_path, [[(1, None), (2, "a b"), (None, "")]])
    assert methods.tokens_sample(spark, folder).count() == 0


def test_null_ids_come_last(spark, tmp_path):
    folder = _texts(spark, tmp_path, [[(None, "one two six"), (3, "ten red"), (-(1 << 63), "low"), ((1 << 63) - 1, "high")]])
    assert_same(methods.tokens_sample(spark, folder), methods.book.sql["tokens_sample"], folder)
    assert [r.token for r in methods.tokens_sample(spark, folder).orderBy("slot").collect()] == ["low", "ten", "red", "high", "one", "two", "six"]


def test_given_counts_are_used(spark, mixed_dir):
    docs = spark.read.parquet(f"{mixed_dir}/documents.parquet")
    counts = tokens.text_counts(docs)
    assert tokens.sample_texts(docs, 64, 1, counts=counts.where("doc_id < 0")).where("doc_id >= 0").count() == 0


def test_sample_by_tokens_equals_its_sql(spark, mixed_dir, monkeypatch):
    assert_same(methods.tokens_sample_rows(spark, mixed_dir), methods.book.sql["tokens_sample_rows"], mixed_dir)
    # The same where places are joined by a shuffle.
    monkeypatch.setattr(tokens.sampler, "BROADCAST_STREAMS", 100)
    _small_tasks(spark, True)
    try:
        assert_same(methods.tokens_sample_rows(spark, mixed_dir), methods.book.sql["tokens_sample_rows"], mixed_dir)
    finally:
        _small_tasks(spark, False)
