import hashlib
import zlib
from collections import defaultdict

from pyspark.sql import functions as F

from tests.compare import assert_same
from tests.llm import odd
from weavesample.llm import sharding

SEED = sharding.SEED


def digits(purpose, *address):
    return hashlib.md5(":".join([f"{SEED}:{purpose}", *("null" if a is None else str(a) for a in address)]).encode()).hexdigest()


def number(purpose, *address):
    return int(digits(purpose, *address)[:13], 16)


def shard(doc_id, n):
    draws = [digits(f"shard:{i}", doc_id) for i in range(n)]
    return draws.index(max(draws))


def expected(rows, shards, bucket_rows):
    """Scatter, sort, Fisher-Yates and slots, in plain Python."""
    facts = [(d, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for d, t in rows]
    buckets = max(1, -(-len(rows) // (shards * bucket_rows)), -(-sum(s for _, s, _ in facts) // (shards * sharding.BUCKET_BYTES)))
    held, seen = defaultdict(list), defaultdict(int)
    for d, s, c in facts:
        key = f"{'null' if d is None else d}:{c}:{s}"
        held[shard(d, shards), number("bucket", key, seen[key]) % buckets].append((d, c, s, seen[key]))
        seen[key] += 1
    out, base = [], defaultdict(int)
    for (sh, b), mine in sorted(held.items()):
        mine.sort(key=lambda x: (x[0] is not None, x[0] or 0, *x[1:]))
        to = list(range(len(mine)))
        for i in range(len(mine) - 1, 0, -1):
            j = number("swap", sh, b, i) % (i + 1)
            to[i], to[j] = to[j], to[i]
        out += [(str(d), s, c, sh, base[sh] + p, shard(d, shards + 1)) for (d, c, s, _), p in zip(mine, to, strict=True)]
        base[sh] += len(mine)
    return sorted(out)


def rows_of(df):
    return sorted((str(r.doc_id), r["size"], r.text_crc32, r.shard, r.slot, r.grown_shard) for r in df.collect())


def test_query(spark, sf_dir):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    assert rows_of(sharding.query(spark, sf_dir)) == expected(docs, sharding.SHARDS, sharding.BUCKET_ROWS)
    assert_same(sharding.query(spark, sf_dir), sharding.ORACLE, sf_dir)


def test_small_buckets(spark):
    docs = [(i, f"text {i % 5}") for i in range(500)]
    got = sharding.sharded(spark.createDataFrame(docs, "doc_id long, text string"), 4, bucket_rows=16)
    assert rows_of(got) == expected(docs, 4, 16)


def test_many_repeated_rows(spark):
    """Repeats of one row are spread over the buckets of its shard."""
    docs = [(7, "same")] * 900 + [(i, f"text {i}") for i in range(100, 300)]
    got = sharding.sharded(spark.createDataFrame(docs, "doc_id long, text string").repartition(5), 2, bucket_rows=64)
    assert rows_of(got) == expected(docs, 2, 64)
    sizes = [r["count"] for r in got.where("doc_id = 7").groupBy("bucket").count().collect()]
    assert len(sizes) == 9 and max(sizes) < 2 * min(sizes)


def test_full_bucket_is_a_permutation(spark):
    n = sharding.BUCKET_ROWS
    order = bytes(spark.range(1).select(sharding.shuffled(F.lit(n), F.lit(1), F.lit(2)).alias("p")).first().p)
    to = [int.from_bytes(order[4 * i : 4 * i + 4], "big") for i in range(n)]
    assert sorted(to) == list(range(n)) and sum(a == i for i, a in enumerate(to)) < 10


def test_law(spark):
    out = sharding.sharded(spark.createDataFrame([(i, "x" * (i % 50)) for i in range(3_000)], "doc_id long, text string")).collect()
    assert all(r.grown_shard in (r.shard, 16) for r in out)
    for s in range(16):
        slots = sorted(r.slot for r in out if r.shard == s)
        assert slots == list(range(len(slots))) and 100 < len(slots) < 280
    order = [r.doc_id for r in sorted(out, key=lambda r: (r.shard, r.slot)) if r.shard == 0]
    assert sum(a < b for a, b in zip(order, order[1:], strict=False)) < 0.65 * len(order)


def test_odd_documents_and_files(spark, tmp_path):
    out = sharding.sharded(odd.clashing(spark).withColumn("extra", F.create_map(F.lit("a"), F.lit(1))))
    assert rows_of(out) == expected([(d, t) for d, t, *_ in odd.ROWS], 16, sharding.BUCKET_ROWS)
    assert sharding.sharded(odd.empty(spark)).count() == 0
    sharding.write_shards(sharding.sharded(odd.docs(spark)), str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == len(odd.ROWS)
