"""Sharding by a two-pass external shuffle.

Pass 1 scatters rows by a seeded hash into buckets that fit in memory; pass 2 runs a Fisher-Yates shuffle inside
each bucket, which gives every row a slot, and writes the rows. All draws are md5 digests of (seed, purpose, address),
so a recomputed task repeats them. The shard follows the law ``key``: the highest of one draw per shard (rendezvous),
which depends on doc_id and the number of shards only, so one more shard takes rows only into itself.

Only the order of a bucket is held in memory, four bytes a row: rows stream past it in a merge join. Rows with one id,
check sum and size are numbered task by task, and their number takes part in the scatter, so repeats fill all buckets of
their shard evenly. The rows before each bucket of a shard are summed over bucket counts, one row per bucket.

Nulls: a null text has size 1 and the check sum of the empty text; a null doc_id is an address like any other. Repeated
rows and ties get slots of their own, a very long text is a bucket's row like any other, and an empty table gives no
rows. Columns of the input that are named like the results are replaced; columns of any type are carried along.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.llm import common

SHARDS, SEED = 16, 20_261
#: Aims of a bucket: rows, and bytes of text.
BUCKET_ROWS, BUCKET_BYTES = 4_096, 64 << 20
#: Rows of one file of a written shard, about.
FILE_ROWS = 1_000_000
RESULTS = ("size", "text_crc32", "law", "shard", "bucket", "slot", "grown_shard")
TASK_BITS = 33


def draw(seed: int, purpose: str, *address: Column | str) -> Column:
    """32 hex digits, random in the address."""
    return F.md5(F.concat_ws(":", F.lit(f"{seed}:{purpose}"), *(F.coalesce((F.col(a) if isinstance(a, str) else a).cast("string"), F.lit("null")) for a in address)))


def number(digits: Column) -> Column:
    return F.conv(F.substring(digits, 1, 13), 16, 10).cast("long")


def shard_of(doc_id: Column | str, shards: int, seed: int = SEED) -> Column:
    draws = F.array(*(draw(seed, f"shard:{i}", doc_id) for i in range(shards)))
    return (F.array_position(draws, F.array_max(draws)) - 1).cast("int")


def cell(order: Column, i: Column) -> Column:
    """Four bytes of an order of bytes: its entry i."""
    return F.substring(order, i * 4 + 1, F.lit(4))


def shuffled(n: Column, *address: Column, seed: int = SEED) -> Column:
    """A Fisher-Yates shuffle of 0..n-1 as an order of bytes: for i from the last place down, swap i with a drawn j <= i.

    A swap overwrites two entries of the packed order, so a step copies 4 n bytes and no more.
    """
    swaps = F.transform(F.sequence(n - 1, F.lit(1), F.lit(-1)), lambda i: F.struct(i.alias("i"), (number(draw(seed, "swap", *address, i)) % (i + 1)).cast("int").alias("j")))
    start = F.unhex(F.array_join(F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.lpad(F.hex(i), 8, "0")), ""))
    swap = lambda p, s: F.overlay(F.overlay(p, cell(p, s["j"]), s["i"] * 4 + 1), cell(p, s["i"]), s["j"] * 4 + 1)
    return F.when(n > 1, F.aggregate(swaps, start, swap)).otherwise(start)


def _numbered(docs: DataFrame) -> DataFrame:
    """docs(_key, _at, ...) with ``_nth``: 0, 1, ... among the rows of one key. Numbers go on from task to task, so no
    task holds all rows of a key."""
    many = common.checkpointed(docs.groupBy("_key").agg(F.count("*").alias("_c")).where("_c > 1").select("_key"))
    if not many.limit(1).count():
        return docs.withColumn("_nth", F.lit(0).cast("long"))
    docs = docs.withColumn("_task", F.shiftright("_at", TASK_BITS))
    counts = docs.join(many, "_key", "left_semi").groupBy("_key", "_task").agg(F.count("*").alias("_c"))
    before = Window.partitionBy("_key").orderBy("_task").rowsBetween(Window.unboundedPreceding, -1)
    firsts = common.checkpointed(counts.select("_key", "_task", F.coalesce(F.sum("_c").over(before), F.lit(0)).alias("_first")))
    within = F.row_number().over(Window.partitionBy("_key", "_task").orderBy("_at")) - 1
    rows = docs.withColumn("_nth", within.cast("long")).join(firsts, ["_key", "_task"], "left")
    return rows.withColumn("_nth", F.col("_nth") + F.coalesce("_first", F.lit(0))).drop("_task", "_first")


def sharded(docs: DataFrame, shards: int = SHARDS, seed: int = SEED, bucket_rows: int = BUCKET_ROWS, bucket_bytes: int = BUCKET_BYTES, stable: bool = False) -> DataFrame:
    """docs(doc_id, text, ...) with size, text_crc32, law, shard, bucket, slot and grown_shard added.

    stable: docs reads written files, so that rows come in the same tasks each time; else they are written first.
    """
    docs = docs.drop(*(c for c in (*RESULTS, "_at", "_key", "_nth") if c in docs.columns))
    text = F.coalesce(F.col("text"), F.lit(""))
    docs = docs.withColumns({"size": F.octet_length(text).cast("long") + 1, "text_crc32": F.crc32(text)})
    return dealt(docs if stable else common.checkpointed(docs), shards, seed, bucket_rows, bucket_bytes)


def dealt(docs: DataFrame, shards: int = SHARDS, seed: int = SEED, bucket_rows: int = BUCKET_ROWS, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """docs(doc_id, size, text_crc32, ...), read from files, with law, shard, bucket, slot and grown_shard added."""
    total = docs.agg(F.count("*").alias("n"), F.coalesce(F.sum("size"), F.lit(0)).alias("b")).first()
    buckets = max(1, -(-total.n // (shards * bucket_rows)), -(-total.b // (shards * bucket_bytes)))
    kept, place = docs.columns, ["shard", "bucket"]
    key = F.concat_ws(":", F.coalesce(F.col("doc_id").cast("string"), F.lit("null")), "text_crc32", "size")
    rows = _numbered(docs.withColumns({"_at": F.monotonically_increasing_id(), "_key": key}))
    rows = rows.withColumns({"shard": shard_of("doc_id", shards, seed), "bucket": number(draw(seed, "bucket", "_key", "_nth")) % buckets})
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    orders = rows.groupBy(*place).agg(F.count("*").alias("_n")).select(*place, "_n", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_from"))
    orders = common.checkpointed(orders.repartition(*place)).select(*place, "_from", shuffled(F.col("_n").cast("int"), *(F.col(c) for c in place), seed=seed).alias("_order"))
    within = Window.partitionBy(*place).orderBy(F.col("doc_id").asc_nulls_first(), "text_crc32", "size", "_nth")
    rows = rows.withColumn("_i", F.row_number().over(within) - 1)
    out = rows.join(orders.hint("merge"), place)
    slot = F.col("_from") + F.conv(F.hex(cell(F.col("_order"), F.col("_i"))), 16, 10).cast("long")
    return out.select(*kept, F.lit("key").alias("law"), *place, slot.alias("slot"), shard_of("doc_id", shards + 1, seed).alias("grown_shard"))


def write_shards(out: DataFrame, path: str) -> None:
    """Writes rows with shard and slot to one folder per shard, in the order of their slots within each file."""
    out.repartition("shard", F.floor(F.col("slot") / FILE_ROWS)).sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The shards are written, and their rows (without texts) read back."""
    text = F.coalesce(F.col("text"), F.lit(""))
    docs = common.read(spark, sf_dir, "documents").select("doc_id", (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(text).alias("text_crc32"))
    out = dealt(common.checkpointed(docs)).select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")
    path = f"{common.shared_folder(spark).rstrip('/')}/shards-{uuid.uuid4().hex}"
    write_shards(out, path)
    return spark.read.schema(out.schema).parquet(path).select(*out.columns)


def _oracle() -> str:
    """Check sums byte by byte, rendezvous, scatter and Fisher-Yates in DuckDB."""
    d = lambda purpose, *parts: f"md5('{SEED}:{purpose}' || " + " || ".join(f"':' || coalesce(({p})::varchar, 'null')" for p in parts) + ")"
    n = lambda digits: f"('0x' || substr({digits}, 1, 13))::bigint"
    draws = lambda shards: f"list_transform(range(0, {shards}), lambda i: md5('{SEED}:shard:' || i || ':' || coalesce(doc_id::varchar, 'null')))"
    best = lambda shards: f"(list_position({draws(shards)}, list_max({draws(shards)})) - 1)"
    return f"""with recursive h as (select doc_id, list_prepend(4294967295::bigint, list_transform(regexp_extract_all(hex(encode(coalesce(text, ''))), '..'), lambda x: ('0x' || x)::bigint)) b from documents),
f as (select doc_id, len(b)::bigint size, xor(list_reduce(b, lambda c, x: list_reduce([xor(c, x), 0, 0, 0, 0, 0, 0, 0, 0], lambda a, z: xor(a >> 1, (a & 1) * 3988292384))), 4294967295)::bigint text_crc32 from h),
k as (select *, coalesce(doc_id::varchar, 'null') || ':' || text_crc32 || ':' || size as key, row_number() over (partition by doc_id, text_crc32, size) - 1 nth from f),
t as (select greatest(1, ceil(count(*) / {SHARDS * BUCKET_ROWS}.0), ceil(sum(size) / {SHARDS * BUCKET_BYTES}.0))::bigint buckets from f),
s as (select k.*, {best(SHARDS)}::int shard, {best(SHARDS + 1)}::int grown_shard, {n(d("bucket", "key", "nth"))} % (select buckets from t) bucket from k),
o as (select *, row_number() over (partition by shard, bucket order by doc_id nulls first, text_crc32, size, nth) - 1 i from s),
n as (select shard, bucket, count(*) n from o group by shard, bucket),
c as (select *, coalesce(sum(n) over (partition by shard order by bucket rows between unbounded preceding and 1 preceding), 0)::bigint first from n),
walk(shard, bucket, first, i, p) as (
  select shard, bucket, first, n - 1, range(0, n) from c
  union all
  select shard, bucket, first, i - 1, case when j = i then p else list_concat(p[1:j], [p[i + 1]], p[j + 2:i], [p[j + 1]], p[i + 2:]) end
  from (select *, {n(d("swap", "shard", "bucket", "i"))} % (i + 1) j from walk where i > 0)),
e as (select shard, bucket, first, p from walk where i <= 0)
select doc_id, size, text_crc32, 'key' law, shard, (first + p[o.i + 1])::bigint slot, grown_shard from o join e using (shard, bucket)"""


ORACLE = _oracle()
