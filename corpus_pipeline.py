"""A corpus pipeline of five stages; each one works on all that the stage before it kept.

Toxic documents go; of each group of near copies the one with the smallest id stays; contaminated documents go; the
mix is sampled to target weights; the rest is dealt to shards and shuffled. Every stage but the last returns the
columns of documents. Null texts pass the filters as empty texts. The second stage groups rows by their texts, whether
ids repeat or are null: a row with an id goes before one without, rows of one id with unlike texts are no copies, and
of the rows of one id without words one stays. Rows without id and without words all stay.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.llm import common, contamination, jaccard, mixing, sharding, toxicity
from weavesample.operators import sampler
from weavesample.plans import weave


def toxicity_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the lexicon, weighted by the table's labels, scores as toxic."""
    scored = toxicity.scored(docs, common.read(spark, sf_dir, "labels"))
    return scored.where("predicted = 0").select(*docs.columns)


def _keyed(docs: DataFrame, repeated: DataFrame) -> DataFrame:
    """docs with ``_key``, which no two rows share: the id where it is the id's first row, else a number above all ids."""
    spark = docs.sparkSession
    named = common.checkpointed(docs.withColumn("_at", F.monotonically_increasing_id()))
    task = F.shiftright("_at", sampler.LOCAL.bit_length())
    counts = sampler.substream_counts(named.groupBy(task.cast("int").alias("substream")).agg(F.count("*").alias("rows")))
    firsts = spark.createDataFrame([x[:2] for x in weave.chained(counts)], "_task long, _first long")
    top = named.agg(F.coalesce(F.max("doc_id"), F.lit(-1))).first()[0]
    again = named.join(repeated.where("doc_id is not null"), "doc_id", "left_semi").groupBy("doc_id").agg(F.min("_at").alias("_least"))
    out = named.withColumn("_task", task).join(F.broadcast(firsts), "_task").join(common.checkpointed(again), "doc_id", "left")
    number = F.lit(top + 1).cast("long") + F.col("_first") + F.col("_at").bitwiseAND(F.lit(sampler.LOCAL))
    own = F.col("doc_id").isNotNull() & (F.col("_least").isNull() | (F.col("_least") == F.col("_at")))
    return common.checkpointed(out.select(*docs.columns, F.when(own, F.col("doc_id")).otherwise(number).alias("_key")))


def near_duplicate_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one row of each group of linked texts, the one with the smallest id."""
    repeated = common.checkpointed(docs.groupBy("doc_id").agg(F.count("*").alias("rows")).where("rows > 1 or doc_id is null").select("doc_id"))
    if not repeated.limit(1).count():
        found = jaccard.joined(docs).where("doc_id <> component_id").select("doc_id").distinct()
        return docs.join(common.checkpointed(found).hint("merge"), "doc_id", "left_anti").select(*docs.columns)
    rows = _keyed(docs, repeated)
    linked = common.checkpointed(jaccard.joined(rows.select(F.col("_key").alias("doc_id"), "text")).withColumnRenamed("doc_id", "_key"))
    blank = common.checkpointed(rows.where("doc_id is not null").select("doc_id", "_key").join(linked.where("n_shingles = 0").select("_key"), "_key"))
    spare = blank.join(blank.groupBy("doc_id").agg(F.min("_key").alias("_key")).select("_key"), "_key", "left_anti").select("_key")
    found = linked.where("_key <> component_id").select("_key").union(spare)
    return rows.join(common.checkpointed(found).hint("merge"), "_key", "left_anti").select(*docs.columns)


def decontamination_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents of which a twentieth or more stands in windows shared with the benchmark."""
    marked = contamination.contamination(docs, common.read(spark, sf_dir, "benchmark"))
    return marked.where("not contaminated").select(*docs.columns)


def mixing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Samples documents with probabilities raked to source, language and topic targets."""
    return mixing.mixed(docs).where("selected").select(*docs.columns)


def sharding_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Adds size, text_crc32, law, shard, bucket, slot and grown_shard."""
    return sharding.sharded(docs, stable=True)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("toxicity", toxicity_stage),
    ("near_duplicates", near_duplicate_stage),
    ("decontamination", decontamination_stage),
    ("mixing", mixing_stage),
    ("sharding", sharding_stage),
]

#: SQL cannot express the learned toxicity stage; tests/llm/test_pipeline.py compares run() with brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Applies the stages to documents; each result is written to the shared folder and read again."""
    docs = common.read(spark, sf_dir, "documents")
    folder = f"{common.shared_folder(spark).rstrip('/')}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES[:-1]:
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{name}")
        docs = spark.read.parquet(f"{folder}/{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
