"""Small helpers of the operators: reading tables, sizes, scratch folders, connected components."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir; one below the warehouse only where it is unset."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        folder = spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/checkpoints"
    return folder


def checkpointed(df: DataFrame) -> DataFrame:
    """The rows of df, written once to the shared folder and read back: lineage is cut and nothing is computed twice."""
    spark = df.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/step-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.checkpoint_folder = path
    return out


def forget(*written: DataFrame) -> None:
    """Removes the folders of results of checkpointed() that nothing reads any more."""
    for df in written:
        path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(df.checkpoint_folder)
        path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


#: Rows that go to a Python worker at once, at most. Texts are long; 10,000 of them take tens of megabytes, many times.
BATCH_ROWS = 1_500


def small_batches(spark: SparkSession) -> None:
    """Bounds the session's Arrow batches, unless they are bounded lower. A lazy result needs it when it runs."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key))
    if now <= 0 or now > BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


def hex_text(digest: Column) -> Column:
    return F.lower(F.hex(digest))


def components(edges: DataFrame) -> DataFrame:
    """Smallest node reachable from each node of edges(a, b): rows (node, component).

    Alternates two kinds of star contraction until nothing changes: every node first points its larger
    neighbours, then its smaller ones, at its smallest neighbour. Rounds grow with the logarithm of the
    longest path; each is written to the shared folder.
    """
    edges = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    edges = checkpointed(edges)
    before = None
    while True:
        both = edges.union(edges.select("b", "a"))
        # The smallest neighbours are written first: a join with rows read anew can be split at a hot node.
        near = checkpointed(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("low")))
        large = both.join(near, "a").where("b > a").select(F.col("b").alias("a"), F.col("low").alias("b")).where("a <> b")
        large = checkpointed(large.distinct())
        forget(near, edges)
        low = checkpointed(large.groupBy("a").agg(F.min("b").alias("low")))
        small = large.join(low, "a").select(F.col("b").alias("a"), F.col("low").alias("b")).where("a <> b").union(low.select("a", F.col("low").alias("b")))
        edges = checkpointed(small.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
        forget(large, low)
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b") % 1_000_000_007)).first()
        if now == before:
            break
        before = now
    return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).union(edges.select("b", "b").distinct()).groupBy("node").agg(F.min("component").alias("component"))


__all__ = ["checkpointed", "components", "forget", "hex_text", "read", "shared_folder"]
