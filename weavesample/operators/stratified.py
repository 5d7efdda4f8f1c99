"""One reservoir per group: every stratum has its own positions and gap list."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from weavesample.functions import rng
from weavesample.operators import sampler


def stratified_reservoir(positions: DataFrame, by: Sequence[str], n: int, seed: int, columns: Sequence[str]) -> DataFrame:
    """positions(pos, ...) to (by..., slot, version, columns...).

    Decisions are per row, addressed by the row's place in its stratum, so no list per stratum is needed. A stratum may
    hold any part of all rows: its rows are numbered block by block.
    """
    rows = sampler.places(positions, by, "_i")
    key = address(by, F.col("_i"))
    hit = (F.col("_i") < n) | (rng.uniform(seed, "r", key) < F.lit(float(n)) / (F.col("_i") + 1))
    slot = F.when(F.col("_i") < n, F.col("_i").cast("int")).otherwise((rng.digits(seed, "j", key) % n).cast("int"))
    kept = rows.where(hit).withColumn("slot", slot)
    row = F.max_by(F.struct(*columns), F.col("_i")).alias("row")
    out = kept.groupBy(*by, "slot").agg(F.max("_i").alias("version"), row)
    return out.select(*by, "slot", "version", *(F.col("row")[c].alias(c) for c in columns if c not in by))


def address(by: Sequence[str], i: Column) -> Column:
    return F.concat_ws("/", *(F.col(c).cast("string") for c in by), i.cast("string"))


def topk_per_group(df: DataFrame, keys: Sequence[str], order: Sequence[Column | str], k: int) -> DataFrame:
    return df.withColumn("_r", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("_r") <= k).drop("_r")
