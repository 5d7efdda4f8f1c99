"""Cardinalities from samples: filters, groups, joins, distinct values, and how far off they are."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def q_error(estimate: Column, true: Column) -> Column:
    """max(e/t, t/e), both floored at 1."""
    e, t = F.greatest(estimate, F.lit(1.0)), F.greatest(true, F.lit(1.0))
    return F.greatest(e / t, t / e)


def estimate_filters(sample: DataFrame, total: Column | int, predicates: Mapping[str, str]) -> DataFrame:
    """(predicate, hits, estimate, low, high) for named conditions: N x / n, and a normal interval of 1.96 errors with
    the correction for sampling without replacement; without hits the upper end is N(1 - 0.05^(1/n))."""
    total = F.lit(total) if isinstance(total, int) else total
    one = sample.agg(F.count("*").alias("n"), *(F.count_if(F.expr(p)).alias(f"_{i}") for i, p in enumerate(predicates.values())))
    one = one.withColumn("total", total.cast("double"))
    rows = F.array(*(F.struct(F.lit(name).alias("predicate"), F.col(f"_{i}").alias("hits")) for i, name in enumerate(predicates)))
    out = one.select("n", "total", F.inline(rows))
    share = F.col("hits") / F.col("n")
    error = F.sqrt(share * (1 - share) / F.col("n") * (F.col("total") - F.col("n")) / F.greatest(F.col("total") - 1, F.lit(1.0))) * F.col("total") * 1.96
    estimate = F.col("total") * share
    high = F.when(F.col("hits") == 0, F.col("total") * (1 - F.pow(F.lit(0.05), 1 / F.col("n")))).otherwise(F.least(F.col("total"), estimate + error))
    return out.select("predicate", "hits", estimate.alias("estimate"), F.greatest(F.lit(0.0), estimate - error).alias("low"), high.alias("high"))


def estimate_groups(sample: DataFrame, total: int | Column, keys: Sequence[str]) -> DataFrame:
    total = F.lit(total) if isinstance(total, int) else total
    size = sample.agg(F.count("*").alias("_n"))
    return sample.groupBy(*keys).agg(F.count("*").alias("hits")).crossJoin(F.broadcast(size)).select(*keys, "hits", (F.col("hits") * total / F.col("_n")).alias("estimate"))


def estimate_join(sample: DataFrame, total: int, other: DataFrame, on: Sequence[str] | Column, other_total: int | None = None) -> DataFrame:
    """Rows of a join: a sampled side scaled by N/n against a whole side, or against a sample scaled likewise."""
    scale = total / max(1, sample.count())
    if other_total is not None:
        scale *= other_total / max(1, other.count())
    return sample.join(other, on).agg((F.count("*") * F.lit(scale)).alias("estimate"))


def estimate_distinct(sample: DataFrame, total: int, column: str) -> DataFrame:
    """Distinct values by three estimators: naive, GEE (sqrt(N/n) f1 + the rest) and Chao (d + f1^2 / 2 f2)."""
    freq = sample.groupBy(column).agg(F.count("*").alias("c"))
    stats = freq.agg(F.count("*").alias("d"), F.count_if(F.col("c") == 1).alias("f1"), F.count_if(F.col("c") == 2).alias("f2"), F.sum("c").alias("n"))
    gee = F.sqrt(F.lit(float(total)) / F.col("n")) * F.col("f1") + F.col("d") - F.col("f1")
    chao = F.col("d") + F.col("f1") * F.col("f1") / (2.0 * F.greatest(F.col("f2"), F.lit(1)))
    return stats.select(F.col("d").cast("double").alias("naive"), F.least(gee, F.lit(float(total))).alias("gee"), F.least(chao, F.lit(float(total))).alias("chao"))


def scaled_agg(sample: DataFrame, total: int, keys: Sequence[str], sums: Mapping[str, str]) -> DataFrame:
    """Group sums and counts scaled by N/n."""
    n = F.broadcast(sample.agg(F.count("*").alias("_n")))
    scaled = sample.crossJoin(n).withColumn("_f", F.lit(total) / F.col("_n"))
    return scaled.groupBy(*keys).agg(F.sum("_f").alias("rows"), *(F.sum(F.expr(e) * F.col("_f")).alias(name) for name, e in sums.items()))


def staleness(sample_positions: DataFrame, total: int) -> DataFrame:
    """How current a sample of (pos) is: its latest row as a part of the relation."""
    return sample_positions.agg(F.max("pos").alias("latest"), (F.max("pos") / F.lit(total)).alias("reach"), (F.lit(total) - 1 - F.max("pos")).alias("rows_since"))
