"""The schemes that a single global sample competes with, and two built-in ones."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.functions import formulas, rng
from weavesample.operators import sampler, skips


def iterate_only(df: DataFrame, column: str) -> DataFrame:
    """Reads and extracts every tuple and keeps none: their number and bytes."""
    return df.agg(F.count("*").alias("tuples"), F.sum(F.octet_length(column)).cast("long").alias("bytes"))


def single_stream_sample(df: DataFrame, n: int, seed: int) -> DataFrame:
    """Rejection on one core: the slope of the line that perfect scaling would follow."""
    return sampler.reservoir_sample(df.coalesce(1), n, seed, algo="Z")


def algorithm_r(df: DataFrame, n: int, seed: int, order: Sequence[str] | str | None = "file") -> DataFrame:
    """One draw per row."""
    columns = df.columns
    return sampler.latest_per_slot(skips.accepted_r(sampler.with_positions(df, order), n, seed), columns)


def local_reservoirs(positions: DataFrame, part: str, n: int, seed: int, columns: Sequence[str]) -> DataFrame:
    """An independent reservoir per part (a whole-numbered column) of positions(pos, part, ...): (part, slot, version,
    columns...).

    Each part's gap list is drawn under its own seed; the lists meet the rows in one join on (part, local_offset).
    """
    spark = positions.sparkSession
    lists = []
    for r in sorted(positions.groupBy(part).count().collect()):
        lists += [(int(r[part]), *x) for x in skips.entries(n, r["count"], seed + 1 + int(r[part]))]
    gaps = spark.createDataFrame(lists, "_p int, k long, skip long, local_offset long, slot int").select("_p", "k", "slot", "local_offset")
    local = sampler.places(positions, [part], "_i")
    hit = local.join(_bounded(gaps, len(lists)), (F.col(part) == F.col("_p")) & (F.col("_i") == F.col("local_offset")))
    row = F.max_by(F.struct(*columns), F.col("k")).alias("row")
    return hit.groupBy(part, "slot").agg(F.max("k").alias("version"), row).select(part, "slot", "version", *(F.col("row")[c].alias(c) for c in columns if c != part))


def _bounded(table: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(table) if rows <= sampler.BROADCAST_GAPS else table.hint("merge")


def merge_allocation(counts: Sequence[int], m: int, seed: int) -> list[int]:
    """How many members of a merged sample come from each part: a multivariate hypergeometric draw."""
    left, want, out = sum(counts), m, []
    for i, c in enumerate(counts):
        take = formulas.hypergeometric_draw(rng.py_uniform(seed, "d", i), left, c, want) if left > c else want
        out.append(take)
        left, want = left - c, want - take
    return out


def merge_hypergeometric(locals_: DataFrame, part: str, counts: dict[int, int], m: int, seed: int) -> DataFrame:
    """A uniform sample of m rows from local reservoirs; fails where a reservoir is too small for its share."""
    parts = sorted(counts)
    takes = merge_allocation([counts[p] for p in parts], m, seed)
    held = {r[part]: r["count"] for r in locals_.groupBy(part).count().collect()}
    short = [p for p, t in zip(parts, takes, strict=True) if t > held.get(p, 0)]
    if short:
        raise ValueError(f"a sample of {m} needs more rows than the reservoirs of {short} hold")
    return _taken(locals_, part, dict(zip(parts, takes, strict=True)), seed)


def _taken(locals_: DataFrame, part: str, takes: dict[int, int], seed: int) -> DataFrame:
    spark = locals_.sparkSession
    table = spark.createDataFrame([(int(p), int(t)) for p, t in takes.items()], "_p int, _take int")
    order = Window.partitionBy(part).orderBy(rng.digits(seed, "d", F.concat_ws("/", F.col(part), F.col("slot"))), "slot")
    ranked = locals_.withColumn("_rank", F.row_number().over(order)).join(F.broadcast(table), F.col(part) == F.col("_p"))
    return ranked.where("_rank <= _take").drop("_rank", "_p", "_take")


def merge_bounded(locals_: DataFrame, part: str, counts: dict[int, int], threshold: float, seed: int) -> tuple[int, DataFrame]:
    """The largest merged sample whose odds of an unservable allocation stay within the threshold."""
    parts = sorted(counts)
    held = {r[part]: r["count"] for r in locals_.groupBy(part).count().collect()}
    sizes, totals = [held.get(p, 0) for p in parts], [counts[p] for p in parts]
    m = formulas.bounded_size(totals, sizes, threshold)
    takes = [min(t, s) for t, s in zip(merge_allocation(totals, m, seed), sizes, strict=True)]
    for i, s in enumerate(sizes):
        takes[i] += min(s - takes[i], m - sum(takes))
    return m, _taken(locals_, part, dict(zip(parts, takes, strict=True)), seed)


def size_curve(spark: SparkSession, total: int, local: int, shares: Sequence[int], threshold: float) -> DataFrame:
    """Merged size from two reservoirs as one part's share of the rows (in percent) grows."""
    rows = []
    for share in shares:
        totals = [total * share // 100, total - total * share // 100]
        sizes = [min(local, t) for t in totals]
        rows.append((share, 2 * local, formulas.strictly_uniform_size(totals, sizes), formulas.bounded_size(totals, sizes, threshold), formulas.attainable_size(totals, sizes)))
    return spark.createDataFrame(rows, "share int, wanted int, strict int, bounded int, attainable int")


def bottom_n(df: DataFrame, key: str, n: int, seed: int) -> DataFrame:
    """The n rows with the smallest random keys: one pass, mergeable, no positions."""
    return df.withColumn("_u", rng.digits(seed, "b", key)).orderBy("_u", key).limit(n).drop("_u")


def bernoulli(df: DataFrame, key: str, rate: float, seed: int) -> DataFrame:
    """Every row by a coin of its own, addressed by a key."""
    return df.where(rng.uniform(seed, "c", key) < rate)


def distinct_draws(spark: SparkSession, n: int, total: int, seed: int) -> DataFrame:
    """min(n, total) different numbers (pos) below ``total``, in the order of independent draws without their repeats.

    Draws go on until there are enough. Where the numbers are few for that (total up to 4 n), all are ranked by a
    draw of their own instead."""
    if total <= 4 * n:
        return spark.range(total).select(F.col("id").alias("pos")).orderBy(rng.digits(seed, "d", "pos"), "pos").limit(n)
    draws = 2 * n + 64
    while True:
        found = spark.range(draws).select(F.col("id").alias("i"), (rng.digits(seed, "d", "id") % total).alias("pos")).groupBy("pos").agg(F.min("i").alias("i"))
        if found.count() >= n:
            return found.orderBy("i").limit(n).select("pos")
        draws *= 2


def rescan_sample(df: DataFrame, n: int, seed: int, upto: int | None = None) -> DataFrame:
    """Reads min(n, rows) random rows by number, as when statistics are gathered: (pos, columns...)."""
    spark, columns = df.sparkSession, df.columns
    total = df.count() if upto is None else upto
    first = distinct_draws(spark, n, total, seed)
    return sampler.with_positions(df).join(_bounded(first, n), "pos").select("pos", *columns)


def stale_sample(df: DataFrame, n: int, seed: int, refresh_every: int, upto: int) -> DataFrame:
    """The rescan of the last refresh, while the relation has grown to ``upto`` rows."""
    return rescan_sample(df, n, seed, max(refresh_every, upto // refresh_every * refresh_every))
