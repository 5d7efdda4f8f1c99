"""The sampler: ordinals of rows, execution of leases, ordered overwrite.

A sample of n rows is n slots, each with a row and its version, the number of the gap that placed it. The base rows
are read once, never shuffled: a broadcast join on the row's place in the woven stream keeps about n(1 + ln(N/n)) of
them, and one aggregation per slot keeps the highest version. Which place a row has is the weave's choice: files one
after another (chained), threads of given pace (paced), given leases (trace) or blocks in turn (blocks).
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from itertools import chain

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.functions import rng
from weavesample.functions.formulas import expected_insertions
from weavesample.operators import skips
from weavesample.plans import weave

#: Gap lists of up to so many rows are broadcast (24 bytes a row and its hash); longer ones are joined by shuffle.
BROADCAST_GAPS = 5_000_000
#: Substreams (files, partitions) whose offsets are sent to every task; more of them are joined by shuffle.
BROADCAST_STREAMS = 1_000_000
LOCAL = (1 << 33) - 1


def _sent(table: DataFrame, rows: int) -> DataFrame:
    """A table of one row per substream, broadcast where that is small."""
    return F.broadcast(table) if rows <= BROADCAST_STREAMS else table.hint("merge")


def file_counts(df: DataFrame) -> list[tuple[str, int]]:
    """The rows of each file of a scan, by name, on the driver: one number per file, read from the footers."""
    counts = df.select(F.col("_metadata.file_path").alias("_file")).groupBy("_file").agg(F.count("*").alias("rows"))
    return sorted((r["_file"], r["rows"]) for r in counts.collect())


def by_file(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Rows with (substream, local_offset) from the reader's own row numbers, and counts per file."""
    named = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("local_offset"))
    files = file_counts(df)
    counts = df.sparkSession.createDataFrame([(f, i, r) for i, (f, r) in enumerate(files)], "_file string, substream int, rows long")
    return named.join(_sent(counts.select("_file", "substream"), len(files)), "_file").drop("_file"), counts.select("substream", "rows")


def by_partition(df: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The same for inputs without file numbers: the partition and the ordinal within it. The input must be stable."""
    named = df.withColumns({"substream": F.spark_partition_id(), "local_offset": F.monotonically_increasing_id().bitwiseAND(F.lit(LOCAL))})
    return named, named.groupBy("substream").agg(F.count("*").alias("rows"))


#: Rows of one block of an order, about.
BLOCK_ROWS = 100_000


def ranked(df: DataFrame, order: str, out: str, start: int = 0, rows: int | None = None) -> DataFrame:
    """df with ``out``, the row's place in the order of a whole-numbered column, counted from ``start``.

    The column's range is cut into blocks of equal width: rows are numbered within their block, and the rows before
    each block are summed over block counts. Rows that tie are numbered in any order. Nulls come first.
    """
    if df.schema[order].dataType.typeName() not in ("byte", "short", "integer", "long"):
        # Only a column without arithmetic needs one order of everything.
        return df.withColumn(out, (F.row_number().over(Window.orderBy(order)) + (start - 1)).cast("long"))
    count, low, high = df.agg(F.count("*"), F.min(order), F.max(order)).first()
    if not count or low is None:
        return df.withColumn(out, F.monotonically_increasing_id() + F.lit(start)) if not count else df.coalesce(1).withColumn(out, F.monotonically_increasing_id() + F.lit(start))
    width = max(1, min(high - low + 1, (high - low + 1) * BLOCK_ROWS // count))
    block = F.coalesce(F.floor((F.col(order) - F.lit(low)) / width), F.lit(-1)).cast("long")
    before, firsts = 0, []
    for r in df.groupBy(block.alias("b")).count().orderBy("b").collect():
        firsts.append((r.b, before + start))
        before += r["count"]
    table = df.sparkSession.createDataFrame(firsts, "_b long, _first long")
    within = F.row_number().over(Window.partitionBy("_b").orderBy(order)) - 1
    return df.withColumn("_b", block).withColumn("_i", within).join(F.broadcast(table), "_b").withColumn(out, F.col("_first") + F.col("_i")).drop("_b", "_i", "_first")


def places(positions: DataFrame, keys: Sequence[str], out: str) -> DataFrame:
    """positions(pos, keys..., ...) with ``out``, the row's number among the rows of its keys, by pos.

    Rows are numbered within blocks of positions, and the rows of the same keys in earlier blocks are summed over
    counts, so the rows of one key are never in one task."""
    df = positions.withColumn("_b", F.floor(F.col("pos") / BLOCK_ROWS).cast("long"))
    before = Window.partitionBy(*keys).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    counts = df.groupBy(*keys, "_b").agg(F.count("*").alias("_c"))
    firsts = counts.select(*(F.col(k).alias(f"_k{i}") for i, k in enumerate(keys)), F.col("_b").alias("_kb"), F.coalesce(F.sum("_c").over(before), F.lit(0)).alias("_first"))
    same = F.col("_b") == F.col("_kb")
    for i, k in enumerate(keys):
        same &= F.col(k).eqNullSafe(F.col(f"_k{i}"))
    within = F.row_number().over(Window.partitionBy(*keys, "_b").orderBy("pos")) - 1
    return df.withColumn("_n", within).join(firsts, same).withColumn(out, F.col("_first") + F.col("_n")).drop("_b", "_n", "_kb", "_first", *(f"_k{i}" for i in range(len(keys))))


def by_order(df: DataFrame, order: Sequence[str]) -> tuple[DataFrame, DataFrame]:
    """One substream in a total order of columns; of several columns, everything is sorted in one task."""
    if len(order) == 1:
        named = ranked(df, order[0], "local_offset").withColumn("substream", F.lit(0))
    else:
        named = df.withColumns({"substream": F.lit(0), "local_offset": (F.row_number().over(Window.orderBy(*order)) - 1).cast("long")})
    return named, df.groupBy(F.lit(0).alias("substream")).agg(F.count("*").alias("rows"))


def ordinals(df: DataFrame, order: Sequence[str] | str | None) -> tuple[DataFrame, DataFrame]:
    """order: "file", "partition", a list of columns, or None for whichever of the first two the input allows."""
    if order is None:
        order = "file" if df.inputFiles() and _has_metadata(df) else "partition"
    if order == "file":
        return by_file(df)
    if order == "partition":
        return by_partition(df)
    return by_order(df, [order] if isinstance(order, str) else order)


def _has_metadata(df: DataFrame) -> bool:
    try:
        df.select("_metadata.row_index").schema  # noqa: B018
    except Exception as e:
        if "_metadata" in str(e) or "row_index" in str(e):
            return False
        raise
    return True


def substream_counts(counts: DataFrame) -> list[tuple[int, int]]:
    """The rows of each substream, on the driver: one number per file or split."""
    return [(r.substream, r.rows) for r in counts.orderBy("substream").collect()]


def with_positions(df: DataFrame, order: Sequence[str] | str | None = "file") -> DataFrame:
    """df with ``pos``, its place in the chained global stream."""
    return _positioned(df, order)[0]


def _positioned(df: DataFrame, order: Sequence[str] | str | None) -> tuple[DataFrame, int]:
    """df with pos, and its rows."""
    if order is None:
        order = "file" if df.inputFiles() and _has_metadata(df) else "partition"
    if order == "file":
        files = file_counts(df)
        spans = [(f, first) for (f, _), (_, first, _) in zip(files, weave.chained([(i, r) for i, (_, r) in enumerate(files)]), strict=True)]
        named = df.select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_i"))
        firsts = df.sparkSession.createDataFrame(spans, "_file string, _first long")
        return named.join(_sent(firsts, len(spans)), "_file").withColumn("pos", F.col("_first") + F.col("_i")).drop("_file", "_first", "_i"), sum(r for _, r in files)
    named, counts = ordinals(df, order)
    spans = weave.chained(substream_counts(counts))
    firsts = df.sparkSession.createDataFrame([x[:2] for x in spans], "substream int, _first long")
    out = named.join(_sent(firsts, len(spans)), "substream").withColumn("pos", F.col("_first") + F.col("local_offset"))
    return out.drop("substream", "local_offset", "_first"), max((x[2] for x in spans), default=0)


def at_positions(positions: DataFrame, gaps: DataFrame, expected: float) -> DataFrame:
    """Rows of positions(pos, ...) that a gap of gaps(k, slot, pos) accepts."""
    gaps = gaps.select("k", "slot", "pos")
    return positions.join(F.broadcast(gaps) if expected <= BROADCAST_GAPS else gaps.hint("merge"), "pos")


def execute_leases(named: DataFrame, leases: DataFrame, expected: float) -> DataFrame:
    """Rows of named(substream, local_offset, ...) that a gap of leases(k, slot, substream, local_offset) accepts."""
    leases = leases.select("k", "slot", "substream", "local_offset")
    leases = F.broadcast(leases) if expected <= BROADCAST_GAPS else leases.hint("merge")
    return named.join(leases, ["substream", "local_offset"])


def latest_per_slot(accepted: DataFrame, columns: Sequence[str]) -> DataFrame:
    """(slot, version, columns...): per slot the row of the highest k. Order of arrival and repeats do not matter."""
    row = F.max_by(F.struct(*columns), F.col("k")).alias("row")
    return accepted.groupBy("slot").agg(F.max("k").alias("version"), row).select("slot", "version", *(F.col("row")[c].alias(c) for c in columns))


def reservoir_sample(df: DataFrame, n: int, seed: int, order: Sequence[str] | str | None = "file", algo: str = "L", columns: Sequence[str] | None = None, weave_by: str = "chained", **given) -> DataFrame:
    """A uniform sample of min(n, rows) rows: (slot, version, columns...). Independent of the number of tasks.

    weave_by: ``chained``; ``paced`` with paces (a ``Pace`` per substream, by default all alike); ``trace`` with
    assignments(k, substream, skip); ``blocks`` with block (rows a turn), for substreams of equal length.
    """
    if n <= 0:
        raise ValueError("the sample size must be positive")
    columns, spark = list(columns or df.columns), df.sparkSession
    if weave_by == "chained":
        positions, total = _positioned(df, order)
        return latest_per_slot(at_positions(positions, skips.skip_list(spark, n, total, seed, algo), expected_insertions(n, total)), columns)
    named, counts = ordinals(df, order)
    streams = substream_counts(counts)
    total = sum(r for _, r in streams)
    if weave_by == "blocks":
        if len({r for _, r in streams}) > 1:
            raise ValueError("blocks in turn need substreams of equal length")
        number = {s: i for i, (s, _) in enumerate(streams)}
        turn = F.create_map(*chain.from_iterable((F.lit(s), F.lit(i)) for s, i in number.items()))[F.col("substream")] if len(number) <= 1_000 and list(number) != list(number.values()) else F.col("substream")
        positions = named.withColumn("pos", weave.block_position(turn, F.col("local_offset"), len(streams), given["block"]))
        return latest_per_slot(at_positions(positions, skips.skip_list(spark, n, total, seed, algo), expected_insertions(n, total)), columns)
    if weave_by == "paced":
        paces = given.get("paces") or [weave.Pace(r) for _, r in streams]
        run = weave.weave_paced(chain([0] * n, skips.gaps_of(algo)(n, seed)), paces, n)
        number = [s for s, _ in streams]
        slot_of: Callable[[int], int] = lambda k: k if k < n else rng.py_slot(seed, n, k - n)
        leases = run.accepted(spark, slot_of)
        if number != list(range(len(number))):
            leases = leases.withColumn("substream", F.element_at(F.array(*(F.lit(s) for s in number)), F.col("substream") + 1))
    elif weave_by == "trace":
        plan = weave.weave_trace(given["assignments"])
        slot = F.when(F.col("k") < n, F.col("k").cast("int")).otherwise(rng.slot(seed, n, F.col("k") - n))
        leases = plan.select("k", slot.alias("slot"), "substream", (F.col("start") + F.col("length") - 1).alias("local_offset"))
    else:
        raise ValueError("weave_by must be chained, paced, trace or blocks")
    return latest_per_slot(execute_leases(named, leases, expected_insertions(n, total)), columns)


def winners(spark: SparkSession, files: Sequence[tuple[str, int]], gaps: DataFrame) -> DataFrame:
    """(slot, version, file, row) of the rows of files (name, rows), one after another, that stay in the sample."""
    last = gaps.groupBy("slot").agg(F.max("k").alias("version"), F.max_by("pos", "k").alias("pos"))
    at = weave.located(spark, weave.chained([(i, r) for i, (_, r) in enumerate(files)]), last)
    names = spark.createDataFrame([(i, f) for i, (f, _) in enumerate(files)], "substream int, file string")
    return at.join(_sent(names, len(files)), "substream").select("slot", "version", "file", (F.col("pos") - F.col("first")).alias("row"))


def read_winners(spark: SparkSession, found: DataFrame, schema, columns: Sequence[str]) -> DataFrame:
    """The rows (slot, version, columns...) that winners() names, from their own files only."""
    files = [r.file for r in found.select("file").distinct().collect()]
    if not files:
        empty = spark.createDataFrame([], schema)
        return empty.select(F.lit(0).alias("slot"), F.lit(0).cast("long").alias("version"), *columns)
    wide = spark.read.schema(schema).parquet(*files).select("*", F.col("_metadata.file_path").alias("_file"), F.col("_metadata.row_index").alias("_row"))
    return wide.join(F.broadcast(found.withColumnsRenamed({"file": "_file", "row": "_row"})), ["_file", "_row"]).select("slot", "version", *columns)


def late_materialized(spark: SparkSession, path: str, n: int, seed: int) -> DataFrame:
    """The same sample of a Parquet table, deciding on row numbers alone and then reading wide columns of the winners'
    files only."""
    base = spark.read.parquet(path)
    files = file_counts(base)
    gaps = skips.skip_list(spark, n, sum(r for _, r in files), seed)
    return read_winners(spark, winners(spark, files, gaps), base.schema, base.columns)


def tee(df: DataFrame, n: int, seed: int, measures: Sequence[Column], locators: Sequence[str], algo: str = "L") -> DataFrame:
    """One pass that aggregates all rows and picks what enters the sample: (k, slot, measures..., locators...).

    Each insertion is a row with its gap's number k; all other rows are one row without slot, with k = -1. Sums and
    counts of all rows are those over all groups. Rows are picked by numbers that locate them (``locators``), so that
    everything stays in one generated loop; the rows of the sample are those of the highest k of each slot. This is
    sampling beside other work on the same rows."""
    positions, total = _positioned(df, "file")
    return tee_positions(positions, skips.skip_list(df.sparkSession, n, total, seed, algo), measures, locators)


def tee_positions(positions: DataFrame, gaps: DataFrame, measures: Sequence[Column], locators: Sequence[str]) -> DataFrame:
    """The same for rows that have their pos; the gaps go to every task."""
    both = positions.join(F.broadcast(gaps.select("k", "slot", "pos")), "pos", "left")
    return both.groupBy(F.coalesce("k", F.lit(-1)).alias("k")).agg(F.max("slot").alias("slot"), *measures, *(F.max(F.when(F.col("k").isNotNull(), F.col(c))).alias(c) for c in locators))


def sql_sample(table: str, n: int, seed: int, name: str = "smp", rows: str | None = None, algo: str = "L") -> str:
    """CTEs that end in ``name``(slot, version, columns...); rows: SQL that gives pos and the columns."""
    rows = rows or f"select (row_number() over () - 1)::bigint pos, * from {table}"
    return f"""{name}_t as materialized ({rows}),
{(skips.sql_skip_list_z if algo == "Z" else skips.sql_skip_list)(n, seed, f"select count(*) from {name}_t", f"{name}_s")},
{name}_l as (select slot, max(k) k from {name}_s group by slot),
{name} as (select l.slot, l.k as version, t.* exclude (pos) from {name}_l l join {name}_s s on s.k = l.k join {name}_t t on t.pos = s.pos)"""
