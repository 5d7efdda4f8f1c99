"""Gap lists: which positions of a stream enter a sample of size n, and in which slot.

A gap list is a small relation (k, skip, pos, slot). It depends on the sample size and the seed, never on the data.
Four generators agree in distribution: per-row decisions (R), inversion by sequential search (X), rejection (Z) and
running products (L), which is the default. Lists of up to ``LOCAL_GAPS`` rows, whatever the length of the stream, are
made at once; longer ones of L are columns over a range, longer ones of R, X and Z stream out of one task in blocks.
A list can be continued from a ``Place``, so that a batch of a stream costs its own gaps only.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from weavesample.functions import rng
from weavesample.functions.formulas import gaps_needed, gaps_needed_from

SCHEMA = "k long, skip long, pos long, slot int"
#: Gap lists of up to so many rows are made on the driver (about 10 microseconds a row).
LOCAL_GAPS = 50_000


def fill_rows(spark: SparkSession, n: int, total: int | None = None) -> DataFrame:
    """The first n positions go to slots 0..n-1 with gaps of 0."""
    if n <= 0:
        raise ValueError("the sample size must be positive")
    rows = n if total is None else min(n, total)
    return spark.range(rows).select(F.col("id").alias("k"), F.lit(0).cast("long").alias("skip"), F.col("id").alias("pos"), F.col("id").cast("int").alias("slot"))


def running_sum(df: DataFrame, value: str, order: str, out: str, count: int, first: int = 0, block: int = 100_000) -> DataFrame:
    """Running sum of value by a dense order of ``count`` numbers; in blocks where there are many, so that no task has all."""
    if count <= block:
        return df.withColumn(out, F.sum(value).over(Window.orderBy(order).rowsBetween(Window.unboundedPreceding, 0)))
    df = df.withColumn("_block", F.floor(F.col(order) / block))
    within = df.withColumn("_in", F.sum(value).over(Window.partitionBy("_block").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)))
    totals = df.groupBy("_block").agg(F.sum(value).alias("_t"))
    before = totals.select("_block", F.coalesce(F.sum("_t").over(Window.orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_before"))
    return within.join(F.broadcast(before), "_block").withColumn(out, F.col("_before") + F.col("_in")).drop("_block", "_in", "_before")


def log_rest(w: Column) -> Column:
    """ln(1 - w), by its series where w is tiny."""
    return F.when(w < 1e-8, -w - w * w / 2).otherwise(F.ln(1 - w))


def gaps_l(spark: SparkSession, n: int, total: int, seed: int, first: int = 0, ln_w: float = 0.0, pos: int | None = None) -> DataFrame:
    """Gaps after the fill from number ``first`` on, by running products of uniforms; both sums go by gap number.

    ln_w and pos carry the sums over earlier gaps, so a list can be continued.
    """
    start = n - 1 if pos is None else pos
    # From a position on, the odds per row are n over the position, whatever came before.
    count = gaps_needed_from(n, start + 1, total)
    rows = spark.range(first, first + count).select(F.col("id").alias("j"))
    rows = rows.withColumns({"_lw": F.ln(rng.uniform(seed, "w", "j")), "_ls": F.ln(rng.uniform(seed, "s", "j"))})
    rows = running_sum(rows, "_lw", "j", "_sw", count, first)
    rows = rows.withColumn("ln_w", F.col("_sw") + F.lit(ln_w))
    # A gap beyond the stream ends the list, however long it is.
    gap = F.least(F.col("_ls") / log_rest(F.exp(F.col("ln_w") / n)), F.lit(float(total)))
    rows = rows.withColumn("skip", F.floor(gap).cast("long"))
    rows = running_sum(rows.withColumn("_step", F.col("skip") + 1), "_step", "j", "_to", count, first)
    rows = rows.select((F.col("j") + n).alias("k"), "skip", (F.col("_to") + start).alias("pos"), rng.slot(seed, n, F.col("j")).alias("slot"), "ln_w")
    return rows.where(F.col("pos") < total)


@dataclass(frozen=True)
class Place:
    """Where a list stands: the next gap after the fill, the sum of the logarithms before it, the last position taken."""

    j: int = 0
    ln_w: float = 0.0
    pos: int | None = None


def walk_l(n: int, seed: int, place: Place = Place()) -> Iterator[tuple[int, Place]]:
    """The endless running products, gap by gap: each gap after the fill, and the place behind it."""
    ln_w, j, pos = place.ln_w, place.j, n - 1 if place.pos is None else place.pos
    while True:
        ln_w += math.log(rng.py_uniform(seed, "w", j))
        w = math.exp(ln_w / n)
        rest = -w - w * w / 2 if w < 1e-8 else math.log(1 - w)
        gap = math.floor(math.log(rng.py_uniform(seed, "s", j)) / rest)
        j, pos = j + 1, pos + gap + 1
        yield gap, Place(j, ln_w, pos)


def gaps_of(algo: str) -> Callable[[int, int], Iterator[int]]:
    """The endless gaps after the fill, by (n, seed)."""
    if algo == "L":
        return lambda n, seed: (gap for gap, _ in walk_l(n, seed))
    return {"X": gaps_x, "Z": gaps_z, "R": gaps_r}[algo]


def entries(n: int, total: int, seed: int, algo: str = "L") -> Iterator[tuple[int, int, int, int]]:
    """(k, skip, pos, slot) of every gap that ends within a stream of ``total`` rows, fill included."""
    yield from ((i, 0, i, i) for i in range(min(n, total)))
    pos = n - 1
    if total > n:
        for j, gap in enumerate(gaps_of(algo)(n, seed)):
            pos += gap + 1
            if pos >= total:
                return
            yield n + j, gap, pos, rng.py_slot(seed, n, j)


def skip_list(spark: SparkSession, n: int, total: int, seed: int, algo: str = "L", local: int = LOCAL_GAPS) -> DataFrame:
    """The gap list for a stream of ``total`` rows, fill included: (k, skip, pos, slot)."""
    if n <= 0:
        raise ValueError("the sample size must be positive")
    if min(n, total) + gaps_needed(n, total) <= local:
        return spark.createDataFrame(list(entries(n, total, seed, algo)), SCHEMA)
    if algo == "L":
        return fill_rows(spark, n, total).unionByName(gaps_l(spark, n, total, seed).drop("ln_w"))

    def run(batches):
        import itertools

        import pyarrow as pa

        for _ in batches:
            rows = entries(n, total, seed, algo)
            while block := list(itertools.islice(rows, 1 << 16)):
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*block, strict=True), (pa.int64(), pa.int64(), pa.int64(), pa.int32()), strict=True)], names=["k", "skip", "pos", "slot"])

    return spark.range(0, 1, 1, 1).mapInArrow(run, SCHEMA)


def continued(spark: SparkSession, n: int, seed: int, seen: int, more: int, place: Place) -> tuple[DataFrame, Place]:
    """The part (k, skip, pos, slot) of the list for positions seen..seen+more-1, and where it then stands."""
    upto, start = seen + more, n - 1 if place.pos is None else place.pos
    if upto <= n:
        return spark.createDataFrame([(i, 0, i, i) for i in range(seen, upto)], SCHEMA), place
    if min(n, more) + gaps_needed(max(n, start + 1), upto) <= LOCAL_GAPS:
        rows = [(i, 0, i, i) for i in range(seen, min(n, upto))]
        for gap, behind in walk_l(n, seed, place):
            if behind.pos >= upto:
                break
            rows.append((n + behind.j - 1, gap, behind.pos, rng.py_slot(seed, n, behind.j - 1)))
            place = behind
        return spark.createDataFrame(rows, SCHEMA), place
    rest = gaps_l(spark, n, upto, seed, place.j, place.ln_w, start)
    last = rest.agg(F.max(F.struct("k", "ln_w", "pos"))).first()[0]
    fill = fill_rows(spark, n).where(F.col("pos") >= seen)
    return fill.unionByName(rest.drop("ln_w")), place if last is None else Place(last.k - n + 1, last.ln_w, last.pos)


def gaps_r(n: int, seed: int) -> Iterator[int]:
    """Gaps of the per-row method: every position is decided by a draw of its own."""
    pos, gap = n, 0
    while True:
        if rng.py_uniform(seed, "r", pos) < n / (pos + 1):
            yield gap
            gap = 0
        else:
            gap += 1
        pos += 1


def gaps_x(n: int, seed: int) -> Iterator[int]:
    """Inversion: lengthen the gap while the odds of one even longer still exceed the draw."""
    seen, j = n, 0
    while True:
        u = rng.py_uniform(seed, "s", j)
        gap, longer = 0, 1 - n / (seen + 1)
        while longer > u:
            gap += 1
            longer *= 1 - n / (seen + 1 + gap)
        yield gap
        seen += gap + 1
        j += 1


#: The position, in sample sizes, from which rejection beats sequential search (published advice).
SWITCH = 22


def _ln_longer(n: int, seen: int, gap: int) -> float:
    """Log odds of a gap above ``gap`` after ``seen`` rows: a ratio of factorials."""
    return math.lgamma(seen + 1) - math.lgamma(seen + 1 - n) + math.lgamma(seen + gap + 2 - n) - math.lgamma(seen + gap + 2)


def _ln_low(n: int, seen: int, gap: int) -> float:
    """A lower bound of the log odds of a gap of ``gap``: each of its n + 1 factors is at least the first."""
    return math.log(n / (seen + 1)) + (n + 1) * math.log((seen - n + 1) / (seen + gap - n + 1))


def gaps_z(n: int, seed: int) -> Iterator[int]:
    """Rejection: draw from a continuous envelope, accept by the ratio to the exact odds.

    With t rows seen, x = t(v^(-1/n) - 1) has density (n/(t+x)) (t/(t+x))^n, and the odds of a gap s stay below
    c = (t+1)/(t-n+1) times that density on [s, s+1). Early positions go by sequential search.
    """
    seen, j, search = n, 0, gaps_x(n, seed)
    while seen <= SWITCH * n:
        gap = next(search)
        yield gap
        seen, j = seen + gap + 1, j + 1
    while True:
        for attempt in range(1 << 30):
            v, u = rng.py_uniform(seed, "z", j * 1000 + 2 * attempt), rng.py_uniform(seed, "z", j * 1000 + 2 * attempt + 1)
            x = seen * (math.exp(-math.log(v) / n) - 1)
            gap = int(x)
            ln_density = math.log(n / (seen + x)) + n * math.log(seen / (seen + x))
            bound = math.log((seen + 1) / (seen - n + 1))
            # A lower bound of the odds that needs no factorials settles most draws.
            if math.log(u) + bound + ln_density <= _ln_low(n, seen, gap):
                break
            ln_exact = math.log(n / (seen + 1 - n + gap)) + _ln_longer(n, seen, gap)
            if math.log(u) + bound + ln_density <= ln_exact:
                break
        yield gap
        seen, j = seen + gap + 1, j + 1


def accepted_r(positions: DataFrame, n: int, seed: int) -> DataFrame:
    """The per-row method on (pos, ...): rows whose own draw accepts them, with k and slot."""
    hit = (F.col("pos") < n) | (rng.uniform(seed, "r", "pos") < F.lit(float(n)) / (F.col("pos") + 1))
    slot = F.when(F.col("pos") < n, F.col("pos").cast("int")).otherwise(rng.slot(seed, n, "pos"))
    return positions.where(hit).withColumns({"k": F.col("pos"), "slot": slot})


def decisions_to_skips(df: DataFrame) -> DataFrame:
    """(pos, accepted) to (idx, skip): the rows passed over before each accepted one."""
    w = Window.orderBy("pos")
    hits = df.where("accepted").select("pos", (F.row_number().over(w) - 1).cast("long").alias("idx"), (F.col("pos") - F.coalesce(F.lag("pos").over(w), F.lit(-1)) - 1).alias("skip"))
    return hits.select("idx", "skip")


def skips_to_decisions(df: DataFrame) -> DataFrame:
    """(idx, skip) to (pos, accepted)."""
    end = F.sum(F.col("skip") + 1).over(Window.orderBy("idx").rowsBetween(Window.unboundedPreceding, 0)) - 1
    ends = df.select(end.alias("end"), "skip")
    return ends.select(F.explode(F.sequence(F.col("end") - F.col("skip"), F.col("end"))).alias("pos"), "end").select("pos", (F.col("pos") == F.col("end")).alias("accepted"))


def sql_skip_list(n: int, seed: int, total: str, name: str = "skips") -> str:
    """CTEs that end in ``name``(k, skip, pos, slot) for a stream of ``total`` rows (an SQL expression)."""
    p = f"{name}_"
    return f"""{p}n as (select ({total})::bigint total),
{p}j as (select unnest(range(0, (select case when total <= {n} then 0 else ceil({n} * ln(total / {n}) * 1.5 + 400)::bigint end from {p}n))) j),
{p}d as (select j, ln({rng.sql_uniform(seed, "w", "j")}) lw, ln({rng.sql_uniform(seed, "s", "j")}) ls from {p}j),
{p}w as (select j, ls, exp(sum(lw) over (order by j rows unbounded preceding) / {n}) w from {p}d),
{p}g as (select j, floor(ls / case when w < 1e-8 then -w - w * w / 2 else ln(1 - w) end)::bigint skip from {p}w),
{p}p as (select j, skip, ({n - 1} + sum(skip + 1) over (order by j rows unbounded preceding))::bigint pos from {p}g),
{name} as (select i k, 0::bigint skip, i pos, i::int slot from (select unnest(range(0, (select least({n}, total) from {p}n))) i)
  union all select j + {n} k, skip, pos, {rng.sql_slot(seed, n, "j")} slot from {p}p where pos < (select total from {p}n))"""


def sql_skip_list_z(n: int, seed: int, total: str, name: str = "skips_z") -> str:
    """Recursive CTEs that end in ``name``(k, skip, pos, slot) by search and rejection, one try a step."""
    z = lambda i: rng.sql_uniform(seed, "z", f"j * 1000 + 2 * tries + {i}")
    longer = "lgamma(seen + 1) - lgamma(seen + 1 - {n}) + lgamma(seen + gap + 2 - {n}) - lgamma(seen + gap + 2)".format(n=n)
    return f"""{name}_n as (select ({total})::bigint total),
{name}_w(seen, j, tries, gap, odds, hit, ends) as (
  select {n}::bigint, 0::bigint, 0::bigint, 0::bigint, 1 - {n}.0::double / {n + 1}, false, -1::bigint
  union all
  select case when ok then seen + gap + 1 else seen end, case when ok then j + 1 else j end, case when ok then 0 else tries + 1 end,
    case when ok or far then 0 else gap + 1 end, case when ok then 1 - {n}.0::double / (seen + gap + 2) else odds * (1 - {n}.0::double / (seen + gap + 2)) end, ok, seen + gap
  from (select seen, j, tries, far, odds, gap, case when far then ln(u) + ln((seen + 1) / (seen - {n - 1})::double) + ln({n} / (seen + x)) + {n} * ln(seen / (seen + x)) <= ln({n} / (seen + 1 - {n} + gap)::double) + {longer} else odds <= u end ok
    from (select seen, j, tries, odds, far, u, x, case when far then floor(x)::bigint else gap end gap
      from (select *, seen > {SWITCH * n} far, case when seen > {SWITCH * n} then {z(1)} else {rng.sql_uniform(seed, "s", "j")} end u, seen * (exp(-ln({z(0)}) / {n}) - 1) x from {name}_w where seen < (select total from {name}_n)))) ),
{name} as (select i k, 0::bigint skip, i pos, i::int slot from (select unnest(range(0, (select least({n}, total) from {name}_n))) i)
  union all select j + {n - 1} k, ends - coalesce(lag(ends) over (order by j), {n - 1}) - 1 skip, ends pos, {rng.sql_slot(seed, n, "j - 1")} slot from {name}_w, {name}_n where hit and ends < total)"""
