"""Weaving: how gaps are dealt to substreams, which defines one imagined global stream.

A lease says which stretch of which substream a gap covers: (k, substream, start, length, completes). Positions of
the global stream are never materialised; a substream's rows know theirs as offset plus ordinal.
"""

from __future__ import annotations

import bisect
import heapq
import math
import warnings
from collections.abc import Callable, Iterable, Sequence
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Spans up to this number are sent to every task.
BROADCAST_SPANS = 1_000_000
LEASES = "k long, substream int, start long, length long, completes boolean"


def chained(counts: Sequence[tuple[int, int]]) -> list[tuple[int, int, int]]:
    """(substream, rows) to (substream, first, beyond): substreams one after another."""
    out, total = [], 0
    for sub, rows in counts:
        out.append((int(sub), total, total + int(rows)))
        total += int(rows)
    return out


def located(spark: SparkSession, spans: Sequence[tuple[int, int, int]], points: DataFrame, pos: str = "pos") -> DataFrame:
    """points(pos, ...) with the substream and ``first`` of the span (substream, first, beyond) that holds each.

    Positions and spans meet by equality in cells as wide as a span on average, so a span is filed twice on average and
    no position is compared with more than the spans of its cell. Spans in one table are small: one row per file or split.
    """
    spans = [x for x in spans if x[1] < x[2]]
    total = max((x[2] for x in spans), default=0)
    width = max(1, total // max(1, len(spans)))
    table = spark.createDataFrame(spans, "substream int, first long, beyond long")
    cells = F.sequence(F.floor(F.col("first") / width), F.floor((F.col("beyond") - 1) / width))
    filed = table.withColumn("_cell", F.explode(cells))
    filed = F.broadcast(filed) if len(spans) <= BROADCAST_SPANS else filed
    near = points.where((F.col(pos) >= 0) & (F.col(pos) < total)).withColumn("_cell", F.floor(F.col(pos) / width)).join(filed, "_cell")
    return near.where((F.col(pos) >= F.col("first")) & (F.col(pos) < F.col("beyond"))).drop("_cell", "beyond")


def weave_chained(spark: SparkSession, counts: Sequence[tuple[int, int]], skips: DataFrame) -> DataFrame:
    """Substreams one after another; what is left of a gap goes on in the next. Equals a run with one active thread.

    Only the end of each gap matters to the sample, so the result is (k, slot, pos, substream, local_offset).
    """
    return located(spark, chained(counts), skips).select("k", "slot", "pos", "substream", (F.col("pos") - F.col("first")).alias("local_offset"))


def weave_trace(assignments: DataFrame) -> DataFrame:
    """(k, substream, skip) to the stretches of substream and global stream that each gap covers."""
    size = F.col("skip") + 1
    before = Window.orderBy("k").rowsBetween(Window.unboundedPreceding, -1)
    own = Window.partitionBy("substream").orderBy("k").rowsBetween(Window.unboundedPreceding, -1)
    return assignments.select("k", "substream", F.coalesce(F.sum(size).over(own), F.lit(0)).alias("start"), size.alias("length"), F.coalesce(F.sum(size).over(before), F.lit(0)).alias("pos"))


def trace_rows(plan: DataFrame) -> DataFrame:
    """Every covered row of a traced plan: (substream, local_offset, pos, accepted)."""
    rows = plan.select("k", "substream", "start", "length", "pos", F.explode(F.sequence(F.lit(0).cast("long"), F.col("length") - 1)).alias("i"))
    return rows.select("substream", (F.col("start") + F.col("i")).alias("local_offset"), (F.col("pos") + F.col("i")).alias("pos"), (F.col("i") == F.col("length") - 1).alias("accepted"))


def block_position(substream: Column, local_offset: Column, substreams: int, block: int) -> Column:
    """Global position when substreams of equal length take turns, a block at a time."""
    return F.floor(local_offset / block) * (block * substreams) + substream * block + local_offset % block


@dataclass
class Pace:
    """A thread's substream: rows it will see, rows per unit of time, and when it starts and stops."""

    rows: int
    speed: float = 1.0
    start: float = 0.0
    stop: float = math.inf


@dataclass
class Paced:
    leases: list[tuple[int, int, int, int, bool]] = field(default_factory=list)
    finished: list[tuple[int, int, float]] = field(default_factory=list)
    pending: list[tuple[int, int]] = field(default_factory=list)
    gets: int = 0
    returns: int = 0

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.leases, LEASES)

    def accepted(self, spark: SparkSession, slot_of: Callable[[int], int]) -> DataFrame:
        """(k, slot, substream, local_offset) of the rows at the ends of the gaps that were run to their ends."""
        rows = [(k, slot_of(k), t, start + took - 1) for k, t, start, took, done in self.leases if done]
        return spark.createDataFrame(rows, "k long, slot int, substream int, local_offset long")

    def discarded(self, slot_of: Callable[[int], int]) -> list[int]:
        """The gaps whose rows came too late: their slot already held a row of a higher number."""
        held: dict[int, int] = {}
        out = []
        for k, _, _ in self.finished:
            s = slot_of(k)
            if held.get(s, -1) > k:
                out.append(k)
            else:
                held[s] = k
        return out


def weave_paced(skips: Iterable[int], paces: Sequence[Pace], n: int | None = None) -> Paced:
    """Threads with speeds ask for a gap when they finish one, and give the rest of it back when they end.

    skips may be endless: gaps are drawn as threads ask for them. The simulation jumps from event to event, and events at
    one time go by kind and thread. Gaps that are left open at the end are reported as pending; with
    many threads for a small sample they bend the sample, of which a warning tells.
    """
    if n is not None and len(paces) * 10 > n:
        warnings.warn("more threads than a tenth of the sample size: unfinished gaps may favour early rows", stacklevel=2)
    out, fresh, source = Paced(), 0, iter(skips)
    returned: list[tuple[int, int]] = []
    # Events: time, kind (0 give back, 1 finish a gap, 2 start), thread, gap, rows taken, rows the gap still wants.
    events = [(p.start, 2, t, -1, 0, 0) for t, p in enumerate(paces)]
    heapq.heapify(events)
    done = [0] * len(paces)
    while events:
        now, kind, t, k, took, wants = heapq.heappop(events)
        p = paces[t]
        if kind != 2:
            out.leases.append((k, t, done[t], took, kind == 1))
            done[t] += took
            if kind == 0:
                returned.append((k, wants - took))
                out.returns += 1
                continue
            out.finished.append((k, t, now))
        if returned:
            k, wants = returned.pop()
        elif (gap := next(source, None)) is not None:
            k, wants, fresh = fresh, gap + 1, fresh + 1
        else:
            continue
        out.gets += 1
        able = min(p.rows - done[t], int((min(p.stop, 1e18) - now) * p.speed) if math.isfinite(p.stop) else p.rows)
        able = max(0, able)
        full = able >= wants
        took = wants if full else able
        heapq.heappush(events, (now + took / p.speed, 1 if full else 0, t, k, took, wants))
    out.pending = returned
    return out


def locate(pos: int, firsts: Sequence[int]) -> int:
    """The substream that holds a global position, substreams standing one after another."""
    return bisect.bisect_right(firsts, pos) - 1
