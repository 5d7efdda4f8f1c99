"""Updates and deletes of sampled relations.

A deleted row leaves a pending entry: a vacancy where it was sampled, else one insert to pass over. Later inserts
serve pending entries first, in order; an insert that fills a vacancy inherits its slot and version, and inserts that
serve entries do not advance the gap list. Once all entries are served the sample is uniform again, provided that
being deleted does not depend on being sampled.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from weavesample.functions import rng
from weavesample.operators import sampler, skips

PENDING = "seq long, kind string, slot int, version long"


@dataclass
class DeletionReport:
    vacancies: int
    passes: int
    served: int

    @property
    def pending(self) -> int:
        return self.vacancies + self.passes - self.served


def normalized(log: DataFrame, key: str, seq: str = "seq", op: str = "op") -> DataFrame:
    """A change log with one entry per key: its first and last operation decide what remains of a batch.

    op is I, U or D. Insert then delete cancels; insert then update is an insert of the last row; delete then
    insert is both. The result keeps the last row's columns, with ``op`` and ``deletes_before``.
    """
    w = Window.partitionBy(key)
    first = F.min_by(op, seq).over(w)
    last = F.row_number().over(w.orderBy(F.desc(seq)))
    one = log.withColumns({"_first": first, "_last": last}).where("_last = 1")
    out = one.where(~((F.col("_first") == "I") & (F.col(op) == "D")))
    kind = F.when((F.col("_first") == "I") & (F.col(op) == "U"), "I").otherwise(F.col(op))
    replaced = (F.col("_first") == "D") & (F.col(op) != "D")
    return out.withColumn("deletes_before", replaced).withColumn(op, F.when(replaced, "I").otherwise(kind)).drop("_first", "_last")


def apply_updates(sample: DataFrame, updates: DataFrame, key: str) -> DataFrame:
    """Sampled rows take the values of updates(key, columns...); slot and version stay."""
    columns = [c for c in sample.columns if c not in ("slot", "version", key)]
    new = updates.select(key, F.struct(*(c for c in columns if c in updates.columns)).alias("_new"))
    hit = new.join(F.broadcast(sample.select(key)), key, "left_semi")
    out = sample.join(F.broadcast(hit), key, "left")
    value = lambda c: F.when(F.col("_new").isNotNull(), F.col("_new")[c]).otherwise(F.col(c)) if c in updates.columns else F.col(c)
    return out.select("slot", "version", *(key if c == key else value(c).alias(c) for c in sample.columns if c not in ("slot", "version")))


def apply_deletes(sample: DataFrame, deletes: DataFrame, key: str, seq: str) -> tuple[DataFrame, DataFrame]:
    """(the sample without deleted rows, pending entries) for deletes(key, seq); every key must exist in the relation."""
    held = F.broadcast(sample.select(key, "slot", "version"))
    gone = deletes.select(key, F.col(seq).cast("long").alias("seq")).join(held, key, "left")
    pending = gone.select("seq", F.when(F.col("slot").isNotNull(), "vacancy").otherwise("pass").alias("kind"), "slot", "version")
    # Only the n keys of the sample are sent around; of the deletes, those among them come back.
    hit = deletes.select(key).join(F.broadcast(sample.select(key)), key, "left_semi")
    return sample.join(F.broadcast(hit), key, "left_anti").select(*sample.columns), pending


def settle_deletions(sample: DataFrame, pending: DataFrame, inserts: DataFrame, seq: str, mode: str = "fifo", seed: int = 0) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(sample, still pending, inserts left for the gap list); inserts in the order of seq.

    ``fifo`` pairs the i-th insert with the i-th entry. ``random`` fills a vacancy with the odds of its share among
    all entries, whichever came first.
    """
    count = pending.count()
    if mode == "random":
        drawn = pending.withColumn("_draw", rng.digits(seed, "d", "seq"))
        entries = sampler.ranked(drawn, "_draw", "_rank").drop("_draw")
    else:
        entries = sampler.ranked(pending, "seq", "_rank")
    ranked = sampler.ranked(inserts, seq, "_rank")
    serving = ranked.where(F.col("_rank") < count)
    pairs = serving.join(entries.select("_rank", "kind", "slot", "version"), "_rank")
    columns = [c for c in sample.columns if c not in ("slot", "version")]
    filled = sample.unionByName(pairs.where("kind = 'vacancy'").select("slot", "version", *columns))
    left = entries.join(serving.select("_rank"), "_rank", "left_anti").drop("_rank")
    return filled, left, ranked.where(F.col("_rank") >= count).drop("_rank")


def report(pending: DataFrame, inserts: int) -> DeletionReport:
    c = pending.agg(F.count_if(F.col("kind") == "vacancy"), F.count_if(F.col("kind") == "pass")).first()
    return DeletionReport(c[0], c[1], min(inserts, c[0] + c[1]))


def continue_sample(sample: DataFrame, n: int, seen: int, seed: int, inserts: DataFrame, order: str, columns: Sequence[str], place: skips.Place | None = None) -> tuple[DataFrame, int, skips.Place]:
    """The sample after further inserts, the rows that have then advanced the gap list, and where the list stands.

    ``seen`` rows have advanced it before, which left it at ``place``; without a place the list is walked from its start.
    """
    spark = inserts.sparkSession
    more = inserts.count()
    if place is None:
        place = skips.continued(spark, n, seed, 0, seen, skips.Place())[1]
    gaps, place = skips.continued(spark, n, seed, seen, more, place)
    rows = sampler.ranked(inserts, order, "pos", seen)
    gaps = gaps.select("pos", F.col("k").alias("version"), "slot")
    hit = rows.join(F.broadcast(gaps) if min(n, more) + n <= sampler.BROADCAST_GAPS else gaps.hint("merge"), "pos").select("slot", "version", *columns)
    both = sample.select("slot", "version", *columns).unionByName(hit)
    row = F.max_by(F.struct(*columns), F.col("version")).alias("row")
    out = both.groupBy("slot").agg(F.max("version").alias("version"), row).select("slot", "version", *(F.col("row")[c].alias(c) for c in columns))
    return out, seen + more, place
