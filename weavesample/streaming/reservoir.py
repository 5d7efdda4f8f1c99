"""A sample that follows a stream: state in versioned folders, one atomic step per micro-batch.

The state is the sample, the number of rows seen, where the gap list stands and the last batch id. Draws are addressed by
gap number, so a batch makes its own gaps only, and a replayed batch changes nothing. Order inside a batch is by a
column, never by arrival at a task. A new version of the sample is written to its own folder first and becomes current
with its one-row state folder, whose write is committed as a whole; versions before the last one are then removed.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.operators import maintenance, skips

STATE = "batch_id long, seen long, n int, seed long, j long, ln_w double, pos long"


@dataclass
class State:
    batch_id: int
    seen: int
    n: int
    seed: int
    place: skips.Place = skips.Place()


class ReservoirSink:
    """foreachBatch target: ``stream.writeStream.foreachBatch(sink.foreach_batch)``."""

    def __init__(self, spark: SparkSession, path: str, n: int, seed: int, order: str, columns: Sequence[str]):
        self.spark, self.path, self.n, self.seed, self.order, self.columns = spark, path.rstrip("/"), n, seed, order, list(columns)

    def _fs(self):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), path

    def _versions(self, kind: str) -> list[int]:
        """The batch ids of which a whole folder of a kind exists."""
        fs, path = self._fs()
        if not fs.exists(path):
            return []
        names = [f.getPath() for f in fs.listStatus(path) if f.getPath().getName().startswith(f"{kind}-")]
        done = self.spark._jvm.org.apache.hadoop.fs.Path
        return sorted(int(p.getName().rsplit("-", 1)[1]) for p in names if fs.exists(done(p, "_SUCCESS")))

    def state(self) -> State:
        if not (known := self._versions("state")):
            return State(-1, 0, self.n, self.seed)
        r = self.spark.read.schema(STATE).parquet(f"{self.path}/state-{known[-1]:012d}").first()
        return State(r.batch_id, r.seen, r.n, r.seed, skips.Place(r.j, r.ln_w, r.pos))

    def _forget(self, before: int) -> None:
        fs, _ = self._fs()
        for kind in ("state", "sample"):
            for v in self._versions(kind):
                if v < before:
                    fs.delete(self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{kind}-{v:012d}"), True)

    def sample(self) -> DataFrame | None:
        s = self.state()
        return None if s.batch_id < 0 else self.spark.read.parquet(f"{self.path}/sample-{s.batch_id:012d}")

    def foreach_batch(self, batch: DataFrame, batch_id: int) -> None:
        s = self.state()
        if batch_id <= s.batch_id:
            return
        if (s.n, s.seed) != (self.n, self.seed):
            raise ValueError("the stored sample has another size or seed")
        old = self.sample()
        if old is not None and set(old.columns) != {"slot", "version", *self.columns}:
            raise ValueError("the stored sample has other columns")
        rows = batch.select(*self.columns)
        empty = self.spark.createDataFrame([], rows.schema).select(F.lit(0).alias("slot"), F.lit(0).cast("long").alias("version"), *self.columns)
        new, seen, place = maintenance.continue_sample(old if old is not None else empty, self.n, s.seen, self.seed, rows, self.order, self.columns, s.place)
        new.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/sample-{batch_id:012d}")
        now = self.spark.createDataFrame([(batch_id, seen, self.n, self.seed, place.j, place.ln_w, place.pos)], STATE)
        now.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/state-{batch_id:012d}")
        self._forget(s.batch_id)


def batches_sample(batches: Sequence[DataFrame], n: int, seed: int, order: str, columns: Sequence[str]) -> DataFrame:
    """The sample after a sequence of batches, one after another, as one plan; equals the one-shot sample."""
    sample, seen, place = None, 0, skips.Place()
    for b in batches:
        rows = b.select(*columns)
        if sample is None:
            sample = rows.limit(0).select(F.lit(0).alias("slot"), F.lit(0).cast("long").alias("version"), *columns)
        sample, seen, place = maintenance.continue_sample(sample, n, seen, seed, rows, order, columns, place)
    return sample


def windowed_counts(events: DataFrame, time: str, width: str, slide: str | None = None, lateness: str | None = None) -> DataFrame:
    """Events per tumbling or sliding window; with lateness, a watermark bounds the state."""
    e = events.withWatermark(time, lateness) if lateness else events
    w = F.window(time, width, slide) if slide else F.window(time, width)
    return e.groupBy(w.alias("w")).agg(F.count("*").alias("events")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "events")


def session_counts(events: DataFrame, time: str, key: str, gap: str, lateness: str | None = None) -> DataFrame:
    e = events.withWatermark(time, lateness) if lateness else events
    return e.groupBy(F.session_window(time, gap).alias("w"), key).agg(F.count("*").alias("events")).select(key, F.col("w.start").alias("start"), "events")


def stateful_strata(events: DataFrame, key: str, order: str, n: int, seed: int) -> DataFrame:
    """A reservoir per key over a stream: state is the count and n (slot, version, id) entries per key.

    Emits the whole reservoir of every key that a batch touched; decisions are those of the batch operator.
    """
    import pandas as pd

    from weavesample.functions import rng

    schema = f"{key} string, slot int, version long, {order} long"

    def update(k, frames, state):
        count, slots = state.get if state.exists else (0, "")
        held = {int(a): (int(b), int(c)) for a, b, c in (x.split(":") for x in slots.split(",") if x)}
        rows = pd.concat(list(frames)).sort_values(order)
        for row_id in rows[order].tolist():
            address = f"{k[0]}/{count}"
            if count < n:
                held[count] = (count, row_id)
            elif rng.py_uniform(seed, "r", address) < n / (count + 1):
                held[rng.py_digits(seed, "j", address) % n] = (count, row_id)
            count += 1
        state.update((count, ",".join(f"{a}:{b}:{c}" for a, (b, c) in sorted(held.items()))))
        yield pd.DataFrame([(k[0], a, b, c) for a, (b, c) in sorted(held.items())], columns=[key, "slot", "version", order])

    return events.groupBy(key).applyInPandasWithState(update, schema, "count long, slots string", "update", "NoTimeout")


__all__ = ["ReservoirSink", "State", "batches_sample", "session_counts", "skips", "stateful_strata", "windowed_counts"]
