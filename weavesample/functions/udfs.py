"""SQL surface: register(spark) adds u01, slot_of, the table function skip_lengths and the aggregate reservoir_agg."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from weavesample.functions import rng
from weavesample.plans import source


@F.udtf(returnType="k: bigint, skip: bigint, pos: bigint, slot: int")
class SkipLengths:
    def eval(self, n: int, total: int, seed: int) -> Iterator[tuple]:
        pos, slot = -1, source.slot_of(n, seed)
        for k, gap in enumerate(source.all_gaps(n, seed)):
            pos += gap + 1
            if pos >= total:
                return
            yield k, gap, pos, slot(k)


def reservoir_agg(n: int, seed: int):
    """A grouped aggregate: the sample of a group's longs, in the order they are given, as an array by slot."""

    @F.pandas_udf("array<bigint>")
    def sample(values: pd.Series) -> list:
        held: dict[int, int] = {}
        pos, slot = -1, source.slot_of(n, seed)
        ordered = values.sort_values().tolist()
        for k, gap in enumerate(source.all_gaps(n, seed)):
            pos += gap + 1
            if pos >= len(ordered):
                break
            held[slot(k)] = ordered[pos]
        return [held[s] for s in sorted(held)]

    return sample


def register(spark: SparkSession, n: int = 64, seed: int = 42) -> None:
    spark.udtf.register("skip_lengths", SkipLengths)
    spark.udf.register("u01", lambda s, stream, k: None if k is None else rng.py_uniform(s, stream, k), "double")
    spark.udf.register("slot_of", lambda s, size, k: None if k is None else rng.py_slot(s, size, k), "int")
    spark.udf.register("reservoir_agg", reservoir_agg(n, seed))
