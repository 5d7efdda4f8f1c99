"""Registration of queries with their SQL, and shared inputs."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from weavesample.operators import sampler

Query = Callable[[SparkSession, str], DataFrame]
N, SEED = 256, 42


class Book:
    """Queries and the SQL that recomputes them from the base tables."""

    def __init__(self) -> None:
        self.queries: dict[str, Query] = {}
        self.sql: dict[str, str] = {}

    def add(self, name: str, sql: str | None = None) -> Callable[[Query], Query]:
        def keep(f: Query) -> Query:
            self.queries[name] = f
            if sql is not None:
                self.sql[name] = sql
            return f

        return keep


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sample(spark: SparkSession, sf_dir: str, name: str, n: int = N, seed: int = SEED) -> DataFrame:
    return sampler.reservoir_sample(table(spark, sf_dir, name), n, seed)


def with_sample(name: str, body: str, n: int = N, seed: int = SEED, rows: str | None = None, algo: str = "L") -> str:
    """SQL over ``smp``, the sample of a table, recomputed from it."""
    return f"with {'recursive ' if algo == 'Z' else ''}{sampler.sql_sample(name, n, seed, rows=rows, algo=algo)}\n{body}"


def scratch(spark: SparkSession) -> str:
    """A new folder that all executors share: below spark.checkpoint.dir, or the warehouse where that is unset."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir").rstrip("/") + "/scratch"
    return f"{folder.rstrip('/')}/{uuid.uuid4().hex}"
