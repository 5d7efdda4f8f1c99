"""``spark.read.format("weavesample")``: a Parquet file or folder read as its sample.

The reader plans on the driver (row counts from footers, one gap list) and gives each file its winners' row numbers;
tasks read only the row groups they need. Options: path, n, seed. Local and Arrow-readable paths.
"""

from __future__ import annotations

import bisect
import itertools
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition
from pyspark.sql.types import IntegerType, LongType, StructField, StructType

from weavesample.operators import skips


def files_of(path: str) -> list[str]:
    import pyarrow.dataset as ds

    return sorted(ds.dataset(path, format="parquet").files)


class Winners(InputPartition):
    def __init__(self, file: str, rows: list[tuple[int, int, int]]):
        self.file, self.rows = file, rows


class Reader(DataSourceReader):
    def __init__(self, path: str, n: int, seed: int):
        self.path, self.n, self.seed = path, n, seed

    def partitions(self) -> list[Winners]:
        from concurrent.futures import ThreadPoolExecutor

        import pyarrow.parquet as pq

        files = files_of(self.path)
        with ThreadPoolExecutor(32) as pool:
            counts = list(pool.map(lambda f: pq.ParquetFile(f).metadata.num_rows, files))
        firsts = [0, *itertools.accumulate(counts)]
        held: dict[int, tuple[int, int]] = {}
        for k, _, pos, slot in skips.entries(self.n, firsts[-1], self.seed):
            held[slot] = (k, pos)
        rows: dict[int, list[tuple[int, int, int]]] = {}
        for slot, (k, pos) in held.items():
            i = bisect.bisect_right(firsts, pos) - 1
            rows.setdefault(i, []).append((pos - firsts[i], slot, k))
        return [Winners(files[i], sorted(x)) for i, x in sorted(rows.items())] or [Winners("", [])]

    def read(self, partition: Winners) -> Iterator:
        import pyarrow as pa
        import pyarrow.parquet as pq

        if not partition.rows:
            return
        file, first = pq.ParquetFile(partition.file), 0
        wanted = [r for r, _, _ in partition.rows]
        for g in range(file.num_row_groups):
            count = file.metadata.row_group(g).num_rows
            lo, hi = bisect.bisect_left(wanted, first), bisect.bisect_left(wanted, first + count)
            if hi > lo:
                rows = file.read_row_group(g).take([r - first for r in wanted[lo:hi]])
                ends = [pa.array([x[i] for x in partition.rows[lo:hi]], t) for i, t in ((1, pa.int32()), (2, pa.int64()))]
                yield from pa.table([*ends, *rows.columns], names=["slot", "version", *rows.column_names]).to_batches()
            first += count


class WeaveSample(DataSource):
    @classmethod
    def name(cls) -> str:
        return "weavesample"

    def schema(self) -> StructType:
        import pyarrow.parquet as pq
        from pyspark.sql.pandas.types import from_arrow_schema

        base = from_arrow_schema(pq.read_schema(files_of(self.options["path"])[0]))
        return StructType([StructField("slot", IntegerType()), StructField("version", LongType()), *base.fields])

    def reader(self, schema: StructType) -> Reader:
        return Reader(self.options["path"], int(self.options.get("n", "1024")), int(self.options.get("seed", "42")))
