"""One named sample per relation, kept in a folder: found again by any session, continued by new files only."""

from __future__ import annotations

import json
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from weavesample.operators import sampler, skips

ENTRY = "source string, n int, seed long, version long, seen long, j long, ln_w double, pos long, files string"


@dataclass
class SampleCatalog:
    """Creates, refreshes and drops samples below one folder; each is also a temporary view ``<name>_sample``.

    A version of a sample is a folder of its rows and one of its entry: source, sample size, seed, rows seen, where the
    gap list stands, and the files seen with their rows. A version counts once its entry is complete; the one before it
    stays for its readers, older ones are removed.
    """

    spark: SparkSession
    path: str

    def _fs(self):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), self.spark._jvm.org.apache.hadoop.fs.Path

    def _folder(self, name: str, kind: str = "", version: int = 0) -> str:
        base = f"{self.path.rstrip('/')}/{name}"
        return f"{base}/{kind}-{version:08d}" if kind else base

    def _versions(self, name: str) -> list[int]:
        fs, of = self._fs()
        if not fs.exists(of(self._folder(name))):
            return []
        found = [f.getPath() for f in fs.listStatus(of(self._folder(name))) if f.getPath().getName().startswith("entry-")]
        return sorted(int(p.getName()[6:]) for p in found if fs.exists(of(p, "_SUCCESS")))

    def names(self) -> list[str]:
        fs, of = self._fs()
        found = [f.getPath().getName() for f in fs.listStatus(of(self.path))] if fs.exists(of(self.path)) else []
        return sorted(x for x in found if self._versions(x))

    def entry(self, name: str) -> dict:
        if not (known := self._versions(name)):
            raise KeyError(f"{name} has no sample")
        row = self.spark.read.schema(ENTRY).parquet(self._folder(name, "entry", known[-1])).first().asDict()
        return row | {"files": json.loads(row["files"])}

    def create(self, name: str, source: str, n: int, seed: int = 42) -> DataFrame:
        if self._versions(name):
            raise ValueError(f"{name} has a sample")
        return self._advance(name, {"source": source, "n": n, "seed": seed, "version": -1, "seen": 0, "j": 0, "ln_w": 0.0, "pos": None, "files": {}})

    def refresh(self, name: str) -> DataFrame:
        """Takes in the files that were added to the source. If seen files are gone, the sample starts anew."""
        return self._advance(name, self.entry(name))

    def _advance(self, name: str, entry: dict) -> DataFrame:
        base = self.spark.read.parquet(entry["source"])
        present = sorted(r["_f"] for r in base.select(F.col("_metadata.file_path").alias("_f")).distinct().collect()) if entry["files"] else None
        if present is not None and not set(entry["files"]) <= set(present):
            entry = entry | {"seen": 0, "j": 0, "ln_w": 0.0, "pos": None, "files": {}}
            present = None
        known = [f for f in present if f not in entry["files"]] if present is not None else None
        if known == []:
            return self.get(name)
        new = base if known is None else self.spark.read.schema(base.schema).parquet(*known)
        files = sampler.file_counts(new)
        more = sum(r for _, r in files)
        gaps, place = skips.continued(self.spark, entry["n"], entry["seed"], entry["seen"], more, skips.Place(entry["j"], entry["ln_w"], entry["pos"]))
        found = sampler.winners(self.spark, files, gaps.withColumn("pos", F.col("pos") - entry["seen"]))
        sample = sampler.read_winners(self.spark, found, base.schema, base.columns)
        if entry["seen"]:
            old = self.spark.read.parquet(self._folder(name, "rows", entry["version"]))
            sample = old.join(F.broadcast(sample.select("slot")), "slot", "left_anti").unionByName(sample, allowMissingColumns=True)
        version = entry["version"] + 1
        sample.coalesce(1).write.mode("overwrite").parquet(self._folder(name, "rows", version))
        state = (entry["source"], entry["n"], entry["seed"], version, entry["seen"] + more, place.j, place.ln_w, place.pos, json.dumps(entry["files"] | dict(files)))
        self.spark.createDataFrame([state], ENTRY).coalesce(1).write.mode("overwrite").parquet(self._folder(name, "entry", version))
        fs, of = self._fs()
        for kind in ("entry", "rows"):
            fs.delete(of(self._folder(name, kind, version - 2)), True)
        return self.get(name)

    def get(self, name: str) -> DataFrame:
        sample = self.spark.read.parquet(self._folder(name, "rows", self.entry(name)["version"]))
        sample.createOrReplaceTempView(f"{name}_sample")
        return sample

    def drop(self, name: str) -> None:
        fs, of = self._fs()
        fs.delete(of(self._folder(name)), True)
        self.spark.catalog.dropTempView(f"{name}_sample")
