"""Sharding by size-tiered compaction under a versioned manifest.

A *run* is an immutable folder of Parquet shards.  Arrivals are appended as small runs; ``compact`` merges runs of similar
size (each within ``low``..``high`` of the group's mean) once ``fan_in`` of them exist, into files of about ``target_bytes``, without
a shuffle.  The manifest is one JSON file a version, written aside and renamed into place: the
rename fails if another writer took the version, and readers see a version wholly or not at all.  A job that dies leaves only
folders that no manifest names; ``vacuum`` removes them.

Rows are stored as they come: nulls, empty and very long texts, repeated rows and any further columns are kept.  An arrival without rows adds no
run.  The schema of a store is the union of the columns of its arrivals: a column that an arrival lacks reads as null there, and
one of another type, or that differs in case alone, is refused before anything is written.  A store without runs reads as an empty table.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import asdict, dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from .common import documents, fresh_path

ARRIVAL = "__arrival"


@dataclass(frozen=True)
class Run:
    path: str
    bytes: int
    level: int


class Conflict(RuntimeError):
    """Another writer committed this version first."""


def united(stored: dict | None, new: StructType) -> StructType:
    """The stored columns and after them the new ones, all nullable; raises where they clash."""
    out = {f.name.lower(): f for f in (StructType.fromJson(stored).fields if stored else [])}
    for f in new.fields:
        known = out.get(f.name.lower())
        if known is not None and (known.name != f.name or known.dataType.simpleString() != f.dataType.simpleString()):
            raise ValueError(f"column {f.name} {f.dataType.simpleString()} clashes with {known.name} {known.dataType.simpleString()}")
        out.setdefault(f.name.lower(), StructField(f.name, f.dataType, True))
    return StructType(list(out.values()))


class Store:
    def __init__(self, spark: SparkSession, root: str, target_bytes: int = 64 << 20, fan_in: int = 4, low: float = 0.5, high: float = 1.5):
        self.spark, self.root, self.target_bytes, self.fan_in, self.low, self.high = spark, root.rstrip("/"), target_bytes, fan_in, low, high
        self._jvm = spark.sparkContext._jvm
        self._path = self._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    # manifest

    def versions(self) -> list[int]:
        folder = self._path(f"{self.root}/manifest")
        if not self._fs.exists(folder):
            return []
        names = [f.getPath().getName() for f in self._fs.listStatus(folder)]
        return sorted(int(n[1:-5]) for n in names if n.startswith("v") and n.endswith(".json"))

    def manifest(self, version: int | None = None) -> dict:
        version = version if version is not None else max(self.versions(), default=0)
        if not version:
            return {"version": 0, "schema": None, "runs": []}
        stream = self._fs.open(self._path(f"{self.root}/manifest/v{version:09d}.json"))
        try:
            return json.loads(self._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def commit(self, seen: int, schema: StructType, runs: list[Run]) -> int:
        version = seen + 1
        body = json.dumps({"version": version, "schema": schema.jsonValue(), "runs": [asdict(r) for r in runs]})
        aside, place = self._path(f"{self.root}/manifest/.{uuid.uuid4().hex}"), self._path(f"{self.root}/manifest/v{version:09d}.json")
        out = self._fs.create(aside, False)
        out.write(bytearray(body.encode()))
        out.close()
        if self._fs.exists(place) or not self._fs.rename(aside, place):
            self._fs.delete(aside, False)
            raise Conflict(f"version {version} exists")
        return version

    def _live(self, manifest: dict) -> list[Run]:
        return [Run(**r) for r in manifest["runs"]]

    def _bytes(self, path: str) -> int:
        return int(self._fs.getContentSummary(self._path(path)).getLength())

    # operations

    def append(self, df: DataFrame, arrival: Column | None = None) -> int:
        """Write ``df`` as one run, or as one run for each value of ``arrival``; one commit a run, in order."""
        united(self.manifest()["schema"], df.schema)
        base = f"{self.root}/runs/{uuid.uuid4().hex}"
        if arrival is None:
            df.write.parquet(base)
            paths = [base]
        else:
            name = ARRIVAL
            while name in {c.lower() for c in df.columns}:
                name += "_"
            df.withColumn(name, arrival).write.partitionBy(name).parquet(base)
            paths = sorted(f.getPath().toString() for f in self._fs.listStatus(self._path(base)) if f.isDirectory())
        paths = [p for p in paths if not self.spark.read.schema(df.schema).parquet(p).isEmpty()]
        now = self.manifest()
        schema = united(now["schema"], df.schema)
        runs, version = self._live(now), now["version"]
        for path in paths:
            runs = [*runs, Run(path, self._bytes(path), 0)]
            version = self.commit(version, schema, runs)
        return version if paths else self.commit(version, schema, runs) if now["schema"] != schema.jsonValue() else version

    def similar(self, runs: list[Run]) -> list[Run]:
        """The smallest group of runs of similar size that is ripe for a merge, or nothing."""
        groups: list[list[Run]] = []
        for run in sorted(runs, key=lambda r: (r.bytes, r.path)):
            mean = sum(r.bytes for r in groups[-1]) / len(groups[-1]) if groups else 0
            if groups and self.low * mean <= run.bytes <= self.high * mean:
                groups[-1].append(run)
            else:
                groups.append([run])
        return next((g for g in groups if len(g) >= self.fan_in), [])

    def compact(self) -> int:
        """Merge until no group is ripe; each merge is a commit.  Returns the version."""
        while True:
            now = self.manifest()
            runs = self._live(now)
            ripe = self.similar(runs)
            if not ripe:
                return now["version"]
            schema = StructType.fromJson(now["schema"])
            files = max(1, -(-sum(r.bytes for r in ripe) // self.target_bytes))
            path = f"{self.root}/runs/{uuid.uuid4().hex}"
            self.spark.read.schema(schema).parquet(*[r.path for r in ripe]).coalesce(files).write.parquet(path)
            gone = {r.path for r in ripe}
            merged = Run(path, self._bytes(path), 1 + max(r.level for r in ripe))
            self.commit(now["version"], schema, [*(r for r in runs if r.path not in gone), merged])

    def vacuum(self, keep_versions: int = 1) -> None:
        """Delete runs that none of the last versions names."""
        named = {r["path"] for v in self.versions()[-keep_versions:] for r in self.manifest(v)["runs"]}
        folder = self._path(f"{self.root}/runs")
        for top in self._fs.listStatus(folder) if self._fs.exists(folder) else []:
            children = [c.getPath().toString() for c in self._fs.listStatus(top.getPath()) if c.isDirectory() and c.getPath().getName().startswith(ARRIVAL)]
            for path in children or [top.getPath().toString()]:
                if not any(self._path(n).toUri().getPath() == self._path(path).toUri().getPath() for n in named):
                    self._fs.delete(self._path(path), True)

    def read(self, version: int | None = None) -> DataFrame:
        now = self.manifest(version)
        schema = StructType.fromJson(now["schema"]) if now["schema"] else StructType([])
        paths = [r["path"] for r in now["runs"]]
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)


def arrival_of(doc_id: str = "doc_id", arrivals: int = 8) -> Column:
    """A stand-in for arrival order: documents dealt to ``arrivals`` batches by a hash of their id."""
    return F.pmod(F.xxhash64(F.coalesce(F.col(doc_id).cast("string"), F.lit(""))), F.lit(arrivals))


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Appends documents in eight arrivals, compacts, and reads the live version back."""
    store = Store(spark, fresh_path(spark, "shards"))
    store.append(documents(spark, sf_dir), arrival_of())
    store.compact()
    store.vacuum()
    return store.read().select("doc_id", "lang", "source", F.length("text").cast("long").alias("n_chars"), F.md5(F.col("text").cast("binary")).alias("text_md5"))


OP7_SQL = "SELECT doc_id, lang, source, length(text)::BIGINT AS n_chars, md5(text) AS text_md5 FROM documents"
