"""Sharding by size-tiered compaction, with DataFrame reads and writes only.

A store is a folder of immutable runs (Parquet folders) and of manifest versions. A manifest lists the live runs with their
rows, bytes and tier; version v + 1 is committed by one rename that fails if that version exists, so two writers can't
both commit it and readers see whole versions. Arrivals are appended as small runs. Whenever `fanout` runs are in one size
tier, they're read together and written as one run of files of about `target_bytes`: Spark packs and splits their files by
size, so a merge needs no shuffle, no key and has no skew. Data files are written by Spark's committer, so lost executors
only repeat tasks. A run that was written but not committed is unreferenced; `vacuum` removes such runs once they are older
than `grace_seconds`, as a writer may be about to commit a younger one. The rename is atomic on HDFS and on local disks; on
an object store without atomic rename, give one writer the store or use its conditional put in place of `_commit`.

Cases: nulls, empty and very long texts, ties and repeated rows are stored as they are, all columns too. Appending an empty
table adds no run; reading a store without runs needs a schema and gives an empty table.
"""

from __future__ import annotations

import json
import math
import uuid
from collections import defaultdict

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


class Conflict(RuntimeError):
    """Another writer committed this version first."""


class ShardStore:
    def __init__(self, spark: SparkSession, folder: str, target_bytes: int = 128 << 20, fanout: int = 4, base_bytes: int = 1 << 20):
        self.spark, self.folder, self.target, self.fanout, self.base = spark, folder.rstrip("/"), target_bytes, fanout, base_bytes
        self._jvm = spark._jvm
        self._fs = self._path("").getFileSystem(spark._jsc.hadoopConfiguration())
        self._fs.mkdirs(self._path("manifest"))

    def _path(self, name: str):
        return self._jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{name}" if name else self.folder)

    # -- versions

    def version(self) -> int:
        names = [s.getPath().getName() for s in self._fs.listStatus(self._path("manifest"))]
        return max([int(n[1:-5]) for n in names if n.startswith("v") and n.endswith(".json")], default=0)

    def manifest(self, version: int | None = None) -> dict:
        version = self.version() if version is None else version
        if not version:
            return {"version": 0, "runs": []}
        stream = self._fs.open(self._path(f"manifest/v{version:08d}.json"))
        try:
            return json.loads(bytes(stream.readAllBytes()))
        finally:
            stream.close()

    def _commit(self, base: dict, runs: list[dict]) -> dict:
        new = {"version": base["version"] + 1, "runs": sorted(runs, key=lambda r: r["id"])}
        draft = self._path(f"manifest/draft-{uuid.uuid4().hex}")
        stream = self._fs.create(draft, False)
        stream.write(bytearray(json.dumps(new).encode()))
        stream.close()
        rename = self._jvm.org.apache.hadoop.fs.FileContext.getFileContext(draft.toUri() if draft.toUri().getScheme() else self._fs.getUri(), self.spark._jsc.hadoopConfiguration())
        none = self.spark.sparkContext._gateway.new_array(getattr(self._jvm, "org.apache.hadoop.fs.Options$Rename"), 0)
        try:
            rename.rename(draft, self._path(f"manifest/v{new['version']:08d}.json"), none)
        except Exception as e:
            self._fs.delete(draft, False)
            raise Conflict(f"version {new['version']} exists") from e
        return new

    # -- runs

    def _run(self, path: str) -> dict:
        size = self._fs.getContentSummary(self._path(path)).getLength()
        return {"id": path, "bytes": size, "tier": max(0, int(math.log(max(size, 1) / self.base, self.fanout))) if size > self.base else 0}

    def append(self, df: DataFrame, batch: Column | None = None) -> dict:
        """Add df as one run, or as one run for each value of `batch`, in one write and one commit."""
        base, name = self.manifest(), f"runs/{uuid.uuid4().hex}"
        if batch is None:
            df.write.option("compression", "zstd").parquet(f"{self.folder}/{name}")
            found = [name]
        else:
            key = "arrival"
            while key in (c.lower() for c in df.columns):
                key = "_" + key
            df.withColumn(key, batch).write.option("compression", "zstd").partitionBy(key).parquet(f"{self.folder}/{name}")
            found = [f"{name}/{s.getPath().getName()}" for s in self._fs.listStatus(self._path(name)) if s.isDirectory()]
        runs = [r for p in found if (r := self._run(p))["bytes"] and self._has_rows(p)]
        return self._commit(base, base["runs"] + runs) if runs else base

    def _has_rows(self, path: str) -> bool:
        return not self._read([path]).isEmpty()

    def _read(self, paths: list[str]) -> DataFrame:
        return self.spark.read.parquet(*[f"{self.folder}/{p}" for p in paths])

    def read(self, version: int | None = None, schema=None) -> DataFrame:
        """The rows of a version, the last by default."""
        runs = self.manifest(version)["runs"]
        return self._read([r["id"] for r in runs]) if runs else self.spark.createDataFrame([], schema)

    # -- compaction

    def compact(self, keep_versions: int = 1) -> dict:
        """Merge while a tier holds `fanout` runs or more, smallest tiers first; one commit a merge, old runs go."""
        while True:
            base = self.manifest()
            tiers = defaultdict(list)
            for r in base["runs"]:
                tiers[r["tier"]].append(r)
            ready = [t for t in sorted(tiers) if len(tiers[t]) >= self.fanout]
            if not ready:
                return base
            merged = tiers[ready[0]]
            name = f"runs/{uuid.uuid4().hex}"
            setting, old = "spark.sql.files.maxPartitionBytes", self.spark.conf.get("spark.sql.files.maxPartitionBytes")
            self.spark.conf.set(setting, str(self.target))
            try:
                self._read([r["id"] for r in merged]).write.option("compression", "zstd").parquet(f"{self.folder}/{name}")
            finally:
                self.spark.conf.set(setting, old)
            out = self._run(name) | {"merged": len(merged)}
            out["tier"] = max(out["tier"], ready[0] + 1)
            gone = {r["id"] for r in merged}
            try:
                self._commit(base, [r for r in base["runs"] if r["id"] not in gone] + [out])
            except Conflict:
                self._swap(gone, out)
            self.vacuum(keep_versions)

    def _swap(self, gone: set[str], out: dict, tries: int = 20) -> None:
        """Commit a merged run on whatever version is the last now, as long as all runs that it replaces are live."""
        for _ in range(tries):
            base = self.manifest()
            if not gone <= {r["id"] for r in base["runs"]}:
                break  # another compaction took them; the merged run is an orphan
            try:
                self._commit(base, [r for r in base["runs"] if r["id"] not in gone] + [out])
                return
            except Conflict:
                continue
        self._fs.delete(self._path(out["id"]), True)

    def vacuum(self, keep_versions: int = 1, grace_seconds: int = 3600) -> None:
        """Delete manifests before the last `keep_versions`, runs that only they hold, and older runs that none holds."""
        last = self.version()
        old = [v for v in range(1, last - keep_versions + 1) if self._fs.exists(self._path(f"manifest/v{v:08d}.json"))]
        live = {r["id"] for v in range(max(1, last - keep_versions + 1), last + 1) for r in self.manifest(v)["runs"]}
        dropped = {r["id"] for v in old for r in self.manifest(v)["runs"]} - live
        before = self._jvm.java.lang.System.currentTimeMillis() - 1000 * grace_seconds
        for path in dropped | {x for x in self._written(before) if not any(k == x or k.startswith(x + "/") for k in live)}:
            self._fs.delete(self._path(path), True)
        for v in old:
            self._fs.delete(self._path(f"manifest/v{v:08d}.json"), False)

    def _written(self, before: int) -> set[str]:
        """Folders of runs that were last changed before a time."""
        if not self._fs.exists(self._path("runs")):
            return set()
        return {f"runs/{s.getPath().getName()}" for s in self._fs.listStatus(self._path("runs")) if s.getModificationTime() < before}


def compacted_copy(docs: DataFrame, folder: str, batches: int = 16, target_bytes: int = 64 << 20) -> ShardStore:
    """A store that took docs as `batches` arrivals, dealt by a hash of the id, and compacted them."""
    store = ShardStore(docs.sparkSession, folder, target_bytes)
    store.append(docs, F.pmod(F.xxhash64(*([docs["doc_id"]] if "doc_id" in docs.columns else docs.columns)), F.lit(batches)))
    store.compact()
    return store
