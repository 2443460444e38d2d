"""Sharding: size-tiered compaction under a versioned manifest.

Arrivals are appended as small immutable Parquet shards. Shards of similar size make a run; a run of enough shards is
merged, without a shuffle, into files of about the target size. Every append and every compaction is one new manifest
version, put in place by a rename that fails if another writer took the version first; readers see whole versions only.
A writer that loses an executor, or dies, leaves at most files that no manifest names; `vacuum` removes them.

Defined cases: rows are kept as they are, nulls, long texts and repeated rows with them; an empty arrival commits a
version without new shards; reading a store without shards gives no rows of the store's schema; columns with any names
are kept. Only file names and sizes pass through the driver, as in Spark's own file listing.
"""

from __future__ import annotations

import json
import math
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import common

TARGET_BYTES = 128 << 20
ARRIVAL_ROWS = 5_000
#: Sizes of a run lie within these shares of its mean; shards a run needs; share of the target at which a file is done.
LOW, HIGH = 0.5, 1.5
RUN = 4
DONE = 0.75
RETRIES = 20


class Conflict(RuntimeError):
    """A compaction's inputs are no longer in the newest version."""


class Store:
    """A table of shards at root: root/data/<write>/*.parquet and root/manifests/v*.json."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self._jvm, self._conf = spark._jvm, spark._jsc.hadoopConfiguration()
        self._path = self._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(self._conf)

    def _list(self, folder: str) -> list:
        path = self._path(folder)
        return list(self._fs.listStatus(path)) if self._fs.exists(path) else []

    def versions(self) -> list[int]:
        names = [s.getPath().getName() for s in self._list(f"{self.root}/manifests")]
        return sorted(int(n[1:-5]) for n in names if n.startswith("v") and n.endswith(".json"))

    def manifest(self, version: int | None = None) -> dict:
        """version, schema (JSON) and shards (path below root: bytes) of a version, the newest by default."""
        known = self.versions()
        if not known:
            return {"version": 0, "schema": None, "shards": {}}
        stream = self._fs.open(self._path(f"{self.root}/manifests/v{version or known[-1]:010d}.json"))
        try:
            raw = self._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()
        return json.loads(raw)

    def _publish(self, manifest: dict) -> bool:
        """Puts the manifest in place under its version; False if that version is taken."""
        temp = self._path(f"{self.root}/manifests/.{uuid.uuid4().hex}.tmp")
        out = self._fs.create(temp, False)
        try:
            out.write(bytearray(json.dumps(manifest).encode()))
        finally:
            out.close()
        final = self._path(f"{self.root}/manifests/v{manifest['version']:010d}.json")
        context = self._jvm.org.apache.hadoop.fs.FileContext.getFileContext(self._path(self.root).toUri(), self._conf)
        keep = self.spark.sparkContext._gateway.new_array(self._jvm.org.apache.hadoop.fs.Options.Rename, 0)
        try:
            context.rename(self._fs.makeQualified(temp), self._fs.makeQualified(final), keep)
        except Exception as e:
            self._fs.delete(temp, False)
            if "FileAlreadyExists" in str(e):
                return False
            raise
        return True

    def commit(self, added: dict[str, int], removed: list[str] = (), schema: str | None = None) -> int:
        """A new version with the shards added and removed, on top of whatever other writers committed meanwhile."""
        for _ in range(RETRIES):
            now = self.manifest()
            if any(x not in now["shards"] for x in removed):
                raise Conflict("another writer has replaced the shards")
            shards = {k: v for k, v in now["shards"].items() if k not in set(removed)} | added
            if self._publish({"version": now["version"] + 1, "schema": now["schema"] or schema, "shards": shards}):
                return now["version"] + 1
        raise Conflict("no version could be taken")

    def _write(self, df: DataFrame, rows: int = 0) -> dict[str, int]:
        folder = f"data/{uuid.uuid4().hex}"
        df.write.option("maxRecordsPerFile", rows).parquet(f"{self.root}/{folder}")
        files = [s for s in self._list(f"{self.root}/{folder}") if s.getPath().getName().endswith(".parquet")]
        return {f"{folder}/{s.getPath().getName()}": s.getLen() for s in files}

    def append(self, df: DataFrame, rows: int = ARRIVAL_ROWS) -> int:
        """Writes the rows as small shards, in the partitions that they come in, and commits them. Returns the version.
        Also the function to give to a stream's foreachBatch."""
        return self.commit(self._write(df, rows), schema=df.schema.json())

    def runs(self, target: int = TARGET_BYTES) -> list[list[str]]:
        """Shards below the target, sorted by size and cut into runs of similar size; only runs worth merging."""
        small = sorted((b, f) for f, b in self.manifest()["shards"].items() if b < DONE * target)
        found, run, total = [], [], 0
        for size, name in [*small, (math.inf, "")]:
            mean = total / len(run) if run else size
            if run and not LOW * mean <= size <= HIGH * mean:
                found.append(run)
                run, total = [], 0
            run.append(name)
            total += size
        return [r for r in found if len(r) >= RUN]

    def compact(self, target: int = TARGET_BYTES) -> int:
        """Merges runs until none is left; each merge is a version. Returns the newest version."""
        while runs := self.runs(target):
            shards = self.manifest()["shards"]
            for run in runs:
                files = max(1, round(sum(shards[f] for f in run) / target))
                merged = self._write(self._read(run).coalesce(files))
                self.commit(merged, run)
        return self.manifest()["version"]

    def _read(self, names: list[str], schema: str | None = None) -> DataFrame:
        kind = T.StructType.fromJson(json.loads(schema or self.manifest()["schema"]))
        if not names:
            return self.spark.createDataFrame([], kind)
        return self.spark.read.schema(kind).parquet(*[f"{self.root}/{n}" for n in names])

    def read(self, version: int | None = None) -> DataFrame:
        now = self.manifest(version)
        return self._read(sorted(now["shards"]), now["schema"])

    def vacuum(self, keep_versions: int = 1) -> int:
        """Deletes write folders that none of the newest versions names; call it when no append is under way."""
        named = {f.rsplit("/", 1)[0] for v in self.versions()[-keep_versions:] for f in self.manifest(v)["shards"]}
        gone = [s.getPath() for s in self._list(f"{self.root}/data") if f"data/{s.getPath().getName()}" not in named]
        for path in gone:
            self._fs.delete(path, True)
        return len(gone)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, appended as small shards, compacted, and read back through the newest manifest."""
    store = Store(spark, common.work_path(spark, "shards"))
    store.append(common.table(spark, sf_dir, "documents"))
    store.compact()
    store.vacuum()
    return store.read().select("doc_id", "lang", "source", "n_chars", F.md5(F.col("text").cast("binary")).alias("text_md5"))


ORACLE = "SELECT doc_id, lang, source, n_chars, md5(text) AS text_md5 FROM documents"
