"""Size-tiered shards with a versioned manifest.

Arrivals are appended as small immutable shards. Compaction takes the runs of shards of a similar size
(a tier is a power of ``FANOUT`` of bytes), merges them into files of about the target size and commits
the outcome as the next version of the manifest. A manifest is one file that lists the live shards; it is
written beside its name and renamed there, and the rename fails if that version exists, so of two writers
one has to try again and no reader sees half a change. ``vacuum`` deletes the shards
that an older version lists and the latest does not.

A merge is one scan of its shards written by one task, so nothing is shuffled, and a group of many merges
is one job. What the driver holds is the list of shards, not of rows.

Rows are carried as they are: nulls, repeated rows and any columns. An empty arrival adds no shard.
"""

from __future__ import annotations

import json
import math
import uuid
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridpull.sources.workspace import new_path

#: Ratio of sizes between tiers, and how many shards of a tier make a run.
FANOUT = 4
TARGET_BYTES = 64 << 20
#: Rows of an arriving shard, and merges of one job.
SHARD_ROWS, MERGES_A_JOB = 2_000, 256
LEAST_BYTES = 64 << 10


@dataclass(frozen=True)
class Shard:
    """A live file: path under the root, bytes, and how often its rows have been merged."""

    path: str
    bytes: int
    merges: int


class Conflict(RuntimeError):
    """Another writer has committed this version."""


class Store:
    """Shards and manifests under one root folder of any file system that Spark reaches."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self._jvm = spark.sparkContext._jvm
        self._fs = self._path("").getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        self._fs.mkdirs(self._path("manifest"))

    def _path(self, name: str):
        return self._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}" if name else self.root)

    def version(self) -> int:
        """The latest committed version; 0 before the first."""
        return max(self._versions(), default=0)

    def _versions(self) -> list[int]:
        names = [s.getPath().getName() for s in self._fs.listStatus(self._path("manifest"))]
        return sorted(int(n[1:]) for n in names if n.startswith("v"))

    def shards(self, version: int | None = None) -> list[Shard]:
        """The live shards of a version."""
        version = self.version() if version is None else version
        if not version:
            return []
        stream = self._fs.open(self._path(f"manifest/v{version:08d}"))
        try:
            text = self._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()
        return [Shard(**x) for x in json.loads(text)["shards"]]

    def commit(self, base: int, shards: list[Shard]) -> int:
        """Make ``shards`` the version after ``base``; Conflict if that version exists."""
        name, draft = self._path(f"manifest/v{base + 1:08d}"), self._path(f"manifest/.draft-{uuid.uuid4().hex}")
        stream = self._fs.create(draft, False)
        stream.write(bytearray(json.dumps({"version": base + 1, "shards": [asdict(s) for s in shards]}).encode()))
        stream.close()
        if self._fs.exists(name) or not self._fs.rename(draft, name):
            self._fs.delete(draft, False)
            raise Conflict(f"version {base + 1} is taken")
        return base + 1

    def _files(self, folder: str) -> list[tuple[str, int]]:
        found = [(s.getPath().getName(), s.getLen()) for s in self._fs.listStatus(self._path(folder))]
        return sorted((f"{folder}/{n}", size) for n, size in found if n.startswith("part-"))

    def append(self, arrival: DataFrame, shard_rows: int = SHARD_ROWS) -> int:
        """Write an arrival as small shards and commit them."""
        folder = f"data/{uuid.uuid4().hex}"
        arrival.write.option("compression", "zstd").option("maxRecordsPerFile", shard_rows).parquet(f"{self.root}/{folder}")
        new = [Shard(p, size, 0) for p, size in self._files(folder)]
        while True:
            base = self.version()
            try:
                return self.commit(base, self.shards(base) + new)
            except Conflict:
                continue

    def read(self, version: int | None = None, schema=None) -> DataFrame:
        """Rows of a version, with the shard each lies in as column ``_shard``."""
        paths = [f"{self.root}/{s.path}" for s in self.shards(version)]
        frame = self.spark.read.schema(schema) if schema is not None else self.spark.read
        if not paths:
            return self.spark.createDataFrame([], schema).withColumn("_shard", F.lit(""))
        rows = frame.parquet(*paths)
        return rows.select("*", F.concat_ws("/", F.lit("data"), F.element_at(F.split(F.col("_metadata.file_path"), "/"), -2), F.col("_metadata.file_name")).alias("_shard"))

    def compact(self, target: int = TARGET_BYTES, fanout: int = FANOUT, schema=None) -> int:
        """Merge runs of similarly sized shards until no tier has one, and commit."""
        while runs := plan(self.shards(), target, fanout):
            for i in range(0, len(runs), MERGES_A_JOB):
                self._merge(runs[i : i + MERGES_A_JOB], schema)
        return self.version()

    def _merge(self, runs: list[list[Shard]], schema) -> None:
        reader = self.spark.read.schema(schema) if schema is not None else self.spark.read
        merged = None
        for run in runs:
            one = reader.parquet(*(f"{self.root}/{s.path}" for s in run)).coalesce(1)
            merged = one if merged is None else merged.union(one)
        folder = f"data/{uuid.uuid4().hex}"
        merged.write.option("compression", "zstd").parquet(f"{self.root}/{folder}")
        depth = 1 + max(s.merges for run in runs for s in run)
        new = [Shard(p, size, depth) for p, size in self._files(folder)]
        gone = {s.path for run in runs for s in run}
        while True:
            base = self.version()
            now = self.shards(base)
            if gone - {s.path for s in now}:
                raise Conflict("a shard of this merge has been merged by another writer")
            try:
                self.commit(base, [s for s in now if s.path not in gone] + new)
                return
            except Conflict:
                continue

    def vacuum(self, orphan_hours: float | None = None) -> None:
        """Delete the manifests before the latest version, and the shards that they list and the latest does not.

        Files that no manifest lists belong to a writer that has not committed yet, or that died. They are
        kept, unless ``orphan_hours`` is given: then those last written longer ago than that go too.
        """
        version = self.version()
        live = {s.path for s in self.shards(version)}
        older = [v for v in self._versions() if v < version]
        for path in {s.path for v in older for s in self.shards(v)} - live:
            self._fs.delete(self._path(path), False)
        for v in older:
            self._fs.delete(self._path(f"manifest/v{v:08d}"), False)
        if orphan_hours is not None and self._fs.exists(self._path("data")):
            oldest = self._jvm.System.currentTimeMillis() - orphan_hours * 3_600_000
            for folder in self._fs.listStatus(self._path("data")):
                name = f"data/{folder.getPath().getName()}"
                files = [f for f in self._fs.listStatus(self._path(name))]
                if folder.getModificationTime() < oldest and all(f.getModificationTime() < oldest for f in files) and not live.intersection(p for p, _ in self._files(name)):
                    self._fs.delete(self._path(name), True)


def tier(size: int, fanout: int = FANOUT) -> int:
    """The tier of a shard: sizes within a factor ``fanout`` share one."""
    return int(math.log(max(size, LEAST_BYTES) / LEAST_BYTES, fanout) + 1e-9)


def plan(shards: list[Shard], target: int = TARGET_BYTES, fanout: int = FANOUT) -> list[list[Shard]]:
    """Runs to merge: of each tier below the target that has ``fanout`` shards or more, groups of about the target size."""
    tiers: dict[int, list[Shard]] = {}
    for s in shards:
        if s.bytes * 2 <= target:
            tiers.setdefault(tier(s.bytes, fanout), []).append(s)
    runs = []
    for _, own in sorted(tiers.items()):
        if len(own) < fanout:
            continue
        group, size = [], 0
        for s in sorted(own, key=lambda s: (s.bytes, s.path)):
            if group and size + s.bytes > target:
                runs.append(group)
                group, size = [], 0
            group.append(s)
            size += s.bytes
        if len(group) > 1:
            runs.append(group)
    return [r for r in runs if len(r) > 1]


def sharded(docs: DataFrame, target: int = TARGET_BYTES, root: str | None = None) -> DataFrame:
    """Append ``docs``, compact, and return each row's shard: doc_id, shard, shard_bytes, merges, version."""
    spark = docs.sparkSession
    store = Store(spark, root or new_path(spark, "shards"))
    store.append(docs)
    version = store.compact(target, schema=docs.schema)
    store.vacuum()
    listed = spark.createDataFrame([(s.path, s.bytes, s.merges) for s in store.shards(version)], "_shard string, shard_bytes long, merges int")
    rows = store.read(version, docs.schema)
    return rows.select("doc_id", "_shard").join(listed, "_shard").select("doc_id", F.col("_shard").alias("shard"), "shard_bytes", "merges", F.lit(version).cast("long").alias("version"))
