"""Size-tiered compaction of immutable shards under versioned manifests. DataFrame operations, and Hadoop's file system calls on the driver for manifests."""

from __future__ import annotations

import json
import math
import uuid
from dataclasses import asdict, dataclass
from functools import reduce
from urllib.parse import unquote

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.baselines import conf
from .common import fresh

#: Groups that one merge job writes.
JOB = 64


@dataclass(frozen=True)
class Shard:
    """One immutable Parquet file."""

    path: str
    size: int  # bytes
    rows: int
    generation: int  # merges behind it


class Conflict(RuntimeError):
    """Another writer has committed this version."""


class ShardStore:
    """Shards below `root`. Writers add files that no reader sees until the next manifest (shards and schema) is put into place: it is written under a name of its own, whole, and then given the
    version's name in one step that fails if the version exists, so of two writers one gets Conflict and no reader sees half a manifest. Readers keep the version they opened. A write that fails
    leaves only files that no manifest names; sweep() deletes those, and only when it is called."""

    def __init__(self, spark: SparkSession, root: str, target_bytes: int = 256 << 20, fan_in: int = 4, ratio: float = 2.0):
        self.spark, self.root, self.target, self.fan_in, self.ratio = spark, root.rstrip("/"), target_bytes, fan_in, ratio

    def _path(self, *parts: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path("/".join((self.root, *parts)))

    @property
    def _fs(self):
        return self._path().getFileSystem(self.spark._jsc.hadoopConfiguration())

    # manifests

    def versions(self) -> list[int]:
        found = self._fs.globStatus(self._path("_manifests", "v*.json")) or []
        return sorted(int(s.getPath().getName()[1:-5]) for s in found)

    def manifest(self, version: int | None = None) -> tuple[int, str | None, list[Shard]]:
        """(version, schema as JSON, shards); version 0 is the empty store."""
        known = self.versions()
        version = (known[-1] if known else 0) if version is None else version
        if version == 0:
            return 0, None, []
        stream = self._fs.open(self._path("_manifests", f"v{version:010d}.json"))
        try:
            text = self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()
        got = json.loads(text)
        return version, got["schema"], [Shard(*r) for r in got["shards"]]

    def commit(self, base: int, schema: str, shards: list[Shard]) -> int:
        """Makes version base + 1, or raises Conflict if there is one."""
        fs, name = self._fs, f"v{base + 1:010d}.json"
        own, final = self._path("_manifests", f".{name}.{uuid.uuid4().hex}"), self._path("_manifests", name)
        stream = fs.create(own, False)
        try:
            stream.write(bytearray(json.dumps({"schema": schema, "shards": [list(asdict(r).values()) for r in shards]}), "utf-8"))
        finally:
            stream.close()
        try:
            self._claim(own, final)
        except Exception as e:
            if "AlreadyExists" in str(e):
                raise Conflict(name) from None
            raise
        finally:
            fs.delete(own, False)
        return base + 1

    def _claim(self, own, final) -> None:
        """Gives a file a second name, or fails if that name is taken, in one step: a hard link on a local file system (whose rename would replace), elsewhere a rename without overwriting, which the
        file system itself must make atomic, as HDFS does."""
        jvm, uri = self.spark._jvm, self._fs.getUri()
        if uri.getScheme() == "file":
            local = [jvm.java.io.File(p.toUri().getPath()).toPath() for p in (final, own)]
            jvm.java.nio.file.Files.createLink(*local)
        else:
            options = self.spark.sparkContext._gateway.new_array(getattr(jvm.org.apache.hadoop.fs, "Options$Rename"), 0)
            jvm.org.apache.hadoop.fs.FileContext.getFileContext(own.toUri(), self.spark._jsc.hadoopConfiguration()).rename(own, final, options)

    # shards

    def _files(self, folder: str) -> dict[str, int]:
        """path below the root -> bytes, of the Parquet files below a folder."""
        found, todo, out = self._fs, [self._path(folder)], {}
        top = self._fs.makeQualified(self._path()).toUri().getPath().rstrip("/") + "/"
        while todo:
            for s in found.listStatus(todo.pop()):
                if s.isDirectory():
                    todo.append(s.getPath())
                elif s.getPath().getName().endswith(".parquet"):
                    out[s.getPath().toUri().getPath().removeprefix(top)] = s.getLen()
        return out

    def _shards(self, folder: str, generation: int) -> list[Shard]:
        """The files that a job has written, with their rows: one count a file, which reads no column."""
        size = self._files(folder)
        if not size:
            return []
        name = F.regexp_extract(F.col("_metadata.file_path"), f"({folder}/.*)$", 1)
        rows = {r[0]: r[1] for r in self.spark.read.option("recursiveFileLookup", "true").parquet(f"{self.root}/{folder}").groupBy(name).count().collect()}
        return [Shard(path, n, next((c for p, c in rows.items() if unquote(p) == path or p == path), 0), generation) for path, n in sorted(size.items())]

    def append(self, df: DataFrame) -> int:
        """Writes an arrival: every task writes what it holds as a shard, nothing is shuffled."""
        path = f"data/{uuid.uuid4().hex}"
        df.write.parquet(f"{self.root}/{path}")
        version, _, shards = self.manifest()
        return self.commit(version, df.schema.json(), [*shards, *self._shards(path, 0)])

    def append_batches(self, df: DataFrame, batch: Column) -> int:
        """Writes many arrivals in one job, a folder of shards for each value of `batch` (a string that is a folder name; not null), and commits them one by one in that order."""
        top, name = f"data/{uuid.uuid4().hex}", fresh(df.columns, "batch")
        df.withColumn(name, batch).write.partitionBy(name).parquet(f"{self.root}/{top}")
        version, _, shards = self.manifest()
        by_batch: dict[str, list[Shard]] = {}
        for s in self._shards(top, 0):
            by_batch.setdefault(s.path.split("/")[2], []).append(s)
        for _, own in sorted(by_batch.items()):
            shards = [*shards, *own]
            version = self.commit(version, df.schema.json(), shards)
        return version

    def tier(self, size: int) -> int:
        """Shards of one tier differ in size by less than the ratio."""
        return int(math.log(max(size, 1), self.ratio))

    def due(self, shards: list[Shard]) -> list[list[Shard]]:
        """Groups to merge next: of every tier with fan_in shards or more below the target size, its shards packed into groups of about the target size. Empty if no tier is due.
        A unit is a file: an arrival larger than the target, if it is many small files, is merged like any other."""
        tiers: dict[int, list[Shard]] = {}
        for r in shards:
            if r.size < self.target / self.ratio:
                tiers.setdefault(self.tier(r.size), []).append(r)
        groups: list[list[Shard]] = []
        for _, tier in sorted(tiers.items()):
            if len(tier) < self.fan_in:
                continue
            group: list[Shard] = []
            for r in sorted(tier, key=lambda r: (r.size, r.path)):
                if group and sum(x.size for x in group) + r.size > self.target:
                    groups.append(group)
                    group = []
                group.append(r)
            groups.append(group)
        return [g for g in groups if len(g) > 1]

    def merge(self, groups: list[list[Shard]]) -> int:
        """Rewrites each group as one file and commits the exchange, JOB groups in a job. A group's files are read by one task of about the target size, without a shuffle, so no source, however hot, is gathered."""
        version, schema, shards = self.manifest()
        new: list[Shard] = []
        for at in range(0, len(groups), JOB):
            path, some = f"data/{uuid.uuid4().hex}", groups[at : at + JOB]
            parts = [self._read(schema, g).coalesce(1) for g in some]
            with conf(self.spark, spark__sql__unionOutputPartitioning=False):  # else a union of single partitions is a single partition
                reduce(DataFrame.unionByName, parts).write.parquet(f"{self.root}/{path}")
            new += self._shards(path, 1 + max(r.generation for g in some for r in g))
        gone = {r.path for g in groups for r in g}
        return self.commit(version, schema, [*(r for r in shards if r.path not in gone), *new])

    def compact(self) -> int:
        """Merges until nothing is due. Old shards stay for readers of older versions until sweep()."""
        while groups := self.due(self.manifest()[2]):
            self.merge(groups)
        return self.manifest()[0]

    def sweep(self) -> None:
        """Deletes the files that the last version does not name. Only when readers of older versions are done and no writer is under way."""
        named = {r.path for r in self.manifest()[2]}
        for path in self._files("data"):
            if path not in named:
                self._fs.delete(self._path(path), False)

    def _read(self, schema: str, shards: list[Shard]) -> DataFrame:
        from pyspark.sql import types as T

        kind = T.StructType.fromJson(json.loads(schema))
        return self.spark.read.schema(kind).option("recursiveFileLookup", "true").parquet(*[f"{self.root}/{r.path}" for r in shards]) if shards else self.spark.createDataFrame([], kind)

    def read(self, version: int | None = None) -> DataFrame:
        """All rows of a version (the last one by default)."""
        version, schema, runs = self.manifest(version)
        if schema is None:
            raise ValueError("the store is empty")
        return self._read(schema, runs)

    def layout(self, version: int | None = None) -> DataFrame:
        """One row per shard: path, size, rows, generation, tier."""
        runs = self.manifest(version)[2]
        rows = [(r.path, r.size, r.rows, r.generation, self.tier(r.size)) for r in runs]
        return self.spark.createDataFrame(rows, "path string, size long, rows long, generation int, tier int")


def shard_documents(docs: DataFrame, root: str, batch: Column | None = None, **options) -> ShardStore:
    """A store that has taken docs in by arrivals (default: 16 groups of sources by hash; a null source is a source) and is compacted. All columns and repeated rows are kept as they are."""
    store = ShardStore(docs.sparkSession, root, **options)
    batch = F.lpad(F.pmod(F.xxhash64("source"), F.lit(16)).cast("string"), 2, "0") if batch is None else batch
    store.append_batches(docs, batch)
    store.compact()
    return store
