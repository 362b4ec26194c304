"""Sharding by size-tiered compaction, in DataFrame operations and file commits alone.

Arrivals are appended as runs of small immutable shards.  Runs of similar size (the same tier: powers of `fanout` over the smallest)
are merged, `fanout` or more at a time, into a run of files of about `target_bytes`.  Each append and each merge commits a new version of
the manifest: a file that is written aside and renamed to a name that must not exist yet, so readers see the old or the new list.
Merging reads neighbouring shards in one task (coalesce), so no row is shuffled and no hot key matters.  Merged runs stay until
`expire` lets the versions go that list them, so who reads an older version can finish.  A commit needs a file system whose rename is atomic and fails
if the name exists (a distributed or local file system); object stores without that need one writer at a time.

Null values, empty tables, repeated rows and extra columns are stored as they are; an empty arrival makes a run without rows.
A lost executor repeats its tasks: runs count only once the manifest lists them.
"""

from __future__ import annotations

import json
import math
import uuid
from dataclasses import asdict, dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .shared import fresh, shared_folder

ARRIVALS, FANOUT, TARGET = 8, 4, 128 << 20


@dataclass(frozen=True)
class Run:
    name: str
    bytes: int
    files: int
    tier: int


class ShardStore:
    """Runs of Parquet shards under `root`, and the versions of their manifest."""

    def __init__(self, spark: SparkSession, root: str, schema: StructType, target_bytes: int = TARGET, fanout: int = FANOUT, base_bytes: int = 1 << 20) -> None:
        self.spark, self.root, self.schema = spark, root.rstrip("/"), schema
        self.target_bytes, self.fanout, self.base_bytes = target_bytes, fanout, base_bytes
        self._jvm = spark._jvm
        self._fs = self._path("").getFileSystem(spark._jsc.hadoopConfiguration())

    def _path(self, name: str):
        return self._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}" if name else self.root)

    def _measure(self, name: str) -> Run:
        found = [s for s in self._fs.listStatus(self._path(name)) if s.getPath().getName().startswith("part-")]
        size = sum(s.getLen() for s in found)
        return Run(name, size, len(found), max(0, math.floor(math.log(max(size, 1) / self.base_bytes, self.fanout)) + 1))

    def versions(self) -> list[int]:
        if not self._fs.exists(self._path("manifest")):
            return []
        return sorted(int(n[1:-5]) for s in self._fs.listStatus(self._path("manifest")) if (n := s.getPath().getName()).startswith("v") and n.endswith(".json"))

    def manifest(self, version: int | None = None) -> tuple[int, list[Run]]:
        """A version's number and runs; the newest by default, 0 and none before the first commit."""
        known = self.versions()
        if version is None:
            if not known:
                return 0, []
            version = known[-1]
        source = self._fs.open(self._path(f"manifest/v{version:08d}.json"))
        try:
            text = self._jvm.org.apache.commons.io.IOUtils.toString(source, "UTF-8")
        finally:
            source.close()
        return version, [Run(**x) for x in json.loads(text)["runs"]]

    def commit(self, based_on: int, runs: list[Run]) -> int:
        """Make `runs` the next version; fails if another writer has made it meanwhile."""
        version, aside = based_on + 1, self._path(f"manifest/.{uuid.uuid4().hex}")
        out = self._fs.create(aside, False)
        out.write(bytearray(json.dumps({"version": version, "runs": [asdict(r) for r in runs]}).encode()))
        out.close()
        context = self._jvm.org.apache.hadoop.fs.FileContext.getFileContext(self._fs.getUri(), self.spark._jsc.hadoopConfiguration())
        none = self.spark.sparkContext._gateway.new_array(self._jvm.org.apache.hadoop.fs.Options.Rename, 0)
        context.rename(aside, self._path(f"manifest/v{version:08d}.json"), none)
        return version

    def append(self, arrivals: DataFrame) -> int:
        """One arrival as a run of small shards, one for each task."""
        name = f"run-{uuid.uuid4().hex}"
        arrivals.write.parquet(f"{self.root}/{name}")
        version, runs = self.manifest()
        return self.commit(version, [*runs, self._measure(name)])

    def append_all(self, docs: DataFrame, arrivals: int = ARRIVALS) -> int:
        """Rows dealt by a hash of their id into `arrivals` arrivals, written in one pass, each a run; one commit for each."""
        batch, name = f"batch-{uuid.uuid4().hex}", fresh("_arrival", docs)
        docs.withColumn(name, F.pmod(F.xxhash64("doc_id"), F.lit(arrivals)).cast("int")).write.partitionBy(name).parquet(f"{self.root}/{batch}")
        version, runs = self.manifest()
        for k in range(arrivals):
            if self._fs.exists(self._path(run := f"{batch}/{name}={k}")):
                runs = [*runs, self._measure(run)]
                version = self.commit(version, runs)
        return version

    def read(self, runs: list[Run] | None = None) -> DataFrame:
        """The rows of some runs, of the newest manifest by default."""
        runs = self.manifest()[1] if runs is None else runs
        if not runs:
            return self.spark.createDataFrame([], self.schema)
        return self.spark.read.schema(self.schema).option("recursiveFileLookup", True).parquet(*(f"{self.root}/{r.name}" for r in runs))

    def compact(self) -> int:
        """Merge tiers with `fanout` or more runs until none is left; the runs that were merged stay for readers of older versions."""
        while True:
            version, runs = self.manifest()
            tiers: dict[int, list[Run]] = {}
            for run in runs:
                tiers.setdefault(run.tier, []).append(run)
            crowded = [t for t, group in sorted(tiers.items()) if len(group) >= self.fanout]
            if not crowded:
                return version
            group = sorted(tiers[crowded[0]], key=lambda r: (r.bytes, r.name))[: self.fanout]
            name, total = f"run-{uuid.uuid4().hex}", sum(r.bytes for r in group)
            self.read(group).coalesce(max(1, math.ceil(total / self.target_bytes))).write.parquet(f"{self.root}/{name}")
            made = self._measure(name)
            made = replace(made, tier=max(made.tier, group[0].tier + 1))
            self.commit(version, [*(r for r in runs if r not in group), made])

    def expire(self, keep: int = 1) -> list[int]:
        """Let all but the newest `keep` versions go, and the runs that only they list; returns the versions that went."""
        known = self.versions()
        gone, stay = known[: max(0, len(known) - max(1, keep))], known[max(0, len(known) - max(1, keep)) :]
        needed = {r.name for v in stay for r in self.manifest(v)[1]}
        old = {r.name for v in gone for r in self.manifest(v)[1]} - needed
        for v in gone:
            self._fs.delete(self._path(f"manifest/v{v:08d}.json"), False)
        for name in sorted(old):
            self._fs.delete(self._path(name), True)
        return gone

    def located(self) -> DataFrame:
        """(doc_id, run, shard, shard_bytes, tier, version) for every stored row, from the newest manifest."""
        version, runs = self.manifest()
        out = None
        for run in runs:
            at = self.read([run]).select("doc_id", F.lit(run.name).alias("run"), F.element_at(F.split("_metadata.file_path", "/"), -1).alias("shard"), F.col("_metadata.file_size").alias("shard_bytes"), F.lit(run.tier).alias("tier"), F.lit(version).alias("version"))
            out = at if out is None else out.unionByName(at)
        if out is None:
            return self.spark.createDataFrame([], "doc_id long, run string, shard string, shard_bytes long, tier int, version int")
        return out


def shard(docs: DataFrame, root: str | None = None, arrivals: int = ARRIVALS, target_bytes: int = TARGET, fanout: int = FANOUT) -> DataFrame:
    """Append `docs` as arrivals, compact them, and tell where each row is."""
    spark = docs.sparkSession
    store = ShardStore(spark, root or f"{shared_folder(spark)}/shards-{uuid.uuid4().hex}", docs.schema, target_bytes, fanout)
    store.append_all(docs, arrivals)
    store.compact()
    store.expire()  # nobody reads the versions before the merges
    return store.located()
