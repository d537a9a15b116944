"""Sharding with size-tiered compaction.

Arrivals are appended as small immutable shards, a file for each task that writes. Compaction looks at runs of shards of
similar size (a tier holds sizes within a factor TIER of each other); where a tier holds at least FAN shards, they are packed
into outputs of about TARGET bytes and rewritten; others stay as they are. Each state of the store is a manifest, the
list of its live shards; a version becomes visible by creating one file, its commit, which must not exist before and names the
manifest. One writer alone can do that for a version, so a failed or lost writer leaves files that no commit names, and readers
see whole versions only. A commit that its writer did not live to fill is passed over.

Layout: `shards/<write>/part-*.parquet` (written by Spark), `manifests/<draft>` (Parquet: write, name, tier, bytes), and
`commits/v%010d`, a line with the draft's name.
Style: DataFrames; paths go through Hadoop's file system, so any store that Spark writes will do. What the driver holds is the
manifest, a row for each shard, which grows with the data over TARGET.

Hot sources do not matter: rows are dealt to outputs by shard, not by key. No row is dropped or changed.

Defined cases. Nulls in any column, empty and long texts are kept as they are. Repeated rows stay repeated. An empty arrival adds
no shard, and a store of no shard reads as an empty table of the arrival's columns. Extra columns are stored; arrivals may differ in
their columns, and the store has those of all, null where an arrival had none; columns named _shard or _tier are refused.
"""

from __future__ import annotations

import math
import time
import uuid
from dataclasses import dataclass

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import new_path

#: Bytes of a compacted file, factor between tiers, and shards of a tier from which it is compacted.
TARGET, TIER, FAN = 128 << 20, 4, 4


@dataclass(frozen=True)
class Shard:
    write: str
    name: str
    tier: int
    bytes: int


def tier_of(size: int, base: int = 1 << 16) -> int:
    """Number of the tier of a file's size; the first holds all up to base bytes."""
    return max(0, math.ceil(math.log(max(size, 1) / base, TIER)))


def planned(shards: list[Shard], target: int = TARGET, fan: int = FAN) -> list[list[Shard]]:
    """The shards of each tier that is due. Shards of half the target and more are full, and left alone."""
    tiers: dict[int, list[Shard]] = {}
    for s in shards:
        if s.bytes < target / 2:
            tiers.setdefault(s.tier, []).append(s)
    return [own for _, own in sorted(tiers.items()) if len(own) >= fan]


class ShardStore:
    """A store at a path that driver and executors share."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path.rstrip("/")
        jvm = spark.sparkContext._jvm
        self._path = jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.path).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())

    def _draft_of(self, version: int) -> str:
        """What a commit says; empty if its writer was lost before it said anything."""
        stream = self._fs.open(self._path(f"{self.path}/commits/v{version:010d}"))
        try:
            return bytes(stream.readAllBytes()).decode()
        finally:
            stream.close()

    def _numbers(self) -> list[int]:
        folder = self._path(f"{self.path}/commits")
        names = [x.getPath().getName() for x in self._fs.listStatus(folder)] if self._fs.exists(folder) else []
        return sorted(int(n[1:]) for n in names if n.startswith("v"))

    def versions(self) -> list[int]:
        return [v for v in self._numbers() if self._draft_of(v)]

    def shards(self, version: int | None = None) -> list[Shard]:
        """Live shards of a version, of the last if none is named."""
        known = self.versions()
        if version is None and not known:
            return []
        draft = self._draft_of(known[-1] if version is None else version)
        rows = self.spark.read.parquet(f"{self.path}/manifests/{draft}").collect()
        return [Shard(r["write"], r["name"], r["tier"], r["bytes"]) for r in rows if r["name"] is not None]

    def _commit(self, before: list[int], live: list[Shard]) -> int:
        """Makes live the next version; raises if another writer has made it meanwhile."""
        version = (before[-1] if before else 0) + 1
        rows = [(s.write, s.name, s.tier, s.bytes) for s in live] or [(None, None, None, None)]
        draft = uuid.uuid4().hex
        self.spark.createDataFrame(rows, "write string, name string, tier int, bytes long").coalesce(1).write.parquet(f"{self.path}/manifests/{draft}")
        while version in self._numbers() and not self._draft_of(version):
            version += 1  # a commit without a word
        try:
            out = self._fs.create(self._path(f"{self.path}/commits/v{version:010d}"), False)
        except Py4JJavaError as taken:
            raise RuntimeError(f"version {version} of {self.path} was committed by another writer") from taken
        out.write(bytearray(draft.encode()))
        out.close()
        return version

    def _written(self, df: DataFrame) -> list[Shard]:
        """Writes df as files of its partitions and lists them."""
        clash = {"_shard", "_tier"} & set(df.columns)
        if clash:
            raise ValueError(f"columns {sorted(clash)} are names of the store's own")
        write = uuid.uuid4().hex
        df.write.parquet(f"{self.path}/shards/{write}")
        files = self._fs.listStatus(self._path(f"{self.path}/shards/{write}"))
        found = [(x.getPath().getName(), x.getLen()) for x in files if x.getPath().getName().endswith(".parquet")]
        return [Shard(write, n, tier_of(size), size) for n, size in sorted(found)]

    def append(self, arrivals: DataFrame) -> int:
        """Adds a file for each partition of arrivals; returns the new version."""
        before = self.versions()
        return self._commit(before, self.shards() + self._written(arrivals))

    def files(self, shards: list[Shard]) -> list[str]:
        return [f"{self.path}/shards/{s.write}/{s.name}" for s in shards]

    def read(self, version: int | None = None) -> DataFrame:
        """The rows of a version, with _shard (write and file that holds a row) and _tier."""
        live = self.shards(version)
        if not live:
            raise ValueError(f"{self.path} holds no shard")
        df = self.spark.read.option("mergeSchema", "true").parquet(*self.files(live))
        name = F.concat_ws("/", F.element_at(F.split(F.input_file_name(), "/"), -2), F.element_at(F.split(F.input_file_name(), "/"), -1))
        tiers = self.spark.createDataFrame([(f"{s.write}/{s.name}", s.tier) for s in live], "_name string, _tier int")
        return df.withColumn("_shard", name).join(F.broadcast(tiers), F.col("_shard") == F.col("_name")).drop("_name")

    def compact(self, target: int = TARGET, fan: int = FAN) -> int | None:
        """Merges the shards that are due, tier by tier; returns the new version, or None if nothing is due or gained."""
        before, live = self.versions(), self.shards()
        due = planned(live, target, fan)
        merged = [self._merged(group, target) for group in due]
        gone = {s for group in due for s in group}
        if sum(map(len, merged)) >= len(gone):
            return None
        return self._commit(before, [s for s in live if s not in gone] + [s for group in merged for s in group])

    def _merged(self, group: list[Shard], target: int) -> list[Shard]:
        """Files of about target bytes with the rows of a group. The scan packs files into tasks of that size, so there is no
        shuffle, and each task writes one file. The packing is set in a session of its own, not in the caller's."""
        own = self.spark.newSession()
        for key, value in (("maxPartitionBytes", target), ("minPartitionNum", 1), ("openCostInBytes", 0)):
            own.conf.set(f"spark.sql.files.{key}", str(value))
        return self._written(own.read.option("mergeSchema", "true").parquet(*self.files(group)))

    def settle(self, target: int = TARGET, fan: int = FAN) -> int:
        """Compacts until nothing is due or gained, so the number of shards falls with each round."""
        while self.compact(target, fan) is not None:
            pass
        return self.versions()[-1]

    def vacuum(self, older_than: float = 86_400) -> int:
        """Removes files that the last version does not name and that are older than so many seconds, as younger ones may be those of
        a writer that has yet to commit; returns how many. Older versions can't be read afterwards."""
        live, latest = {(s.write, s.name) for s in self.shards()}, 1000 * (time.time() - older_than)
        removed = 0
        folder = self._path(f"{self.path}/shards")
        for write in self._fs.listStatus(folder) if self._fs.exists(folder) else []:
            for x in self._fs.listStatus(write.getPath()):
                if x.getPath().getName().endswith(".parquet") and x.getModificationTime() <= latest and (write.getPath().getName(), x.getPath().getName()) not in live:
                    removed += bool(self._fs.delete(x.getPath(), False))
        return removed


def sharded(df: DataFrame, arrivals: int = 4, target: int = TARGET, path: str | None = None) -> ShardStore:
    """A settled store of df that arrives in so many parts, by a hash of its first column."""
    store = ShardStore(df.sparkSession, path or new_path(df.sparkSession, "shards"))
    part = F.pmod(F.xxhash64(F.col(df.columns[0])), F.lit(arrivals))
    for k in range(arrivals):
        store.append(df.filter(part == k))
    store.settle(target)
    return store


def stored_rows(docs: DataFrame) -> DataFrame:
    """Documents as the settled store holds them: doc_id, source, n_chars (code points) and text_sha256 of the text."""
    rows = sharded(docs).read()
    text = F.coalesce("text", F.lit(""))
    return rows.select("doc_id", "source", F.length(text).cast("long").alias("n_chars"), F.sha2(text, 256).alias("text_sha256"), "_tier", "_shard")


#: What the store must give back, in DuckDB.
SQL = """
SELECT doc_id, source, length(coalesce(text, ''))::BIGINT AS n_chars, sha256(coalesce(text, '')) AS text_sha256 FROM documents
"""
