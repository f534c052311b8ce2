"""Size-tiered sharding with a versioned manifest, in DataFrame operations only.

Arrivals are appended as small immutable Parquet shards. Shards fall into tiers by size (a
tier holds sizes within one factor); when a tier has a full run, the run is merged into
shards of at most the target size. Readers see only what the newest manifest names. A commit
creates ``manifest/v<n>`` in one file-system step that fails if another writer was first, so
versions are a total order and a broken merge leaves only unnamed files, which ``vacuum``
removes. That step is a rename to a name that must not exist: it is safe on file systems whose
rename is atomic and refuses an existing target (HDFS, ``file:`` through Hadoop); on object stores
without such a rename one writer at a time must commit.

Rows are moved by their writers alone: an append writes its rows where they lie, a merge reads
the shards of one run and writes them again. Only file names and sizes reach the driver.

Defined results: any columns and types Parquet can hold are kept as they are, nulls, repeated
rows, empty and very long texts included; an empty arrival commits a version without a new
shard; an empty store reads as an empty table of the first arrival's schema.
"""

from __future__ import annotations

import json
import uuid
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


@dataclass(frozen=True)
class Shard:
    path: str  # relative to the store
    bytes: int
    version: int  # manifest version that first named it


class CommitConflict(RuntimeError):
    """Another writer committed this version first; reread and try again."""


class ShardStore:
    """One table of shards under ``root``.

    target_bytes: size up to which merged shards are filled; fan_in: shards of a tier that make a run;
    growth: ratio between a tier's largest and smallest size.
    """

    def __init__(self, spark: SparkSession, root: str, target_bytes: int = 256 << 20, fan_in: int = 4, growth: float = 4.0, least_bytes: int = 1 << 20):
        self.spark, self.root = spark, root.rstrip("/")
        self.target, self.fan_in, self.growth, self.least = target_bytes, fan_in, growth, least_bytes
        self._path = spark._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark._jsc.hadoopConfiguration())

    # -- manifest ----------------------------------------------------------------------------------

    def _list(self, folder: str) -> list:
        p = self._path(f"{self.root}/{folder}")
        return list(self._fs.listStatus(p)) if self._fs.exists(p) else []

    def version(self) -> int:
        return max((int(s.getPath().getName()[1:]) for s in self._list("manifest") if s.getPath().getName().startswith("v")), default=0)

    def manifest(self, version: int | None = None) -> dict:
        version = self.version() if version is None else version
        if version == 0:
            return {"version": 0, "schema": None, "shards": []}
        stream = self._fs.open(self._path(f"{self.root}/manifest/v{version:08d}"))
        try:
            text = self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()
        m = json.loads(text)
        m["shards"] = [Shard(**s) for s in m["shards"]]
        return m

    def _commit(self, old: dict, shards: list[Shard], schema: str | None) -> dict:
        """Name the next version: a whole temporary file, then one rename to a name that must not exist yet."""
        new = {"version": old["version"] + 1, "schema": schema or old["schema"], "shards": [asdict(s) for s in sorted(shards, key=lambda s: s.path)]}
        temporary = self._path(f"{self.root}/manifest/.{uuid.uuid4().hex}")
        stream = self._fs.create(temporary, False)
        stream.write(json.dumps(new).encode())
        stream.close()
        final = self._path(f"{self.root}/manifest/v{new['version']:08d}")
        if self._fs.exists(final) or not self._fs.rename(temporary, final):
            self._fs.delete(temporary, False)
            raise CommitConflict(str(final))
        return self.manifest(new["version"])

    # -- writing -----------------------------------------------------------------------------------

    def _write(self, df: DataFrame, version: int, kind: str) -> list[Shard]:
        folder = f"data/{kind}-{version:08d}-{uuid.uuid4().hex[:12]}"
        df.write.parquet(f"{self.root}/{folder}")
        return [Shard(f"{folder}/{s.getPath().getName()}", s.getLen(), version) for s in self._list(folder) if s.getPath().getName().startswith("part-") and s.getLen() > 0]

    def append(self, rows: DataFrame) -> dict:
        """Add arrivals as new shards and commit, again on the newer version where another writer was first. Files without rows are not named."""
        added = self._write(rows, self.version() + 1, "arrival")
        counts = {r[0].rsplit("/", 1)[-1] for r in self._rows_by_file(added).collect()} if added else set()
        added = [s for s in added if s.path.rsplit("/", 1)[-1] in counts]
        return self._committed(lambda m: [*m["shards"], *added], rows.schema.json())

    def _committed(self, change, schema: str | None) -> dict:
        """Commit ``change`` of the newest version's shards. Only the manifest is made again after a conflict: what was written stays.

        ``change`` gives None where the newest version leaves nothing to do.
        """
        while True:
            m = self.manifest()
            shards = change(m)
            if shards is None:
                return m
            try:
                return self._commit(m, shards, schema)
            except CommitConflict:
                # some other writer has got on, so this ends
                continue

    def _rows_by_file(self, shards: list[Shard]) -> DataFrame:
        """The files that hold a row (one name per file; the rows stay where they are)."""
        folder = shards[0].path.rsplit("/", 1)[0]
        return self.spark.read.parquet(f"{self.root}/{folder}").select(F.input_file_name().alias("f")).groupBy("f").count().select("f")

    def tier(self, size: int) -> int:
        tier, top = 0, self.least
        while size > top:
            tier, top = tier + 1, top * self.growth
        return tier

    def plan(self, shards: list[Shard]) -> list[list[Shard]]:
        """Runs to merge: in each tier below the target, oldest first, groups that fill one target-sized shard or hold a full fan-in."""
        tiers: dict[int, list[Shard]] = {}
        for s in sorted(shards, key=lambda s: (s.version, s.path)):
            if s.bytes < self.target / 2:
                tiers.setdefault(self.tier(s.bytes), []).append(s)
        runs = []
        for _, members in sorted(tiers.items()):
            run, held = [], 0
            for s in members:
                if run and held + s.bytes > self.target:
                    runs.append(run)
                    run, held = [], 0
                run.append(s)
                held += s.bytes
            if len(run) >= self.fan_in:
                runs.append(run)
        return [r for r in runs if len(r) > 1]

    def compact(self) -> dict:
        """Merge runs until no tier has one; each round is one write and one commit.

        Arrivals that others commit meanwhile stay. Where another compaction took a run's shards
        first, that run's merge is left out (its files are unnamed, so ``vacuum`` removes them).
        """
        m = self.manifest()
        while True:
            runs = self.plan(m["shards"])
            if not runs:
                return m
            # one task, and so one file, for each run: a run is at most one target in size
            parts = [self._frame(m["schema"], r).coalesce(1) for r in runs]
            merged = parts[0]
            for p in parts[1:]:
                merged = merged.union(p)
            new = self._write(merged, m["version"] + 1, "merged")
            gone = {s.path for r in runs for s in r}

            def swap(now: dict, gone=gone, new=new) -> list[Shard] | None:
                left = [s for s in now["shards"] if s.path not in gone]
                return left + new if len(now["shards"]) - len(left) == len(gone) else None

            m = self._committed(swap, None)

    def vacuum(self, keep_versions: int = 1) -> int:
        """Delete data files that none of the newest ``keep_versions`` manifests names; number of deleted files."""
        last = self.version()
        named = {s.path for v in range(max(1, last - keep_versions + 1), last + 1) for s in self.manifest(v)["shards"]}
        gone = 0
        for folder in self._list("data"):
            name = folder.getPath().getName()
            files = [f.getPath().getName() for f in self._list(f"data/{name}")]
            if not any(f"data/{name}/{f}" in named for f in files):
                self._fs.delete(folder.getPath(), True)
                gone += len(files)
                continue
            for f in files:
                if f.startswith("part-") and f"data/{name}/{f}" not in named:
                    self._fs.delete(self._path(f"{self.root}/data/{name}/{f}"), False)
                    gone += 1
        return gone

    # -- reading -----------------------------------------------------------------------------------

    def _frame(self, schema: str | None, shards: list[Shard]) -> DataFrame:
        kind = StructType.fromJson(json.loads(schema)) if schema else StructType()
        if not shards:
            return self.spark.createDataFrame([], kind)
        return self.spark.read.schema(kind).parquet(*[f"{self.root}/{s.path}" for s in shards])

    def read(self, version: int | None = None) -> DataFrame:
        m = self.manifest(version)
        return self._frame(m["schema"], m["shards"])


def arrivals(rows: DataFrame, key: str, batches: int) -> list[DataFrame]:
    """``rows`` in batches by equal ranges of an integer key, whose bounds the file statistics can prune; null keys come first."""
    low, high = rows.agg(F.min(key), F.max(key)).first()
    if low is None:
        return [rows]
    width = (high - low) // batches + 1
    k = F.col(key)
    first = [rows.where(k.isNull() | (k < low + width))]
    return first + [rows.where((k >= low + i * width) & (k < low + (i + 1) * width)) for i in range(1, batches)]


def digest(rows: DataFrame) -> DataFrame:
    """(doc_id, source, n_chars, text_chars, text_md5) of every row in the shards."""
    text = F.coalesce("text", F.lit(""))
    return rows.select("doc_id", "source", "n_chars", F.length(text).cast("long").alias("text_chars"), F.md5(text).alias("text_md5"))
