"""Size-tiered compaction of small immutable shards, with DataFrame functions only.

``append`` writes a batch of arrivals as small Parquet shards.  ``compact`` groups shards of similar size
(a tier is a factor ``fan_in`` in bytes) and merges runs of them, in name order, into files of about
``target_bytes``.  A run is merged once it has ``fan_in`` shards or fills a target file, so a row is rewritten at most
once per tier; ``compact(final=True)`` merges what is left over too.  A merge reads each of its shards once and writes
one file, in one task, without a shuffle, so its memory is one row group.  Shards never change; which shards form the table
is said by a manifest.  A version of it is a small file that names the shards added and removed, every ``SNAPSHOT``
versions the whole list; it is committed by an atomic rename that fails if the version exists.  Readers see either all
of a merge or nothing.  Of two writers one is second: it reads the new version and tries again, and a merge whose inputs
another writer has replaced meanwhile is thrown away and planned anew.

``vacuum`` deletes files that no kept version names, and only such as are older than an age limit, so that it does not
take files that a running writer has not committed yet, or a running reader still needs.

Defined results: nulls and repeated rows are stored as they are; an empty batch commits a version without
new shards; an empty table reads as an empty table with the schema of its first batch; any columns are kept, also
ones named like Spark's hidden columns.
"""

from __future__ import annotations

import json
import math
import time
import uuid
from dataclasses import asdict, dataclass

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .shared import new_folder

TARGET_BYTES = 256 << 20
FAN_IN = 4
#: Merges planned in one Spark job.
WAVE = 64
#: Every so many versions a manifest file holds the whole list of shards.
SNAPSHOT = 32
#: Seconds that a file no version names is left alone.
GRACE = 7 * 86_400
#: Rows of shard facts that are sent to all tasks.
BROADCAST_SHARDS = 200_000
#: Times that a writer whom others beat to a version tries again.
ATTEMPTS = 100


@dataclass(frozen=True)
class Shard:
    name: str
    bytes: int
    rows: int
    generation: int


class ShardStore:
    def __init__(self, spark: SparkSession, folder: str | None = None, target_bytes: int = TARGET_BYTES, fan_in: int = FAN_IN):
        self.spark, self.target, self.fan_in = spark, target_bytes, fan_in
        self.folder = folder or new_folder(spark, "shards")
        jvm = spark._jvm
        self._conf = spark.sparkContext._jsc.hadoopConfiguration()
        self._path = lambda p: jvm.org.apache.hadoop.fs.Path(p)
        self._fs = self._path(self.folder).getFileSystem(self._conf)
        self._files = jvm.org.apache.hadoop.fs.FileContext.getFileContext(self._fs.getUri(), self._conf)
        self._fs.mkdirs(self._path(f"{self.folder}/manifest"))
        self._fs.mkdirs(self._path(f"{self.folder}/data"))

    # -- manifest ---------------------------------------------------------------------------------

    def versions(self) -> list[int]:
        names = [x.getPath().getName() for x in self._fs.listStatus(self._path(f"{self.folder}/manifest"))]
        return sorted(int(n[1:-5]) for n in names if n.startswith("v") and n.endswith(".json"))

    def _load(self, version: int) -> dict:
        stream = self._fs.open(self._path(f"{self.folder}/manifest/v{version:08d}.json"))
        try:
            return json.loads(self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def manifest(self, version: int | None = None) -> tuple[int, StructType | None, list[Shard]]:
        """A version (the last by default), the table's schema and its shards: a snapshot and what was committed after it."""
        version = version if version is not None else max(self.versions(), default=0)
        if not version:
            return 0, None, []
        later, at = [], version
        while True:
            said = self._load(at)
            if "shards" in said:
                break
            later.append(said)
            at -= 1
        shards = {s["name"]: Shard(**s) for s in said["shards"]}
        for change in reversed(later):
            for name in change["removed"]:
                del shards[name]
            shards |= {s["name"]: Shard(**s) for s in change["added"]}
        return version, StructType.fromJson(said["schema"]), list(shards.values())

    def _commit(self, after: int, schema: StructType, shards: list[Shard], added: list[Shard], removed: set[str]) -> bool:
        """Write version after + 1, which turns ``shards`` into itself without ``removed`` and with ``added``; False if another writer was first."""
        jvm, version = self.spark._jvm, after + 1
        said = {"version": version, "added": [asdict(s) for s in added], "removed": sorted(removed)}
        if version % SNAPSHOT == 1:
            said = {"version": version, "schema": json.loads(schema.json()), "shards": [asdict(s) for s in shards if s.name not in removed] + said["added"]}
        draft = self._path(f"{self.folder}/manifest/.draft-{uuid.uuid4().hex}")
        out = self._fs.create(draft, True)
        out.write(json.dumps(said).encode())
        out.hsync()
        out.close()
        options = self.spark.sparkContext._gateway.new_array(jvm.org.apache.hadoop.fs.Options.Rename, 1)
        options[0] = jvm.org.apache.hadoop.fs.Options.Rename.NONE
        final = self._path(f"{self.folder}/manifest/v{version:08d}.json")
        try:
            self._files.rename(draft, final, options)
        except Py4JJavaError:
            self._fs.delete(draft, False)
            if not self._fs.exists(final):
                raise  # not another writer: the store itself failed
            return False
        return True

    # -- shards -----------------------------------------------------------------------------------

    def _adopt(self, staged: str, generation: int) -> list[Shard]:
        """The data files a Spark job has written into a folder of their own, with their sizes and row counts."""
        found = [(x.getPath().getName(), x.getLen()) for x in self._fs.listStatus(self._path(staged)) if x.getPath().getName().startswith("part-")]
        if not found:
            return []
        where = staged.rsplit("/", 1)[1]
        # no stored column is read, so none can hide the file's name
        counts = self.spark.read.schema("absent boolean").parquet(staged).groupBy(F.col("_metadata.file_name").alias("f")).count().collect()  # a row per new file
        rows = {r["f"]: r["count"] for r in counts}
        return [Shard(f"{where}/{n}", size, rows[n], generation) for n, size in sorted(found) if rows.get(n)]

    def append(self, arrivals: DataFrame) -> int:
        """Add a batch: every task of the batch writes one small shard."""
        staged = f"{self.folder}/data/{uuid.uuid4().hex}"
        arrivals.write.option("compression", "zstd").parquet(staged)
        added = self._adopt(staged, 0)
        for _ in range(ATTEMPTS):
            version, schema, shards = self.manifest()
            if self._commit(version, schema or arrivals.schema, shards, added, set()):
                return version + 1
        raise RuntimeError(f"{ATTEMPTS} other commits were faster; try again")

    def _runs(self, shards: list[Shard], final: bool = False) -> list[list[Shard]]:
        """Runs of similarly sized shards to merge, each about a target file or at least ``fan_in`` shards (two, if final)."""
        tiers: dict[int, list[Shard]] = {}
        for s in shards:
            if s.bytes < self.target / 2:
                tiers.setdefault(int(math.log(max(s.bytes, 1), self.fan_in)), []).append(s)
        runs, least = [], 2 if final else self.fan_in
        left: list[Shard] = []
        for tier in sorted(tiers):
            run, size = [], 0
            # at the end, what is left of a tier joins the next larger one
            for s in left + sorted(tiers[tier], key=lambda s: s.name):
                if run and size + s.bytes > self.target:
                    runs.append(run)
                    run, size = [], 0
                run.append(s)
                size += s.bytes
            if len(run) >= least:
                runs.append(run)
                run = []
            left = run if final else []
        return [r for r in runs if len(r) > 1]

    def compact(self, final: bool = False) -> int:
        """Merge until no tier has a run to merge; returns the version that then holds."""
        for _ in range(ATTEMPTS):
            version, schema, shards = self.manifest()
            runs = self._runs(shards, final)
            if not runs:
                return version
            for at in range(0, len(runs), WAVE):
                if not self._merge(schema, runs[at : at + WAVE]):
                    break  # another writer has changed these shards: plan anew
        raise RuntimeError(f"no rest after {ATTEMPTS} rounds: other writers are faster")

    def _merge(self, schema: StructType, wave: list[list[Shard]]) -> bool:
        """Merge each run into one file and commit them all; False, and nothing changed, if an input is gone."""
        staged = f"{self.folder}/data/{uuid.uuid4().hex}"
        merged = None
        for run in wave:
            part = self.spark.read.schema(schema).parquet(*[f"{self.folder}/data/{s.name}" for s in run]).coalesce(1)
            merged = part if merged is None else merged.unionAll(part)
        merged.write.option("compression", "zstd").parquet(staged)
        inputs = {s.name for run in wave for s in run}
        added = self._adopt(staged, 1 + max(s.generation for run in wave for s in run))
        for _ in range(ATTEMPTS):
            version, _, shards = self.manifest()
            if not inputs <= {s.name for s in shards}:
                self._fs.delete(self._path(staged), True)
                return False
            if self._commit(version, schema, shards, added, inputs):
                return True
        self._fs.delete(self._path(staged), True)
        return False

    def vacuum(self, older_than_s: float = GRACE, keep_versions: int = 1) -> int:
        """Delete files older than the limit that none of the last ``keep_versions`` versions names; returns how many."""
        live = {s.name for v in self.versions()[-keep_versions:] for s in self.manifest(v)[2]}
        before, n = (time.time() - older_than_s) * 1000, 0
        for folder in self._fs.listStatus(self._path(f"{self.folder}/data")):
            if not folder.isDirectory():
                continue
            for file in self._fs.listStatus(folder.getPath()):
                name = f"{folder.getPath().getName()}/{file.getPath().getName()}"
                if file.getPath().getName().startswith("part-") and name not in live and file.getModificationTime() <= before:
                    self._fs.delete(file.getPath(), False)
                    n += 1
        return n

    def read(self, version: int | None = None) -> DataFrame:
        version, schema, shards = self.manifest(version)
        if schema is None:
            raise ValueError("the store has no version yet")
        if not shards:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*[f"{self.folder}/data/{s.name}" for s in shards])


def placement(store: ShardStore) -> DataFrame:
    """Per stored row: its id, the shard that holds it, that shard's rows, bytes and generation, and the version."""
    version, schema, shards = store.manifest()
    if not shards:
        return store.read().select("doc_id", F.lit("").alias("shard"), F.lit(0).cast("long").alias("shard_rows"), F.lit(0).cast("long").alias("shard_bytes"), F.lit(0).alias("generation"), F.lit(version).alias("version"))
    facts = store.spark.createDataFrame([(s.name.rsplit("/", 1)[1], s.rows, s.bytes, s.generation) for s in shards], "shard string, shard_rows long, shard_bytes long, generation int")
    # the id alone is read, so that no stored column hides the file's name; a row of facts stands for target_bytes of data
    named = store.spark.read.schema(StructType([schema["doc_id"]])).parquet(*[f"{store.folder}/data/{s.name}" for s in shards])
    named = named.select("doc_id", F.col("_metadata.file_name").alias("shard"))
    return named.join(F.broadcast(facts) if len(shards) <= BROADCAST_SHARDS else facts, "shard").withColumn("version", F.lit(version))
