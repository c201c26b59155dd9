"""Size-tiered shards under a versioned manifest.

Arrivals are appended as runs of small immutable Parquet files.  Compaction takes runs of one size tier (tiers grow by
``fan_in``), as soon as there are ``fan_in`` of them, and merges them into one run of files near the target size,
reading and writing them once and shuffling nothing.  Every change is a new manifest, a whole list of the files that
count, committed by a rename that fails if another writer was first; readers see one version or another, never a mix.
Files that a crashed or repeated task leaves behind are in no manifest.

The manifest has one entry for each file, so its size is that of the data over the target size.

Defined results.  All rows come back once each, repeated ones too, with all columns, nulls included; an empty arrival
makes no run; a store without runs reads as an empty table.  Column names may be anything that Parquet takes.
"""

from __future__ import annotations

import json
import math
import time
import uuid
from concurrent.futures import ThreadPoolExecutor
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from itemlattice.llm.common import documents, free_name, remove, text_or_empty, work_path

TARGET_BYTES, FAN_IN, BASE_BYTES = 64 << 20, 4, 1 << 20
ARRIVALS, SLACK = 8, 1.5


class Conflict(RuntimeError):
    """Another writer has committed this version."""


@dataclass(frozen=True)
class Run:
    id: str
    files: list[tuple[str, int]] = field(hash=False)

    @property
    def bytes(self) -> int:
        return sum(n for _, n in self.files)


class ShardStore:
    def __init__(self, spark: SparkSession, path: str, schema: StructType, target_bytes: int = TARGET_BYTES, fan_in: int = FAN_IN, base_bytes: int = BASE_BYTES):
        self.spark, self.schema = spark, schema
        self.target, self.fan_in, self.base = target_bytes, fan_in, base_bytes
        self.fs = self._at(path).getFileSystem(spark._jsc.hadoopConfiguration())
        self.path = self.fs.makeQualified(self._at(path)).toString()  # as the file system spells it

    def _at(self, path: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path(path)

    def versions(self) -> list[int]:
        at = self._at(f"{self.path}/manifest")
        return sorted(int(s.getPath().getName()[1:-5]) for s in self.fs.listStatus(at) if s.getPath().getName().endswith(".json")) if self.fs.exists(at) else []

    def manifest(self, version: int | None = None) -> tuple[int, list[Run]]:
        """The latest version (0: none yet) or a given one, and its runs."""
        if version is None:
            version = max(self.versions(), default=0)
        if not version:
            return 0, []
        lines = self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream := self.fs.open(self._at(f"{self.path}/manifest/v{version:012d}.json")), "UTF-8")
        stream.close()
        return version, [Run(r["id"], [(f, n) for f, n in r["files"]]) for r in json.loads(lines)["runs"]]

    def _commit(self, version: int, runs: list[Run]) -> None:
        """Makes ``version`` the latest, or raises Conflict.  The rename doesn't overwrite, so one writer wins."""
        jvm = self.spark._jvm
        new, final = self._at(f"{self.path}/manifest/.{uuid.uuid4().hex}.new"), self._at(f"{self.path}/manifest/v{version:012d}.json")
        out = self.fs.create(new)
        out.write(bytearray(json.dumps({"version": version, "runs": [asdict(r) for r in runs]}).encode()))
        out.close()
        context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(self.fs.getUri(), self.spark._jsc.hadoopConfiguration())
        none = self.spark.sparkContext._gateway.new_array(getattr(jvm.org.apache.hadoop.fs, "Options$Rename"), 0)
        try:
            context.rename(new, final, none)
        except Exception as e:
            self.fs.delete(new, False)
            if "FileAlreadyExists" in str(e):
                raise Conflict(f"version {version}") from e
            raise

    def change(self, added: list[Run], removed: list[Run] = ()) -> int:
        """Commits a version with and without these runs, again from the latest one if another writer was first."""
        gone = {r.id for r in removed}
        for attempt in range(100):
            version, runs = self.manifest()
            if not gone <= {r.id for r in runs}:
                raise Conflict("another compaction has taken these runs")
            try:
                self._commit(version + 1, [r for r in runs if r.id not in gone] + added)
                return version + 1
            except Conflict:
                time.sleep(0.01 * (attempt + 1))
        raise Conflict("too many writers")

    def _run(self, path: str) -> Run | None:
        """The Parquet files under ``path`` as a run."""
        found = [(s.getPath().toString(), s.getLen()) for s in self.fs.listStatus(self._at(path)) if s.getPath().getName().endswith(".parquet")]
        return Run(path.removeprefix(f"{self.path}/"), sorted(found)) if found else None

    def append(self, arrival: DataFrame) -> int:
        """One arrival as one run of small files; returns the version."""
        path = f"{self.path}/data/{uuid.uuid4().hex}"
        arrival.select([F.col(f"`{c}`") for c in self.schema.names]).write.parquet(path)
        run = self._run(path)
        return self.change([run]) if run else self.manifest()[0]

    def append_many(self, arrivals: DataFrame, number: str) -> int:
        """Arrivals told apart by column ``number``, in one pass over them; each becomes a run and a version of its own."""
        path = f"{self.path}/data/{uuid.uuid4().hex}"
        arrivals.write.partitionBy(number).parquet(path)
        for folder in sorted(s.getPath().toString() for s in self.fs.listStatus(self._at(path)) if s.isDirectory()):
            if run := self._run(folder):
                self.change([run])
        return self.manifest()[0]

    def tier(self, run: Run) -> int:
        return max(0, math.floor(math.log(max(1, run.bytes) / self.base, self.fan_in)))

    def due(self) -> list[list[Run]]:
        """Groups of similarly sized runs to merge: neighbours in size, none over twice the size of the smallest or all in the lowest tier."""
        groups: list[list[Run]] = []
        for run in sorted(self.manifest()[1], key=lambda r: (r.bytes, r.id)):
            if groups and (run.bytes <= 2 * groups[-1][0].bytes or self.tier(run) == 0):
                groups[-1].append(run)
            else:
                groups.append([run])
        return [g for g in groups if len(g) >= self.fan_in]

    def merge(self, group: list[Run]) -> int:
        """Rewrites runs as one of files near the target size; what the runs held is read and written once."""
        files = [f for r in group for f, _ in r.files]
        path = f"{self.path}/data/{uuid.uuid4().hex}"
        count = max(1, math.ceil(sum(r.bytes for r in group) / self.target))
        self.spark.read.schema(self.schema).parquet(*files).coalesce(count).write.parquet(path)
        run = self._run(path)
        return self.change([run] if run else [], group)

    def compact(self) -> int:
        """Merges until no tier is full.  Groups of one round are merged at the same time, ``fan_in`` or more runs each."""
        while groups := [g[s : s + 2 * self.fan_in] for g in self.due() for s in range(0, len(g), 2 * self.fan_in) if len(g) - s >= self.fan_in]:
            with ThreadPoolExecutor(4) as pool:
                list(pool.map(self.merge, groups))
        return self.manifest()[0]

    def vacuum(self, keep: int = 1) -> None:
        """Deletes the files that none of the last ``keep`` versions names; older versions can't be read afterwards."""
        versions = self.versions()
        live = {f for v in versions[-keep:] for r in self.manifest(v)[1] for f, _ in r.files}
        dead = {r.id for v in versions[:-keep] for r in self.manifest(v)[1] if not {f for f, _ in r.files} & live}
        for v in versions[:-keep]:
            self.fs.delete(self._at(f"{self.path}/manifest/v{v:012d}.json"), False)
        for run in dead:
            remove(self.spark, f"{self.path}/{run}")

    def read(self, version: int | None = None) -> DataFrame:
        files = [f for r in self.manifest(version)[1] for f, _ in r.files]
        return self.spark.read.schema(self.schema).parquet(*files) if files else self.spark.createDataFrame([], self.schema)


def op4_shard_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    store = ShardStore(spark, work_path(spark, "shards"), docs.schema)
    number = free_name(docs, "arrival")
    store.append_many(docs.withColumn(number, F.pmod(F.xxhash64("doc_id"), F.lit(ARRIVALS)).cast("int")), number)
    store.compact()
    store.vacuum()
    small = F.col("_metadata.file_size") <= int(SLACK * TARGET_BYTES)
    return store.read().select("doc_id", F.char_length(text_or_empty()).cast("long").alias("n_chars"), F.sha2(text_or_empty(), 256).alias("text_sha256"), small.alias("within_target"))


SQL = "SELECT doc_id, length(coalesce(text, '')) AS n_chars, sha256(coalesce(text, '')) AS text_sha256, true AS within_target FROM documents"

QUERIES = {"op4_shard_store": op4_shard_store}
ORACLES = {"op4_shard_store": SQL}
