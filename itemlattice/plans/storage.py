"""Tables that cut the lineage of iterative plans, in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F


#: For each open ``scratch``, the paths stored within.
_SCRATCH: list[list[str]] = []
#: Bucketed tables of each application that still stand in the catalog.
_TABLES: dict[str, list[str]] = {}
_CLEAN_UP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a fresh temporary folder only where it's unset and one machine does all (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        master = spark.sparkContext.master
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="itemlattice-")
        spark.sparkContext.setCheckpointDir(found)
    return (found if "://" in found else f"file://{found}").rstrip("/")


@contextmanager
def scratch(spark: SparkSession) -> Iterator[None]:
    """What is stored inside goes at the end, but for tables stored with ``keep``, which belong to the scratch around, if any."""
    _SCRATCH.append([])
    try:
        yield
    finally:
        for path in _SCRATCH.pop():
            remove(spark, path)


def _owned(path: str, keep: bool) -> None:
    around = _SCRATCH[: len(_SCRATCH) - keep]
    if around:
        around[-1].append(path)


def new_path(spark: SparkSession, name: str) -> str:
    """A new path in this application's part of the shared folder; every call gives another one."""
    return f"{shared_dir(spark)}/itemlattice/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def clear(spark: SparkSession) -> None:
    """Deletes all that this application has stored, tables in the catalog included: call it when its results have been used."""
    for table in _TABLES.pop(spark.sparkContext.applicationId, []):
        spark.sql(f"DROP TABLE IF EXISTS {table}")
    remove(spark, f"{shared_dir(spark)}/itemlattice/{spark.sparkContext.applicationId}")


def remove(spark: SparkSession, path: str) -> None:
    """Deletes a folder through Hadoop's file system, whatever store it is in."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


@contextmanager
def shuffles_removed(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of the queries that run inside go as soon as each query ends: what it has written stands in their place."""
    before = spark.conf.get(_CLEAN_UP, None)
    spark.conf.set(_CLEAN_UP, "true")
    try:
        yield
    finally:
        spark.conf.unset(_CLEAN_UP) if before is None else spark.conf.set(_CLEAN_UP, before)


def stored(df: DataFrame, name: str, keep: bool = False, **measures) -> DataFrame | tuple[DataFrame, dict]:
    """``df`` written as Parquet and read again.  With measures (aggregate columns by name) also their values, taken while writing."""
    path = new_path(df.sparkSession, name)
    _owned(path, keep)
    if not measures:
        with shuffles_removed(df.sparkSession):
            df.write.parquet(path)
        return df.sparkSession.read.schema(df.schema).parquet(path)
    seen = Observation()
    with shuffles_removed(df.sparkSession):
        df.observe(seen, *(c.alias(k) for k, c in measures.items())).write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path), {k: v or 0 for k, v in seen.get.items()}


def numbered(df: DataFrame, name: str, *order) -> DataFrame:
    """``df``, stored, with ``place``: 0, 1, .. in the order of the columns ``order``.

    Rows are sorted in ranges; one count for each range reaches the driver.
    """
    at = F.monotonically_increasing_id()  # the range in the upper bits, the row within it in the lower 33
    rows = stored(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("place", at), name)
    part, row = F.shiftrightunsigned("place", 33), F.col("place").bitwiseAND(F.lit((1 << 33) - 1))
    before, total = {}, 0
    for r in sorted(rows.groupBy(part.alias("part")).count().collect()):
        before[r["part"]], total = total, total + r["count"]
    if len(before) < 2:
        return rows.withColumn("place", row)
    starts = local_table(df.sparkSession, {"range_no": (before.keys(), pa.int64()), "range_start": (before.values(), pa.int64())})
    return rows.join(F.broadcast(starts), part == F.col("range_no")).withColumn("place", row + F.col("range_start")).drop("range_no", "range_start")


def bucketed(df: DataFrame, name: str, key: str, buckets: int, dealt: bool = False) -> DataFrame:
    """``df`` as a table bucketed by ``key``: grouping or joining by it needs no exchange.  dealt: its rows lie in ``buckets`` partitions by ``key``."""
    table = f"{name}_{uuid.uuid4().hex}"
    path = new_path(df.sparkSession, name)
    _owned(path, False)
    with shuffles_removed(df.sparkSession):
        (df if dealt else df.repartition(buckets, F.col(key))).write.format("parquet").bucketBy(buckets, key).option("path", path).saveAsTable(table)
    registered(df.sparkSession, table)
    return df.sparkSession.table(table)


def registered(spark: SparkSession, table: str) -> None:
    """Has ``clear`` drop a table of the catalog."""
    _TABLES.setdefault(spark.sparkContext.applicationId, []).append(table)


def local_table(spark: SparkSession, columns: dict) -> DataFrame:
    """Columns of the driver, name: (values, Arrow type), as a table that needs no job to be read."""
    return spark.createDataFrame(pa.table({k: pa.array(list(v), kind) for k, (v, kind) in columns.items()}))
