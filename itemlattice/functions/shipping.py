"""Gives the executors' Python workers this package, whatever the session was started with."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_SHIPPED: set[str] = set()
#: Bytes of rows that Spark sends to a Python worker at once; its own default keeps 64 MB for each task in both processes.
_BATCH, BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch", 4 << 20


def ship(spark: SparkSession) -> None:
    """Adds the package to the session's Python files, once for each application."""
    context = spark.sparkContext
    if context.applicationId in _SHIPPED:
        return
    root = Path(__file__).resolve().parents[1]
    at = Path(tempfile.mkdtemp(prefix="itemlattice-ship-")) / "itemlattice_package.zip"
    with zipfile.ZipFile(at, "w") as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, f"{root.name}/{p.relative_to(root)}")
    context.addPyFile(str(at))
    _SHIPPED.add(context.applicationId)


def map_arrow(df: DataFrame, function, schema) -> DataFrame:
    """``mapInArrow`` with the package at hand in the workers, and rows sent by their bytes: one row at least."""
    spark = df.sparkSession
    ship(spark)
    now = (spark.conf.get(_BATCH, None) or "").removesuffix("b")
    if not now.isdigit() or not 0 < int(now) <= BATCH_BYTES:
        spark.conf.set(_BATCH, str(BATCH_BYTES))
    return df.mapInArrow(function, schema)
