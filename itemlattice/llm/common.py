"""Written tables and column helpers of the training-data operators."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.plans.storage import new_path as work_path
from itemlattice.plans.storage import remove, scratch, shuffles_removed, stored

__all__ = ["SLICE_BYTES", "SPACES", "documents", "first_rows", "free_name", "remove", "scratch", "shuffles_removed", "sliced", "text_or_empty", "word_count", "work_path", "written"]

#: The white space that the operators' word and normalisation rules know.
SPACES = " \t\n\u000b\f\r"
#: Bytes of text that a Python worker takes up at once.
SLICE_BYTES = 4 << 20


def written(df: DataFrame, name: str, keep: bool = False) -> DataFrame:
    """``df`` as a Parquet table in the shared folder: cuts the lineage and outlives lost executors.  keep: also the ``scratch`` around."""
    return stored(df, name, keep)


def free_name(df: DataFrame, wanted: str) -> str:
    """A column name that ``df`` doesn't have, in any case of its letters."""
    taken = {c.lower() for c in df.columns}
    while wanted in taken:
        wanted += "_"
    return wanted


def first_rows(docs: DataFrame, stay: DataFrame) -> DataFrame:
    """The rows of ``docs`` that ``stay`` names, with all their columns; ``stay``: doc_id, text_hash (``xxhash64`` of the text), rows (how many ``docs`` has), each row once.

    Only keys are held in memory, rows pass by unsorted.  Where several rows have the same doc_id and text, any one of them stays.
    """
    id_, hash_, n = (free_name(docs, f"stay_{x}") for x in ("id", "hash", "rows"))
    names = stay.select("doc_id", "text_hash", "rows").toDF(id_, hash_, n)
    same = F.col("doc_id").cast("long").eqNullSafe(F.col(id_)) & (F.xxhash64("text") == F.col(hash_))
    columns = [F.col(f"`{c}`") for c in docs.columns]
    once = docs.join(names.filter(F.col(n) == 1).hint("shuffle_hash"), same, "left_semi")
    if not names.filter(F.col(n) > 1).limit(1).count():
        return once
    several = docs.join(names.filter(F.col(n) > 1), same).dropDuplicates([id_, hash_])
    return once.unionByName(several.select(*columns))


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def text_or_empty(col: str | Column = "text") -> Column:
    return F.coalesce(F.col(col) if isinstance(col, str) else col, F.lit(""))


def word_count(col: Column) -> Column:
    """Number of runs of other characters than white space."""
    # every run has one first character: one that follows white space or the start
    return F.regexp_count(col, F.lit(r"(?<![^\x20\x09-\x0D])[^\x20\x09-\x0D]")).cast("long")


def sliced(batches: Iterable[pa.RecordBatch], column: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """The rows of ``batches`` in smaller batches of about ``limit`` bytes of ``column``, a longer value alone."""
    for batch in batches:
        ends = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64))
        s = 0
        while s < batch.num_rows:
            e = max(s + 1, int(np.searchsorted(ends, (ends[s - 1] if s else 0) + limit, "right")))
            yield batch.slice(s, e - s)
            s = e
