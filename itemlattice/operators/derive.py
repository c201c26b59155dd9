"""What follows from the frequent closed itemsets alone, without another pass over the data."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.functions.itemsets import containment
from itemlattice.operators.candidates import drop_each
from itemlattice.plans.storage import stored


def maximal(closed: DataFrame) -> DataFrame:
    """The sets of (id, items, support) without a proper superset among them."""
    inner = containment(closed.select("id", "items"), closed.select("id", "items")).select(F.col("small_id").alias("id")).distinct()
    return closed.join(inner, "id", "left_anti")


def frequent(closed: DataFrame, *, max_size: int | None = None, max_length: int = 24) -> DataFrame:
    """All frequent itemsets (id, items, support) with at least one item.

    From the longest sets down, each set hands its support to the subsets that lack one item; a subset takes the largest
    it is handed.  The result has 2^length rows for the longest set, so longer ones than ``max_length`` are refused.
    """
    longest = closed.agg(F.max(F.size("items"))).first()[0] or 0
    if longest > max_length:
        raise ValueError(f"a closed itemset has {longest} items: all its subsets would be listed")
    levels: list[DataFrame] = []
    for size in range(longest, 0, -1):
        own = closed.filter(F.size("items") == size).select("items", "support")
        if levels:
            handed = levels[-1].select(F.explode(drop_each(F.col("items"), size + 1)).alias("items"), "support")
            own = own.unionByName(handed)
        levels.append(stored(own.groupBy("items").agg(F.max("support").alias("support")), "derived"))
    kept = [df for size, df in zip(range(longest, 0, -1), levels, strict=True) if max_size is None or size <= max_size]
    out = closed.sparkSession.createDataFrame([], "items array<int>, support long")
    for df in kept:
        out = out.unionByName(df)
    return out.select(F.xxhash64("items").alias("id"), "items", "support")


def closures(sets: DataFrame, closed: DataFrame) -> DataFrame:
    """Adds (closure, support) to (id, items): the smallest closed superset, null for infrequent sets."""
    pairs = containment(sets.select("id", "items"), closed.select("id", "items"), strict=False)
    smallest = pairs.join(closed.select(F.col("id").alias("big_id"), F.col("items").alias("c"), F.col("support").alias("s")), "big_id").groupBy("small_id").agg(F.min_by(F.struct("c", "s"), F.size("c")).alias("least"))
    return sets.join(smallest.withColumnRenamed("small_id", "id"), "id", "left").select(*sets.columns, F.col("least.c").alias("closure"), F.col("least.s").alias("closure_support"))


def support_lookup(closed: DataFrame, sets: DataFrame) -> DataFrame:
    """Adds the support of each itemset (id, items), null if it's infrequent."""
    return closures(sets, closed).select(*sets.columns, F.col("closure_support").alias("support"))
