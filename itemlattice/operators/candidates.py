"""Candidate generation for the levelwise searches."""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def join_prefix(sets: DataFrame, size: int) -> DataFrame:
    """(id, items) of size + 1: sets of one size that share all items but the last, each union made once."""
    left, right = sets.select(F.col("items").alias("a")), sets.select(F.col("items").alias("b"))
    if size == 1:
        pairs = left.select(F.element_at("a", 1).alias("x")).join(right.select(F.element_at("b", 1).alias("y")), F.expr("x < y"))
        joined = pairs.select(F.array("x", "y").alias("items"))
    else:
        prefix = lambda c: F.slice(c, 1, size - 1)
        pairs = left.withColumn("prefix", prefix("a")).join(right.withColumn("prefix", prefix("b")), "prefix").filter(F.element_at("a", -1) < F.element_at("b", -1))
        joined = pairs.select(F.concat("a", F.slice("b", -1, 1)).alias("items"))
    return joined.withColumn("id", F.xxhash64("items"))


def drop_each(items, size: int):
    """The subsets of a sorted set that lack one item, as an array of arrays."""
    return F.array(*(F.concat(F.slice(items, 1, k), F.slice(items, k + 2, size - k - 1)) if k < size - 1 else F.slice(items, 1, size - 1) for k in range(size)))


def subset_check(candidates: DataFrame, sets: DataFrame, size: int) -> DataFrame:
    """Adds ``min_sub``: the smallest support among the candidate's subsets of ``size``, null if one isn't in ``sets``."""
    parts = candidates.select("id", F.explode(drop_each(F.col("items"), size + 1)).alias("sub")).select("id", F.xxhash64("sub").alias("sub_id"), "sub")
    known = sets.select(F.col("id").alias("sub_id"), F.col("items").alias("known"), "support")
    met = parts.join(known, "sub_id").filter("sub = known").groupBy("id").agg(F.count(F.lit(1)).alias("met"), F.min("support").alias("least"))
    return candidates.join(met, "id", "left").withColumn("min_sub", F.when(F.col("met") == size + 1, F.col("least"))).select("id", "items", "min_sub")


def propose(sets: dict[tuple[int, ...], int], limit: int) -> tuple[int, dict[tuple[int, ...], int]] | None:
    """Both steps for sets of one size that the driver holds: how many unions there are, and those with all subsets, with ``min_sub``.

    None if over ``limit`` unions would be made.
    """
    groups = defaultdict(list)
    for s in sorted(sets):
        groups[s[:-1]].append(s[-1])
    joined = sum(len(x) * (len(x) - 1) // 2 for x in groups.values())
    if joined > limit:
        return None
    found = {}
    for prefix, last in groups.items():
        for k, a in enumerate(last):
            for b in last[k + 1 :]:
                union = (*prefix, a, b)
                supports = [sets.get(union[:i] + union[i + 1 :]) for i in range(len(union))]
                if None not in supports:
                    found[union] = min(supports)
    return joined, found
