"""Column helpers and SQL functions on itemsets held as sorted arrays."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def is_subset(a: Column, b: Column) -> Column:
    return F.size(F.array_except(a, b)) == 0


def proper_subsets(items: Column) -> Column:
    """All non-empty proper subsets of a sorted array, as an array of arrays; at most 30 items."""
    masks = F.sequence(F.lit(1).cast("long"), F.pow(F.lit(2.0), F.size(items)).cast("long") - 2)
    within = lambda mask: F.filter(items, lambda x, i: F.floor(mask / F.pow(F.lit(2.0), i)).cast("long") % 2 == 1)
    return F.when(F.size(items) >= 2, F.transform(masks, within)).otherwise(F.expr("array()"))


def ratio_at_least(numerator: Column, denominator: Column, least: float | str) -> Column:
    """numerator / denominator >= least, in whole numbers."""
    wanted = Fraction(str(least))
    wide = lambda c: c.cast("decimal(20,0)")
    return wide(numerator) * F.lit(wanted.denominator).cast("decimal(18,0)") >= wide(denominator) * F.lit(wanted.numerator).cast("decimal(18,0)")


def containment(small: DataFrame, big: DataFrame, strict: bool = True) -> DataFrame:
    """(small_id, big_id) for small.items within big.items; both have (id, items).

    Each small set is looked up under the one of its items that the fewest big sets have, so a popular item doesn't bring
    all pairs together; only what shares that item is compared.
    """
    parts = big.select(F.col("id").alias("big_id"), F.col("items").alias("b"), F.explode("items").alias("key"))
    often = parts.groupBy("key").agg(F.count(F.lit(1)).alias("often"))
    rarest = small.select("id", F.explode("items").alias("key")).join(often, "key", "left").groupBy("id").agg(F.min(F.struct(F.coalesce("often", F.lit(0)), "key")).alias("rarest"))
    keyed = small.join(rarest, "id").select(F.col("id").alias("small_id"), F.col("items").alias("a"), F.col("rarest.key").alias("key"))
    sizes = F.size("b") > F.size("a") if strict else F.size("b") >= F.size("a")
    found = keyed.join(parts, "key").filter(sizes & is_subset(F.col("a"), F.col("b"))).select("small_id", "big_id")
    # the empty set, a row at most, lies in all others
    empty = small.filter(F.size("items") == 0).select(F.col("id").alias("small_id"))
    rest = big.filter(F.size("items") > 0) if strict else big
    return found.unionByName(empty.join(rest.select(F.col("id").alias("big_id"))))


def register(spark: SparkSession) -> None:
    """Temporary SQL functions; Catalyst inlines them."""
    for name, arguments, kind, body in (
        ("is_subset", "a ARRAY<STRING>, b ARRAY<STRING>", "BOOLEAN", "size(array_except(a, b)) = 0"),
        ("proper_subset", "a ARRAY<STRING>, b ARRAY<STRING>", "BOOLEAN", "size(array_except(a, b)) = 0 AND size(a) < size(b)"),
        ("itemset_key", "a ARRAY<STRING>", "STRING", "concat_ws(',', array_sort(array_distinct(a)))"),
        ("rule_text", "a ARRAY<STRING>, b ARRAY<STRING>, c DOUBLE", "STRING", "concat(concat_ws(',', a), ' -> ', concat_ws(',', b), ' (', round(c, 3), ')')"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS {kind} RETURN {body}")


def k_subsets_udtf():
    """Table function ``k_subsets(items, k)``: for use from SQL where the arrays are few."""
    from itertools import combinations

    from pyspark.sql.functions import udtf

    class KSubsets:
        def eval(self, items: list, k: int):
            for found in combinations(sorted(items or []), k):
                yield (list(found),)

    return udtf(KSubsets, returnType="subset: array<string>")


def items_intersection():
    """Aggregate function: the items that all arrays of a group share, in a Python worker; for groups that fit in memory."""
    from pyspark.sql.functions import PandasUDFType, pandas_udf

    @pandas_udf("array<int>", PandasUDFType.GROUPED_AGG)
    def shared(sets):
        left = None
        for s in sets:
            left = set(s) if left is None else left & set(s)
        return sorted(int(i) for i in left or ())

    return shared
