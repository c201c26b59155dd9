"""The two maps between sets of objects and sets of items, and their closure operators, on whole contexts."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.plans.context import Context
from itemlattice.plans.storage import stored


def intent(context: Context, oids: DataFrame) -> DataFrame:
    """(item): what all of ``oids`` share; every item for no object."""
    few = oids.select("oid").distinct()
    n = few.agg(F.count(F.lit(1)).alias("n"))
    held = context.pairs.join(few, "oid", "left_semi").groupBy("item").agg(F.count(F.lit(1)).alias("has"))
    every = context.pairs.select("item").distinct()
    known = every.join(held, "item", "left").select("item", F.coalesce("has", F.lit(0)).alias("has"))
    return known.join(n, F.col("has") == F.col("n")).select("item")


def extent(context: Context, items: DataFrame) -> DataFrame:
    """(oid): the objects that have all of ``items``; every object for no item."""
    few = items.select("item").distinct()
    n = few.agg(F.count(F.lit(1)).alias("n"))
    held = context.pairs.join(few, "item", "left_semi").groupBy("oid").agg(F.count(F.lit(1)).alias("has"))
    every = context.pairs.select("oid").distinct()
    known = every.join(held, "oid", "left").select("oid", F.coalesce("has", F.lit(0)).alias("has"))
    return known.join(n, F.col("has") == F.col("n")).select("oid")


def closure(context: Context, itemsets: DataFrame) -> DataFrame:
    """itemset (array of strings) -> closure, support.  All items for an itemset that no object has."""
    sets = itemsets.select(F.array_sort(F.array_distinct("itemset")).alias("itemset")).distinct().withColumn("id", F.xxhash64("itemset"))
    parts = sets.select("id", F.size("itemset").alias("size"), F.explode("itemset").alias("item"))
    met = context.pairs.join(parts, "item").groupBy("id", "oid").agg(F.count(F.lit(1)).alias("n"), F.first("size").alias("size")).filter("n = size").select("id", "oid")
    empty = sets.filter(F.size("itemset") == 0).select("id").join(context.pairs.select("oid").distinct())
    owners = met.unionByName(empty)
    supports = owners.groupBy("id").agg(F.count(F.lit(1)).alias("support"))
    shared = owners.join(context.pairs, "oid").groupBy("id", "item").agg(F.count(F.lit(1)).alias("n")).join(supports, "id").filter("n = support")
    found = supports.join(shared.groupBy("id").agg(F.array_sort(F.collect_set("item")).alias("closure")), "id", "left")
    every = context.item_supports.agg(F.array_sort(F.collect_set("item")).alias("every"))
    whole = F.when(F.col("support").isNull(), F.col("every")).otherwise(F.coalesce("closure", F.expr("array()").cast("array<string>")))
    return sets.join(found, "id", "left").join(F.broadcast(every)).select("itemset", whole.alias("closure"), F.coalesce("support", F.lit(0)).cast("long").alias("support"))


def object_closure(context: Context, oids: DataFrame) -> DataFrame:
    """(oid): the objects that have all that ``oids`` share."""
    return extent(context, intent(context, oids))


def is_closed(context: Context, itemsets: DataFrame) -> DataFrame:
    """itemset -> closed (boolean)"""
    return closure(context, itemsets).select("itemset", (F.col("itemset") == F.col("closure")).alias("closed"))


def check_laws(context: Context, itemsets: DataFrame) -> DataFrame:
    """(law, violations) over the given itemsets: extension, idempotency, monotonicity and the antitone supports; all zero.

    Pairs of the given itemsets are compared, so give few.
    """
    closed = stored(closure(context, itemsets), "closures")
    again = closure(context, closed.select(F.col("closure").alias("itemset"))).select(F.col("itemset").alias("closure"), F.col("closure").alias("twice"))
    size_of = lambda a, b: F.size(F.array_except(a, b))
    pairs = closed.alias("x").join(closed.alias("y"), size_of("x.itemset", "y.itemset") == 0)
    bad = lambda df, law: df.agg(F.count(F.lit(1)).alias("violations")).select(F.lit(law).alias("law"), "violations")
    return (
        bad(closed.filter(size_of("itemset", "closure") > 0), "extension")
        .unionByName(bad(closed.join(again, "closure").filter("closure <> twice"), "idempotency"))
        .unionByName(bad(pairs.filter(size_of("x.closure", "y.closure") > 0), "monotonicity"))
        .unionByName(bad(pairs.filter("x.support < y.support"), "antitone"))
    )


def check_lemmas(context: Context, itemsets: DataFrame) -> DataFrame:
    """(law, checked, violations) over pairs of the given itemsets that occur: what the miner's prunes and its closing rest on.

    ``support of closure``: a set and its closure have one support.  ``union``: the closure of a union is that of the union
    of the closures.  ``equal support``: a set within another of its support has the other's closure.  ``growing``: sets of
    one closure have it after the same items are added to both.  Pairs are compared, so give few.
    """
    closed = stored(closure(context, itemsets).filter("support > 0"), "closures")
    united = lambda a, b: F.array_sort(F.array_union(a, b))
    pairs = closed.alias("x").join(closed.alias("y"), F.col("x.itemset") < F.col("y.itemset"))
    plain, whole = united("x.itemset", "y.itemset"), united("x.closure", "y.closure")
    both = stored(pairs.select(F.col("x.closure").alias("first"), F.col("y.closure").alias("second"), plain.alias("plain"), whole.alias("whole")), "unions")
    asked = both.select(F.col("plain").alias("itemset")).union(both.select("whole")).union(closed.select("closure")).distinct()
    known = stored(closure(context, asked), "closures-of-unions")
    of = lambda name: known.select(F.col("itemset").alias(name), F.col("closure").alias(f"{name}_closure"), F.col("support").alias(f"{name}_support"))
    unions = stored(both.join(of("plain"), "plain").join(of("whole"), "whole"), "unions-closed")
    supports = closed.join(of("closure"), "closure")
    nested = pairs.filter((F.size(F.array_except("x.itemset", "y.itemset")) == 0) | (F.size(F.array_except("y.itemset", "x.itemset")) == 0)).filter("x.support = y.support")
    grown = unions.select("first", "second", "plain_closure").unionByName(unions.select(F.col("second").alias("first"), F.col("first").alias("second"), "plain_closure"))
    grown = grown.groupBy("first", "second").agg(F.count_distinct("plain_closure").alias("n"))

    def counted(df: DataFrame, law: str, bad) -> DataFrame:
        return df.agg(F.count(F.lit(1)).alias("checked"), F.count_if(bad).alias("violations")).select(F.lit(law).alias("law"), "checked", "violations")

    return (
        counted(supports, "support of closure", F.col("support") != F.col("closure_support"))
        .unionByName(counted(unions, "union", F.col("plain_closure") != F.col("whole_closure")))
        .unionByName(counted(nested, "equal support", F.col("x.closure") != F.col("y.closure")))
        .unionByName(counted(grown, "growing", F.col("n") > 1))
    )
