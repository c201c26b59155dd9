"""Closures of itemsets: the items shared by all objects that carry them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.functions.itemsets import items_intersection
from itemlattice.operators.support import BROADCAST_ROWS, exploded, held, occurrences
from itemlattice.plans.context import Encoded, masked
from itemlattice.plans.storage import stored

#: Rows of (set, item, word) up to which closures are counted with every item.
DIRECT_ROWS = 50_000_000


def _ends(seen: DataFrame) -> DataFrame:
    """(id, first, last): positions of two objects of each itemset, in its first and in its last word."""
    # the sign bit apart: nothing may overflow
    low = "bits & 9223372036854775807"
    lowest = F.expr(f"CASE WHEN {low} = 0 THEN 63 ELSE bit_count((({low}) - 1) & ~({low})) END")
    rest = f"({low}) & (({low}) - 1)"
    second = F.expr(f"CASE WHEN bits < 0 THEN 63 WHEN {rest} = 0 THEN lowest ELSE bit_count((({rest}) - 1) & ~({rest})) END")
    known = seen.filter("bits <> 0").withColumn("lowest", lowest).withColumn("second", second)
    return known.groupBy("id").agg(F.min(F.col("word") * 64 + F.col("lowest")).alias("first"), F.max(F.col("word") * 64 + F.col("second")).alias("last"))


def extra_items(encoded: Encoded, sets: DataFrame, rows: int | None = None, count: int | None = None) -> DataFrame:
    """(id, item_id): the closures of (id, items, support); items of the sets themselves may be among them.  rows: items of all sets, count: sets, if known.

    An item is in the closure exactly if adding it keeps the support.  For few sets every item is counted with every set,
    where the words lie: only counts are exchanged.  For many, only items of the set's first and last object are tried.
    """
    direct = count is not None and count * encoded.m * (encoded.n / 64) <= DIRECT_ROWS
    items = encoded.items.select("item_id", F.col("support").alias("item_support"))
    items = F.broadcast(items) if encoded.m <= 1_000_000 else items
    if direct:
        met = occurrences(encoded, exploded(sets, rows)).join(encoded.words.withColumnRenamed("bits", "item_bits"), "word")
    else:
        seen = stored(occurrences(encoded, exploded(sets, rows)), "occurrences")
        objects = encoded.cells.groupBy("pos").agg(F.collect_set("item_id").alias("has"))
        both = _ends(seen).join(objects.withColumnRenamed("pos", "first").withColumnRenamed("has", "a"), "first").join(objects.withColumnRenamed("pos", "last").withColumnRenamed("has", "b"), "last")
        extra = sets.join(both.select("id", "a", "b"), "id").select("id", "support", F.explode(F.array_except(F.array_intersect("a", "b"), "items")).alias("item_id"))
        extra = extra.join(items, "item_id").filter("item_support >= support").select("id", "item_id")
        met = seen.join(extra, "id").join(encoded.words.withColumnRenamed("bits", "item_bits"), ["word", "item_id"])
    counted = met.groupBy("id", "item_id").agg(F.sum(F.expr("bit_count(bits & item_bits)")).alias("both"))
    supports = sets.select("id", "support")
    return counted.join(F.broadcast(supports) if rows is not None and rows <= BROADCAST_ROWS else supports, "id").filter("both = support").select("id", "item_id")


def close(encoded: Encoded, sets: DataFrame, rows: int | None = None, count: int | None = None) -> DataFrame:
    """Adds ``closure`` to (id, items, support)."""
    added = extra_items(encoded, sets, rows, count).groupBy("id").agg(F.collect_set("item_id").alias("added"))
    closure = F.array_sort(F.array_union("items", F.coalesce("added", F.expr("array()").cast("array<int>"))))
    return sets.join(added, "id", "left").select(*sets.columns, closure.alias("closure"))


def close_by_intersection(encoded: Encoded, sets: DataFrame, rows: int | None = None, count: int | None = None) -> DataFrame:
    """The same by the definition: the intersection of all objects that hold the set, as bits.

    Intersections are taken where the objects lie; what is exchanged is one for each set and task.
    """
    need = sets.select("id", masked(encoded).alias("need"))
    met = held(encoded, F.broadcast(need) if rows is not None and rows <= BROADCAST_ROWS else need)
    shared = met.select("id", F.posexplode("has.masks").alias("w", "bits")).groupBy("id", "w").agg(F.bit_and("bits").alias("bits"))
    items = shared.select("id", F.explode(F.expr("transform(filter(sequence(0, 63), i -> shiftrightunsigned(bits, i) & 1L = 1), i -> w * 64 + i)")).alias("item_id"))
    whole = items.groupBy("id").agg(F.array_sort(F.collect_set("item_id")).alias("closure"))
    return sets.join(whole, "id", "left")


def close_by_aggregate(encoded: Encoded, sets: DataFrame, rows: int | None = None, count: int | None = None) -> DataFrame:
    """The same as a running intersection of whole object itemsets, in Python workers; for small contexts."""
    parts = sets.select("id", F.size("items").alias("size"), F.explode("items").alias("item_id"))
    objects = encoded.cells.join(parts, "item_id").groupBy("id", "pos").agg(F.count(F.lit(1)).alias("n"), F.first("size").alias("size")).filter("n = size").select("id", "pos")
    has = encoded.cells.groupBy("pos").agg(F.array_sort(F.collect_set("item_id")).alias("has"))
    shared = objects.join(has, "pos").groupBy("id").agg(items_intersection()("has").alias("closure"))
    return sets.join(shared, "id", "left")


def dedup(closed: DataFrame) -> DataFrame:
    """One row for each closure: (id, items, support), where items is the closure."""
    return closed.groupBy("closure").agg(F.first("support").alias("support")).select(F.xxhash64("closure").alias("id"), F.col("closure").alias("items"), "support")
