"""Support counting of a set of candidate itemsets: one pass over the encoded context.

Candidates are (id, items) with sorted item ids.  Four ways give the same counts:

* ``words``: 64-bit words of the items are joined with the broadcast candidates where they lie, and-ed within a word,
  and only one partial count for each candidate and bucket is exchanged;
* ``bitmap``: the same over 4 KB bitmaps, for dense contexts of many objects;
* ``trie``: the candidates as a prefix tree in Python workers, walked by each distinct object itemset;
* ``relational``: distinct objects joined with candidates, those held are counted: the plain form.

Left to itself (``auto``), a search counts many itemsets over many dense words in tiles (``tiles.py``).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.functions.shipping import map_arrow
from itemlattice.operators import tiles
from itemlattice.plans.context import Context, Encoded, contains, masked
from itemlattice.plans.storage import local_table, stored

#: Rows of exploded candidates up to which they're broadcast (about 16 bytes each).
BROADCAST_ROWS = 4_000_000
#: Distinct pairs of items above which pairs are counted from the objects instead of being enumerated.
PAIR_LIMIT = 200_000
#: Objects above which dense contexts are counted with bitmaps.
BITMAP_OBJECTS = 5_000_000
#: Items of an object above which its pairs are made in several tasks.
HEAVY = 2_000


def exploded(candidates: DataFrame, rows: int | None) -> DataFrame:
    """(id, size, item_id) of the candidates, broadcast if their items are known to be few."""
    parts = candidates.select("id", F.size("items").alias("size"), F.explode("items").alias("item_id"))
    return F.broadcast(parts) if rows is not None and rows <= BROADCAST_ROWS else parts


def local_parts(encoded: Encoded, sets: list[tuple[int, ...]]) -> DataFrame:
    """The same of itemsets on the driver; the id is the place in the list."""
    size = [len(s) for s in sets]
    ids, sizes = (np.repeat(x, size) for x in (np.arange(len(sets)), np.array(size, np.int32)))
    items = np.fromiter((i for s in sets for i in s), np.int32, len(ids))
    return F.broadcast(local_table(encoded.spark, {"id": (ids, pa.int64()), "size": (sizes, pa.int32()), "item_id": (items, pa.int32())}))


def occurrences(encoded: Encoded, parts: DataFrame) -> DataFrame:
    """(id, word, bits): the objects that carry all items of a candidate.  Words lie together by bucket: nothing is exchanged."""
    both = encoded.words.join(parts, "item_id")
    met = both.groupBy("word", "id").agg(F.bit_and("bits").alias("bits"), F.count(F.lit(1)).alias("parts"), F.first("size").alias("size"))
    return met.filter("parts = size AND bits <> 0").select("id", "word", "bits")


def _words(encoded: Encoded, parts: DataFrame) -> DataFrame:
    return occurrences(encoded, parts).groupBy("id").agg(F.sum(F.bit_count("bits")).cast("long").alias("support"))


def _bitmap(encoded: Encoded, parts: DataFrame) -> DataFrame:
    both = encoded.bitmaps.join(parts, "item_id")
    met = both.groupBy("bucket", "id").agg(F.bitmap_and_agg("bits").alias("bits"), F.count(F.lit(1)).alias("parts"), F.first("size").alias("size"))
    return met.filter("parts = size").groupBy("id").agg(F.sum(F.bitmap_count("bits")).alias("support"))


def held(encoded: Encoded, sets: DataFrame) -> DataFrame:
    """(id, has, weight): each set (id, need) with the distinct objects that hold it.

    A set meets only the objects with its first item, and what is found is a row for each set and object: no rows of parts
    that would have to be brought together first.
    """
    first = sets.select("id", "need", F.expr("need.items[0]").alias("item_id"))
    met = encoded.distinct_objects.select("has", "weight", F.explode("has.items").alias("item_id")).join(first, "item_id")
    return met.filter(contains(encoded, "has.masks", "need.masks")).select("id", "has", "weight")


def _relational(encoded: Encoded, parts: DataFrame) -> DataFrame:
    sets = parts.groupBy("id").agg(F.array_sort(F.collect_set("item_id")).alias("items")).select("id", masked(encoded).alias("need"))
    return held(encoded, F.broadcast(sets)).groupBy("id").agg(F.sum("weight").alias("support"))


def prefix_tree(candidates: list[tuple[int, list[int]]]) -> dict:
    """Nested dictionaries by item; a candidate's id stands under -1."""
    root: dict = {}
    for key, items in candidates:
        node = root
        for i in items:
            node = node.setdefault(i, {})
        node[-1] = key
    return root


def contained(tree: dict, items: list[int]) -> Iterator[int]:
    """Ids of the candidates in the tree that are subsets of the sorted ``items``."""
    stack = [(tree, 0)]
    while stack:
        node, start = stack.pop()
        if -1 in node:
            yield node[-1]
        if len(node) > 1 or -1 not in node:
            for at in range(start, len(items)):
                if (below := node.get(items[at])) is not None:
                    stack.append((below, at + 1))


def _trie(encoded: Encoded, sets: list[tuple[int, list[int]]]) -> DataFrame:
    tree = encoded.spark.sparkContext.broadcast(prefix_tree(sets))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found: dict[int, int] = {}
        for batch in batches:
            for items, weight in zip(batch.column("items").to_pylist(), batch.column("weight").to_pylist(), strict=True):
                for key in contained(tree.value, items):
                    found[key] = found.get(key, 0) + weight
        yield pa.RecordBatch.from_arrays([pa.array(found.keys(), pa.int64()), pa.array(found.values(), pa.int64())], ["id", "support"])

    return map_arrow(encoded.transactions, run, "id long, support long").groupBy("id").agg(F.sum("support").alias("support"))


STRATEGIES = {"words": _words, "bitmap": _bitmap, "trie": _trie, "relational": _relational}


def choose(encoded: Encoded) -> str:
    """Bitmaps where a 4 KB bitmap is full enough to beat its words (over one set bit in 500) and there are many objects; words otherwise."""
    return "bitmap" if encoded.n > BITMAP_OBJECTS and encoded.density > 1 / 500 else "words"


def prepare(encoded: Encoded) -> None:
    """Makes the table on which a search counts its pairs, unless the objects themselves are the cheaper way."""
    rows = encoded.m * (encoded.m - 1)
    if rows // 2 <= PAIR_LIMIT:
        _ = encoded.tiles if tiles.worth(encoded, rows * (encoded.n / 64)) else getattr(encoded, "bitmaps" if choose(encoded) == "bitmap" else "words")


def count(encoded: Encoded, candidates: DataFrame, strategy: str = "auto", rows: int | None = None) -> DataFrame:
    """(id, support) of the candidates that occur at all.  rows: number of their items in total, if known."""
    strategy = choose(encoded) if strategy == "auto" else strategy
    if strategy != "trie":
        return STRATEGIES[strategy](encoded, exploded(candidates, rows))
    if rows is None or rows > BROADCAST_ROWS:
        raise ValueError("the candidates are too many to broadcast as a prefix tree; use words or bitmap")
    return _trie(encoded, [(r.id, r["items"]) for r in candidates.select("id", "items").collect()])


def count_local(encoded: Encoded, sets: list[tuple[int, ...]], strategy: str = "auto") -> dict[tuple[int, ...], int]:
    """Supports of the frequent ones of itemsets on the driver, in one query over the data; no others reach the driver."""
    if strategy == "auto":
        strategy = "tiles" if tiles.fits(encoded, sets) else choose(encoded)
    if strategy == "tiles":
        found = tiles.count(encoded, sets)
    else:
        found = _trie(encoded, [(k, list(s)) for k, s in enumerate(sets)]) if strategy == "trie" else STRATEGIES[strategy](encoded, local_parts(encoded, sets))
    return {sets[r.id]: r.support for r in found.filter(F.col("support") >= encoded.min_count).collect()}


def count_pairs(encoded: Encoded) -> DataFrame:
    """(items, support) of the frequent pairs, counted within the objects: pairs that never occur cost nothing.

    The items of an object with more than ``HEAVY`` are dealt into parts, each of which meets all its items in a task of its own.
    """
    left, right, keys = encoded.cells.select("pos", F.col("item_id").alias("a")), encoded.cells.select("pos", F.col("item_id").alias("b")), ["pos"]
    heavy = stored(encoded.cells.groupBy("pos").count().filter(F.col("count") > HEAVY).select("pos", F.ceil(F.col("count") / HEAVY).cast("int").alias("parts")), "heavy")
    if heavy.limit(1).count():
        parts, keys = F.coalesce("parts", F.lit(1)), ["pos", "part"]
        left = left.join(heavy, "pos", "left").select("pos", "a", F.pmod(F.xxhash64("a"), parts).cast("int").alias("part"))
        right = right.join(heavy, "pos", "left").select("pos", "b", F.explode(F.sequence(F.lit(0), parts - 1)).alias("part"))
    pairs = left.join(right, keys).filter("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("support"))
    return pairs.filter(F.col("support") >= encoded.min_count).select(F.array("a", "b").alias("items"), "support")


def support_of(context: Context, itemsets: DataFrame) -> DataFrame:
    """itemset (array of strings) -> support count and ratio, 0 if it never occurs; the empty itemset is in all objects."""
    sets = itemsets.select("itemset").distinct().withColumn("id", F.xxhash64("itemset"))
    parts = sets.select("id", F.size(F.array_distinct("itemset")).alias("size"), F.explode(F.array_distinct("itemset")).alias("item"))
    met = context.pairs.join(parts, "item").groupBy("id", "oid").agg(F.count(F.lit(1)).alias("parts"), F.first("size").alias("size")).filter("parts = size")
    found = sets.join(met.groupBy("id").agg(F.count(F.lit(1)).alias("support")), "id", "left")
    full = F.when(F.size("itemset") == 0, F.lit(context.n)).otherwise(F.coalesce("support", F.lit(0))).cast("long")
    return found.select("itemset", full.alias("support"), (full / F.lit(float(max(1, context.n)))).alias("ratio"))
