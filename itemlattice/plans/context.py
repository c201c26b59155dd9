"""Object-item contexts: pairs, thresholds and the encoded forms that the miners count on."""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from itemlattice.functions.shipping import ship
from itemlattice.plans.storage import bucketed, local_table, numbered, stored

BUCKETS, BUCKET_ROWS = 8, 4_000_000
#: Buckets of tiles where there are more of them than fill ``BUCKETS``.
TILE_BUCKETS = 24
#: Itemsets that the driver may hold; levels and dictionaries above it stay tables.
LOCAL_SETS = 50_000


@dataclass(frozen=True)
class Threshold:
    """Minimum support: a fraction of the objects, or a count of them."""

    fraction: float | None = None
    count: int | None = None

    @classmethod
    def of(cls, value: float | int | Threshold) -> Threshold:
        """A number below 1, or a float of 1.0, is a fraction; an int is a count."""
        if isinstance(value, Threshold):
            return value
        return cls(count=value) if isinstance(value, int) else cls(fraction=value)

    def objects(self, n: int) -> int:
        """Smallest number of objects that meets it; at least one."""
        return max(1, self.count if self.count is not None else math.ceil(self.fraction * n - 1e-9))


class Context:
    """A binary relation between objects and items: distinct pairs (oid, item) without nulls, stored once."""

    #: Whether cells lie in the order of their positions.
    ordered = False
    #: The encoded whole context that this one is a part of.
    within: Encoded | None = None

    def __init__(self, pairs: DataFrame, name: str = "context"):
        self.spark: SparkSession = pairs.sparkSession
        tidy = pairs.select(F.col("oid").cast("long").alias("oid"), F.col("item").cast("string").alias("item")).dropna().distinct()
        self.pairs, self.name = stored(tidy, f"{name}-pairs"), name

    @cached_property
    def _positions(self) -> tuple[DataFrame, dict]:
        objects = self.pairs.select("oid").distinct().repartitionByRange("oid").sortWithinPartitions("oid")
        return stored(objects.withColumn("pos", F.monotonically_increasing_id()), "positions", n=F.count(F.lit(1)))

    @property
    def positions(self) -> DataFrame:
        """(oid, pos): dense within the ranges that the objects were sorted in; stored, so a lost task can't number them anew."""
        return self._positions[0]

    @property
    def n(self) -> int:
        """Objects with at least one item."""
        return self._positions[1]["n"]

    @cached_property
    def item_supports(self) -> DataFrame:
        return self.pairs.groupBy("item").agg(F.count(F.lit(1)).alias("support"))

    def cells(self, items: DataFrame) -> DataFrame:
        """(oid, pos, item_id): the pairs of the given (item_id, item)."""
        return stored(self.pairs.join(items, "item").select("oid", "item_id").join(self.positions, "oid").select("oid", "pos", "item_id"), "cells")

    def encode(self, minsup: float | int | Threshold) -> Encoded:
        return Encoded(self, Threshold.of(minsup).objects(self.n))


class ObjectContext(Context):
    """The same from whole objects (oid, items), an array of items each; nulls and repeats among them are left out.

    Objects are numbered as they're stored.  Their pairs are made where they lie, so none are stored, sorted or exchanged.
    Rows that share an oid are one object, at the first one's position; only their pairs are brought together.
    """

    ordered = True

    def __init__(self, objects: DataFrame, name: str = "context"):
        self.spark, self.name = objects.sparkSession, name
        tidy = objects.select(F.col("oid").cast("long").alias("oid"), F.array_distinct(F.array_compact(F.col("items").cast("array<string>"))).alias("items")).filter("oid IS NOT NULL")
        # empty rows go after the window: a filter before it would have every array made twice
        some = F.size("items") > 0
        placed = tidy.withColumn("same", F.count_if(some).over(Window.partitionBy("oid"))).filter(some).withColumn("pos", F.monotonically_increasing_id())
        every, seen = stored(placed, f"{name}-objects", single=F.count_if(F.col("same") == 1), repeated=F.count_if(F.col("same") > 1))
        single, n = every.filter("same = 1"), seen["single"]
        self.single, self.repeated = single, None
        self.placed, places = single.select("oid", "pos", F.explode("items").alias("item")), single.select("oid", "pos")
        if seen["repeated"]:
            again = every.filter("same > 1")
            first, more = stored(again.groupBy("oid").agg(F.min("pos").alias("pos")), "repeated", n=F.count(F.lit(1)))
            pairs = stored(again.select("oid", F.explode("items").alias("item")).distinct().join(first, "oid").select("oid", "pos", "item"), "repeated-pairs")
            self.repeated = pairs
            self.placed, places, n = self.placed.unionByName(pairs), places.unionByName(first), n + more["n"]
        self.pairs = self.placed.select("oid", "item")
        self.__dict__["_positions"] = places, {"n": n}

    @cached_property
    def item_supports(self) -> DataFrame:
        """Stored, so that it's counted once for all thresholds."""
        return stored(self.pairs.groupBy("item").agg(F.count(F.lit(1)).alias("support")), f"{self.name}-supports", keep=True)

    def cells(self, items: DataFrame) -> DataFrame:
        return self.placed.join(items, "item").select("oid", "pos", "item_id")

    def parts(self, attributes: dict[str, list[str]], minsup: float | int | Threshold) -> dict[str, Part]:
        """For each name the part with these attributes; this context is encoded once for all of them at the threshold."""
        having = [F.count_if(F.exists("items", of_attributes(a))).alias(f"n{k}") for k, a in enumerate(attributes.values())]
        n = list(self.single.agg(*having).first())
        if self.repeated is not None:
            has = [F.max(of_attributes(a)(F.col("item"))).alias(f"n{k}") for k, a in enumerate(attributes.values())]
            more = self.repeated.groupBy("pos").agg(*has).agg(*(F.count_if(f"n{k}").alias(f"n{k}") for k in range(len(n)))).first()
            n = [a + b for a, b in zip(n, more, strict=True)]
        encoded = self.encode(Threshold(count=min((Threshold.of(minsup).objects(k) for k in n if k), default=1)))
        return {name: Part(encoded, name, a, k) for (name, a), k in zip(attributes.items(), n, strict=True)}


def of_attributes(attributes: list[str]) -> Callable[[Column], Column]:
    """Tells whether an item ``name=value`` is of one of the attributes."""
    return lambda item: F.substring_index(item, "=", 1).isin(attributes)


class Part(Context):
    """The items of some attributes of a context of whole objects, over the objects that have any of them.

    It stores nothing: pairs, positions, supports and encoded tables are the whole context's.
    """

    ordered = True

    def __init__(self, within: Encoded, name: str, attributes: list[str], n: int):
        whole: ObjectContext = within.context
        self.spark, self.name, self.within, own = whole.spark, name, within, of_attributes(attributes)(F.col("item"))
        self.placed = whole.placed.filter(own)
        self.pairs = self.placed.select("oid", "item")
        self.__dict__["_positions"] = self.placed.select("oid", "pos").distinct(), {"n": n}
        self.__dict__["item_supports"] = whole.item_supports.filter(own)

    def cells(self, items: DataFrame) -> DataFrame:
        return self.placed.join(items, "item").select("oid", "pos", "item_id")


class Encoded:
    """A context restricted to its frequent items, which get ids in lexicographic order.

    A closure of a frequent itemset holds frequent items only, so nothing is lost.
    """

    def __init__(self, context: Context, min_count: int):
        self.context, self.spark, self.n, self.min_count = context, context.spark, context.n, min_count
        often = F.col("support") >= min_count
        supports, seen = stored(context.item_supports, "item-supports", distinct_items=F.count(F.lit(1)), m=F.count_if(often), ones=F.sum(F.when(often, F.col("support"))))
        self.distinct_items: int = seen["distinct_items"]
        self.m: int = seen["m"]
        frequent = supports.filter(often)
        #: (item, support) of the frequent items in order, if they're few enough for the driver.
        self.known: list[tuple[str, int]] | None = sorted((r["item"], r["support"]) for r in frequent.collect()) if self.m <= LOCAL_SETS else None
        if self.known is None:
            self.items = stored(numbered(frequent, "items", "item").select(F.col("place").cast("int").alias("item_id"), "item", "support"), "items")
        else:
            self.items = local_table(self.spark, {"item_id": (range(self.m), pa.int32()), "item": ([i for i, _ in self.known], pa.string()), "support": ([n for _, n in self.known], pa.int64())})
        #: Share of the cells that are set, over frequent items.
        self.density = seen["ones"] / max(1, self.n * self.m)
        #: Buckets of the encoded tables: more with the rows that they can have.
        self.buckets = max(BUCKETS, math.ceil(min(seen["ones"], self.m * self.n / 64) / BUCKET_ROWS))

    @cached_property
    def cells(self) -> DataFrame:
        """(pos, item_id): the pairs of frequent items."""
        return self.context.cells(F.broadcast(self.items) if self.m <= 1_000_000 else self.items)

    def made(self, kind: str) -> bool:
        """Whether that encoded table is there, as the context's own or as the whole context's."""
        return kind in self.__dict__ or self._shares(kind)

    def _shares(self, kind: str) -> bool:
        whole = self.context.within
        return whole is not None and kind in whole.__dict__ and whole.min_count <= self.min_count and self.known is not None and whole.known is not None

    def _shared(self, kind: str) -> DataFrame:
        """The whole context's table with this one's items, under their ids here; it stays in its buckets."""
        whole = self.context.within
        place = {item: k for k, (item, _) in enumerate(whole.known)}
        ids = local_table(self.spark, {"whole_id": ([place[item] for item, _ in self.known], pa.int32()), "item_id": (range(self.m), pa.int32())})
        return getattr(whole, kind).withColumnRenamed("item_id", "whole_id").join(F.broadcast(ids), "whole_id").drop("whole_id")

    @cached_property
    def words(self) -> DataFrame:
        """(item_id, word, bits): 64 positions to a word, words without objects left out; bucketed by word."""
        if self._shares("words"):
            return self._shared("words")
        bit = F.expr("shiftleft(1L, CAST(pos & 63 AS INT))")
        return bucketed(self.cells.groupBy("item_id", F.shiftright("pos", 6).alias("word")).agg(F.bit_or(bit).alias("bits")), "words", "word", self.buckets)

    @cached_property
    def bitmaps(self) -> DataFrame:
        """(item_id, bucket, bits): 32,768 positions to a bitmap of 4 KB; bucketed by bucket."""
        if self._shares("bitmaps"):
            return self._shared("bitmaps")
        bits = F.bitmap_construct_agg(F.bitmap_bit_position("pos"))
        return bucketed(self.cells.groupBy("item_id", F.bitmap_bucket_number("pos").alias("bucket")).agg(bits.alias("bits")), "bitmaps", "bucket", self.buckets)

    @property
    def tile_words(self) -> int:
        """Words of a tile: few where there are few, so that all tasks have some; at most 1,024."""
        return 1 << min(10, max(6, int(self.n / 64 / 32).bit_length()))

    @cached_property
    def tiles(self) -> DataFrame:
        """(tile, item_id, bits): the words by ranges of ``tile_words``, each a tile; bits are all words of an item in it, as bytes; bucketed by tile."""
        if self._shares("tiles"):
            return self._shared("tiles")
        ship(self.spark)
        width, buckets = self.tile_words, max(self.buckets, min(TILE_BUCKETS, int(self.n / 64 / self.tile_words / 4)))
        word, bit = F.shiftright("pos", 6), F.expr("shiftleft(1L, CAST(pos & 63 AS INT))")
        rows = self.cells.select("item_id", F.shiftright(word, width.bit_length() - 1).alias("tile"), word.bitwiseAND(F.lit(width - 1)).cast("int").alias("at"), bit.alias("bit"))
        keys, bits = ("tile", "item_id", "at"), F.bit_or("bit").alias("bits")
        # in order, a word's objects lie together, so nearly whole words are exchanged; else each word is put together where it's kept
        words = rows.groupBy(*keys).agg(bits).repartition(buckets, "tile") if self.context.ordered else rows.repartition(buckets, "tile").groupBy(*keys).agg(bits)

        def pack(found: pa.Table) -> pa.Table:
            items, row = np.unique(found["item_id"].to_numpy(), return_inverse=True)
            matrix = np.zeros((len(items), width), "<u8")
            matrix[row, found["at"].to_numpy()] = found["bits"].to_numpy().view(np.uint64)
            return pa.table({"tile": pa.repeat(found["tile"][0], len(items)), "item_id": items, "bits": pa.array([x.tobytes() for x in matrix], pa.binary())})

        return bucketed(words.groupBy("tile").applyInArrow(pack, "tile long, item_id int, bits binary"), "tiles", "tile", buckets, dealt=True)

    @cached_property
    def transactions(self) -> DataFrame:
        """(items, weight): each distinct set of frequent items and the number of objects that have exactly it."""
        sets = self.cells.groupBy("pos").agg(F.array_sort(F.collect_set("item_id")).alias("items"))
        return stored(sets.groupBy("items").agg(F.count(F.lit(1)).alias("weight")), "transactions")

    @cached_property
    def distinct_objects(self) -> DataFrame:
        """(has, weight): the same with ``masked`` sets."""
        return stored(self.transactions.select(masked(self).alias("has"), "weight"), "distinct-objects")

    def decode(self, sets: DataFrame, column: str = "items") -> DataFrame:
        """Item ids to the display form: items in bytewise order, joined by commas.  (set columns, itemset, size)."""
        keyed = sets.withColumn("__key", F.xxhash64(column))
        named = keyed.select("__key", F.explode(column).alias("item_id")).distinct().join(self.items.select("item_id", "item"), "item_id")
        shown = named.groupBy("__key").agg(F.concat_ws(",", F.array_sort(F.collect_set("item"))).alias("itemset"))
        return keyed.join(shown, "__key", "left").withColumn("itemset", F.coalesce("itemset", F.lit(""))).withColumn("size", F.size(column).cast("long")).drop("__key")


def masked(encoded: Encoded, items: str = "items") -> F.Column:
    """A struct of an array of item ids and of its bits, 64 items to a word."""
    words = f"transform(sequence(0, {max(0, encoded.m - 1) // 64}), w -> aggregate(filter({items}, i -> i DIV 64 = w), 0L, (a, i) -> a | shiftleft(1L, i % 64)))"
    return F.struct(F.col(items).alias("items"), F.expr(words).alias("masks"))


def contains(encoded: Encoded, big: str, small: str) -> F.Column:
    """Whether the bits of one ``masked`` set hold those of another."""
    words = max(0, encoded.m - 1) // 64 + 1
    if words > 8:
        return F.expr(f"forall(sequence(0, {words - 1}), w -> {big}[w] & {small}[w] = {small}[w])")
    return F.expr(" AND ".join(f"({big}[{w}] & {small}[{w}]) = {small}[{w}]" for w in range(words)))
