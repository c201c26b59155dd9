"""Counting in tiles: ranges of objects whose items are the rows of a bit matrix in a Python worker.

Where itemsets times words are many, a row for each of them costs far more than the bits.  Here a tile's words become one
matrix, the itemsets (on the driver, broadcast) are and-ed and counted by whole columns of it, and only partial counts are
exchanged: the same counts as ``words`` gives.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.functions.shipping import ship
from itemlattice.plans.context import Encoded
from itemlattice.plans.storage import local_table

#: Rows of (itemset, item, word) above which itemsets are counted in tiles; items up to which a tile fits a worker (8 KB each).
TILED_ROWS, TILED_ITEMS = 2_000_000, 5_000
#: Cells of padded itemsets that are broadcast at most.
PADDED = 20_000_000
#: Words of and-ed itemsets that a worker holds at once.
HELD = 1 << 20


def worth(encoded: Encoded, rows: float) -> bool:
    """Whether tiles are the cheaper way to so many rows of (itemset, item, word); once made, they're used for small levels too."""
    return 0 < encoded.m <= TILED_ITEMS and encoded.density > 1 / 500 and (rows > TILED_ROWS or encoded.made("tiles"))


def fits(encoded: Encoded, sets: list[tuple[int, ...]], each: int = 1) -> bool:
    """The same for itemsets on the driver, with ``each`` counts an itemset."""
    return bool(sets) and len(sets) * max(map(len, sets)) <= PADDED and worth(encoded, sum(map(len, sets)) * each * (encoded.n / 64))


def _padded(sets: list[tuple[int, ...]]) -> np.ndarray:
    """A row for each itemset, its last item repeated up to the longest."""
    longest = max(map(len, sets))
    return np.array([(*s, *[s[-1]] * (longest - len(s))) for s in sets], np.int32)


def _anded(matrix: np.ndarray, sets: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
    """(place, words) of the itemsets from that place on: the objects of the tile that have all items."""
    step = max(1, HELD // max(matrix.shape))
    for start in range(0, len(sets), step):
        part = sets[start : start + step]
        words = matrix[part[:, 0]]
        for k in range(1, part.shape[1]):
            words &= matrix[part[:, k]]
        yield start, words


def _on_tiles(encoded: Encoded, sets: list[tuple[int, ...]], schema: str, found: Callable) -> DataFrame:
    """Rows of ``found(matrix, sets)``, columns in the order of ``schema``, for each tile."""
    ship(encoded.spark)
    shared, items = encoded.spark.sparkContext.broadcast(_padded(sets)), encoded.m
    names = [c.split()[0] for c in schema.split(", ")]

    def run(tile: pa.Table) -> pa.Table:
        bits = np.frombuffer(b"".join(tile["bits"].to_pylist()), "<u8").reshape(tile.num_rows, -1)
        matrix = np.zeros((items, bits.shape[1]), np.uint64)
        matrix[tile["item_id"].to_numpy()] = bits
        parts = list(zip(*found(matrix, shared.value), strict=True))
        return pa.table({c: pa.array(np.concatenate(p)) for c, p in zip(names, parts, strict=True)})

    return encoded.tiles.groupBy("tile").applyInArrow(run, schema)


def _counts(matrix: np.ndarray, sets: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
    for start, words in _anded(matrix, sets):
        n = np.bitwise_count(words).sum(1, dtype=np.int64)
        at = np.flatnonzero(n)
        yield at + start, n[at]


def count(encoded: Encoded, sets: list[tuple[int, ...]]) -> DataFrame:
    """(id, support) of the itemsets that occur; the id is the place in the list."""
    return _on_tiles(encoded, sets, "id long, n long", _counts).groupBy("id").agg(F.sum("n").alias("support"))


def _kept(matrix: np.ndarray, sets: np.ndarray) -> Iterator[tuple[np.ndarray, ...]]:
    """(set, item, objects of the set in the tile) where all these objects have the item, its own items aside."""
    width, lacks = matrix.shape[1], ~matrix
    for start, words in _anded(matrix, sets):
        n = np.bitwise_count(words).sum(1, dtype=np.int64)
        # most items fail in the set's first words, so the rest of them is looked at for few
        some = np.flatnonzero(n)
        ids, items = np.repeat(some, len(matrix)), np.tile(np.arange(len(matrix)), len(some))
        low = 0
        for high in (1, 4, 16, width):
            left = [np.zeros(0, np.int64)]
            step = max(1, HELD // (high - low))
            for k in range(0, len(ids), step):
                a, b = ids[k : k + step], items[k : k + step]
                left.append(k + np.flatnonzero(~(words[a, low:high] & lacks[b, low:high]).any(1)))
            at, low = np.concatenate(left), high
            ids, items = ids[at], items[at]
        other = (sets[start + ids] != items[:, None]).all(1)
        ids, items = ids[other], items[other]
        yield ids + start, items.astype(np.int32), n[ids]


def extra_items(encoded: Encoded, sets: list[tuple[int, ...]], supports: list[int]) -> DataFrame:
    """(id, item_id): the items that closures add; the id is the place in the list.  Adding such an item keeps the support."""
    met = _on_tiles(encoded, sets, "id long, item_id int, n long", _kept).groupBy("id", "item_id").agg(F.sum("n").alias("both"))
    known = local_table(encoded.spark, {"id": (range(len(sets)), pa.int64()), "support": (supports, pa.int64())})
    return met.join(F.broadcast(known), "id").filter("both = support").select("id", "item_id")
