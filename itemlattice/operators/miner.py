"""The generator-first miner of frequent closed itemsets.

Level by level, candidate generators are joined from smaller ones, dropped if a subset isn't a generator, counted in one
pass, and dropped if infrequent or if a subset has the same support: they'd have that subset's closure.  The size of the
first candidate dropped for that reason, the merge size, tells which generators are closed as they are: all that are
smaller than it by more than one.  Only the others are closed, in one more pass, or none if nothing ever merged.  While the driver holds the levels, that pass isn't needed either: their counts
tell the support of a generator with one more item.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.operators import candidates as cand
from itemlattice.operators import support, tiles
from itemlattice.operators.closure import close, close_by_aggregate, close_by_intersection, dedup, extra_items
from itemlattice.plans.context import LOCAL_SETS, Context, Encoded, Threshold
from itemlattice.plans.storage import local_table, stored

#: Unions of two sets that the driver may make for one level, and candidates of a level that it may hold.
UNIONS, PROPOSED = 2_000_000, 200_000
#: Pairs of a generator and an item up to which closures are derived on the driver.
DERIVED = 2_000_000


class Level:
    """Itemsets of one size: on the driver while there are at most ``LOCAL_SETS`` (``rows``: items to support), else a table."""

    def __init__(self, spark: SparkSession, size: int, kept: int, rows: dict[tuple[int, ...], int] | None = None, table: DataFrame | None = None):
        self.spark, self.size, self.kept, self.rows, self.table = spark, size, kept, rows, table

    @property
    def sets(self) -> DataFrame:
        """(id, items, support)"""
        if self.table is None:
            columns = {"items": (map(list, self.rows), pa.list_(pa.int32())), "support": (self.rows.values(), pa.int64())}
            self.table = local_table(self.spark, columns).select(F.xxhash64("items").alias("id"), "items", "support")
        return self.table


@dataclass
class Run:
    """The levels of one search and what they cost."""

    encoded: Encoded
    name: str
    levels: list[Level] = field(default_factory=list)
    records: list[dict] = field(default_factory=list)
    merge_size: int = 0
    passes: int = 0
    status: str = "complete"
    #: Frequent candidates that were dropped because a subset has their support, while the driver holds all levels; None afterwards.
    merged: set[tuple[int, ...]] | None = field(default_factory=set)

    def note(self, level: int, began: float, **n: int) -> None:
        counts = dict.fromkeys(("candidates", "after_subset_check", "counted", "frequent", "merged", "kept"), 0) | n
        self.passes += counts["counted"] > 0
        self.records.append({"run": self.name, "level": level, **counts, "pass": self.passes, "seconds": time.monotonic() - began})

    @property
    def counted(self) -> int:
        return sum(r["counted"] for r in self.records)

    def sets(self, low: int = 1, high: int | None = None) -> DataFrame:
        """(id, items, support) of the levels with low <= size < high."""
        own = [level for level in self.levels if level.size >= low and (high is None or level.size < high)]
        if own and all(level.rows is not None for level in own):
            together = {k: v for level in own for k, v in level.rows.items()}
            return Level(self.encoded.spark, 0, len(together), together).sets
        found = [level.sets for level in own]
        out = self.encoded.spark.createDataFrame([], "id long, items array<int>, support long")
        for df in found:
            out = out.unionByName(df)
        return out

    def metrics(self) -> DataFrame:
        schema = "run string, level int, candidates long, after_subset_check long, counted long, frequent long, merged long, kept long, pass int, seconds double"
        return self.encoded.spark.createDataFrame([tuple(r.values()) for r in self.records], schema)


class Capped(RuntimeError):
    """A level has more candidates than the run may count: the stand-in for a search that doesn't fit in memory."""


def first_level(encoded: Encoded, run: Run) -> Level:
    began = time.monotonic()
    run.note(1, began, candidates=encoded.distinct_items, after_subset_check=encoded.distinct_items, counted=encoded.distinct_items, frequent=encoded.m, kept=encoded.m)
    if encoded.known is not None:
        return Level(encoded.spark, 1, encoded.m, {(k,): n for k, (_, n) in enumerate(encoded.known)})
    sets = encoded.items.select(F.xxhash64(F.array("item_id")).alias("id"), F.array("item_id").alias("items"), "support")
    return Level(encoded.spark, 1, encoded.m, None, sets)


def next_level(encoded: Encoded, level: Level, run: Run, counting: str, equal_support: bool, max_candidates: int | None) -> Level:
    """One level up: join, subset check, one counting pass, both prunes.

    Small levels are joined on the driver, so a level is one query over the data.  Large ones stay tables, and the driver
    sees their counts only.
    """
    pairs = level.kept * (level.kept - 1) // 2
    if level.size == 1 and max_candidates is not None and pairs > max_candidates:
        raise Capped(f"{pairs} candidates of size 2")
    if level.rows is not None and (proposed := cand.propose(level.rows, support.PAIR_LIMIT if level.size == 1 else UNIONS)) is not None and len(proposed[1]) <= PROPOSED:
        return _next_local(encoded, level, run, proposed, counting, equal_support, max_candidates)
    return _next_table(encoded, level, run, counting, equal_support, max_candidates)


def _next_local(encoded: Encoded, level: Level, run: Run, proposed: tuple[int, dict], counting: str, equal_support: bool, max_candidates: int | None) -> Level:
    began, size, (joined, least) = time.monotonic(), level.size + 1, proposed
    n = {"candidates": joined, "after_subset_check": len(least)}
    if max_candidates is not None and len(least) > max_candidates:
        run.note(size, began, **n)
        raise Capped(f"{len(least)} candidates of size {size}")
    if not least:
        run.note(size, began, **n)
        return Level(encoded.spark, size, 0, {})
    counted = support.count_local(encoded, list(least), counting)
    frequent = {s: k for s, k in counted.items() if k >= encoded.min_count}
    kept = {s: k for s, k in frequent.items() if not equal_support or k < least[s]}
    if run.merged is not None:
        run.merged |= frequent.keys() - kept.keys()
    return _noted(run, Level(encoded.spark, size, len(kept), kept), began, n, len(frequent), len(frequent) - len(kept))


def _noted(run: Run, level: Level, began: float, n: dict, frequent: int, merged: int) -> Level:
    run.note(level.size, began, **n, counted=n["after_subset_check"], frequent=frequent, merged=merged, kept=frequent - merged)
    if merged and not run.merge_size:
        run.merge_size = level.size
    if level.rows is not None and level.kept > LOCAL_SETS:
        return Level(level.spark, level.size, level.kept, None, stored(level.sets, "level"))
    return level


def _next_table(encoded: Encoded, level: Level, run: Run, counting: str, equal_support: bool, max_candidates: int | None) -> Level:
    began, size = time.monotonic(), level.size
    run.merged = None
    pairs = level.kept * (level.kept - 1) // 2
    if size == 1:
        n = {"candidates": pairs, "after_subset_check": pairs}
        one = level.sets.select(F.element_at("items", 1).alias("item_id"), "support")
        least = support.count_pairs(encoded).withColumn("item_id", F.element_at("items", 1)).join(one.withColumnRenamed("support", "s1"), "item_id")
        least = least.withColumn("item_id", F.element_at("items", 2)).join(one.withColumnRenamed("support", "s2"), "item_id")
        judged = least.select(F.xxhash64("items").alias("id"), "items", "support", F.least("s1", "s2").alias("min_sub"))
    else:
        joined = cand.subset_check(cand.join_prefix(level.sets, size), level.sets, size)
        every, n = stored(joined, "candidates", candidates=F.count(F.lit(1)), after_subset_check=F.count("min_sub"))
        if max_candidates is not None and n["after_subset_check"] > max_candidates:
            run.note(size + 1, began, **n)
            raise Capped(f"{n['after_subset_check']} candidates of size {size + 1}")
        if not n["after_subset_check"]:
            run.note(size + 1, began, **n)
            return Level(encoded.spark, size + 1, 0, {})
        proposed = every.filter("min_sub IS NOT NULL")
        judged = proposed.join(support.count(encoded, proposed, counting, (size + 1) * n["after_subset_check"]), "id").select("id", "items", "support", "min_sub")
    frequent = judged.filter(F.col("support") >= encoded.min_count).withColumn("merged", F.col("support") == F.col("min_sub"))
    found, seen = stored(frequent, "level", frequent=F.count(F.lit(1)), merged=F.sum(F.col("merged").cast("long")))
    merged = seen["merged"] if equal_support else 0
    kept = (found.filter("NOT merged") if equal_support else found).select("id", "items", "support")
    rows = {tuple(r["items"]): r.support for r in kept.collect()} if seen["frequent"] - merged <= LOCAL_SETS else None
    return _noted(run, Level(encoded.spark, size + 1, seen["frequent"] - merged, rows, kept), began, n, seen["frequent"], merged)


def search(encoded: Encoded, name: str, counting: str = "auto", equal_support: bool = True, max_candidates: int | None = None, max_size: int | None = None) -> Run:
    """Levels until one is empty.  Over ``max_candidates`` the run stops with status ``capped``."""
    run = Run(encoded, name)
    level = first_level(encoded, run)
    try:
        while level.kept:
            run.levels.append(level)
            if max_size is not None and level.size >= max_size:
                break
            level = next_level(encoded, level, run, counting, equal_support, max_candidates)
    except Capped:
        run.status = "capped"
    return run


def split_by_merge(run: Run) -> tuple[int, int | None]:
    """(low, high): generators of size below ``low`` are closed; those from ``low`` up to ``high`` need the closure pass; high is None for all."""
    if not run.merge_size:
        return (max((level.size for level in run.levels), default=0) + 1, None)
    return run.merge_size - 1, None


@dataclass
class Mined:
    """Frequent closed itemsets (id, items, support) of a run, and its generators."""

    run: Run
    closed: DataFrame
    generators: DataFrame
    """(id, items, support, closure)"""

    @property
    def encoded(self) -> Encoded:
        return self.run.encoded

    def itemsets(self) -> DataFrame:
        """itemset, size, support"""
        return self.encoded.decode(self.closed).select("itemset", "size", "support")


def mine_closed(
    context: Context,
    minsup: float | int | Threshold,
    *,
    counting: str = "auto",
    closure_skip: bool = True,
    equal_support: bool = True,
    include_bottom: bool = False,
    closing: str = "auto",
    max_candidates: int | None = None,
    name: str = "generator_first",
    encoded: Encoded | None = None,
) -> Mined:
    """All frequent closed itemsets of ``context`` with their supports.

    closing: ``count`` closes the open generators in one more pass over the data, ``intersection`` and ``aggregate`` do so in
    plainer ways; ``derived`` needs no pass, but the counts of all levels on the driver; ``auto`` is ``derived`` where
    those are there and few, else ``count``.  closure_skip=False closes every generator; equal_support=False keeps generators that merge (both are ablations with
    the same result).  include_bottom adds the closure of the empty set if no item is in all objects, that is the empty
    set itself.  A capped run gives what it has found, with ``run.status``.  encoded: the context at this threshold, if another
    search has it already.
    """
    encoded = encoded or context.encode(minsup)
    run = search(encoded, name, counting, equal_support, max_candidates)
    began = time.monotonic()
    low = split_by_merge(run)[0] if closure_skip and equal_support else 1
    open_ = [level for level in run.levels if level.size >= low]
    need, rows = sum(level.kept for level in open_), sum(level.kept * level.size for level in open_)
    local = all(level.rows is not None for level in run.levels) and sum(level.kept for level in run.levels) <= LOCAL_SETS
    if closing in ("auto", "derived"):
        known = local and run.merged is not None and equal_support and run.status == "complete"
        if closing == "derived" and not known:
            raise ValueError("closures can be derived from the counts of a whole search with small levels only")
        closing = "derived" if known and (closing == "derived" or need * encoded.m <= DERIVED) else "count"
    if closing == "derived":
        mined, need = _closed_derived(run, low), 0
    elif closing == "count" and local:
        mined = _closed_local(run, low, need, rows)
    else:
        generators = run.sets(1, low).withColumn("closure", F.col("items"))
        if need:
            how = {"count": close, "intersection": close_by_intersection, "aggregate": close_by_aggregate}[closing]
            generators = generators.unionByName(stored(how(encoded, run.sets(low), rows, need), "closed").select(generators.columns))
        mined = Mined(run, stored(dedup(generators), "frequent-closed"), generators)
    if need:
        run.passes += 1
        zero = dict.fromkeys(("candidates", "after_subset_check", "counted", "frequent", "merged"), 0)
        run.records.append({"run": run.name, "level": 0, **zero, "kept": need, "pass": run.passes, "seconds": time.monotonic() - began})
    if include_bottom and encoded.n and not encoded.items.filter(F.col("support") == encoded.n).limit(1).count():
        bottom = local_table(encoded.spark, {"items": ([[]], pa.list_(pa.int32())), "support": ([encoded.n], pa.int64())})
        mined.closed = mined.closed.unionByName(bottom.select(F.xxhash64("items").alias("id"), "items", "support"))
    return mined


def _closed_derived(run: Run, low: int) -> Mined:
    """Closures from the search's own counts: an item is in a closure if adding it keeps the support.

    A set that isn't a generator has the least of the supports of its subsets of one item less.  It's infrequent if one of
    them is, or if all of them are generators, so that it was counted, and it isn't among the frequent sets that merged.
    """
    kept = {s: n for level in run.levels for s, n in level.rows.items()}
    known: dict[tuple[int, ...], int] = dict(kept)

    def support_of(s: tuple[int, ...]) -> int:
        if (n := known.get(s)) is None:
            parts = [s[:k] + s[k + 1 :] for k in range(len(s))]
            counted = all(p in kept for p in parts)
            n = known[s] = 0 if counted and s not in run.merged else min(map(support_of, parts))
        return n

    items, closures = sorted(s[0] for s in kept if len(s) == 1), {}
    for s, n in kept.items():
        more = [i for i in items if i not in s and support_of(tuple(sorted((*s, i)))) == n] if len(s) >= low else []
        closures[s] = tuple(sorted((*s, *more)))
    return _together(run, closures)


def _together(run: Run, closures: dict[tuple[int, ...], tuple[int, ...]]) -> Mined:
    encoded = run.encoded
    every = [(s, n) for level in run.levels for s, n in level.rows.items()]
    columns = {"items": ([list(s) for s, _ in every], pa.list_(pa.int32())), "support": ([n for _, n in every], pa.int64()), "closure": ([list(closures[s]) for s, _ in every], pa.list_(pa.int32()))}
    distinct = Level(encoded.spark, 0, 0, {closures[s]: n for s, n in every}).sets
    return Mined(run, distinct, local_table(encoded.spark, columns).select(F.xxhash64("items").alias("id"), "items", "support", "closure"))


def _closed_local(run: Run, low: int, need: int, rows: int) -> Mined:
    """The closing pass for generators that the driver holds: one query gives what their closures add."""
    encoded = run.encoded
    every = [(s, n, level.size) for level in run.levels for s, n in level.rows.items()]
    closures = {s: list(s) for s, _, _ in every}
    if need:
        asked = [(s, n) for s, n, size in every if size >= low]
        sets, supports = [s for s, _ in asked], [n for _, n in asked]
        if tiles.fits(encoded, sets, encoded.m):
            extra = tiles.extra_items(encoded, sets, supports)
        else:
            columns = {"id": (range(need), pa.int64()), "items": (map(list, sets), pa.list_(pa.int32())), "support": (supports, pa.int64())}
            extra = extra_items(encoded, local_table(encoded.spark, columns), rows, need)
        for r in extra.collect():
            closures[asked[r.id][0]].append(r.item_id)
    return _together(run, {s: tuple(sorted(set(c))) for s, c in closures.items()})
