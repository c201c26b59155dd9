"""The searches that the generator-first miner is compared with."""

from __future__ import annotations

import time
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.operators import support
from itemlattice.operators.candidates import drop_each, propose
from itemlattice.operators.closure import close, dedup
from itemlattice.operators.miner import UNIONS, Run, first_level, next_level, search
from itemlattice.plans.context import Context, Encoded, Threshold
from itemlattice.plans.storage import stored


def apriori(context: Context, minsup: float | int | Threshold, *, counting: str = "auto", max_candidates: int | None = None, max_size: int | None = None, encoded: Encoded | None = None) -> Run:
    """All frequent itemsets level by level.  Shares every operator with the miner but the equal-support prune and the closures."""
    return search(encoded or context.encode(minsup), "apriori", counting, False, max_candidates, max_size)


def closed_by_definition(context: Context, minsup: float | int | Threshold) -> DataFrame:
    """(itemset, size, support): the frequent itemsets without a superset of one more item and the same support."""
    run = apriori(context, minsup)
    every = stored(run.sets(), "frequent")
    merged = every.filter(F.size("items") >= 2).select("items", "support", F.size("items").alias("k"))
    subs = None
    for level in run.levels[1:]:
        own = merged.filter(F.col("k") == level.size).select(F.explode(drop_each(F.col("items"), level.size)).alias("items"), "support")
        subs = own if subs is None else subs.unionByName(own)
    closed = every if subs is None else every.join(subs.distinct(), ["items", "support"], "left_anti")
    return run.encoded.decode(closed).select("itemset", "size", "support")


def closed_each_level(context: Context, minsup: float | int | Threshold, *, counting: str = "auto") -> tuple[DataFrame, Run]:
    """Frequent closed itemsets, closing the generators of every level as soon as it's counted: two passes a level.

    The next level is only made once this one's closures are stored; a record of level 0 stands for each closing pass.
    """
    encoded = context.encode(minsup)
    run, closed = Run(encoded, "closed_each_level"), None
    level = first_level(encoded, run)
    while level.kept:
        run.levels.append(level)
        began = time.monotonic()
        own = dedup(close(encoded, level.sets, level.kept * level.size, level.kept))
        # a closure found at a smaller size is known already
        closed = stored(own if closed is None else closed.unionByName(own.join(closed.select("id"), "id", "left_anti")), "closed-so-far")
        run.passes += 1
        run.records.append({"run": run.name, "level": 0, **dict.fromkeys(("candidates", "after_subset_check", "counted", "frequent", "merged"), 0), "kept": level.kept, "pass": run.passes, "seconds": time.monotonic() - began})
        level = next_level(encoded, level, run, counting, True, None)
    return encoded.decode(run.sets() if closed is None else closed).select("itemset", "size", "support"), run


def _small(context: Context, cells: int) -> tuple[dict[str, frozenset], list[int]]:
    """Distinct objects of each item, by place, and how many objects each stands for, on the driver; refused above ``cells`` of their items."""
    whole = context.pairs.groupBy("oid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    distinct, seen = stored(whole.groupBy("items").agg(F.count(F.lit(1)).alias("weight")), "distinct", cells=F.sum(F.size("items")))
    if seen["cells"] > cells:
        raise ValueError(f"distinct objects of {seen['cells']} items, over {cells}: this baseline holds them on the driver")
    own: dict[str, set] = {}
    weights = []
    for r in distinct.collect():
        for i in r["items"]:
            own.setdefault(i, set()).add(len(weights))
        weights.append(r.weight)
    return {k: frozenset(v) for k, v in own.items()}, weights


def lectic_closed(context: Context, minsup: float | int | Threshold = 1, cells: int = 500_000) -> list[tuple[tuple[str, ...], int]]:
    """Frequent closed itemsets with at least one item, enumerated in lectic order in memory, each from the one before."""
    own, weights = _small(context, cells)
    items, objects = sorted(own), frozenset().union(*own.values())
    least = Threshold.of(minsup).objects(sum(weights))

    def support_of(extent: frozenset) -> int:
        return sum(weights[o] for o in extent)

    def closed(extent: frozenset) -> frozenset:
        return frozenset(i for i in items if extent <= own[i])

    found, now, extent = [], closed(objects), objects
    if support_of(objects) < least or not items:
        return []
    while True:
        if now:
            found.append((tuple(sorted(now)), support_of(extent)))
        for k in range(len(items) - 1, -1, -1):
            if items[k] in now:
                continue
            kept = [i for i in now if i < items[k]]
            smaller = own[items[k]].intersection(*(own[i] for i in kept))
            if support_of(smaller) < least:
                continue
            nxt = closed(smaller)
            if not any(i < items[k] and i not in now for i in nxt):
                now, extent = nxt, smaller
                break
        else:
            return found


def brute_force(context: Context, minsup: float | int | Threshold, max_items: int = 16) -> DataFrame:
    """(itemset, size, support, closed) of all frequent itemsets, by the definitions: every subset of the items against every distinct object."""
    encoded = context.encode(Threshold(count=1))
    if encoded.m > max_items:
        raise ValueError(f"{encoded.m} items: all their subsets would be counted")
    least = Threshold.of(minsup).objects(context.n)
    mask = F.expr("shiftleft(1L, item_id)")
    objects = encoded.cells.groupBy("pos").agg(F.sum(mask).alias("has")).groupBy("has").agg(F.count(F.lit(1)).alias("weight"))
    subsets = context.spark.range(1, 1 << encoded.m).withColumnRenamed("id", "mask")
    counted = subsets.join(F.broadcast(objects), F.expr("(has & mask) = mask")).groupBy("mask").agg(F.sum("weight").alias("support"), F.bit_and("has").alias("closure")).filter(F.col("support") >= least)
    names = counted.join(F.broadcast(encoded.items), F.expr("(mask & shiftleft(1L, item_id)) <> 0")).groupBy("mask").agg(F.concat_ws(",", F.array_sort(F.collect_list("item"))).alias("itemset"))
    return counted.join(names, "mask").select("itemset", F.bit_count("mask").cast("long").alias("size"), "support", F.expr("mask = closure").alias("closed"))


def maximal_bidirectional(context: Context, minsup: float | int | Threshold, max_top: int = 2000) -> DataFrame:
    """(itemset, size, support): the maximal frequent itemsets, searched from both ends.

    Upwards as usual; downwards from the set of all frequent items, each set split by the infrequent sets that the level
    has found.  A frequent top set ends the search below it.  The top sets are held on the driver, at most ``max_top``.
    """
    encoded = context.encode(minsup)
    spark, least = encoded.spark, encoded.min_count

    def count(sets: list[tuple]) -> dict[tuple, int]:
        if not sets:
            return {}
        got = support.count_local(encoded, sets)
        return {s: got.get(s, 0) for s in sets}

    top, sure = {tuple(range(encoded.m))} if encoded.m else set(), {}
    level, size = [(i,) for i in range(encoded.m)], 1
    while top:
        known = count(sorted(top))
        sure |= {s: n for s, n in known.items() if n >= least}
        top = {s for s, n in known.items() if n < least}
        if not top:
            break
        size += 1
        proposed = propose(dict.fromkeys(level, 0), UNIONS)
        if proposed is None:
            raise ValueError("too many sets at the bottom")
        proposed = [c for c in proposed[1] if not any(set(c) <= set(s) for s in sure)]
        counts = count(proposed)
        level = sorted({c for c, n in counts.items() if n >= least} | {c for s in sure for c in combinations(s, size)})
        for bad in [set(c) for c, n in counts.items() if n < least]:
            for s in [s for s in top if bad <= set(s)]:
                top.discard(s)
                top |= {tuple(i for i in s if i != x) for x in bad}
            top = {s for s in top if not any(set(s) < set(t) for t in top | sure.keys())}
        if len(top) > max_top:
            raise ValueError("too many sets at the top")
    found = {s: n for s, n in sure.items() if s and not any(set(s) < set(t) for t in sure)}
    df = spark.createDataFrame([(k, list(s), n) for k, (s, n) in enumerate(found.items())], "id long, items array<int>, support long")
    return encoded.decode(df).select("itemset", "size", "support")


def fpgrowth(context: Context, minsup: float | int | Threshold, minconf: float = 0.0):
    """Spark's own pattern-growth miner: (itemset, size, support) and its rules, whose consequents have one item."""
    from pyspark.ml.fpm import FPGrowth

    baskets = context.pairs.groupBy("oid").agg(F.collect_set("item").alias("items"))
    least = Threshold.of(minsup).objects(context.n)
    model = FPGrowth(itemsCol="items", minSupport=(least - 0.5) / max(1, context.n), minConfidence=minconf).fit(baskets)
    sets = model.freqItemsets.select(F.concat_ws(",", F.array_sort("items")).alias("itemset"), F.size("items").cast("long").alias("size"), F.col("freq").alias("support"))
    return sets, model.associationRules
