"""Association rules and their bases, from itemsets with supports."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.functions.itemsets import containment, is_subset, proper_subsets, ratio_at_least
from itemlattice.operators import lattice
from itemlattice.operators.derive import closures, frequent
from itemlattice.operators.miner import Mined
from itemlattice.plans.storage import stored

#: Columns of every rule table.
COLUMNS = ("antecedent", "consequent", "support", "antecedent_support")


def with_measures(rules: DataFrame, n: int) -> DataFrame:
    """Adds ratio, confidence and kind (exact: confidence 1)."""
    exact = F.col("support") == F.col("antecedent_support")
    return rules.withColumn("ratio", F.col("support") / F.lit(float(max(1, n)))).withColumn("confidence", F.col("support") / F.col("antecedent_support")).withColumn("kind", F.when(exact, "exact").otherwise("approximate"))


def with_interest(rules: DataFrame, itemsets: DataFrame, n: int) -> DataFrame:
    """Adds lift, leverage and conviction (null where the confidence is 1) to rules with measures."""
    other = itemsets.select(F.col("items").alias("consequent"), F.col("support").alias("consequent_support"))
    share = F.col("consequent_support") / F.lit(float(n))
    out = rules.join(other, "consequent", "left")
    return out.withColumn("lift", F.col("confidence") / share).withColumn("leverage", F.col("ratio") - F.col("antecedent_support") / F.lit(float(n)) * share).withColumn("conviction", F.when(F.col("confidence") < 1, (1 - share) / (1 - F.col("confidence"))))


def valid_rules(itemsets: DataFrame, minconf: float, *, empty_antecedent: bool = False, n: int | None = None) -> DataFrame:
    """All rules within the frequent itemsets (id, items, support) of at least ``minconf``.

    empty_antecedent adds the rules from nothing, whose antecedent's support is ``n``.
    """
    split = itemsets.filter(F.size("items") >= 2).select("items", "support", F.explode(proper_subsets(F.col("items"))).alias("antecedent"))
    known = itemsets.select(F.xxhash64("items").alias("key"), F.col("items").alias("known"), F.col("support").alias("antecedent_support"))
    rules = split.withColumn("key", F.xxhash64("antecedent")).join(known, "key").filter("antecedent = known")
    rules = rules.select("antecedent", F.array_except("items", "antecedent").alias("consequent"), "support", "antecedent_support")
    if empty_antecedent:
        rules = rules.unionByName(itemsets.select(F.expr("array()").cast("array<int>").alias("antecedent"), F.col("items").alias("consequent"), "support", F.lit(n).cast("long").alias("antecedent_support")))
    return rules.filter(ratio_at_least(F.col("support"), F.col("antecedent_support"), minconf))


def exact(rules: DataFrame) -> DataFrame:
    return rules.filter("support = antecedent_support")


def approximate(rules: DataFrame) -> DataFrame:
    return rules.filter("support < antecedent_support")


def pseudo_closed(generators: DataFrame, n: int) -> DataFrame:
    """(id, items, support, closure): frequent sets that aren't closed and hold the closures of all smaller such sets in them.

    Found from the generators (id, items, support, closure), whose number is that of the closed sets, not of all frequent
    ones.  Each generator grows by the closures of the generators that it holds, its own closure left out; among
    those that grow towards the same closure and don't reach it, the smallest by inclusion are the pseudo-closed sets.
    The empty set is one if some item is in all ``n`` objects, and then has the smallest closed set as closure.
    """
    nothing = F.expr("array()").cast("array<int>")
    every = stored(generators.select("items", "support", "closure"), "generators")
    first = every.filter(F.col("support") == n).orderBy(F.size("closure")).limit(1).select("closure", "support")
    bottom = first.select(F.xxhash64(nothing).alias("id"), nothing.alias("items"), "support", "closure")
    rest = every.filter((F.col("support") < n) & (F.col("items") != F.col("closure"))).withColumn("target", F.xxhash64("closure"))
    laws = stored(rest.select("items", "closure", "target").unionByName(bottom.select("items", "closure", F.xxhash64("closure").alias("target"))).withColumn("rule", F.monotonically_increasing_id()), "implications")
    lhs = laws.select(F.col("rule").alias("id"), "items")
    now, seen = stored(rest.select(F.xxhash64("items").alias("id"), "items", "support", "closure", "target"), "growing", n=F.sum(F.size("items")))
    while True:
        inside = containment(lhs, now.select("id", "items"), strict=False).withColumnRenamed("small_id", "rule").join(laws.select("rule", "target", F.col("closure").alias("more")), "rule")
        more = inside.join(now.select(F.col("id").alias("big_id"), F.col("target").alias("own")), "big_id").filter("target <> own").groupBy("big_id").agg(F.array_distinct(F.flatten(F.collect_set("more"))).alias("more"))
        grown = now.join(more.withColumnRenamed("big_id", "id"), "id", "left").withColumn("items", F.array_sort(F.array_union("items", F.coalesce("more", nothing)))).drop("more")
        before = seen["n"]
        now, seen = stored(grown, "growing", n=F.sum(F.size("items")))
        if seen["n"] == before:
            break
    open_ = stored(now.filter("items <> closure").select(F.xxhash64("items").alias("id"), "items", "support", "closure", "target").dropDuplicates(["id"]), "quasi-closed")
    smaller = open_.select(F.col("items").alias("less"), "target").join(open_.select("id", "items", "target"), "target").filter((F.size("less") < F.size("items")) & is_subset(F.col("less"), F.col("items"))).select("id").distinct()
    return stored(open_.join(smaller, "id", "left_anti").drop("target").unionByName(bottom), "pseudo")


def pseudo_closed_by_definition(closed: DataFrame, n: int) -> DataFrame:
    """The same from the definition: all frequent itemsets are listed, so closed sets may not be long.

    Sizes go upwards; at each size a set falls if an accepted smaller one lies in it and its closure doesn't.  The empty
    set is one if some item is in all ``n`` objects.
    """
    sets = closures(frequent(closed).select("id", "items"), closed)
    open_ = stored(sets.filter("items <> closure").select("id", "items", F.col("closure_support").alias("support"), "closure"), "not-closed")
    bottom = closed.filter(F.col("support") == n).orderBy(F.size("items")).limit(1).select(F.xxhash64(F.expr("array()").cast("array<int>")).alias("id"), F.expr("array()").cast("array<int>").alias("items"), "support", F.col("items").alias("closure"))
    accepted = stored(bottom, "pseudo")
    for size in [r[0] for r in open_.select(F.size("items")).distinct().orderBy(F.size("items")).collect()]:
        own = open_.filter(F.size("items") == size)
        inside = containment(accepted.select("id", "items"), own.select("id", "items"))
        broken = inside.join(accepted.select(F.col("id").alias("small_id"), F.col("closure").alias("c")), "small_id").join(own.select(F.col("id").alias("big_id"), "items"), "big_id")
        broken = broken.filter(~is_subset(F.col("c"), F.col("items"))).select(F.col("big_id").alias("id"))
        accepted = stored(accepted.unionByName(own.join(broken, "id", "left_anti")), "pseudo")
    return accepted


def pseudo_closed_lectic(closed: list[tuple[frozenset, int]], n: int) -> list[tuple[frozenset, frozenset]]:
    """The same for a small list of closed sets on the driver: sets closed under the implications found so far, in lectic order."""
    items = sorted({i for c, _ in closed for i in c})
    everything = frozenset(items)
    universal = frozenset.intersection(*(c for c, s in closed if s == n)) if any(s == n for _, s in closed) else frozenset()

    def closure(x: frozenset) -> frozenset | None:
        if not x:
            return universal
        return min((c for c, _ in closed if x <= c), key=len, default=None)

    implications: list[tuple[frozenset, frozenset]] = []

    def respect(x: frozenset) -> frozenset:
        while True:
            more = x.union(*(c for p, c in implications if p < x and not c <= x))
            if more == x:
                return x
            x = more

    found, x = [], frozenset()
    while True:
        c = closure(x)
        whole = everything if c is None else c
        if whole != x:
            implications.append((x, whole))
            if c is not None:
                found.append((x, c))
        if x == everything:
            return found
        for k in range(len(items) - 1, -1, -1):
            if items[k] in x:
                continue
            y = respect(frozenset(i for i in x if i < items[k]) | {items[k]})
            if not any(i < items[k] and i not in x for i in y):
                x = y
                break
        else:
            return found


def exact_basis(pseudo: DataFrame) -> DataFrame:
    """One exact rule for each pseudo-closed set: to the rest of its closure."""
    return pseudo.select(F.col("items").alias("antecedent"), F.array_except("closure", "items").alias("consequent"), "support", F.col("support").alias("antecedent_support"))


def approx_reduced(closed: DataFrame, minconf: float, *, covers_only: bool = False) -> DataFrame:
    """Approximate rules from each closed set to each larger one (or only those that cover it)."""
    pairs = lattice.covers(closed) if covers_only else lattice.order(closed)
    low, high = closed.select(F.col("id").alias("lower"), F.col("items").alias("a"), F.col("support").alias("antecedent_support")), closed.select(F.col("id").alias("upper"), F.col("items").alias("b"), "support")
    rules = pairs.join(low, "lower").join(high, "upper").select(F.col("a").alias("antecedent"), F.array_except("b", "a").alias("consequent"), "support", "antecedent_support")
    return rules.filter(F.size("antecedent") > 0).filter(ratio_at_least(F.col("support"), F.col("antecedent_support"), minconf))


def implication_closure(sets: DataFrame, basis: DataFrame) -> DataFrame:
    """Adds ``closure`` to (id, items): what follows from the exact rules of ``basis``, to a fixpoint."""
    rules = basis.select(F.monotonically_increasing_id().alias("rule"), "antecedent", "consequent")
    rules = stored(rules, "implications")
    lhs = rules.select(F.col("rule").alias("id"), F.col("antecedent").alias("items"))
    now, seen = stored(sets.select("id", F.col("items").alias("closure")), "closing", n=F.sum(F.size("closure")))
    while True:
        fires = containment(lhs, now.select("id", F.col("closure").alias("items")), strict=False).join(rules.select(F.col("rule").alias("small_id"), "consequent"), "small_id")
        more = fires.groupBy("big_id").agg(F.array_distinct(F.flatten(F.collect_list("consequent"))).alias("more"))
        grown = now.join(more.withColumnRenamed("big_id", "id"), "id", "left").select("id", F.array_sort(F.array_union("closure", F.coalesce("more", F.expr("array()").cast("array<int>")))).alias("closure"))
        before = seen["n"]
        now, seen = stored(grown, "closing", n=F.sum(F.size("closure")))
        if seen["n"] == before:
            return sets.join(now, "id")


def rebuild(itemsets: DataFrame, basis: DataFrame, reduced: DataFrame) -> DataFrame:
    """All rules within ``itemsets`` (id, items) that follow from the two reduced sets, with the supports that the sets carry.

    A rule is exact if both sides close to the same set, and else has the support and confidence of the reduced rule
    between the closures.
    """
    split = itemsets.filter(F.size("items") >= 2).select("items", F.explode(proper_subsets(F.col("items"))).alias("antecedent"))
    both = stored(split.select(F.xxhash64("items").alias("whole_id"), F.xxhash64("antecedent").alias("part_id"), "items", "antecedent"), "rules-to-check")
    sets = itemsets.select(F.xxhash64("items").alias("id"), "items")
    closed = stored(implication_closure(sets, basis), "implied").select("id", "closure")
    joined = both.join(closed.toDF("whole_id", "whole"), "whole_id").join(closed.toDF("part_id", "part"), "part_id")
    known = reduced.select(F.col("antecedent").alias("part"), F.array_sort(F.concat("antecedent", "consequent")).alias("whole"), "support", "antecedent_support")
    same = joined.filter("whole = part").select("antecedent", F.array_except("items", "antecedent").alias("consequent"), F.lit("exact").alias("kind"), F.lit(1.0).alias("confidence"))
    less = joined.join(known, ["part", "whole"]).select("antecedent", F.array_except("items", "antecedent").alias("consequent"), F.lit("approximate").alias("kind"), (F.col("support") / F.col("antecedent_support")).alias("confidence"))
    return same.unionByName(less)


def entails(basis: DataFrame, reduced: DataFrame, rules: DataFrame) -> DataFrame:
    """Adds ``implied_confidence`` to rules (antecedent, consequent): from the two reduced sets, null if it doesn't follow."""
    keyed = stored(rules.withColumn("part_id", F.xxhash64("antecedent")).withColumn("all", F.array_sort(F.concat("antecedent", "consequent"))).withColumn("whole_id", F.xxhash64("all")), "asked")
    sets = keyed.select(F.col("part_id").alias("id"), F.col("antecedent").alias("items")).union(keyed.select("whole_id", "all")).distinct()
    closed = stored(implication_closure(sets, basis), "implied").select("id", "closure")
    joined = keyed.join(closed.toDF("whole_id", "whole"), "whole_id").join(closed.toDF("part_id", "part"), "part_id")
    known = reduced.select(F.col("antecedent").alias("part"), F.array_sort(F.concat("antecedent", "consequent")).alias("whole"), (F.col("support") / F.col("antecedent_support")).alias("c"))
    return joined.join(known, ["part", "whole"], "left").select(*rules.columns, F.when(F.col("whole") == F.col("part"), 1.0).otherwise(F.col("c")).alias("implied_confidence"))


def check_lossless(mined: Mined, minconf: float) -> DataFrame:
    """Rules that the reduced sets lose or invent against all valid rules: none."""
    closed, n = mined.closed, mined.encoded.n
    itemsets = stored(frequent(closed), "itemsets")
    every = with_measures(valid_rules(itemsets, minconf), n).select("antecedent", "consequent", "kind", "confidence")
    rebuilt = rebuild(itemsets, exact_basis(pseudo_closed(mined.generators, n)), approx_reduced(closed, minconf))
    every = stored(every, "all-rules")
    rebuilt = stored(rebuilt, "rebuilt-rules")
    return every.exceptAll(rebuilt).unionByName(rebuilt.exceptAll(every))


def mine_rules(mined: Mined, minconf: float, mode: str = "reduced") -> DataFrame:
    """Rules with measures: ``reduced`` is the exact basis and the reduced approximate rules, ``all`` every valid rule."""
    n = mined.encoded.n
    if mode == "all":
        return with_measures(valid_rules(frequent(mined.closed), minconf), n)
    return with_measures(exact_basis(pseudo_closed(mined.generators, n)).unionByName(approx_reduced(mined.closed, minconf)), n)


def functional_hints(mined: Mined) -> DataFrame:
    """(source, target): pairs of attributes such that each frequent value of the one fixes a value of the other in its closure.

    Items are ``name=value``.  ``complete`` says that the source's frequent values cover all objects.
    """
    items = mined.encoded.items
    one = mined.generators.filter(F.size("items") == 1).select(F.element_at("items", 1).alias("item_id"), F.explode("closure").alias("other"))
    name = lambda c: F.substring_index(c, "=", 1)
    left = items.select("item_id", name("item").alias("source"), "support")
    right = items.select(F.col("item_id").alias("other"), name("item").alias("target"))
    pairs = one.join(left, "item_id").join(right, "other").filter("source <> target").groupBy("source", "target").agg(F.count_distinct("item_id").alias("fixed"))
    values = left.groupBy("source").agg(F.count(F.lit(1)).alias("values"), F.sum("support").alias("covered"))
    return pairs.join(values, "source").filter("fixed = values").select("source", "target", (F.col("covered") == mined.encoded.n).alias("complete"))
