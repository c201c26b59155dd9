"""The lattice of closed itemsets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.functions.itemsets import containment
from itemlattice.operators.derive import closures
from itemlattice.operators.miner import Mined, mine_closed
from itemlattice.operators.support import exploded, occurrences
from itemlattice.plans.context import Context, Encoded
from itemlattice.plans.storage import numbered, stored


def order(closed: DataFrame) -> DataFrame:
    """(lower, upper): ids of all pairs of strictly contained sets."""
    nodes = closed.select("id", "items")
    return containment(nodes, nodes).toDF("lower", "upper")


def covers(closed: DataFrame) -> DataFrame:
    """The pairs of ``order`` with nothing in between."""
    pairs = stored(order(closed), "lattice-order")
    between = pairs.join(pairs.toDF("upper", "top"), "upper").select("lower", F.col("top").alias("upper")).distinct()
    return pairs.join(between, ["lower", "upper"], "left_anti")


def join(closed: DataFrame, family: DataFrame) -> DataFrame:
    """The smallest closed superset of all sets of ``family`` (id, items); no row if there's none in ``closed``."""
    union = family.agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items")).select(F.lit(0).cast("long").alias("id"), "items")
    return closures(union, closed).filter("closure IS NOT NULL").select(F.col("closure").alias("items"), F.col("closure_support").alias("support"))


def meet(family: DataFrame) -> DataFrame:
    """The items that all sets of ``family`` share."""
    n = family.agg(F.count(F.lit(1)).alias("n"))
    shared = family.select(F.explode("items").alias("item")).groupBy("item").agg(F.count(F.lit(1)).alias("has"))
    return n.join(shared, F.col("has") == F.col("n"), "left").agg(F.array_sort(F.collect_set("item")).alias("items"))


def full(context: Context, max_candidates: int = 1_000_000) -> Mined:
    """All closed sets, bottom and top included: support threshold one object, plus the set of all items if no object has it."""
    mined = mine_closed(context, 1, include_bottom=True, max_candidates=max_candidates, name="full_lattice")
    if mined.run.status != "complete":
        raise ValueError("the lattice has too many nodes")
    top = mined.encoded.items.agg(F.array_sort(F.collect_set("item_id")).alias("items")).select(F.xxhash64("items").alias("id"), "items", F.lit(0).cast("long").alias("support"))
    mined.closed = stored(mined.closed.unionByName(top.join(mined.closed, "id", "left_anti")), "lattice-nodes")
    return mined


def concepts(encoded: Encoded, closed: DataFrame) -> DataFrame:
    """(id, oid): the objects of each closed set."""
    return _placed(encoded, closed).join(encoded.context.positions, "pos").select("id", "oid")


def _placed(encoded: Encoded, closed: DataFrame) -> DataFrame:
    """(id, pos): the objects of each set by their positions, found where the words lie: nothing is exchanged."""
    rows = closed.agg(F.sum(F.size("items"))).first()[0] or 0
    seen = occurrences(encoded, exploded(closed, rows))
    own = F.filter(F.sequence(F.lit(0), F.lit(63)), lambda k: F.call_function("getbit", F.col("bits"), k) == 1)
    return seen.select("id", F.col("word"), F.explode(own).alias("bit")).select("id", (F.col("word") * 64 + F.col("bit")).alias("pos"))


def assign(encoded: Encoded, closed: DataFrame) -> DataFrame:
    """(oid, itemset, size, support): each object's most specific closed set: the largest, then the rarest, then the first by name."""
    named = encoded.decode(closed)
    ranked = numbered(named.select("id", "itemset", "size", "support"), "concept-order", F.desc("size"), "support", "itemset")
    best = _placed(encoded, closed).join(ranked.select("id", "place"), "id").groupBy("pos").agg(F.min("place").alias("place"))
    return best.join(ranked, "place").join(encoded.context.positions, "pos").select("oid", "itemset", "size", "support")


def check_duality(encoded: Encoded, closed: DataFrame) -> DataFrame:
    """Pairs of closed sets whose order isn't the reverse of the order of their object sets: none."""
    owns = stored(concepts(encoded, closed), "concepts")
    n = owns.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
    shared = owns.join(owns.withColumnRenamed("id", "other"), "oid").filter("id <> other").groupBy("id", "other").agg(F.count(F.lit(1)).alias("both"))
    # extent(other) within extent(id)
    within = shared.join(n.toDF("other", "m"), "other").filter("both = m").select(F.col("id").alias("lower"), F.col("other").alias("upper"))
    sets = order(closed.filter(F.size("items") > 0).join(n, "id", "left_semi"))
    return within.exceptAll(sets).unionByName(sets.exceptAll(within))


def completion(elements: DataFrame, below: DataFrame) -> Context:
    """Context whose lattice is the smallest one around a partial order: (element) and (lower, upper), all of them strings.

    Objects and items are the elements, an object has the items above it or equal.  oid: the rank of the element.
    """
    reach = stored(below.select("lower", "upper").union(elements.select(F.col("element"), F.col("element"))).distinct(), "order")
    while True:
        more = reach.union(reach.join(reach.toDF("upper", "top"), "upper").select("lower", F.col("top"))).distinct()
        longer, seen = stored(more, "order", n=F.count(F.lit(1)))
        if seen["n"] == reach.count():
            break
        reach = longer
    ids = elements.select("element", F.xxhash64("element").alias("oid"))
    return Context(reach.join(ids, F.col("lower") == F.col("element")).select("oid", F.col("upper").alias("item")), "completion")
