"""The registered queries of the closed-itemset engine and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from itemlattice import oracle
from itemlattice.functions import itemsets as helpers
from itemlattice.operators import baselines, derive, galois, lattice, rules, support
from itemlattice.operators.closure import close
from itemlattice.operators.miner import Mined, Run, mine_closed, search
from itemlattice.plans import metrics
from itemlattice.plans.context import Context, Encoded, ObjectContext
from itemlattice.plans.storage import scratch, stored
from itemlattice.sources import contexts, workloads
from itemlattice.sources.contexts import table
from itemlattice.streaming import windows

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Registers a query and its SQL."""

    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def ctx(spark: SparkSession, sf_dir: str, name: str) -> Context:
    return Context(getattr(workloads, name)(spark, sf_dir), name)


def mined(spark: SparkSession, sf_dir: str, name: str, minsup: float | int, **options) -> Mined:
    return mine_closed(ctx(spark, sf_dir, name), minsup, **options)


def shown(encoded: Encoded, sets: DataFrame) -> DataFrame:
    return encoded.decode(sets).select("itemset", "size", "support")


def _names(encoded: Encoded, df: DataFrame, *columns: str) -> DataFrame:
    """Arrays of item ids as strings of sorted item names."""
    for c in columns:
        keyed = df.withColumn("__id", F.xxhash64(c))
        named = encoded.decode(keyed.select("__id", c).distinct(), c).select("__id", F.col("itemset").alias("__name"))
        df = keyed.join(named, "__id").drop("__id", c).withColumnRenamed("__name", c)
    return df


def shown_rules(encoded: Encoded, found: DataFrame) -> DataFrame:
    return _names(encoded, rules.with_measures(found, encoded.n), "antecedent", "consequent").select("antecedent", "consequent", "support", "ratio", "confidence", "kind")


def shown_pairs(encoded: Encoded, closed: DataFrame, pairs: DataFrame) -> DataFrame:
    names = encoded.decode(closed).select("id", "itemset")
    return pairs.join(names.toDF("lower", "a"), "lower").join(names.toDF("upper", "b"), "upper").select(F.col("a").alias("lower"), F.col("b").alias("upper"))


# --- supports and the closure operators -------------------------------------------------------------------------------

_BRAND_1 = oracle.mined(oracle.BRAND, 0.01)


@query("item_support", _BRAND_1 + "SELECT item AS itemset, support FROM fi")
def item_support(spark, sf_dir):
    return ctx(spark, sf_dir, "basket_brand").encode(0.01).items.select(F.col("item").alias("itemset"), "support")


@query("pair_support", _BRAND_1 + "SELECT array_to_string(items, ',') AS itemset, support FROM l WHERE len(items) = 2")
def pair_support(spark, sf_dir):
    encoded = ctx(spark, sf_dir, "basket_brand").encode(0.01)
    return shown(encoded, support.count_pairs(encoded)).select("itemset", "support")


@query("itemset_support", f"WITH c AS (SELECT DISTINCT oid, item FROM ({oracle.TYPE})), n AS (SELECT count(DISTINCT oid) AS n FROM c) SELECT a.item || ',' || b.item AS itemset, count(*) AS support, count(*) / (SELECT n FROM n) AS ratio FROM c a JOIN c b ON a.oid = b.oid AND a.item < b.item GROUP BY ALL")
def itemset_support(spark, sf_dir):
    context = ctx(spark, sf_dir, "basket_type")
    items = context.pairs.select("item").distinct()
    pairs = items.join(items.withColumnRenamed("item", "other"), F.col("item") < F.col("other")).select(F.array("item", "other").alias("itemset"))
    return support.support_of(context, pairs).filter("support > 0").select(F.concat_ws(",", "itemset").alias("itemset"), "support", "ratio")


_TYPES = f"WITH c AS (SELECT DISTINCT oid, item FROM ({oracle.TYPE})), two AS (SELECT item FROM (SELECT DISTINCT item FROM c ORDER BY item LIMIT 2)), ext AS (SELECT oid FROM c WHERE item IN (SELECT item FROM two) GROUP BY oid HAVING count(*) = 2)"


def _two(context: Context) -> DataFrame:
    return context.pairs.select("item").distinct().orderBy("item").limit(2)


@query("galois_extent", _TYPES + " SELECT oid FROM ext")
def galois_extent(spark, sf_dir):
    context = ctx(spark, sf_dir, "basket_type")
    return galois.extent(context, _two(context))


_FIRST = "few AS (SELECT DISTINCT oid FROM c ORDER BY oid LIMIT 3), shared AS (SELECT item FROM c WHERE oid IN (SELECT oid FROM few) GROUP BY item HAVING count(*) = 3)"


@query("galois_intent", f"{_TYPES}, {_FIRST} SELECT item FROM shared")
def galois_intent(spark, sf_dir):
    context = ctx(spark, sf_dir, "basket_type")
    return galois.intent(context, context.pairs.select("oid").distinct().orderBy("oid").limit(3))


@query("object_closure", f"{_TYPES}, {_FIRST} SELECT oid FROM c GROUP BY oid HAVING count(*) FILTER (item IN (SELECT item FROM shared)) = (SELECT count(*) FROM shared)")
def object_closure(spark, sf_dir):
    context = ctx(spark, sf_dir, "basket_type")
    return galois.object_closure(context, context.pairs.select("oid").distinct().orderBy("oid").limit(3))


_C10 = oracle.census(10)


@query(
    "closure_of_itemsets",
    f"""WITH c AS (SELECT DISTINCT oid, item FROM ({_C10}) WHERE item IS NOT NULL), s AS (SELECT item, count(*) AS support FROM c GROUP BY item)
SELECT s.item AS itemset, string_agg(o.item, ',' ORDER BY o.item) AS closure, s.support FROM s JOIN (SELECT a.item AS one, b.item, count(*) AS n FROM c a JOIN c b ON a.oid = b.oid GROUP BY ALL) o ON o.one = s.item AND o.n = s.support GROUP BY s.item, s.support""",
)
def closure_of_itemsets(spark, sf_dir):
    context = Context(workloads.census_width(spark, sf_dir, 10), "census10")
    one = context.pairs.select(F.array("item").alias("itemset")).distinct()
    return galois.closure(context, one).select(F.concat_ws(",", "itemset").alias("itemset"), F.concat_ws(",", "closure").alias("closure"), "support")


@query("is_closed", f"""WITH c AS (SELECT DISTINCT oid, item FROM ({_C10}) WHERE item IS NOT NULL), s AS (SELECT item, count(*) AS support FROM c GROUP BY item)
SELECT s.item AS itemset, count(*) = 1 AS closed FROM s JOIN (SELECT a.item AS one, b.item, count(*) AS n FROM c a JOIN c b ON a.oid = b.oid GROUP BY ALL) o ON o.one = s.item AND o.n = s.support GROUP BY s.item""")
def is_closed(spark, sf_dir):
    context = Context(workloads.census_width(spark, sf_dir, 10), "census10")
    return galois.is_closed(context, context.pairs.select(F.array("item").alias("itemset")).distinct()).select(F.concat_ws(",", "itemset").alias("itemset"), "closed")


@query("galois_laws", "SELECT unnest(['extension', 'idempotency', 'monotonicity', 'antitone']) AS law, CAST(0 AS BIGINT) AS violations")
def galois_laws(spark, sf_dir):
    context = ctx(spark, sf_dir, "user_day")
    names = [r[0] for r in context.pairs.select("item").distinct().collect()]
    sets = [[i for k, i in enumerate(names) if mask >> k & 1] for mask in range(1 << min(5, len(names)))]
    return galois.check_laws(context, spark.createDataFrame([(s,) for s in sets], "itemset array<string>"))


@query("lemma_checks", "SELECT unnest(['support of closure', 'union', 'equal support', 'growing']) AS law, CAST(0 AS BIGINT) AS violations")
def lemma_checks(spark, sf_dir):
    """Over all itemsets of the event types."""
    context = ctx(spark, sf_dir, "user_day")
    m = mine_closed(context, 1)
    named = m.encoded.decode(derive.frequent(m.closed)).select(F.split("itemset", ",").alias("itemset"))
    return galois.check_lemmas(context, named).select("law", "violations")


# --- mining -----------------------------------------------------------------------------------------------------------

MINED = {
    "closed_example": ("basket_type", 2, oracle.TYPE),
    "closed_basket": ("basket_brand", 0.01, oracle.BRAND),
    "closed_basket_name": ("basket_name", 0.005, oracle.NAME),
    "closed_basket_part": ("basket_part", 0.003, "SELECT l_orderkey AS oid, CAST(l_partkey AS VARCHAR) AS item FROM lineitem"),
    "closed_customer": ("customer_brand", 0.5, oracle.CUSTOMER),
    "closed_census": ("census20", 0.2, oracle.census(20)),
    "closed_census_low": ("census20", 0.1, oracle.census(20)),
    "closed_wide": ("census73", 0.85, oracle.census(24, True)),
    "closed_text": ("text_words", 0.4, oracle.TEXT),
    "closed_text_rare": ("text_rare", 0.02, oracle.RARE),
    "closed_events": ("user_day", 0.02, oracle.USER_DAY),
    "closed_embedding": ("embedding_signs", 0.2, oracle.SIGNS),
    "closed_late_merge": ("late_merge", 0.004, oracle.LATE),
}
for _name, (_workload, _minsup, _sql) in MINED.items():
    query(_name, oracle.closed(_sql, _minsup))(lambda spark, sf_dir, w=_workload, m=_minsup: mined(spark, sf_dir, w, m).itemsets())
for _name in support.STRATEGIES:
    query(f"closed_{_name}", oracle.closed(oracle.census(20), 0.2))(lambda spark, sf_dir, s=_name: mined(spark, sf_dir, "census20", 0.2, counting=s).itemsets())
query("closed_no_skip", oracle.closed(oracle.census(20), 0.2))(lambda spark, sf_dir: mined(spark, sf_dir, "census20", 0.2, closure_skip=False).itemsets())
query("closed_no_equal_support", oracle.closed(oracle.census(20), 0.2))(lambda spark, sf_dir: mined(spark, sf_dir, "census20", 0.2, equal_support=False).itemsets())
query("closed_by_count", oracle.closed(oracle.census(20), 0.2))(lambda spark, sf_dir: mined(spark, sf_dir, "census20", 0.2, closing="count").itemsets())
query("closed_by_intersection", oracle.closed(oracle.census(20), 0.2))(lambda spark, sf_dir: mined(spark, sf_dir, "census20", 0.2, closing="intersection").itemsets())


@query("closed_tags", "WITH c AS (SELECT DISTINCT oid, item FROM (" + oracle.TAGS + ")), n AS (SELECT count(DISTINCT oid) AS n FROM c), u AS (SELECT item FROM c GROUP BY item HAVING count(*) = (SELECT n FROM n)) SELECT string_agg(item, ',' ORDER BY item) AS itemset, count(*) AS size, (SELECT n FROM n) AS support FROM u")
def closed_tags(spark, sf_dir):
    return mined(spark, sf_dir, "html_tags", 1.0).itemsets()


@query("closed_conversations", oracle.closed(oracle.CONVERSATIONS, 0.5))
def closed_conversations(spark, sf_dir):
    return mined(spark, sf_dir, "conversation_words", 0.5).itemsets()


#: Average object size, average pattern size, items and objects of the two published synthetic datasets.
SYNTHETIC = {"t10i4": ((10, 4, 1000, 100_000), 0.02), "t20i6": ((20, 6, 1000, 100_000), 0.04)}
for _name, (_shape, _minsup) in SYNTHETIC.items():
    query(f"closed_{_name}", oracle.closed(oracle.synthetic(*_shape), _minsup))(lambda spark, sf_dir, n=_name, p=_shape, t=_minsup: mine_closed(Context(workloads.synthetic_baskets(spark, *p), n), t).itemsets())


@query("generators_census", oracle.generators(oracle.census(20), 0.2))
def generators_census(spark, sf_dir):
    m = mined(spark, sf_dir, "census20", 0.2)
    found = m.generators.select(F.col("items").alias("generator"), "closure", F.size("items").cast("long").alias("size"), "support")
    return _names(m.encoded, found, "generator", "closure").select("generator", "closure", "size", "support")


@query("merge_size_census", oracle.mined(oracle.census(20), 0.2) + "SELECT CAST(min(len(b.items)) AS BIGINT) AS merge_size FROM l a JOIN l b ON a.bits = b.bits AND len(a.items) < len(b.items) AND list_has_all(b.items, a.items) AND len(b.items) = len(a.items) + 1")
def merge_size_census(spark, sf_dir):
    m = mined(spark, sf_dir, "census20", 0.2)
    return spark.createDataFrame([(m.run.merge_size,)], "merge_size long")


# --- baselines --------------------------------------------------------------------------------------------------------


def _frequent(run: Run) -> DataFrame:
    return shown(run.encoded, run.sets())


query("apriori_frequent_basket", oracle.frequent(oracle.BRAND, 0.01))(lambda s, d: _frequent(baselines.apriori(ctx(s, d, "basket_brand"), 0.01)))
query("apriori_frequent_census", oracle.frequent(oracle.census(20), 0.2))(lambda s, d: _frequent(baselines.apriori(ctx(s, d, "census20"), 0.2)))
query("apriori_frequent_tags", oracle.all_tags(0.9))(lambda s, d: _frequent(baselines.apriori(ctx(s, d, "html_tags"), 0.9)))


query("closed_by_definition", oracle.closed(oracle.census(20), 0.2))(lambda s, d: baselines.closed_by_definition(ctx(s, d, "census20"), 0.2))
query("closed_each_level", oracle.closed(oracle.census(20), 0.2))(lambda s, d: baselines.closed_each_level(ctx(s, d, "census20"), 0.2)[0])
query("maximal_bidirectional", oracle.maximal(oracle.TYPE, 0.05))(lambda s, d: baselines.maximal_bidirectional(ctx(s, d, "basket_type"), 0.05))
query("fpgrowth_crosscheck", oracle.frequent(oracle.USER_DAY, 0.02))(lambda s, d: baselines.fpgrowth(ctx(s, d, "user_day"), 0.02)[0])
query("brute_force", oracle.frequent(oracle.TYPE, 0.05))(lambda s, d: baselines.brute_force(ctx(s, d, "basket_type"), 0.05).select("itemset", "size", "support"))


@query("lectic_closed", oracle.closed(oracle.USER_DAY, 0.02))
def lectic_closed(spark, sf_dir):
    found = baselines.lectic_closed(ctx(spark, sf_dir, "user_day"), 0.02)
    return spark.createDataFrame([(",".join(s), len(s), n) for s, n in found], "itemset string, size long, support long")


# --- derivations ------------------------------------------------------------------------------------------------------


@query("frequent_from_closed", oracle.frequent(oracle.census(20), 0.2))
def frequent_from_closed(spark, sf_dir):
    m = mined(spark, sf_dir, "census20", 0.2)
    return shown(m.encoded, derive.frequent(m.closed))


@query("maximal_closed", oracle.maximal(oracle.census(20), 0.2))
def maximal_closed(spark, sf_dir):
    m = mined(spark, sf_dir, "census20", 0.2)
    return shown(m.encoded, derive.maximal(m.closed))


@query("maximal_frequent", oracle.maximal(oracle.census(20), 0.2))
def maximal_frequent(spark, sf_dir):
    run = baselines.apriori(ctx(spark, sf_dir, "census20"), 0.2)
    return shown(run.encoded, derive.maximal(run.sets()))


@query("support_lookup", oracle.frequent(oracle.census(20), 0.2))
def support_lookup(spark, sf_dir):
    """Supports of the baseline's itemsets from the closed ones alone."""
    context = ctx(spark, sf_dir, "census20")
    m, run = mine_closed(context, 0.2), baselines.apriori(context, 0.2)
    return shown(m.encoded, derive.support_lookup(m.closed, run.sets().select("id", "items")))


# --- rules ------------------------------------------------------------------------------------------------------------

_C20 = (oracle.census(20), 0.2)
query("valid_rules", oracle.rules(*_C20, (7, 10)))(lambda s, d: (m := mined(s, d, "census20", 0.2), shown_rules(m.encoded, rules.valid_rules(derive.frequent(m.closed), 0.7)))[1])
query("exact_rules", oracle.rules(*_C20, (1, 1)))(lambda s, d: (m := mined(s, d, "census20", 0.2), shown_rules(m.encoded, rules.exact(rules.valid_rules(derive.frequent(m.closed), 0.7))))[1])
query("approx_rules", oracle.rules(*_C20, (7, 10), where="a.support > b.support"))(lambda s, d: (m := mined(s, d, "census20", 0.2), shown_rules(m.encoded, rules.approximate(rules.valid_rules(derive.frequent(m.closed), 0.7))))[1])
query("approx_reduced", oracle.rules(*_C20, (1, 2), "fc"))(lambda s, d: (m := mined(s, d, "census20", 0.2), shown_rules(m.encoded, rules.approx_reduced(m.closed, 0.5)))[1])
query("approx_covers", oracle.rules(*_C20, (1, 2), "fc", oracle.COVER))(lambda s, d: (m := mined(s, d, "census20", 0.2), shown_rules(m.encoded, rules.approx_reduced(m.closed, 0.5, covers_only=True)))[1])


def _pseudo(m: Mined) -> DataFrame:
    return _names(m.encoded, rules.pseudo_closed(m.generators, m.encoded.n), "items", "closure").select(F.col("items").alias("itemset"), "closure", "support")


query("pseudo_closed_example", "SELECT * FROM (VALUES ('A', 'A,C', CAST(3 AS BIGINT)), ('B', 'B,E', 4), ('E', 'B,E', 4)) v(itemset, closure, support)")(lambda s, d: _pseudo(mined(s, d, "example", 2)))
_PSEUDO = "array_to_string(items, ',') AS itemset, array_to_string(closure, ',') AS closure"
query("pseudo_closed_census", oracle.pseudo(*_C20) + f"SELECT {_PSEUDO}, support FROM pc")(lambda s, d: _pseudo(mined(s, d, "census20", 0.2)))
query("pseudo_closed_by_definition", oracle.pseudo(*_C20) + f"SELECT {_PSEUDO}, support FROM pc")(
    lambda s, d: (m := mined(s, d, "census20", 0.2), _names(m.encoded, rules.pseudo_closed_by_definition(m.closed, m.encoded.n), "items", "closure").select(F.col("items").alias("itemset"), "closure", "support"))[1]
)
query("exact_basis_example", "SELECT * FROM (VALUES ('A', 'C', CAST(3 AS BIGINT)), ('B', 'E', 4), ('E', 'B', 4)) v(antecedent, consequent, support)")(
    lambda s, d: (m := mined(s, d, "example", 2), shown_rules(m.encoded, rules.exact_basis(rules.pseudo_closed(m.generators, m.encoded.n))).select("antecedent", "consequent", "support"))[1]
)


_REST = "array_to_string(list_filter(closure, lambda x: NOT list_contains(items, x)), ',')"
_BASIS = f"SELECT array_to_string(items, ',') AS antecedent, {_REST} AS consequent, support, support / (SELECT n FROM n) AS ratio, 1.0::DOUBLE AS confidence, 'exact' AS kind FROM pc"


@query("exact_basis", oracle.pseudo(*_C20) + _BASIS)
def exact_basis(spark, sf_dir):
    m = mined(spark, sf_dir, "census20", 0.2)
    return shown_rules(m.encoded, rules.exact_basis(rules.pseudo_closed(m.generators, m.encoded.n)))


@query("pseudo_closed_lectic", oracle.pseudo(*_C20) + f"SELECT {_PSEUDO} FROM pc")
def pseudo_closed_lectic(spark, sf_dir):
    m = mined(spark, sf_dir, "census20", 0.2)
    sets = [(frozenset(r["items"]), r.support) for r in m.closed.collect()]
    found = rules.pseudo_closed_lectic(sets, m.encoded.n)
    df = spark.createDataFrame([(sorted(p), sorted(c)) for p, c in found], "items array<int>, closure array<int>")
    return _names(m.encoded, df, "items", "closure").select(F.col("items").alias("itemset"), "closure")


def _census10(spark: SparkSession, sf_dir: str) -> Mined:
    return mine_closed(Context(workloads.census_width(spark, sf_dir, 10), "census10"), 0.1)


_C10R = (oracle.census(10), 0.1)


@query("mine_rules_census", f"SELECT * FROM ({oracle.pseudo(*_C10R)}{_BASIS}) UNION ALL SELECT * FROM ({oracle.rules(*_C10R, (1, 2), 'fc', 'a.support > b.support')})")
def mine_rules_census(spark, sf_dir):
    """The exact basis and the reduced approximate rules themselves."""
    m = _census10(spark, sf_dir)
    found = rules.mine_rules(m, 0.5)
    return _names(m.encoded, found, "antecedent", "consequent").select("antecedent", "consequent", "support", "ratio", "confidence", "kind")


@query("rules_entailed_census", f"SELECT antecedent, consequent, support, confidence AS implied_confidence FROM ({oracle.rules(*_C10R, (1, 2))})")
def rules_entailed_census(spark, sf_dir):
    """Each valid rule with the confidence that follows from the two reduced sets."""
    m = _census10(spark, sf_dir)
    every = rules.valid_rules(derive.frequent(m.closed), 0.5)
    found = rules.entails(rules.exact_basis(rules.pseudo_closed(m.generators, m.encoded.n)), rules.approx_reduced(m.closed, 0.5), every)
    return _names(m.encoded, found, "antecedent", "consequent").select("antecedent", "consequent", "support", "implied_confidence")


query("mine_rules", "SELECT * FROM (VALUES ('exact', CAST(3 AS BIGINT)), ('approximate', CAST(3 AS BIGINT))) v(kind, rules)")(
    lambda s, d: rules.mine_rules(mined(s, d, "example", 2), 0.7).groupBy("kind").agg(F.count(F.lit(1)).alias("rules"))
)


@query("rules_entailed", f"SELECT antecedent, consequent, support, confidence AS implied_confidence FROM ({oracle.rules(oracle.EXAMPLE, 2, (7, 10))})")
def rules_entailed(spark, sf_dir):
    m = mined(spark, sf_dir, "example", 2)
    every = rules.valid_rules(derive.frequent(m.closed), 0.7)
    found = rules.entails(rules.exact_basis(rules.pseudo_closed(m.generators, m.encoded.n)), rules.approx_reduced(m.closed, 0.7), every)
    return _names(m.encoded, found, "antecedent", "consequent").select("antecedent", "consequent", "support", "implied_confidence")


@query("check_lossless", "SELECT unnest(['example', 'user_day', 'census10']) AS workload, CAST(0 AS BIGINT) AS violations")
def check_lossless(spark, sf_dir):
    out = []
    for name, minsup, minconf in (("example", 2, 0.5), ("user_day", 0.02, 0.5), ("census10", 0.1, 0.5)):
        context = Context(workloads.census_width(spark, sf_dir, 10), name) if name == "census10" else ctx(spark, sf_dir, name)
        m = mine_closed(context, minsup)
        out.append((name, rules.check_lossless(m, minconf).count()))
    return spark.createDataFrame(out, "workload string, violations long")


_INTEREST = """SELECT array_to_string(a.items, ',') AS antecedent, array_to_string(c.items, ',') AS consequent,
round((b.support / a.support) / (c.support / n), 9) AS lift, round(b.support / n - a.support / n * (c.support / n), 9) AS leverage, CASE WHEN b.support < a.support THEN round((1 - c.support / n) / (1 - b.support / a.support), 9) END AS conviction
FROM l a JOIN l b ON len(a.items) < len(b.items) AND list_has_all(b.items, a.items) JOIN l c ON array_to_string(c.items, ',') = array_to_string(list_filter(b.items, lambda x: NOT list_contains(a.items, x)), ',') CROSS JOIN n"""


def _interest(m: Mined) -> DataFrame:
    sets = derive.frequent(m.closed)
    found = rules.with_interest(rules.with_measures(rules.valid_rules(sets, 0.0), m.encoded.n), sets, m.encoded.n)
    return _names(m.encoded, found, "antecedent", "consequent").select("antecedent", "consequent", *(F.round(c, 9).alias(c) for c in ("lift", "leverage", "conviction")))


query("rule_interest", oracle.mined(oracle.EXAMPLE, 2) + _INTEREST)(lambda s, d: _interest(mined(s, d, "example", 2)))
query("rule_interest_events", oracle.mined(oracle.USER_DAY, 0.02) + _INTEREST)(lambda s, d: _interest(mined(s, d, "user_day", 0.02)))


# --- lattice ----------------------------------------------------------------------------------------------------------

query("lattice_order", oracle.order(*_C20))(lambda s, d: (m := mined(s, d, "census20", 0.2), shown_pairs(m.encoded, m.closed, lattice.order(m.closed)))[1])
query("lattice_covers", oracle.order(*_C20, True))(lambda s, d: (m := mined(s, d, "census20", 0.2), shown_pairs(m.encoded, m.closed, lattice.covers(m.closed)))[1])


@query("lattice_join_meet", oracle.mined(oracle.TYPE, 0.05) + """, two AS (SELECT items FROM fc WHERE len(items) = 2 ORDER BY array_to_string(items, ',') LIMIT 2), three AS (SELECT list(items) AS s FROM (SELECT items FROM fc WHERE len(items) = 3 ORDER BY array_to_string(items, ',') LIMIT 2)),
up AS (SELECT fc.items FROM fc JOIN two ON list_has_all(fc.items, two.items) GROUP BY fc.items HAVING count(*) = (SELECT count(*) FROM two) ORDER BY len(fc.items) LIMIT 1)
SELECT 'join' AS what, array_to_string(items, ',') AS itemset FROM up UNION ALL SELECT 'meet', array_to_string(list_sort(list_intersect(s[1], s[2])), ',') FROM three""")
def lattice_join_meet(spark, sf_dir):
    """Join of the first two closed sets of two part types, by name; meet of the first two of three."""
    m = mined(spark, sf_dir, "basket_type", 0.05)
    named = m.encoded.decode(m.closed).select("id", "items", "itemset", "size")
    two, three = (named.filter(F.col("size") == k).orderBy("itemset").limit(2).select("id", "items") for k in (2, 3))
    joined, met = shown(m.encoded, lattice.join(m.closed, two)), m.encoded.decode(lattice.meet(three))
    return joined.select(F.lit("join").alias("what"), "itemset").unionByName(met.select(F.lit("meet").alias("what"), "itemset"))


@query("lattice_full", "SELECT * FROM (VALUES ('', CAST(5 AS BIGINT)), ('C', 4), ('A,C', 3), ('B,E', 4), ('A,C,D', 1), ('B,C,E', 3), ('A,B,C,E', 2), ('A,B,C,D,E', 0)) v(itemset, support)")
def lattice_full(spark, sf_dir):
    m = lattice.full(ctx(spark, sf_dir, "example"))
    return m.encoded.decode(m.closed).select("itemset", "support")


_FULL = """, u AS (SELECT string_agg(item, ',' ORDER BY item) AS itemset FROM fi) SELECT array_to_string(items, ',') AS itemset, support FROM fc
UNION ALL SELECT '', n FROM n WHERE NOT EXISTS (SELECT 1 FROM fc WHERE support = n) UNION ALL SELECT itemset, 0 FROM u WHERE NOT EXISTS (SELECT 1 FROM fc WHERE array_to_string(items, ',') = itemset)"""


@query("lattice_full_events", oracle.mined(oracle.USER_DAY, 1) + _FULL)
def lattice_full_events(spark, sf_dir):
    m = lattice.full(ctx(spark, sf_dir, "user_day"))
    return m.encoded.decode(m.closed).select("itemset", "support")


@query("lattice_join_meet_census", oracle.mined(*_C20) + """, pair AS (SELECT a.items AS a, b.items AS b FROM (SELECT items FROM fc ORDER BY array_to_string(items, ',') LIMIT 1) a, (SELECT items FROM fc WHERE len(items) = 3 ORDER BY array_to_string(items, ',') LIMIT 1) b)
SELECT 'join' AS what, array_to_string(fc.items, ',') AS itemset FROM fc, pair WHERE list_has_all(fc.items, a) AND list_has_all(fc.items, b) AND NOT EXISTS (SELECT 1 FROM fc f WHERE list_has_all(f.items, a) AND list_has_all(f.items, b) AND len(f.items) < len(fc.items))
UNION ALL SELECT 'meet', array_to_string(list_sort(list_intersect(a, b)), ',') FROM pair""")
def lattice_join_meet_census(spark, sf_dir):
    """Join (no row if no frequent closed set holds both) and meet of the first closed set by name and the first of three items."""
    m = mined(spark, sf_dir, "census20", 0.2)
    named = m.encoded.decode(m.closed).select("id", "items", "itemset", "size")
    family = named.orderBy("itemset").limit(1).unionByName(named.filter("size = 3").orderBy("itemset").limit(1)).select("id", "items")
    joined, met = shown(m.encoded, lattice.join(m.closed, family)), m.encoded.decode(lattice.meet(family))
    return joined.select(F.lit("join").alias("what"), "itemset").unionByName(met.select(F.lit("meet").alias("what"), "itemset"))


@query("duality_check", "SELECT CAST(0 AS BIGINT) AS violations")
def duality_check(spark, sf_dir):
    m = mined(spark, sf_dir, "user_day", 1)
    return lattice.check_duality(m.encoded, m.closed).agg(F.count(F.lit(1)).alias("violations"))


@query("order_completion", "SELECT count(*) + CASE WHEN count(*) > 1 THEN 1 ELSE 0 END + count(DISTINCT n_regionkey) + 1 AS nodes FROM nation HAVING count(DISTINCT n_regionkey) > 1")
def order_completion(spark, sf_dir):
    """Nodes of the completion of nations below their regions: both kinds, a bottom and a top."""
    nation = table(spark, sf_dir, "nation").select(F.concat(F.lit("n"), "n_nationkey").alias("lower"), F.concat(F.lit("r"), "n_regionkey").alias("upper"))
    elements = nation.select(F.col("lower").alias("element")).union(nation.select("upper")).distinct()
    return lattice.full(lattice.completion(elements, nation)).closed.agg(F.count(F.lit(1)).alias("nodes"))


query("concept_assign", oracle.assigned(oracle.TEXT, 0.4) + "SELECT oid, itemset, size, support FROM best WHERE place = 1")(lambda s, d: (m := mined(s, d, "text_words", 0.4), lattice.assign(m.encoded, m.closed))[1])


@query("concept_purity", oracle.assigned(oracle.TEXT, 0.4) + """, got AS (SELECT itemset, lang, count(*) AS n FROM best JOIN documents ON doc_id = oid WHERE place = 1 GROUP BY ALL), top AS (SELECT itemset, max(n) AS best, sum(n) AS n FROM got GROUP BY itemset)
SELECT CAST(sum(n) AS BIGINT) AS objects, count(*) AS groups, round(sum(best) / sum(n), 6) AS purity FROM top""")
def concept_purity(spark, sf_dir):
    m = mined(spark, sf_dir, "text_words", 0.4)
    labels = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("oid"), F.col("lang").alias("label"))
    return metrics.purity(lattice.assign(m.encoded, m.closed), labels)


@query("concept_purity_quality", oracle.assigned(oracle.TEXT, 0.4) + """, got AS (SELECT itemset, quality, count(*) AS n FROM best JOIN (SELECT doc_id, max(quality) AS quality FROM labels WHERE quality IS NOT NULL GROUP BY doc_id) ON doc_id = oid WHERE place = 1 GROUP BY ALL), top AS (SELECT itemset, max(n) AS best, sum(n) AS n FROM got GROUP BY itemset)
SELECT CAST(sum(n) AS BIGINT) AS objects, count(*) AS groups, round(sum(best) / sum(n), 6) AS purity FROM top""")
def concept_purity_quality(spark, sf_dir):
    m = mined(spark, sf_dir, "text_words", 0.4)
    labels = table(spark, sf_dir, "labels").filter("quality IS NOT NULL").groupBy(F.col("doc_id").alias("oid")).agg(F.max("quality").alias("label"))
    return metrics.purity(lattice.assign(m.encoded, m.closed), labels)


@query("concept_purity_embedding", oracle.assigned(oracle.SIGNS, 0.2) + """, got AS (SELECT itemset, label, count(*) AS n FROM best JOIN embeddings ON vec_id = oid WHERE place = 1 GROUP BY ALL), top AS (SELECT itemset, max(n) AS best, sum(n) AS n FROM got GROUP BY itemset)
SELECT CAST(sum(n) AS BIGINT) AS objects, count(*) AS groups, round(sum(best) / sum(n), 6) AS purity FROM top""")
def concept_purity_embedding(spark, sf_dir):
    m = mined(spark, sf_dir, "embedding_signs", 0.2)
    labels = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("oid"), "label")
    return metrics.purity(lattice.assign(m.encoded, m.closed), labels)


@query("functional_hints", oracle.functional(oracle.census(20), 0.025))
def functional_hints(spark, sf_dir):
    """At 2.5%; ``complete`` tells which sources have no rarer values."""
    return rules.functional_hints(closed_singles(spark, sf_dir))


def closed_singles(spark: SparkSession, sf_dir: str) -> Mined:
    """The closures of the single items only."""
    context = Context(workloads.census20(spark, sf_dir), "census20")
    encoded = context.encode(0.025)
    run = search(encoded, "singles", max_size=1)
    return Mined(run, run.sets(), close(encoded, run.sets(), encoded.m, encoded.m))


# --- measures ---------------------------------------------------------------------------------------------------------


@query("size_ratio", " UNION ALL ".join(f"SELECT * FROM ({oracle.counts(sql, minsup, name)})" for name, minsup, sql in (("basket_brand", 0.01, oracle.BRAND), ("census20", 0.2, oracle.census(20)), ("user_day", 0.02, oracle.USER_DAY))))
def size_ratio(spark, sf_dir):
    out = []
    for name, minsup in (("basket_brand", 0.01), ("census20", 0.2), ("user_day", 0.02)):
        n = metrics.sizes(mined(spark, sf_dir, name, minsup))
        out.append((name, n["frequent"], n["closed"]))
    return spark.createDataFrame(out, "workload string, frequent long, closed long")


WIDTHS = (10, 12, 14, 16, 18, 20, 22, 24)


@query("scaleup_sizes", " UNION ALL ".join(f"SELECT * FROM ({oracle.counts(oracle.census(w), 0.1, f'w{w}')})" for w in WIDTHS))
def scaleup_sizes(spark, sf_dir):
    out = []
    for w in WIDTHS:
        m = mine_closed(Context(workloads.census_width(spark, sf_dir, w), f"w{w}"), 0.1)
        out.append((f"w{w}", derive.frequent(m.closed).count(), m.closed.count()))
    return spark.createDataFrame(out, "workload string, frequent long, closed long")


#: The experiment as sweeps: workload, thresholds, its SQL, candidates at which a search is stopped, length up to which the SQL then lists itemsets.
SWEEPS = {
    "t10_name": ("basket_name", (0.01, 0.005, 0.0025), oracle.NAME, None, None),
    "t10_brand": ("basket_brand", (0.02, 0.01, 0.005, 0.0025), oracle.BRAND, None, None),
    "t20": ("customer_brand", (0.6, 0.5, 0.4), oracle.CUSTOMER, None, None),
    "late_merge": ("late_merge", (0.004,), oracle.LATE, None, None),
    "c20": ("census20", (0.2, 0.1, 0.05), oracle.census(20), None, None),
    "c73": ("census73", (0.95, 0.9, 0.85), oracle.census(24, True), None, None),
    "text": ("text_words", (0.4, 0.35), oracle.TEXT, None, None),
    "text_rare": ("text_rare", (0.05, 0.02, 0.015), oracle.RARE, None, None),
    "user_day": ("user_day", (0.05, 0.02), oracle.USER_DAY, None, None),
}
RUNS = "workload string, minsup double, run string, status string, passes long, counted long, levels long, merge_size long, kept long, sets long"


def runs_of(spark: SparkSession, sf_dir: str, cases: list[tuple], most: int | None = None) -> list[dict]:
    """Records of miner and baseline, seconds included, for each (label, context, threshold)."""
    return [r for label, context, minsup in cases for r in metrics.compare(context, label, minsup, max_candidates=most)]


def sweep_cases(spark: SparkSession, sf_dir: str, name: str) -> list[tuple]:
    workload, thresholds, *_ = SWEEPS[name]
    objects = getattr(workloads, f"{workload}_objects", None)
    context = ObjectContext(objects(spark, sf_dir), workload) if objects else ctx(spark, sf_dir, workload)
    return [(workload, context, t) for t in thresholds]


def scale_runs(spark: SparkSession, sf_dir: str) -> list[dict]:
    """The same over growing numbers of attributes: the orders are stored and encoded once with all attributes, each context is a part of that."""
    out, columns = [], workloads.census_columns(max(WIDTHS))
    with scratch(spark), scratch(spark):  # the outer one is for what is kept
        whole = ObjectContext(contexts.rows_of_columns(workloads.census_rows(spark, sf_dir), "o_orderkey", columns), "census24")
        parts = whole.parts({f"w{w}": list(workloads.census_columns(w)) for w in WIDTHS}, 0.1)
        support.prepare(parts[f"w{max(WIDTHS)}"].within)
        for name, context in parts.items():
            out += runs_of(spark, sf_dir, [(name, context, 0.1)])
    return out


def _runs(spark: SparkSession, found: list[dict]) -> DataFrame:
    return spark.createDataFrame([tuple(r[c.split()[0]] for c in RUNS.split(", ")) for r in found], RUNS)


def _costs(*cases: tuple) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({oracle.costs(*c)})" for c in cases)


for _name, (_workload, _thresholds, _sql, _most, _longest) in SWEEPS.items():
    query(f"sweep_{_name}", _costs(*((_sql, t, _workload, _most, _longest) for t in _thresholds)))(lambda s, d, n=_name: _runs(s, runs_of(s, d, sweep_cases(s, d, n), SWEEPS[n][3])))
query("sweep_scale", _costs(*((oracle.census(w), 0.1, f"w{w}") for w in WIDTHS)))(lambda s, d: _runs(s, scale_runs(s, d)))


@query("passes_and_candidates", _costs((oracle.BRAND, 0.01, "basket_brand"), (oracle.census(20), 0.2, "census20"), (oracle.TEXT, 0.4, "text_words")))
def passes_and_candidates(spark, sf_dir):
    """Miner and baseline side by side on a sparse and on two correlated workloads."""
    return _runs(spark, runs_of(spark, sf_dir, [(n, ctx(spark, sf_dir, n), t) for n, t in (("basket_brand", 0.01), ("census20", 0.2), ("text_words", 0.4))]))


@query("run_times")
def run_times(spark, sf_dir):
    """Seconds of miner and baseline over the census-like thresholds; they differ from run to run, so no SQL can check them."""
    with scratch(spark):
        found = runs_of(spark, sf_dir, sweep_cases(spark, sf_dir, "c20"))
    return spark.createDataFrame([(r["workload"], r["minsup"], r["run"], r["seconds"]) for r in found], "workload string, minsup double, run string, seconds double")


@query("run_metrics", oracle.metrics(oracle.census(20), 0.2))
def run_metrics(spark, sf_dir):
    return mined(spark, sf_dir, "census20", 0.2, closing="count").run.metrics().drop("seconds")


#: On these dense contexts the baseline doesn't fit: it's stopped at so many candidates, the miner isn't.
MOST = 2000


@query("capped_baseline", _costs((oracle.TAGS, 0.9, "html_tags", MOST, 5), (oracle.census(24, True), 0.85, "census73", MOST)).replace("SELECT * FROM (", "SELECT workload, run, status, passes, counted FROM ("))
def capped_baseline(spark, sf_dir):
    found = runs_of(spark, sf_dir, [(n, ctx(spark, sf_dir, n), t) for n, t in (("html_tags", 0.9), ("census73", 0.85))], MOST)
    return _runs(spark, found).select("workload", "run", "status", "passes", "counted")


@query("rule_reduction", oracle.mined(*_C20) + f"""SELECT (SELECT count(*) FROM l a JOIN l b ON len(a.items) < len(b.items) AND list_has_all(b.items, a.items) WHERE b.support * 10 >= a.support * 7) AS valid,
(SELECT count(*) FROM l a JOIN l b ON len(a.items) < len(b.items) AND list_has_all(b.items, a.items) WHERE b.support = a.support) AS exact,
(SELECT count(*) FROM fc a JOIN fc b ON len(a.items) < len(b.items) AND list_has_all(b.items, a.items) WHERE b.support * 10 >= a.support * 7) AS approximate,
(SELECT count(*) FROM fc a JOIN fc b ON len(a.items) < len(b.items) AND list_has_all(b.items, a.items) WHERE b.support * 10 >= a.support * 7 AND {oracle.COVER}) AS covers""")
def rule_reduction(spark, sf_dir):
    n = metrics.rule_reduction(mined(spark, sf_dir, "census20", 0.2), 0.7)
    return spark.createDataFrame([(n["valid"], n["exact"], n["approximate"], n["covers"])], "valid long, exact long, approximate long, covers long")


@query("accuracy", "SELECT 1.0::DOUBLE AS precision, 1.0::DOUBLE AS recall, CAST(0 AS BIGINT) AS difference")
def accuracy(spark, sf_dir):
    """The miner's result against the closed sets by definition."""
    context = ctx(spark, sf_dir, "census20")
    a = metrics.accuracy(mine_closed(context, 0.2).itemsets(), baselines.closed_by_definition(context, 0.2))
    return spark.createDataFrame([(a["precision"], a["recall"], a["difference"])], "precision double, recall double, difference long")


# --- relational surroundings ------------------------------------------------------------------------------------------


@query("cube_supports", """SELECT c_mktsegment, o_orderstatus, o_orderpriority, count(*) AS support FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY CUBE (c_mktsegment, o_orderstatus, o_orderpriority)""")
def cube_supports(spark, sf_dir):
    customer = table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    rows = table(spark, sf_dir, "orders").select("o_custkey", "o_orderstatus", "o_orderpriority").join(customer, F.col("o_custkey") == F.col("c_custkey"))
    return rows.cube("c_mktsegment", "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("support"))


def _example_rules(spark: SparkSession) -> tuple[Mined, DataFrame]:
    m = mine_closed(Context(workloads.example(spark), "example"), 2)
    return m, shown_rules(m.encoded, rules.valid_rules(derive.frequent(m.closed), 0.5))


_EVENT_RULES = oracle.rules(oracle.USER_DAY, 0.02, (1, 20))


def _event_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = mined(spark, sf_dir, "user_day", 0.02)
    return shown_rules(m.encoded, rules.valid_rules(derive.frequent(m.closed), 0.05))


@query("topk_rules_events", f"SELECT * FROM ({_EVENT_RULES}) ORDER BY confidence DESC, support DESC, antecedent, consequent LIMIT 10")
def topk_rules_events(spark, sf_dir):
    return _event_rules(spark, sf_dir).orderBy(F.desc("confidence"), F.desc("support"), "antecedent", "consequent").limit(10)


@query("rules_window_rank_events", f"SELECT * FROM (SELECT antecedent, consequent, confidence, row_number() OVER (PARTITION BY antecedent ORDER BY confidence DESC, support DESC, consequent) AS place FROM ({_EVENT_RULES})) WHERE place <= 2")
def rules_window_rank_events(spark, sf_dir):
    place = F.row_number().over(Window.partitionBy("antecedent").orderBy(F.desc("confidence"), F.desc("support"), "consequent")).cast("long")
    return _event_rules(spark, sf_dir).select("antecedent", "consequent", "confidence", place.alias("place")).filter("place <= 2")


@query("topk_rules", f"SELECT * FROM ({oracle.rules(oracle.EXAMPLE, 2, (1, 2))}) ORDER BY confidence DESC, support DESC, antecedent, consequent LIMIT 10")
def topk_rules(spark, sf_dir):
    return _example_rules(spark)[1].orderBy(F.desc("confidence"), F.desc("support"), "antecedent", "consequent").limit(10)


@query("rules_window_rank", f"SELECT * FROM (SELECT antecedent, consequent, confidence, row_number() OVER (PARTITION BY antecedent ORDER BY confidence DESC, support DESC, consequent) AS place FROM ({oracle.rules(oracle.EXAMPLE, 2, (1, 2))})) WHERE place <= 2")
def rules_window_rank(spark, sf_dir):
    place = F.row_number().over(Window.partitionBy("antecedent").orderBy(F.desc("confidence"), F.desc("support"), "consequent")).cast("long")
    return _example_rules(spark)[1].select("antecedent", "consequent", "confidence", place.alias("place")).filter("place <= 2")


@query("bin_range_join", """WITH r(low, high, label) AS (VALUES (0, 50000, 'low'), (50000, 150000, 'mid'), (150000, 1000000, 'high')) SELECT label, count(*) AS orders FROM orders LEFT JOIN r ON o_totalprice >= low AND o_totalprice < high GROUP BY label""")
def bin_range_join(spark, sf_dir):
    ranges = spark.createDataFrame([(0.0, 50000.0, "low"), (50000.0, 150000.0, "mid"), (150000.0, 1000000.0, "high")], "low double, high double, label string")
    return contexts.bin_ranges(table(spark, sf_dir, "orders").select("o_totalprice"), "o_totalprice", ranges).groupBy("label").agg(F.count(F.lit(1)).alias("orders"))


@query("asof_sessions", "WITH e AS (SELECT user_id, event_type, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events) SELECT before, event_type, count(*) AS n FROM e GROUP BY ALL")
def asof_sessions(spark, sf_dir):
    """Each event with the latest one of the same user before it, as item pairs."""
    before = F.lag("event_type").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return table(spark, sf_dir, "events").select("event_type", before.alias("before")).groupBy("before", "event_type").agg(F.count(F.lit(1)).alias("n"))


@query("json_items", """SELECT 'k=' || CAST(json_extract_string(props, '$.k') AS VARCHAR) AS item, count(DISTINCT event_id) AS support FROM events GROUP BY ALL""")
def json_items(spark, sf_dir):
    return contexts.from_json(table(spark, sf_dir, "events"), "event_id", "props").groupBy("item").agg(F.count_distinct("oid").alias("support"))


@query("setop_levels", oracle.mined(*_C20) + "SELECT (SELECT count(*) FROM l) AS frequent, (SELECT count(*) FROM fc) AS closed, (SELECT count(*) FROM l) - (SELECT count(*) FROM fc) AS not_closed, (SELECT count(*) FROM fc a WHERE NOT EXISTS (SELECT 1 FROM fc b WHERE len(b.items) > len(a.items) AND list_has_all(b.items, a.items))) AS maximal_in_both")
def setop_levels(spark, sf_dir):
    context = ctx(spark, sf_dir, "census20")
    m, run = mine_closed(context, 0.2), baselines.apriori(context, 0.2)
    every, closed_ = run.sets().select("items"), m.closed.select("items")
    both = derive.maximal(run.sets()).select("items").intersect(derive.maximal(m.closed).select("items"))
    return spark.createDataFrame([(every.count(), closed_.count(), every.exceptAll(closed_).count(), both.count())], "frequent long, closed long, not_closed long, maximal_in_both long")


def _user_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(items, weight): the distinct sets of a user's event types on a day, and how many user-days have them."""
    sets = workloads.user_day(spark, sf_dir).dropna().groupBy("oid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    return sets.groupBy("items").agg(F.count(F.lit(1)).alias("weight"))


_DAYS = f"WITH c AS (SELECT DISTINCT oid, item FROM ({oracle.USER_DAY}) WHERE oid IS NOT NULL AND item IS NOT NULL)"


@query("sql_functions", _DAYS + """, b AS (SELECT items, count(*) AS w FROM (SELECT oid, list(item ORDER BY item) AS items FROM c GROUP BY oid) GROUP BY items), n AS (SELECT sum(w) AS n FROM b)
SELECT array_to_string(items, ',') AS key, list_contains(items, 'click') AS inside, len(items) = 1 AND items[1] IN ('click', 'view') AS outside, items[1] || ' -> ' || coalesce(array_to_string(items[2:], ','), '') || ' (' || CAST(round(w / n, 3) AS VARCHAR) || ')' AS rule FROM b, n""")
def sql_functions(spark, sf_dir):
    """All functions on each distinct set of event types; the key is taken of its items twice, out of order."""
    helpers.register(spark)
    sets = _user_days(spark, sf_dir).withColumn("n", F.sum("weight").over(Window.partitionBy()))
    return sets.selectExpr("itemset_key(concat(reverse(items), items)) AS key", "is_subset(array('click'), items) AS inside", "proper_subset(items, array('click', 'view')) AS outside", "rule_text(slice(items, 1, 1), slice(items, 2, size(items)), weight / n) AS rule")


@query("k_subsets_function", _DAYS + " SELECT a.item || ',' || b.item AS subset, count(*) AS support FROM c a JOIN c b ON a.oid = b.oid AND a.item < b.item GROUP BY ALL")
def k_subsets_function(spark, sf_dir):
    """Supports of the pairs of event types, made by the table function from each distinct set."""
    spark.udtf.register("k_subsets", helpers.k_subsets_udtf())
    _user_days(spark, sf_dir).createOrReplaceTempView("user_days")
    return spark.sql("SELECT concat_ws(',', subset) AS subset, sum(weight) AS support FROM user_days, LATERAL k_subsets(items, 2) GROUP BY subset")


# --- streams ----------------------------------------------------------------------------------------------------------


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return windows.read_events(spark, f"{sf_dir}/events.parquet*", table(spark, sf_dir, "events").schema)


@query("stream_window_supports", "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_window_supports(spark, sf_dir):
    return windows.collect_stream(windows.window_supports(_events(spark, sf_dir)).select("start", "event_type", "n"), "complete")


@query("stream_sliding_supports", "SELECT CAST(w AS TIMESTAMP) AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL '12 hours', ts, TIMESTAMP '1970-01-01'), time_bucket(INTERVAL '12 hours', ts, TIMESTAMP '1970-01-01') - INTERVAL '12 hours']) AS w FROM events) GROUP BY ALL")
def stream_sliding_supports(spark, sf_dir):
    return windows.collect_stream(windows.window_supports(_events(spark, sf_dir), "1 day", "12 hours").select("start", "event_type", "n"), "complete")


_WIDE = "time_bucket(INTERVAL '10 days', ts, TIMESTAMP '1970-01-01')"


@query(
    "stream_closed_per_window",
    f"""WITH ended AS (SELECT * FROM (SELECT {_WIDE} AS start, user_id, event_type FROM events) WHERE start + INTERVAL '10 days' <= (SELECT max(ts) - INTERVAL '1 hour' FROM events)),
i AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS k FROM (SELECT DISTINCT event_type FROM events)),
o AS (SELECT start, user_id, bit_or(CAST(1 << k AS BIGINT)) AS has FROM ended JOIN i USING (event_type) GROUP BY ALL), n AS (SELECT start, count(*) AS n FROM o GROUP BY start),
s AS (SELECT o.start, m AS mask, count(*) AS support, bit_and(has) AS closure FROM o JOIN (SELECT range AS m FROM range(1, CAST((SELECT 1 << count(*) FROM i) AS BIGINT))) ON (has & m) = m GROUP BY ALL)
SELECT c.start, string_agg(event_type, ',' ORDER BY event_type) AS itemset, count(*) AS size, c.support FROM (SELECT DISTINCT start, closure, support FROM s JOIN n USING (start) WHERE support >= ceil(0.5 * n - 1e-9)) c JOIN i ON (c.closure & (1 << k)) <> 0 GROUP BY c.start, c.closure, c.support""",
)
def stream_closed_per_window(spark, sf_dir):
    return windows.closed_per_window(windows.user_baskets(_events(spark, sf_dir), "10 days", "1 hour"), 0.5)


@query("session_supports", """WITH e AS (SELECT user_id, ts, event_type, CASE WHEN ts < lag(ts) OVER w + INTERVAL '12 hours' THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT user_id, event_type, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k, ts FROM e),
b AS (SELECT user_id, k, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM s GROUP BY ALL) SELECT items AS itemset, count(*) AS sessions FROM b GROUP BY ALL""")
def session_supports(spark, sf_dir):
    return windows.session_baskets(table(spark, sf_dir, "events"), "12 hours").groupBy(F.concat_ws(",", "items").alias("itemset")).agg(F.count(F.lit(1)).alias("sessions"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequent closed itemsets of the census-like workload."""
    return QUERIES["closed_census"](spark, sf_dir)

