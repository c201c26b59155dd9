"""Mixing sources to target weights: capped water-filling and seeded repetitions.

The budget is shared by weight; a source whose share exceeds ``max_epochs`` times its size is clamped there, and the
excess is reshared by weight among the others until none is above.  The level of the water only rises, so a round
needs two sums over the sources, and one number a round reaches the driver.

A target of e epochs takes every document of the source floor(e) times, and of one more pass as much as is left: the
documents come in a seeded order, and those that the rest reaches are taken.  With ``cut`` the last of them is taken
in part, so a source meets its target to the word; without, it's taken whole if at least half of it fits.

Defined results.  Size: words (runs of other characters than white space), 0 for null text.  A null source is a source
of its own, last in order.  Sources without words have target 0.  A source without a weight, or with one of 0 or less,
gets nothing.  If all sources are clamped, the budget isn't used up.  Null doc_ids take part.  Rows that repeat a
doc_id are documents of their own, in the order of their sizes.  An empty table gives an empty result.  Only
``doc_id``, ``text`` and ``source`` are read.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from itemlattice.llm.common import documents, free_name, text_or_empty, word_count, written
from itemlattice.plans.storage import numbered

BUDGET, MAX_EPOCHS, WEIGHTS, SEED = 1.5, 2.0, (5.0, 2.0, 1.0), 17
GROUP_DOCS = 5000


def sizes(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", "source", word_count(text_or_empty()).alias("size"))


def source_sizes(sized: DataFrame) -> DataFrame:
    return sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("docs"))


def repeating_weights(sources: DataFrame, weights: tuple[float, ...] = WEIGHTS) -> DataFrame:
    """source, weight: the sources by code point, null last, take the weights in turn.  One row a source; numbered in ranges."""
    in_turn = F.element_at(F.array(*map(F.lit, weights)), (F.col("place") % len(weights) + 1).cast("int"))
    return numbered(sources.select("source"), "mix-order", F.col("source").asc_nulls_last()).select("source", in_turn.alias("weight"))


def water_fill(sources: DataFrame, budget: float, max_epochs: float = MAX_EPOCHS) -> DataFrame:
    """Adds ``target`` to (source, source_size, weight, ...)."""
    weight = F.greatest(F.coalesce("weight", F.lit(0.0)), F.lit(0.0))
    cap = F.when(weight > 0, F.col("source_size") * F.lit(float(max_epochs))).otherwise(0.0)
    state = sources.select("*", weight.alias("__w"), cap.alias("__cap"))
    level, clamped = 0.0, None
    while True:
        # the first round clamps nothing
        full = F.lit(False) if clamped is None else F.col("__cap") < F.col("__w") * F.lit(level)
        n, held, free = state.agg(F.sum(full.cast("long")), F.sum(F.when(full, F.col("__cap")).otherwise(0.0)), F.sum(F.when(full, 0.0).otherwise(F.col("__w")))).first()
        if n == clamped or not free:
            break
        level, clamped = (budget - held) / free, n
    return state.withColumn("target", F.least("__cap", F.col("__w") * F.lit(level)) if free else F.col("__cap")).drop("__w", "__cap")


def order_key(seed: int = SEED):
    return F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit("-"))))


def plan(sized: DataFrame, targets: DataFrame, seed: int = SEED, cut: bool = True) -> DataFrame:
    """doc_id, source, size, source_size, target, repeats (whole), part (words of one more pass), taken.

    The seeded order runs through groups of the leading bits of the key, about ``GROUP_DOCS`` documents of a source
    each.  A source of any size is summed group by group, then within each group: no task holds a source.
    """
    bits = F.greatest(F.lit(0), F.ceil(F.log2(F.col("docs") / GROUP_DOCS))).cast("int")
    keyed = sized.withColumn("__key", order_key(seed)).withColumn("__null", F.col("source").isNull()).withColumn("__source", F.coalesce("source", F.lit("")))
    t = targets.select(F.coalesce("source", F.lit("")).alias("__source"), F.col("source").isNull().alias("__null"), "source_size", "target", bits.alias("__bits"))
    rows = keyed.join(t, ["__source", "__null"]).withColumn("__group", F.expr("shiftright(cast(conv(substring(__key, 1, 8), 16, 10) AS bigint), 32 - __bits)"))
    name = ["__source", "__null"]
    before = rows.groupBy(*name, "__group").agg(F.sum("size").alias("__sum"))
    before = before.withColumn("__before", F.sum("__sum").over(Window.partitionBy(*name).orderBy("__group").rowsBetween(Window.unboundedPreceding, -1))).drop("__sum")
    inside = Window.partitionBy(*name, "__group").orderBy("__key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    placed = rows.withColumn("__inside", F.coalesce(F.sum("size").over(inside), F.lit(0))).join(before, [*name, "__group"])
    at = F.coalesce("__before", F.lit(0)) + F.col("__inside")
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    rest = F.round("target").cast("long") - F.col("repeats") * F.col("source_size")
    fits = F.least(F.col("size"), F.greatest(F.lit(0).cast("long"), rest - at))
    part = fits if cut else F.when(fits * 2 >= F.col("size"), F.col("size")).otherwise(0).cast("long")
    return placed.withColumn("repeats", whole).withColumn("part", part).select("doc_id", "source", "size", "source_size", "target", "repeats", "part", (F.col("repeats") * F.col("size") + F.col("part")).alias("taken"))


def mix(docs: DataFrame, weights: DataFrame | None = None, budget: float = BUDGET, max_epochs: float = MAX_EPOCHS, seed: int = SEED, cut: bool = True) -> DataFrame:
    """The plan for ``docs``.  weights: (source, weight), ``repeating_weights`` if none; budget: share of all words."""
    sized = written(sizes(docs), "mix-sizes")
    sources = source_sizes(sized)
    given = repeating_weights(sources) if weights is None else weights
    both = written(sources.join(given.withColumnRenamed("source", "__s"), F.col("source").eqNullSafe(F.col("__s")), "left").drop("__s"), "mix-sources")
    total = both.agg(F.sum("source_size")).first()[0] or 0
    return plan(sized, written(water_fill(both, budget * total, max_epochs), "mix-targets"), seed, cut)


def materialise(docs: DataFrame, planned: DataFrame) -> DataFrame:
    """The rows of ``docs`` as often as the plan takes them whole (``cut=False``), with all their columns."""
    copies = F.col("repeats") + (F.col("part") > 0).cast("long")
    # rows that repeat doc_id, source and size share their copies
    id_, source, size, times, n = (free_name(docs, f"mix_{x}") for x in ("id", "source", "size", "times", "n"))
    plan_ = planned.groupBy("doc_id", "source", "size").agg(F.max(copies).alias(times)).filter(F.col(times) > 0).toDF(id_, source, size, times)
    same = F.col("doc_id").eqNullSafe(F.col(id_)) & F.col("source").eqNullSafe(F.col(source)) & (word_count(text_or_empty()) == F.col(size))
    each = docs.join(plan_.hint("shuffle_hash"), same).withColumn(n, F.explode(F.sequence(F.lit(1).cast("long"), F.col(times))))
    return each.select(*(F.col(f"`{c}`") for c in docs.columns))


def op5_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(documents(spark, sf_dir)).select("doc_id", "size", "source_size", "target", "taken")


SQL = r"""
WITH RECURSIVE
d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS place FROM d GROUP BY source),
w AS (SELECT *, [5.0, 2.0, 1.0][CAST(place % 3 + 1 AS BIGINT)]::DOUBLE AS weight, source_size * 2.0::DOUBLE AS cap FROM s),
levels AS (
  SELECT 0 AS step, 1.5::DOUBLE * (SELECT sum(source_size)::DOUBLE FROM w) / (SELECT sum(weight) FROM w) AS level
  UNION ALL
  SELECT step + 1, (1.5::DOUBLE * (SELECT sum(source_size)::DOUBLE FROM w) - (SELECT sum(cap) FROM w WHERE cap < weight * level)) / (SELECT sum(weight) FROM w WHERE cap >= weight * level)
  FROM levels WHERE step < 60 AND EXISTS (SELECT 1 FROM w WHERE cap < weight * level)),
t AS (SELECT w.*, least(cap, weight * (SELECT max(level) FROM levels)) AS target FROM w),
o AS (SELECT d.doc_id, d.size, t.source_size, t.target, CAST(CASE WHEN t.source_size > 0 THEN floor(t.target / t.source_size) ELSE 0 END AS BIGINT) AS repeats,
        coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY md5('17:' || coalesce(CAST(d.doc_id AS VARCHAR), '-')), d.doc_id, d.size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS passed
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source)
SELECT doc_id, size, source_size, target, CAST(repeats * size + least(size, greatest(0, CAST(round(target) AS BIGINT) - repeats * source_size - passed)) AS BIGINT) AS taken FROM o
"""

QUERIES = {"op5_source_mix": op5_source_mix}
ORACLES = {"op5_source_mix": SQL}
