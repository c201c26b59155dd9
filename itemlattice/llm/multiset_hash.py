"""Document fingerprints: a homomorphic multiset hash of a document's paragraphs.

A paragraph is a line that isn't blank, without the white space around it.  It becomes a wide vector of numbers, and a
document's fingerprint is the sum of its paragraphs' vectors modulo 2^60 in each word.  So the order of paragraphs
doesn't matter, equal multisets have equal fingerprints, and a paragraph is added or removed by adding or subtracting
its own vector, without the document.

The words: the number of paragraphs; two sums of hashes of whole paragraphs, for equality; the number of the paragraphs'
runs (of ``RUN`` words, what is left over being one, too); and ``2 * LANES`` words of two 30-bit lanes, each the sum of
one bit of the runs' hashes.  A text has fewer runs than a lane can count.  A lane minus half the number of runs is a sum
of random signs, so scalar products of two such vectors estimate how many runs two documents share: the likeness.

Defined results.  Null text counts as empty; a text without words is the empty multiset, and two of them have likeness
1.  White space between paragraphs doesn't count.  A null doc_id comes before all others, equal ones are ordered by
text; the document after the last is the first, which may be itself.  Repeated rows come back once each; an empty table
gives an empty result; only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

import json
import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from itemlattice.llm.common import documents, text_or_empty

RUN, LANES = 4, 30
PARAGRAPH, RUNS = r"\S(?:[^\n]*\S)?", rf"\S+(?:[^\S\n]+\S+){{0,{RUN - 1}}}"
MASK = (1 << 60) - 1
BIT = 1 | 1 << 30
#: Documents of a range, and ranges at most: 100 TB in so many are 1.5 GB a task, which sorts by spilling.
PART_DOCS, MAX_PARTS = 2000, 1 << 16


def parts(text: Column, pattern: str) -> Column:
    return F.regexp_extract_all(text, F.lit(pattern), F.lit(0))


def _sum(values: Column, of) -> Column:
    return F.aggregate(values, F.lit(0).cast("long"), lambda total, x: (total + of(x)).bitwiseAND(F.lit(MASK)))


def with_fingerprint(df: DataFrame, text: str, name: str) -> DataFrame:
    """Adds column ``name``: the words of the fingerprint of column ``text``, an array of longs."""
    whole, first, second = (f"__{name}_{x}" for x in "pab")
    df = df.withColumn(whole, F.transform(parts(F.col(text), PARAGRAPH), lambda p: F.xxhash64(p)))
    df = df.withColumn(first, F.transform(parts(F.col(text), RUNS), lambda p: F.xxhash64(p)))
    df = df.withColumn(second, F.transform(first, lambda h: F.xxhash64(h)))
    sums = [_sum(F.col(whole), lambda x, f=f: f(x).bitwiseAND(F.lit(MASK))) for f in (lambda x: x, lambda x: F.xxhash64(x))]
    lanes = [_sum(F.col(h), lambda x, i=i: F.shiftrightunsigned(x, i).bitwiseAND(F.lit(BIT))) for h in (first, second) for i in range(LANES)]
    return df.withColumn(name, F.array(F.size(whole).cast("long"), *sums, F.size(first).cast("long"), *lanes)).drop(whole, first, second)


def add(a: Column, b: Column) -> Column:
    """Fingerprint of the union of two multisets: insertion of ``b``."""
    return F.zip_with(a, b, lambda x, y: (x + y).bitwiseAND(F.lit(MASK)))


def subtract(a: Column, b: Column) -> Column:
    """Fingerprint of ``a`` without the paragraphs of ``b``: deletion of ``b``."""
    return F.zip_with(a, b, lambda x, y: (x - y).bitwiseAND(F.lit(MASK)))


def as_text(words: Column) -> Column:
    return F.concat_ws("", F.transform(words, lambda w: F.lpad(F.lower(F.hex(w)), 15, "0")))


def from_text(hexed: Column) -> Column:
    """The words of a fingerprint written by ``as_text``."""
    return F.transform(F.regexp_extract_all(hexed, F.lit("[0-9a-f]{15}"), F.lit(0)), lambda w: F.conv(w, 16, 10).cast("long"))


def signs(words: Column) -> Column:
    """The lanes as sums of random signs, an array of doubles."""
    one = F.lit((1 << 30) - 1)
    lanes = F.flatten(F.transform(F.slice(words, 5, 2 * LANES), lambda w: F.array(*(F.shiftright(w, s).bitwiseAND(one) for s in (0, 30)))))
    return F.transform(lanes, lambda c: (2 * c - words[3]).cast("double"))


def product(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda total, x: total + x)


def likeness(cross: Column, one: Column, other: Column) -> Column:
    """0 to 1 from the scalar products a.b, a.a and b.b."""
    return F.when(one + other == 0, 1.0).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), 2 * cross / (one + other))))


def _constant(values: list, kind: str) -> Column:
    return F.from_json(F.lit(json.dumps(values)), kind)


def _part(key: Column, bounds: list[int]) -> Column:
    """Number of bounds at or below ``key``: a search in blocks of blocks, so it costs the root of their number."""
    width = max(1, math.isqrt(len(bounds)))
    blocks = [bounds[s : s + width] for s in range(0, len(bounds), width)]
    if not blocks:
        return F.lit(0)
    at = F.size(F.filter(_constant([b[0] for b in blocks], "array<bigint>"), lambda x: x <= key))
    inner = F.size(F.filter(F.element_at(_constant(blocks, "array<array<bigint>>"), at), lambda x: x <= key))
    return F.when(at > 0, (at - 1) * width + inner).otherwise(0)


def with_next(docs: DataFrame, part_docs: int = PART_DOCS) -> DataFrame:
    """doc_id, text, fp, next_text, next_fp: each document beside the one after it.

    Texts are dealt once, by ranges of doc_id found from the ids alone; the first document of a range is also sent to
    the range before it.  What the driver holds is two numbers a range, and there are at most ``MAX_PARTS``.
    """
    key = F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("key")
    ids = docs.select(key)
    number = min(MAX_PARTS, max(1, math.ceil(ids.count() / part_docs)))
    bounds = sorted({int(b) for b in ids.stat.approxQuantile("key", [k / number for k in range(1, number)], 0.1 / number)}) if number > 1 else []
    firsts = sorted(tuple(r) for r in ids.groupBy(_part(F.col("key"), bounds).alias("part")).agg(F.min("key")).collect())
    before = {part: firsts[k - 1][0] for k, (part, _) in enumerate(firsts)}
    first, prior = [None] * (len(bounds) + 1), [0] * (len(bounds) + 1)
    for part, least in firsts:
        first[part], prior[part] = least, before[part]
    rows = docs.select(F.col("doc_id").cast("long"), text_or_empty(F.col("text").cast("string")).alias("text"), key).withColumn("part", _part(F.col("key"), bounds).cast("int"))
    is_first = F.col("key") == F.element_at(_constant(first, "array<bigint>"), F.col("part") + 1)
    home, guest = F.struct(F.col("part").alias("part"), F.lit(0).alias("guest")), F.struct(F.element_at(_constant(prior, "array<int>"), F.col("part") + 1).alias("part"), F.lit(1).alias("guest"))
    sent = rows.withColumn("to", F.explode(F.when(is_first, F.array(home, guest)).otherwise(F.array(home)))).select("doc_id", "text", "key", "to.part", "to.guest")
    # hashed where the rows arrive, so that fingerprints aren't dealt
    hashed = with_fingerprint(sent.repartition("part"), "text", "fp")
    after = F.lead(F.struct("text", "fp")).over(Window.partitionBy("part").orderBy("guest", "key", "text"))
    return hashed.withColumn("after", after).filter("guest = 0").select("doc_id", "text", "fp", F.col("after.text").alias("next_text"), F.col("after.fp").alias("next_fp"))


def compare_edits(docs: DataFrame) -> DataFrame:
    """Fingerprints of each text and of its edit, whose second half is the start of the next text."""
    n = F.char_length("text")
    half = F.floor(n / 2).cast("int")
    both = with_next(docs).withColumn("edited", F.concat(F.col("text").substr(F.lit(1), n - half), F.col("next_text").substr(F.lit(1), half)))
    both = both.select("doc_id", n.cast("long").alias("n_chars"), "fp", "next_fp", "edited", F.sha2("edited", 256).alias("edited_sha256"))
    both = with_fingerprint(both, "edited", "edited_fp").drop("edited")
    both = both.select("*", signs(F.col("fp")).alias("a"), signs(F.col("edited_fp")).alias("e"), signs(F.col("next_fp")).alias("b"))
    own = both.select("*", product(F.col("a"), F.col("a")).alias("aa"))
    near = [likeness(product(F.col("a"), F.col(x)), F.col("aa"), product(F.col(x), F.col(x))).alias(name) for x, name in (("e", "near_edited"), ("b", "near_next"))]
    return own.select("doc_id", "n_chars", "edited_sha256", as_text(F.col("fp")).alias("fingerprint"), as_text(F.col("edited_fp")).alias("edited_fingerprint"), *near)


def op8_multiset_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compare_edits(documents(spark, sf_dir))


QUERIES = {"op8_multiset_hash": op8_multiset_hash}
ORACLES: dict[str, str] = {}
