"""The experiment workloads as (oid, item) pairs from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.sources.contexts import bin_numeric, first_objects, from_columns, from_embedding, from_text, rows_of_columns, table

#: The worked example: five objects.
EXAMPLE = {1: "ACD", 2: "BCE", 3: "ABCE", 4: "BE", 5: "ABCE"}
#: Objects of the published census extract; the workloads here take all orders unless told so.
EXTRACT = 10_000


def example(spark: SparkSession, sf_dir: str | None = None) -> DataFrame:
    return spark.createDataFrame([(o, i) for o, items in EXAMPLE.items() for i in items], "oid long, item string")


def _order_part(spark: SparkSession, sf_dir: str, item: str) -> DataFrame:
    parts = table(spark, sf_dir, "part").select("p_partkey", item)
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    return lines.join(parts, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_orderkey").alias("oid"), F.col(item).alias("item"))


def basket_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _order_part(spark, sf_dir, "p_name")


def basket_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _order_part(spark, sf_dir, "p_brand")


def basket_type(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _order_part(spark, sf_dir, "p_type")


def basket_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("oid"), F.col("l_partkey").cast("string").alias("item"))


def customer_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return basket_brand(spark, sf_dir).join(orders, F.col("oid") == F.col("o_orderkey")).select(F.col("o_custkey").alias("oid"), "item")


def late_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brand baskets with an item ZZ that three brands imply together and no two of them do: merges begin at size 4."""
    base = basket_brand(spark, sf_dir).distinct()
    three = ["Brand#1", "Brand#10", "Brand#11"]
    has = base.filter(F.col("item").isin(three)).groupBy("oid").agg(F.count(F.lit(1)).alias("n")).filter("n = 3").select("oid", F.lit("ZZ").alias("item"))
    blocks = [[*three, "ZZ"]] * 80 + [[a, b, "ZZ"] for k, a in enumerate(three) for b in three[k + 1 :] for _ in range(60)] + [["ZZ"]] * 60
    top = 10_000_000_000
    more = spark.createDataFrame([(top + k, i) for k, items in enumerate(blocks) for i in items], "oid long, item string")
    return base.unionByName(has).unionByName(more)


def user_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = table(spark, sf_dir, "events")
    day = F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")).cast("long")
    return events.select((F.col("user_id").cast("long") * 100_000 + day).alias("oid"), F.col("event_type").alias("item")).distinct()


def _yes(condition) -> F.Column:
    return F.when(condition, "y").otherwise("n")


def census_rows(spark: SparkSession, sf_dir: str, objects: int | None = None) -> DataFrame:
    """An order a row, with its customer's place and what its lines add up to; all orders, or the first ``objects`` by key."""
    orders = table(spark, sf_dir, "orders")
    orders = orders if objects is None else first_objects(orders, "o_orderkey", objects)
    customer, nation, region = (table(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    places = nation.join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    people = customer.select("c_custkey", "c_nationkey", "c_acctbal", "c_mktsegment")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    # a brand's least part stands for it: numbers are shorter than names where sets of them are exchanged
    brands = part.groupBy("p_brand").agg(F.min("p_partkey").alias("brand"))
    lines = table(spark, sf_dir, "lineitem").join(part.join(brands, "p_brand", "left").select("p_partkey", "brand"), F.col("l_partkey") == F.col("p_partkey"))
    c = F.col
    lines = lines.select("l_orderkey", "l_suppkey", "brand", "l_quantity", "l_discount", "l_linenumber", (c("l_returnflag") == "R").alias("r"), (c("l_linestatus") == "O").alias("o"))
    # dealt first, so tasks of any input size sort only their share; sets of an order's few values, as two distinct counts would write each line out three times
    sums = lines.repartition("l_orderkey").groupBy("l_orderkey").agg(
        F.count(F.lit(1)).alias("n"),
        F.size(F.collect_set("l_suppkey")).alias("ns"),
        F.sum("l_quantity").alias("q"),
        F.max("l_discount").alias("md"),
        F.size(F.collect_set("brand")).alias("nb"),
        F.max("l_linenumber").alias("ln"),
        F.max(c("r").cast("int")).alias("anyr"),
        F.max(c("o").cast("int")).alias("anyo"),
    )
    rows = orders.join(people, F.col("o_custkey") == F.col("c_custkey")).join(sums, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    # names come last: they aren't exchanged with the orders
    return rows.join(F.broadcast(places), F.col("c_nationkey") == F.col("n_nationkey")).drop("c_nationkey", "n_nationkey")


def census_columns(width: int = 20) -> dict:
    """The first ``width`` of the 24 attributes."""
    c = F.col
    every = {
        "region": c("r_name"),
        "nation": c("n_name"),
        "segment": c("c_mktsegment"),
        "ostatus": c("o_orderstatus"),
        "oprio": c("o_orderpriority"),
        "urgent": _yes(c("o_orderpriority").isin("1-URGENT", "2-HIGH")),
        "year": F.year("o_orderdate"),
        "quarter": F.quarter("o_orderdate"),
        "month": F.month("o_orderdate"),
        "half": F.when(F.month("o_orderdate") <= 6, 1).otherwise(2),
        "open": F.when(c("o_orderstatus") == "F", "n").otherwise("y"),
        "price4": bin_numeric(c("o_totalprice"), 125000),
        "price10": bin_numeric(c("o_totalprice"), 50000),
        "debt": _yes(c("c_acctbal") < 0),
        "bal": bin_numeric(c("c_acctbal"), 2500),
        "lines": F.coalesce(c("n"), F.lit(0)),
        "multi": _yes(c("n") > 1),
        "anyr": c("anyr"),
        "anyo": c("anyo"),
        "qty": bin_numeric(c("q"), 50),
        "brands": c("nb"),
        "suppliers": c("ns"),
        "maxdisc": F.when(c("md") >= 0.05, "hi").otherwise("lo"),
        "highln": _yes(c("ln") >= 4),
    }
    return dict(list(every.items())[:width])


def census_flags() -> dict:
    """49 nested yes/no flags; flags of one family form chains, so many items share closures."""
    c, zero = F.col, lambda x: F.coalesce(F.col(x), F.lit(0))
    flags = {f"tp{k}": c("o_totalprice") >= 20000 * k for k in range(16)}
    flags |= {f"ab{k}": c("c_acctbal") >= 500 * k - 1000 for k in range(14)}
    flags |= {f"yr{k}": F.year("o_orderdate") >= k for k in range(1995, 2000)}
    flags |= {f"q{k}": zero("q") >= 15 * k for k in range(8)}
    flags |= {f"n{k}": zero("n") >= k for k in range(6)}
    return {name: _yes(x) for name, x in flags.items()}


def census_width(spark: SparkSession, sf_dir: str, width: int, objects: int | None = None) -> DataFrame:
    return from_columns(census_rows(spark, sf_dir, objects), "o_orderkey", census_columns(width))


def census20(spark: SparkSession, sf_dir: str, objects: int | None = None) -> DataFrame:
    return census_width(spark, sf_dir, 20, objects)


def census20_objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same as whole objects (oid, items)."""
    return rows_of_columns(census_rows(spark, sf_dir), "o_orderkey", census_columns(20))


def census73(spark: SparkSession, sf_dir: str, objects: int | None = None) -> DataFrame:
    return from_columns(census_rows(spark, sf_dir, objects), "o_orderkey", census_columns(24) | census_flags())


def text_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return from_text(table(spark, sf_dir, "documents"), "doc_id", "text")


def text_rare(spark: SparkSession, sf_dir: str) -> DataFrame:
    return from_text(table(spark, sf_dir, "documents"), "doc_id", "text", least=8)


def html_tags(spark: SparkSession, sf_dir: str) -> DataFrame:
    tags = F.regexp_extract_all(F.lower(F.coalesce("html", F.lit(""))), F.lit("<([a-z0-9]+)"), F.lit(1))
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("oid"), F.explode(F.array_distinct(tags)).alias("item"))


def embedding_signs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return from_embedding(table(spark, sf_dir, "embeddings"), "vec_id", "embedding")


def conversation_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Roles, turn buckets and words of each conversation."""
    rows = table(spark, sf_dir, "conversations")
    marks = rows.select(F.col("conv_id").alias("oid"), F.explode(F.array(F.concat(F.lit("role="), "role"), F.concat(F.lit("turns="), F.floor(F.col("turn") / 4).cast("string")))).alias("item"))
    return marks.unionByName(from_text(rows, "conv_id", "text")).filter("item IS NOT NULL").distinct()


def synthetic_baskets(spark: SparkSession, size: float, pattern: float, items: int, objects: int, seed: int = 1, patterns: int = 200) -> DataFrame:
    """Seeded baskets: about ``size`` items an object, made of patterns of about ``pattern`` items out of ``items``.

    Each object draws size / pattern of ``patterns`` patterns by squared uniform numbers (some are popular) and keeps each
    of their items with probability 0.9.  All draws are hashes, so the same seed gives the same baskets on any cluster.
    """

    def uniform(what: str, *keys) -> F.Column:
        digest = F.md5(F.concat_ws(":", F.lit(str(seed)), F.lit(what), *(F.col(k).cast("string") for k in keys)))
        return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") / F.lit(float(1 << 32))

    draws = spark.range(objects).withColumnRenamed("id", "oid").withColumn("draw", F.explode(F.sequence(F.lit(1), F.lit(max(1, round(size / pattern))))))
    popular = uniform("pattern", "oid", "draw")
    picked = draws.withColumn("pattern", F.floor(popular * popular * patterns).cast("long"))
    length = F.greatest(F.lit(1), F.floor(uniform("length", "pattern") * 2 * pattern).cast("int"))
    made = picked.withColumn("k", F.explode(F.sequence(F.lit(1), length)))
    item = F.floor(uniform("item", "pattern", "k") * items).cast("long")
    return made.filter(uniform("keep", "oid", "draw", "k") < 0.9).select("oid", F.concat(F.lit("i"), item).alias("item")).distinct()
