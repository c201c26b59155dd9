"""Sources: tables, columns, texts, JSON, vectors and basket files as (oid, item) pairs, and sinks for results."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

LETTERS = r"\p{L}+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def from_pairs(df: DataFrame, oid: str | Column, item: str | Column) -> DataFrame:
    return df.select((F.col(oid) if isinstance(oid, str) else oid).alias("oid"), (F.col(item) if isinstance(item, str) else item).cast("string").alias("item"))


def rows_of_columns(df: DataFrame, oid: str, columns: dict[str, Column]) -> DataFrame:
    """(oid, items): each column as an item ``name=value``, null where the value is."""
    items = F.array(*(F.concat(F.lit(f"{name}="), value.cast("string")) for name, value in columns.items()))
    return df.select(F.col(oid).alias("oid"), items.alias("items"))


def from_columns(df: DataFrame, oid: str, columns: dict[str, Column]) -> DataFrame:
    """Each column as an item ``name=value``; a null value gives no item."""
    return rows_of_columns(df, oid, columns).select("oid", F.explode("items").alias("item")).filter("item IS NOT NULL")


def from_text(df: DataFrame, oid: str, text: str, pattern: str = LETTERS, least: int = 1) -> DataFrame:
    """The lower-cased words of at least ``least`` characters."""
    words = F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(pattern), F.lit(0))
    return df.select(F.col(oid).alias("oid"), F.explode(F.array_distinct(words)).alias("item")).filter(F.char_length("item") >= least)


def from_json(df: DataFrame, oid: str, json: str) -> DataFrame:
    """The entries of a flat JSON object as ``key=value``."""
    entries = F.map_entries(F.from_json(json, "map<string,string>"))
    return df.select(F.col(oid).alias("oid"), F.explode(F.transform(entries, lambda e: F.concat(e.key, F.lit("="), e.value))).alias("item")).filter("item IS NOT NULL")


def from_embedding(df: DataFrame, oid: str, vector: str, above: float = 0.1) -> DataFrame:
    """``d1``, ``d2``, ..: the components above a bound."""
    return df.select(F.col(oid).alias("oid"), F.posexplode(vector).alias("k", "value")).filter(F.col("value") > above).select("oid", F.concat(F.lit("d"), F.col("k") + 1).alias("item"))


def read_baskets(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """A text file of one basket a line; oid is a hash of file, place in the file and line."""
    lines = spark.read.text(path).select("value", F.monotonically_increasing_id().alias("oid"))
    return lines.select("oid", F.explode(F.split("value", separator)).alias("item")).filter("item <> ''")


def read_any(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Parquet, ORC, JSON or CSV with a given schema."""
    reader = spark.read.options(**options)
    return (reader.schema(schema) if schema else reader).format(kind).load(path)


def bin_numeric(value: Column, width: float, offset: float = 0.0) -> Column:
    return F.floor((value - F.lit(offset)) / F.lit(width)).cast("long")


def bin_ranges(df: DataFrame, column: str, ranges: DataFrame) -> DataFrame:
    """Adds the ``label`` of the range (low, high, label) that holds the value: low <= value < high.

    The ranges are few and known, so they're broadcast; a value in no range has a null label.
    """
    return df.join(F.broadcast(ranges), (F.col(column) >= F.col("low")) & (F.col(column) < F.col("high")), "left").drop("low", "high")


def bin_date(value: Column, unit: str) -> Column:
    return {"year": F.year, "quarter": F.quarter, "month": F.month, "day": F.to_date}[unit](value)


def first_objects(df: DataFrame, oid: str, n: int) -> DataFrame:
    """The ``n`` rows of smallest ``oid``."""
    return df.orderBy(oid).limit(n)


def write_itemsets(sets: DataFrame, path: str, kind: str = "parquet") -> None:
    """A result with a column ``size``, in one folder a size."""
    sets.write.mode("overwrite").partitionBy("size").format(kind).save(path)


def write_rules(rules: DataFrame, path: str, kind: str = "parquet") -> None:
    rules.write.mode("overwrite").partitionBy("kind").format(kind).save(path)
