"""Connected components of an edge table: alternating star contraction on DataFrames."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from itemlattice.llm.common import written


def spanning(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (node, smallest node of its component) of the graph with edges x-y, without the roots themselves."""
    nodes, at = np.unique(np.concatenate([x, y]), return_inverse=True)
    i, j, label = at[: len(x)], at[len(x) :], np.arange(len(nodes))
    while True:
        least, new = np.minimum(label[i], label[j]), label.copy()
        np.minimum.at(new, i, least)
        np.minimum.at(new, j, least)
        new = new[new]
        if (new == label).all():
            break
        label = new
    moved = label != np.arange(len(nodes))
    return nodes[moved], nodes[label[moved]]


def _smallest(edges: DataFrame) -> DataFrame:
    """(u, m): each node's smallest neighbour.  Written first: a join with the edges then has plain tables on both sides, and a node with any number of neighbours can be split."""
    return written(edges.groupBy("u").agg(F.min("v").alias("m")), "star-least")


def _large_star(edges: DataFrame) -> DataFrame:
    """Every node hands its larger neighbours the smallest node it sees."""
    both = edges.select("a", "b").union(edges.select("b", "a")).toDF("u", "v")
    least = _smallest(both).select("u", F.least("u", "m").alias("m"))
    return both.filter("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b"))


def _small_star(edges: DataFrame) -> DataFrame:
    """Every node hands its smaller neighbours and itself the smallest of them."""
    down = edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v"))
    least = _smallest(down)
    return down.join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).union(least.toDF("a", "b"))


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges`` (a, b): root is the smallest node of its component, roots included.

    Each round is written to the shared folder; the rounds grow with the logarithm of the longest chain.  Only a count
    and a checksum of each round reach the driver.
    """

    def tidy(df: DataFrame) -> DataFrame:
        return written(df.filter("a <> b").distinct(), "star-edges")

    def mark(df: DataFrame) -> tuple:
        return tuple(df.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first())

    now = tidy(edges.select("a", "b"))
    seen = mark(now)
    while seen[0]:
        now = tidy(_small_star(tidy(_large_star(now))))
        if seen == (seen := mark(now)):
            break
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(now.select("b", "b")).distinct()
