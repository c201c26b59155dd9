"""Edges: nothing, single items, universal items, repeated objects, nulls, thresholds."""

from __future__ import annotations

import pytest

from itemlattice.operators import derive, rules
from itemlattice.operators.miner import mine_closed
from itemlattice.operators.support import support_of
from itemlattice.plans.context import Context, Threshold
from itemlattice.sources.workloads import EXAMPLE
from tests.helpers import context, rows


def test_empty(spark):
    m = mine_closed(context(spark, {}), 1)
    assert m.closed.count() == 0 and m.run.passes == 0 and derive.frequent(m.closed).count() == 0


def test_nulls_and_repeats(spark):
    pairs = spark.createDataFrame([(1, "A"), (1, "A"), (None, "A"), (2, None), (2, "B")], "oid long, item string")
    ctx = Context(pairs)
    assert ctx.n == 2 and rows(mine_closed(ctx, 1).itemsets(), "itemset", "support") == {"A": 1, "B": 1}


def test_universal_item(spark):
    m = mine_closed(context(spark, {1: "x", 2: "x", 3: "xy"}), 1, include_bottom=True)
    assert rows(m.itemsets(), "itemset", "support") == {"x": 3, "x,y": 1}
    pseudo = [(list(r["items"]), len(r["closure"])) for r in rules.pseudo_closed(m.generators, 3).collect()]
    assert ([], 1) in pseudo
    no = mine_closed(context(spark, {1: "x", 2: "y"}), 1, include_bottom=True)
    assert rows(no.itemsets(), "itemset", "support") == {"": 2, "x": 1, "y": 1}


def test_repeated_objects_double(spark):
    twice = EXAMPLE | {k + 10: v for k, v in EXAMPLE.items()}
    a, b = (rows(mine_closed(context(spark, x), 0.4).itemsets(), "itemset", "support") for x in (EXAMPLE, twice))
    assert b == {k: 2 * v for k, v in a.items()}


def test_merge_size_zero_needs_no_closing(spark):
    m = mine_closed(context(spark, {1: "AB", 2: "A", 3: "B"}), 1)
    assert m.run.merge_size == 0 and m.run.passes == 2 and m.closed.count() == 3


@pytest.mark.parametrize(("value", "n", "least"), [(0.2, 10, 2), (0.3, 10, 3), (0.25, 10, 3), (2, 10, 2), (1.0, 7, 7), (0.0, 5, 1), (0.1, 30, 3)])
def test_threshold(value, n, least):
    assert Threshold.of(value).objects(n) == least


def test_capped(spark):
    m = mine_closed(context(spark, {0: "ABCDEFGH", 1: "ABCDEFG", 2: "A"}), 1, max_candidates=5)
    assert m.run.status == "capped"


def test_support_of(spark):
    ctx = context(spark, {1: "AB", 2: "A"})
    sets = spark.createDataFrame([(["A"],), (["A", "B"],), (["Z"],), ([],)], "itemset array<string>")
    assert {tuple(r.itemset): r.support for r in support_of(ctx, sets).collect()} == {("A",): 2, ("A", "B"): 1, ("Z",): 0, (): 2}
