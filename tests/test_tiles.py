"""Counts and closures in tiles, what comparisons leave behind, and the searches over distinct objects."""

from __future__ import annotations

import random

import pytest

from itemlattice.operators import baselines, support, tiles
from itemlattice.operators.miner import mine_closed
from itemlattice.plans import metrics, storage
from tests.helpers import closed, closure, context, frequent, rows, supports


def many_objects(seed: int, n: int = 300, items: int = 9) -> dict:
    r = random.Random(seed)
    found = {o * 7: [f"i{k}" for k in range(items) if r.random() < (0.9, 0.6, 0.3)[k % 3]] for o in range(n)}
    return {o: x for o, x in found.items() if x}


@pytest.mark.parametrize("seed", [1, 2])
def test_tiles_against_brute_force(spark, monkeypatch, seed):
    """Every frequent itemset's count and every generator's closure, over several tiles and batches of itemsets."""
    objects = many_objects(seed)
    monkeypatch.setattr(tiles, "TILED_ROWS", -1)
    monkeypatch.setattr(type(context(spark, objects).encode(9)), "tile_words", 2)
    m = mine_closed(context(spark, objects), 9, closing="count")
    assert "tiles" in m.encoded.__dict__ and m.encoded.tiles.select("tile").distinct().count() > 1
    assert rows(m.itemsets(), "itemset", "support") == closed(objects, 9)
    names = {r.item_id: r["item"] for r in m.encoded.items.collect()}
    got = {tuple(names[i] for i in r["items"]): tuple(names[i] for i in r["closure"]) for r in m.generators.collect()}
    assert got == {s: closure(objects, s) for s in got}
    run = baselines.apriori(context(spark, objects), 9)
    assert rows(run.encoded.decode(run.sets()), "itemset", "support") == frequent(objects, 9)


def test_sets_of_several_sizes_in_tiles(spark, monkeypatch):
    objects = many_objects(3)
    monkeypatch.setattr(tiles, "TILED_ROWS", -1)
    monkeypatch.setattr(support, "choose", lambda _: pytest.fail("not counted in tiles"))
    encoded = context(spark, objects).encode(1)
    sets, every = [(0,), (1, 4), (0, 2, 3, 8), tuple(range(9))], supports(objects)
    assert support.count_local(encoded, sets) == {s: n for s in sets if (n := every.get(tuple(f"i{i}" for i in s)))}


def test_comparison_stores_once_and_leaves_nothing(spark, monkeypatch):
    """Both searches share one encoded context, which goes when they're done."""
    made, paths = [], []
    stored, bucketed = storage.new_path, tiles.fits
    monkeypatch.setattr(storage, "new_path", lambda s, name: paths.append(stored(s, name)) or paths[-1])
    monkeypatch.setattr(tiles, "fits", lambda *a: made.append(a) or bucketed(*a))
    ctx = context(spark, many_objects(4))
    _ = ctx.n
    before = len(paths)
    found = metrics.compare(ctx, "x", 0.1)
    assert [r["run"] for r in found] == ["generator_first", "apriori"] and made
    own = paths[before:]
    assert sum("/cells-" in p for p in own) == 1 and sum("/words-" in p or "/tiles-" in p for p in own) == 1
    there = [p for p in own if spark._jvm.java.io.File(p.removeprefix("file://")).exists()]
    assert not there and ctx.pairs.count()


def test_lectic_order_over_distinct_objects(spark):
    """Objects that repeat count by weight: only their distinct sets are held on the driver."""
    from itemlattice.sources.workloads import EXAMPLE

    many = {100 * k + o: x for k in range(10) for o, x in EXAMPLE.items()}
    found = {",".join(s): n for s, n in baselines.lectic_closed(context(spark, many), 0.4, cells=16)}
    assert found == {"A,C": 30, "B,E": 40, "C": 40, "A,B,C,E": 20, "B,C,E": 30}
    with pytest.raises(ValueError, match="distinct"):
        baselines.lectic_closed(context(spark, many), 0.4, cells=11)


@pytest.mark.parametrize("name", ["closed_example", "k_subsets_function", "lattice_join_meet", "sql_functions"])
def test_query_reads_a_table(spark, sf_dir, name):
    from itemlattice import queries

    read, old = [], queries.workloads.table
    queries.workloads.table = lambda s, d, t: read.append(t) or old(s, d, t)
    try:
        assert queries.QUERIES[name](spark, sf_dir).count() and read
    finally:
        queries.workloads.table = old


@pytest.mark.parametrize("how", ["relational", "intersection"])
def test_no_parts_are_exchanged_by_object(spark, how):
    """Sets meet distinct objects; nothing is dealt by set and object."""
    from itemlattice.operators.closure import close_by_intersection

    encoded = context(spark, many_objects(5)).encode(9)
    sets = spark.createDataFrame([(1, [0, 1], 1), (2, [2], 1)], "id long, items array<int>, support long")
    df = support.count(encoded, sets.select("id", "items"), "relational", 3) if how == "relational" else close_by_intersection(encoded, sets, 3, 2)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "pos#" not in plan
