"""Random contexts against brute force, and the laws that the method rests on."""

from __future__ import annotations

import random
from itertools import combinations

import pytest

from itemlattice.operators import baselines, derive, galois, miner, rules, support
from itemlattice.operators.miner import mine_closed
from itemlattice.operators.support import STRATEGIES, contained, prefix_tree
from itemlattice.plans import storage
from tests.helpers import closed, closure, context, frequent, random_objects, rows, supports


@pytest.mark.parametrize("seed", [1, 2, 3, 5])
def test_miner_against_brute_force(spark, seed):
    objects = random_objects(seed)
    if not objects:
        return
    ctx, least = context(spark, objects), 1 + seed % 3
    m = mine_closed(ctx, least)
    assert rows(m.itemsets(), "itemset", "support") == closed(objects, least)
    every = frequent(objects, least)
    assert rows(m.encoded.decode(derive.frequent(m.closed)), "itemset", "support") == every
    assert {",".join(s): n for s, n in baselines.lectic_closed(ctx, least)} == closed(objects, least)
    top = {r.itemset for r in m.encoded.decode(derive.maximal(m.closed)).collect()}
    assert top == {s for s in every if not any(set(s.split(",")) < set(t.split(",")) for t in every)}


@pytest.mark.parametrize("options", [{"counting": s} for s in STRATEGIES] + [{"closure_skip": False}, {"equal_support": False}, {"closing": "count"}, {"closing": "derived"}, {"closing": "intersection"}, {"closing": "aggregate"}], ids=str)
def test_variants_agree(spark, options):
    objects = random_objects(8)
    assert rows(mine_closed(context(spark, objects), 2, **options).itemsets(), "itemset", "support") == closed(objects, 2)


def test_baselines_agree(spark):
    objects = random_objects(11)
    ctx = context(spark, objects)
    wanted = frequent(objects, 2)
    assert rows(baselines.brute_force(ctx, 2), "itemset", "support") == wanted
    assert rows(baselines.fpgrowth(ctx, 2)[0], "itemset", "support") == wanted
    assert rows(baselines.closed_by_definition(ctx, 2), "itemset", "support") == closed(objects, 2)
    assert rows(baselines.closed_each_level(ctx, 2)[0], "itemset", "support") == closed(objects, 2)
    assert set(rows(baselines.maximal_bidirectional(ctx, 2), "itemset", "support")) == {s for s in wanted if not any(set(s.split(",")) < set(t.split(",")) for t in wanted)}


@pytest.mark.parametrize("seed", [0, 6, 12, 14, 20, 21, 23, 27])
def test_closures_derived_from_counts(spark, seed):
    """Generators and closures without the closing pass are those of brute force, at several thresholds."""
    objects = random_objects(seed)
    for least in (1, 2):
        if objects and frequent(objects, least):
            m = mine_closed(context(spark, objects), least, closing="derived")
            names = {r.item_id: r["item"] for r in m.encoded.items.collect()}
            got = {tuple(names[i] for i in r["items"]): tuple(names[i] for i in r["closure"]) for r in m.generators.collect()}
            assert got == {s: closure(objects, s) for s in got} and {",".join(c) for c in got.values()} == set(closed(objects, least))


@pytest.mark.parametrize("seed", [4, 9, 13])
def test_closures_and_lemmas(spark, seed):
    """The library's closures of all itemsets that occur, and the laws that the prunes and the closing rest on."""
    objects = random_objects(seed)
    every, ctx = supports(objects), context(spark, objects)
    sets = spark.createDataFrame([(list(s),) for s in every], "itemset array<string>")
    got = {tuple(r.itemset): (tuple(r.closure), r.support) for r in galois.closure(ctx, sets).collect()}
    assert got == {s: (closure(objects, s), n) for s, n in every.items()}
    some = spark.createDataFrame([(list(s),) for s in list(every)[:25]], "itemset array<string>")
    found = {r.law: (r.checked, r.violations) for r in galois.check_lemmas(ctx, some).collect()}
    assert len(found) == 4 and all(bad == 0 for _, bad in found.values()) and found["union"][0] == min(25, len(every)) * (min(25, len(every)) - 1) // 2
    assert all(r.violations == 0 for r in galois.check_laws(ctx, some).collect())


@pytest.mark.parametrize("seed", [2, 6, 8, 15, 17])
def test_pseudo_closed_sets_agree(spark, seed):
    """From generators, from the definition, and in lectic order on the driver."""
    objects = random_objects(seed)
    m = mine_closed(context(spark, objects), 1 + seed % 2)
    n = m.encoded.n
    tidy = lambda df: sorted((tuple(r["items"]), tuple(r["closure"]), r.support) for r in df.collect())
    found = tidy(rules.pseudo_closed(m.generators, n))
    assert found == tidy(rules.pseudo_closed_by_definition(m.closed, n))
    lectic = rules.pseudo_closed_lectic([(frozenset(r["items"]), r.support) for r in m.closed.collect()], n)
    assert [f[:2] for f in found] == sorted((tuple(sorted(p)), tuple(sorted(c))) for p, c in lectic)
    assert rules.check_lossless(m, 0.5).count() == 0


def test_each_level_is_closed_before_the_next(spark):
    """Two passes a level: a closing record follows each counted level, and the next level's count comes after it."""
    run = baselines.closed_each_level(context(spark, random_objects(8)), 2)[1]
    kinds = [r["level"] for r in run.records]
    counted = [k for k in kinds if k]
    assert kinds == [x for k in counted for x in ((k, 0) if k <= len(run.levels) else (k,))] and run.passes == run.records[-1]["pass"]


def test_heavy_objects(spark, monkeypatch):
    """Pairs of objects that are dealt into parts, and levels too large for the driver."""
    r = random.Random(3)
    objects = {o: sorted({f"i{r.randrange(30):02d}" for _ in range(25)}) for o in range(12)}
    wanted = {",".join(s): n for s in combinations(sorted({i for x in objects.values() for i in x}), 2) if (n := sum(set(s) <= set(x) for x in objects.values())) >= 5}
    monkeypatch.setattr(support, "HEAVY", 4)
    encoded = context(spark, objects).encode(5)
    assert rows(encoded.decode(support.count_pairs(encoded)), "itemset", "support") == wanted
    every = mine_closed(context(spark, objects), 5).itemsets().collect()
    monkeypatch.setattr(miner, "PROPOSED", 3)
    assert sorted(mine_closed(context(spark, objects), 5).itemsets().collect()) == sorted(every)


def test_bitmaps_are_chosen_for_many_objects(spark, monkeypatch):
    objects = random_objects(8)
    assert support.choose(context(spark, objects).encode(2)) == "words"
    monkeypatch.setattr(support, "BITMAP_OBJECTS", 3)
    assert support.choose(context(spark, objects).encode(2)) == "bitmap"
    assert rows(mine_closed(context(spark, objects), 2).itemsets(), "itemset", "support") == closed(objects, 2)


def test_only_frequent_counts_reach_the_driver(spark):
    encoded = context(spark, {o: ["a", "b"] if o < 3 else ["a", "c"] for o in range(10)}).encode(3)
    found = support.count_local(encoded, [(0, 1), (0, 2), (1, 2)])
    assert found == {(0, 1): 3, (0, 2): 7}


def test_numbered_rows(spark):
    """One number after another over many ranges, ties included, and none for an empty table."""
    values = [random.Random(1).randrange(50) for _ in range(500)]
    df = spark.createDataFrame([(v,) for v in values], "v int").repartition(9)
    got = sorted((r.place, r.v) for r in storage.numbered(df, "t", "v").collect())
    assert [p for p, _ in got] == list(range(500)) and [v for _, v in got] == sorted(values)
    assert storage.numbered(df.limit(0), "t", "v").count() == 0


def test_many_items_are_numbered_by_name(spark, monkeypatch):
    from itemlattice.plans import context as plans

    objects = random_objects(8)
    wanted = sorted(mine_closed(context(spark, objects), 2).itemsets().collect())
    monkeypatch.setattr(plans, "LOCAL_SETS", 0)
    encoded = context(spark, objects).encode(2)
    assert encoded.known is None and [r["item"] for r in encoded.items.orderBy("item_id").collect()] == sorted(r["item"] for r in encoded.items.collect())
    assert sorted(mine_closed(context(spark, objects), 2).itemsets().collect()) == wanted


def test_stored_tables_go(spark):
    """What a scratch has stored goes at its end, but for what is kept; ``clear`` takes the tables out of the catalog."""
    before = {t.name for t in spark.catalog.listTables()}
    with storage.scratch(spark):
        gone = storage.stored(spark.range(3).toDF("x"), "gone")
        kept = storage.stored(gone, "kept", keep=True)
    assert kept.count() == 3
    with pytest.raises(Exception, match="(?i)path|exist"):
        spark.read.parquet(gone.inputFiles()[0] if gone.inputFiles() else "/nowhere").count()
    mine_closed(context(spark, random_objects(8)), 2).itemsets().count()
    assert {t.name for t in spark.catalog.listTables()} - before
    storage.clear(spark)
    assert not {t.name for t in spark.catalog.listTables()} & {t.name for t in spark.catalog.listTables() if t.name.startswith("words_")}


def test_no_local_folder_on_a_cluster(spark):
    class Conf:
        get = staticmethod(lambda *_: None)

    class Cluster:
        conf = Conf

        class sparkContext:  # noqa: N801
            master = "yarn"
            getCheckpointDir = staticmethod(lambda: None)

    with pytest.raises(ValueError, match="share"):
        storage.shared_dir(Cluster)


def test_prefix_tree():
    sets = [(1, [0, 2]), (2, [2]), (3, [0, 1, 2]), (4, [3])]
    assert sorted(contained(prefix_tree(sets), [0, 2, 5])) == [1, 2]
    assert sorted(contained(prefix_tree(sets), [0, 1, 2, 3])) == [1, 2, 3, 4]
    assert not list(contained(prefix_tree(sets), []))
