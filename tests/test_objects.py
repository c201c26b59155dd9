"""Contexts of whole objects: the same as contexts of pairs, without a table of pairs."""

from __future__ import annotations

import pytest

from itemlattice import queries
from itemlattice.operators import baselines, support, tiles
from itemlattice.operators.miner import mine_closed
from itemlattice.plans import storage
from itemlattice.plans.context import Context, ObjectContext
from tests.helpers import closed, context, rows
from tests.test_tiles import many_objects


@pytest.mark.parametrize("repeated", [False, True])
@pytest.mark.parametrize("tiled", [False, True])
def test_objects_against_brute_force(spark, monkeypatch, repeated, tiled):
    """Nulls, empty arrays, items and rows that repeat, and an object whose items come in several rows."""
    monkeypatch.setattr(tiles, "TILED_ROWS", -1 if tiled else 1 << 60)
    objects = many_objects(6)
    given = [(o, [*x, None, x[0]]) for o, x in objects.items()] + [(None, ["i1"]), (5_000, []), (5_001, None), (5_002, [None])]
    if repeated:
        given += [(0, ["i8"]), (7, []), (14, objects[14]), (9_000, ["i2"]), (9_000, ["i2", "i3"])]
        objects = objects | {0: sorted({*objects[0], "i8"}), 9_000: ["i2", "i3"]}
    context = ObjectContext(spark.createDataFrame(given, "oid long, items array<string>").repartition(3), "test")
    assert context.n == len(objects)
    assert sorted((r.oid, r["item"]) for r in context.pairs.collect()) == sorted((o, i) for o, x in objects.items() for i in x)
    assert sorted(r.oid for r in context.positions.collect()) == sorted(objects)
    assert context.positions.select("pos").distinct().count() == len(objects)
    m = mine_closed(context, 9, closing="count")
    assert ("tiles" in m.encoded.__dict__) == tiled
    assert rows(m.itemsets(), "itemset", "support") == closed(objects, 9)


def test_run_times_stores_no_pairs(spark, sf_dir, monkeypatch):
    """Neither pairs nor cells are written, and nothing that was written stays."""
    paths, made = [], storage.new_path
    monkeypatch.setattr(storage, "new_path", lambda s, name: paths.append(made(s, name)) or paths[-1])
    monkeypatch.setitem(queries.SWEEPS, "c20", ("census20", (0.5,), *queries.SWEEPS["c20"][2:]))
    assert queries.QUERIES["run_times"](spark, sf_dir).count() == 2
    assert paths and not [p for p in paths if "/cells-" in p or "-pairs-" in p]
    assert not [p for p in paths if spark._jvm.java.io.File(p.removeprefix("file://")).exists()]


def test_census_objects_are_the_pairs(spark, sf_dir):
    a = ObjectContext(queries.workloads.census20_objects(spark, sf_dir), "a").pairs
    b = Context(queries.workloads.census20(spark, sf_dir), "b").pairs
    assert a.exceptAll(b).count() == b.exceptAll(a).count() == 0 < b.count()


@pytest.mark.parametrize(("repeated", "tiled"), [(False, True), (True, False)])
def test_parts_against_contexts_of_their_own(spark, monkeypatch, repeated, tiled):
    """Parts count on the whole context's tables what contexts of their items alone give: objects, supports, closures, costs."""
    monkeypatch.setattr(tiles, "TILED_ROWS", -1 if tiled else 1 << 60)
    objects = {o: [f"{'abc'[int(i[1]) % 3]}={i}" for i in x] for o, x in many_objects(8, 200).items()}
    objects |= {5_000: ["a=i0"], 5_001: ["c=i8"], 5_002: ["c=a=i0"]}
    given = [(o, [*x, None]) for o, x in objects.items()] + [(None, ["a=i0"]), (6_000, []), (6_001, None)]
    if repeated:
        given += [(5_001, ["b=i1"]), (5_001, ["b=i1", "b=i4"]), (6_000, []), (9_000, ["c=i2"]), (9_000, [])]
        objects = objects | {5_001: ["b=i1", "b=i4", "c=i8"], 9_000: ["c=i2"]}
    whole = ObjectContext(spark.createDataFrame(given, "oid long, items array<string>").repartition(3), "test")
    parts = whole.parts({"a": ["a"], "ab": ["a", "b"], "none": ["d"], "abc": ["a", "b", "c"]}, 0.05)
    support.prepare(parts["abc"].within)
    for name, part in parts.items():
        own = {o: kept for o, x in objects.items() if (kept := [i for i in x if i[0] in name and name != "none"])}
        assert part.n == len(own) == part.positions.count()
        assert sorted(part.pairs.collect()) == sorted((o, i) for o, x in own.items() for i in x)
        for minsup in (0.05, 0.01) if name == "ab" else (0.05,):  # the second is below what the whole context is encoded for
            m, alone = mine_closed(part, minsup, closing="count"), mine_closed(context(spark, own), minsup, closing="count")
            assert m.encoded.min_count == alone.encoded.min_count and m.run.counted == alone.run.counted and m.run.passes == alone.run.passes
            assert rows(m.itemsets(), "itemset", "support") == rows(alone.itemsets(), "itemset", "support")
        shared = "tiles" if tiled else "words"
        assert part.encode(0.05).made(shared) == (name != "none") and not part.encode(1).made(shared)


def test_sweep_scale_stores_orders_once(spark, sf_dir, monkeypatch):
    """No pairs or cells of any width are written; one encoded table serves all widths, and nothing that was written stays."""
    paths, made = [], storage.new_path
    monkeypatch.setattr(storage, "new_path", lambda s, name: paths.append(made(s, name)) or paths[-1])
    monkeypatch.setattr(queries, "WIDTHS", (3, 5))
    monkeypatch.setattr(tiles, "TILED_ROWS", -1)
    got = {(r.workload, r.run): r.sets for r in queries.QUERIES["sweep_scale"](spark, sf_dir).collect()}
    for w in (3, 5):
        alone = Context(queries.workloads.census_width(spark, sf_dir, w), "alone")
        assert got[f"w{w}", "generator_first"] == mine_closed(alone, 0.1).closed.count() and got[f"w{w}", "apriori"] == baselines.apriori(alone, 0.1).sets().count()
    own = [p for p in paths if "/alone" not in p][: [k for k, p in enumerate(paths) if "/alone" in p][0]]
    assert sum("-objects-" in p for p in own) == 1 and sum("/tiles-" in p or "/words-" in p for p in own) == 1
    assert not [p for p in own if "/cells-" in p or "-pairs-" in p]
    assert not [p for p in own if spark._jvm.java.io.File(p.removeprefix("file://")).exists()]


def test_lines_are_not_multiplied(spark, sf_dir):
    """An order's suppliers and brands are counted without a row for each line and count, and as SQL counts them."""
    from pyspark.sql import functions as F

    found = queries.workloads.census_rows(spark, sf_dir)
    assert "Expand" not in found._jdf.queryExecution().executedPlan().toString()
    part = queries.table(spark, sf_dir, "part")
    lines = queries.table(spark, sf_dir, "lineitem").join(part, F.col("l_partkey") == F.col("p_partkey")).groupBy("l_orderkey").agg(F.count_distinct("l_suppkey"), F.count_distinct("p_brand"))
    assert sorted(found.select("l_orderkey", "ns", "nb").dropna().collect()) == sorted(lines.collect())
