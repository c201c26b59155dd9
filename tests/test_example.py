"""The worked example with its intermediate tables, and the two examples of pruning."""

from __future__ import annotations

from pyspark.sql import functions as F

from itemlattice.operators import baselines, candidates, derive, lattice, rules
from itemlattice.operators.miner import mine_closed
from itemlattice.sources.workloads import EXAMPLE
from tests.helpers import context


def shown(m, df):
    return {r.itemset: r.support for r in m.encoded.decode(df).collect()}


def test_levels_and_result(spark):
    m = mine_closed(context(spark, EXAMPLE), 2)
    levels = [shown(m, x.sets) for x in m.run.levels]
    assert levels == [{"A": 3, "B": 4, "C": 4, "E": 4}, {"A,B": 2, "A,E": 2, "B,C": 3, "C,E": 3}]
    assert (m.run.merge_size, m.run.passes, m.run.counted) == (2, 3, 11)
    assert shown(m, m.closed) == {"A,C": 3, "B,E": 4, "C": 4, "A,B,C,E": 2, "B,C,E": 3}
    named = {tuple(sorted(r["items"])): len(r["closure"]) for r in m.generators.collect()}
    assert len(named) == 8 and sorted(named.values()) == [1, 2, 2, 2, 3, 3, 4, 4]
    run = baselines.apriori(context(spark, EXAMPLE), 0.4)
    assert (sum(x.kept for x in run.levels), run.passes, run.counted) == (15, 4, 16)


def test_prune_examples(spark):
    def table(rows):
        return spark.createDataFrame(rows, "items array<int>, support long").withColumn("id", F.xxhash64("items")).select("id", "items", "support")

    sets = table([([0, 1], 3), ([0, 2], 2)])
    joined = candidates.join_prefix(sets, 2)
    assert [r["items"] for r in joined.collect()] == [[0, 1, 2]]
    assert candidates.subset_check(joined, sets, 2).first().min_sub is None  # BC is missing
    sets = table([([0, 1], 3), ([0, 2], 2), ([1, 2], 3)])
    assert candidates.subset_check(candidates.join_prefix(sets, 2), sets, 2).first().min_sub == 2  # ABC of support 2 falls for AC


def test_rules(spark):
    m = mine_closed(context(spark, EXAMPLE), 2)
    n = m.encoded.n
    sets = derive.frequent(m.closed)
    for minconf, every, reduced, covers in ((0, 50, 7, 5), (0.5, 50, 7, 5), (0.7, 23, 3, 3), (0.9, 14, 0, 0)):
        assert rules.valid_rules(sets, minconf).count() == every
        assert rules.approx_reduced(m.closed, minconf).count() == reduced
        assert rules.approx_reduced(m.closed, minconf, covers_only=True).count() == covers
    assert rules.exact(rules.valid_rules(sets, 0)).count() == 14
    pseudo = rules.pseudo_closed(m.generators, n)
    assert shown(m, pseudo) == {"A": 3, "B": 4, "E": 4}
    lectic = rules.pseudo_closed_lectic([(frozenset(r["items"]), r.support) for r in m.closed.collect()], n)
    assert {frozenset(r["items"]) for r in pseudo.collect()} == {p for p, _ in lectic}
    assert rules.check_lossless(m, 0.5).count() == 0
    implied = rules.entails(rules.exact_basis(pseudo), rules.approx_reduced(m.closed, 0), rules.valid_rules(sets, 0)).collect()
    assert len(implied) == 50 and all(abs(r.implied_confidence - r.support / r.antecedent_support) < 1e-12 for r in implied)
    assert rules.valid_rules(sets, 0.9, empty_antecedent=True, n=n).count() == 14


def test_lattice(spark):
    m = lattice.full(context(spark, EXAMPLE))
    assert shown(m, m.closed) == {"": 5, "C": 4, "A,C": 3, "B,E": 4, "A,C,D": 1, "B,C,E": 3, "A,B,C,E": 2, "A,B,C,D,E": 0}
    assert lattice.covers(m.closed).count() == 10 < lattice.order(m.closed).count()
    two = mine_closed(context(spark, EXAMPLE), 2)
    assert lattice.check_duality(two.encoded, two.closed).count() == 0
    best = {r.oid: r.itemset for r in lattice.assign(two.encoded, two.closed).collect()}
    assert best == {1: "A,C", 2: "B,C,E", 3: "A,B,C,E", 4: "B,E", 5: "A,B,C,E"}
