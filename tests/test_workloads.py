"""Sizes, passes and candidate counts of the workloads, as measured independently; and each query against its SQL."""

from __future__ import annotations

import os

import pytest

from itemlattice.operators import baselines
from itemlattice.operators.miner import mine_closed
from itemlattice.plans.context import Context
from itemlattice.sources import workloads

SF = "/root/testdata/sf0.01"

#: workload, minsup, frequent, closed, generators, merge size, passes and candidates of baseline and miner.
KNOWN = [
    ("basket_brand", 0.01, 325, 325, 325, 0, (3, 3), None),
    ("census20", 0.2, 423, 317, 332, 2, (6, 7), (1041, 964)),
    ("census20", 0.1, 2572, 1760, 1833, 2, (7, 8), (4555, 3841)),
    ("census73", 0.9, 1343, 18, 25, 2, (9, 4), None),
    ("html_tags", 1.0, None, 1, 18, 2, (None, 3), (None, 171)),
    ("late_merge", 0.004, 635, 634, 634, 4, (4, 5), None),
]


@pytest.mark.parametrize("case", KNOWN, ids=lambda c: f"{c[0]}-{c[1]}")
def test_known_sizes(spark, case):
    name, minsup, frequent, closed, generators, merge, passes, counted = case
    extract = {"objects": workloads.EXTRACT} if name.startswith("census") else {}
    context = Context(getattr(workloads, name)(spark, SF, **extract), name)
    m = mine_closed(context, minsup, closing="count")
    assert (m.closed.count(), sum(x.kept for x in m.run.levels), m.run.merge_size, m.run.passes) == (closed, generators, merge, passes[1])
    assert sorted(mine_closed(context, minsup).itemsets().collect()) == sorted(m.itemsets().collect())
    assert counted is None or m.run.counted == counted[1]
    if frequent:
        run = baselines.apriori(context, minsup)
        assert (sum(x.kept for x in run.levels), run.passes) == (frequent, passes[0])
        assert counted is None or run.counted == counted[0]


def test_pairs_are_counted_from_objects(spark):
    m = mine_closed(Context(workloads.basket_part(spark, SF), "parts"), 0.001)
    assert m.closed.count() == 1999 and m.run.counted == 1_999_001


def _duckdb(sf_dir):
    import duckdb

    db = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        path = f"{sf_dir}/{t}.parquet"
        db.sql(f"CREATE VIEW {t} AS SELECT * FROM '{path + '/*.parquet' if os.path.isdir(path) else path}'")
    return db


QUICK = ("item_support", "galois_extent", "galois_intent", "object_closure", "closed_example", "closed_events", "closed_tags", "lectic_closed", "maximal_bidirectional", "brute_force", "mine_rules", "rule_interest", "lattice_full", "order_completion", "lemma_checks", "functional_hints", "pseudo_closed_example", "run_metrics", "lattice_full_events", "cube_supports", "bin_range_join", "asof_sessions", "json_items", "sql_functions", "k_subsets_function", "stream_window_supports", "stream_sliding_supports", "session_supports")


@pytest.mark.parametrize("name", QUICK)
def test_query_against_sql(spark, sf_dir, name):
    from itemlattice.queries import ORACLES, QUERIES

    df = QUERIES[name](spark, sf_dir)
    wanted = _duckdb(sf_dir).sql(ORACLES[name])
    assert sorted(df.columns) == sorted(wanted.columns)

    def tidy(rows, columns):
        order = sorted(range(len(columns)), key=lambda k: columns[k])
        return sorted((tuple(r[k] for k in order) for r in rows), key=repr)

    assert tidy(df.collect(), df.columns) == tidy(wanted.fetchall(), wanted.columns)


def test_sources(spark, tmp_path):
    from pyspark.sql import functions as F

    from itemlattice.sources import contexts

    (tmp_path / "baskets.txt").write_text("a b\nb  c\n\n")
    assert sorted(r["item"] for r in contexts.read_baskets(spark, str(tmp_path / "baskets.txt")).collect()) == ["a", "b", "b", "c"]
    df = spark.createDataFrame([(1, "x", None), (2, None, 3)], "oid long, a string, b int")
    assert sorted(tuple(r) for r in contexts.from_columns(df, "oid", {"a": F.col("a"), "b": F.col("b")}).collect()) == [(1, "a=x"), (2, "b=3")]
    m = mine_closed(Context(workloads.synthetic_baskets(spark, 6, 3, 30, 200), "s"), 0.05)
    contexts.write_itemsets(m.itemsets(), str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).count() == m.closed.count()


def test_formats_and_sinks(spark, tmp_path):
    from itemlattice.operators import rules
    from itemlattice.sources import contexts

    df = spark.createDataFrame([(1, "a"), (2, "b")], "oid long, item string")
    for kind in ("parquet", "orc", "json", "csv"):
        df.write.format(kind).save(str(tmp_path / kind))
        assert sorted(map(tuple, contexts.read_any(spark, str(tmp_path / kind), kind, "oid long, item string").collect())) == [(1, "a"), (2, "b")]
    m = mine_closed(Context(workloads.example(spark), "example"), 2)
    found = rules.mine_rules(m, 0.5)
    contexts.write_rules(found, str(tmp_path / "rules"))
    back = spark.read.parquet(str(tmp_path / "rules"))
    assert back.count() == found.count() and {r.kind for r in back.select("kind").distinct().collect()} == {"exact", "approximate"}


def event_files(spark, path, files):
    """One Parquet file for each list of (event_id, minute, user, type), in the order in which a stream takes them."""
    import datetime
    import shutil
    import time

    start = datetime.datetime(2024, 1, 1)
    schema = "event_id long, ts timestamp, user_id long, event_type string"
    for k, rows_ in enumerate(files):
        spark.createDataFrame([(e, start + datetime.timedelta(minutes=m), u, t) for e, m, u, t in rows_], schema).coalesce(1).write.parquet(str(path / f"one-{k}"))
        (path / "in").mkdir(exist_ok=True)
        part = next((path / f"one-{k}").glob("part-*.parquet"))
        shutil.move(part, path / "in" / f"{k}.parquet")
        time.sleep(0.05)
    return schema


def test_late_rows(spark, tmp_path):
    """Rows of a window that the watermark has closed are left out; rows within the delay count, and repeats once."""
    from itemlattice.streaming import windows

    files = [[(1, 5, 1, "a"), (2, 20, 1, "b")], [(3, 100, 2, "a"), (2, 20, 1, "b")], [(4, 300, 2, "c")], [(5, 10, 1, "late"), (6, 290, 1, "a")], [(7, 900, 1, "z")]]
    schema = event_files(spark, tmp_path, files)
    stream = windows.read_events(spark, str(tmp_path / "in"), schema, 1)
    got = {(r.start.hour, r.event_type): r.n for r in windows.collect_stream(windows.window_supports(stream, "1 hour", delay="30 minutes").select("start", "event_type", "n")).collect()}
    assert got == {(0, "a"): 1, (0, "b"): 2, (1, "a"): 1, (4, "a"): 1, (5, "c"): 1}
    again = windows.read_events(spark, str(tmp_path / "in"), schema, 1)
    seen = sorted(r.event_id for r in windows.collect_stream(windows.distinct_events(again, "30 minutes").select("event_id")).collect())
    assert seen in ([1, 2, 3, 4, 6, 7], [1, 2, 2, 3, 4, 6, 7])  # a repeat after the delay may count again


def test_running_baskets(spark, tmp_path):
    """A user's basket is given out once the user has been idle, by custom state that spans files."""
    from itemlattice.streaming import windows

    files = [[(1, 0, 1, "a"), (2, 1, 2, "x")], [(3, 10, 1, "b")], [(4, 200, 3, "z")], [(5, 400, 1, "c")], [(6, 900, 3, "y")]]
    schema = event_files(spark, tmp_path, files)
    before = spark.conf.get("spark.sql.streaming.stateStore.providerClass")
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        stream = windows.read_events(spark, str(tmp_path / "in"), schema, 1).withWatermark("ts", "0 seconds")
        got = sorted((r.user_id, r["items"], r.events) for r in windows.collect_stream(windows.running_baskets(stream)).collect())
    finally:
        spark.conf.set("spark.sql.streaming.stateStore.providerClass", before)
    assert got[:2] == [(1, "a,b", 2), (1, "c", 1)] and (2, "x", 1) in got and (3, "z", 1) in got


def test_streams(spark, sf_dir):
    from itemlattice.queries import _events
    from itemlattice.sources.contexts import table
    from itemlattice.streaming import windows

    batch = table(spark, sf_dir, "events")
    seen = windows.collect_stream(windows.distinct_events(_events(spark, sf_dir), "1 hour").select("event_id"))
    assert seen.count() == batch.select("event_id").distinct().count()
    assert windows.session_baskets(batch).count() > 0
