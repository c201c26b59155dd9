"""The pipeline on awkward and empty tables and on the smallest given ones; queries against their SQL."""

from __future__ import annotations

import os

import pytest

import corpus_pipeline
from itemlattice.llm import registry
from tests.llm.data import awkward, empty


def write(spark, at, docs):
    docs.write.parquet(f"{at}/documents.parquet")
    spark.createDataFrame([(1, 1, 0), (None, 0, 0)], "doc_id long, quality int, toxic int").write.parquet(f"{at}/labels.parquet")
    return str(at)


@pytest.mark.parametrize("make", [awkward, empty])
def test_stages(spark, tmp_path, make):
    sf_dir = write(spark, tmp_path, make(spark))
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    columns = docs.columns
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        before = docs.count()
        stage(spark, docs, sf_dir).write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        assert k == len(corpus_pipeline.STAGES) - 1 or docs.columns == columns
        assert name == "mix" or docs.count() <= before
    assert (docs.count() == 0) == (make is empty)


def test_stages_against_brute_force(spark, sf_dir):
    """What each stage keeps of the smallest tables, from its own input, by other means."""
    import hashlib
    import re
    from collections import Counter

    import numpy as np
    from itemlattice import _tokenizer_assets
    import tiktoken

    from itemlattice.llm import byte_bpe, quality_cnn, source_mix
    from tests.llm.test_operators import kept_by_brute_force

    read = lambda df: {r.doc_id: r.text for r in df.select("doc_id", "text").collect()}
    docs, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    stages = dict(corpus_pipeline.STAGES)
    given = read(docs)
    scores = dict(zip(given, quality_cnn.train(docs, labels).scores([(t or "").encode() for t in given.values()]).tolist(), strict=True))
    good = stages["quality"](spark, docs, sf_dir)
    now = read(good)
    assert now.keys() == {d for d, s in scores.items() if s >= 0.3}
    first = stages["exact_copies"](spark, good, sf_dir)
    best: dict = {}
    for d, t in sorted(now.items(), key=lambda x: (-len(x[1] or ""), x[0])):
        best.setdefault(re.sub(r"[\x20\x09-\x0D]", "", t or ""), d)
    now = read(first)
    assert now.keys() == set(best.values())
    near = stages["near_copies"](spark, first, sf_dir)
    assert read(near).keys() == kept_by_brute_force([(d, t or "") for d, t in sorted(now.items())])
    planned = {r.doc_id: r.repeats + (r.part > 0) for r in source_mix.mix(near, cut=False).collect()}
    mixed = stages["mix"](spark, near, sf_dir)
    assert Counter(r.doc_id for r in mixed.collect()) == +Counter(planned)
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), special_tokens={})
    wanted: Counter = Counter()
    for r in mixed.collect():
        ids = np.array(library.encode_ordinary(r.text or ""), "<u4")
        wanted[r.doc_id, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256((r.text or "").encode()).hexdigest()] += 1
    assert Counter(map(tuple, stages["tokens"](spark, mixed, sf_dir).collect())) == wanted


def test_run(spark, sf_dir):
    got = corpus_pipeline.run(spark, sf_dir).collect()
    again = corpus_pipeline.run(spark, sf_dir).collect()
    assert len(got) > 100 and sorted(map(tuple, got)) == sorted(map(tuple, again))


@pytest.mark.parametrize("name", sorted(registry.collect("ORACLES")))
def test_query_against_sql(spark, sf_dir, name):
    import duckdb

    db = duckdb.connect()
    for t in ("documents", "labels", "conversations"):
        path = f"{sf_dir}/{t}.parquet"
        db.sql(f"CREATE VIEW {t} AS SELECT * FROM '{path + '/*.parquet' if os.path.isdir(path) else path}'")
    df, wanted = registry.collect("QUERIES")[name](spark, sf_dir), db.sql(registry.collect("ORACLES")[name])
    assert sorted(df.columns) == sorted(wanted.columns)
    order = sorted(df.columns)
    assert sorted(tuple(r[c] for c in order) for r in df.collect()) == sorted(tuple(r[wanted.columns.index(c)] for c in order) for r in wanted.fetchall())
