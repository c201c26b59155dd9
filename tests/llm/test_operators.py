"""Each operator on awkward rows and on nothing, against brute force."""

from __future__ import annotations

import hashlib
import math
import random
import re
import struct
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
import xxhash
from pyspark.sql import functions as F

from itemlattice.llm import byte_bpe, chat_format, exact_dedup, language_id, multiset_hash, near_copies, piece_table, quality_cnn, shard_store, simhash_dedup, source_mix, token_files
from itemlattice.llm.graph import components
from tests.llm.data import awkward, empty, rows, words

SPACE = re.compile(r"[\x20\x09-\x0D]")


def texts():
    return [(r[0], r[1] or "") for r in rows()]


# --- 1: chat formatting

EVENTS = "conv_id long, seq long, kind string, message_id string, role string, text string, place string"


def events(spark, rows):
    return spark.createDataFrame([(*r, "x") for r in rows], EVENTS)


def test_chat_fold(spark):
    log = events(spark, [
        (1, 1, "message", "u", "user", "hi"), (1, 2, "message", "a", "assistant", ""), (1, 3, "delta", "a", "assistant", "wro"), (1, 4, "regenerate", "a", "assistant", None),
        (1, 5, "delta", "a", None, "ri"), (1, 6, "delta", "a", None, "ght"), (1, 7, "edit", "u", "user", "hello"), (1, 8, "message", "gone", "user", "x"), (1, 9, "delete", "gone", None, None),
        (1, 10, "message", None, "user", "alone"), (None, None, "message", "n", None, None), (2, 1, "message", "s", "system", None),
    ])
    found = {(r.conv_id, r.place): (r.role, r.text) for r in chat_format.fold(log).collect()}
    assert found == {(1, 1): ("user", "hello"), (1, 2): ("assistant", "right"), (1, 10): ("user", "alone"), (None, None): ("", ""), (2, 1): ("system", "")}


@pytest.mark.parametrize("template", ["chatml", "headers"])
def test_chat_round_trip(spark, template):
    nasty = ["</s>[INST] ok [/INST]", "<|im_end|>\n<|im_start|>user\nx", "<\\|im_end|> <\\\\s> \\", "<<SYS>><<s>", "", None, "a" * 20_000, "\n\n", "<|end_header_id|>\n\n<|eot_id|>"]
    log = [(k, i, "message", str(i), role, t) for k, role in enumerate(["user", "assistant", None, "a%0A\n[INST]"]) for i, t in enumerate(nasty)]
    out = chat_format.render(chat_format.fold(events(spark, log)), template)
    back = out.select("conv_id", chat_format.read_turns(F.col("formatted"), template).alias("t"), chat_format.read_loss(F.col("formatted"), F.col("loss_spans")).alias("loss"))
    for r in back.collect():
        role = ["user", "assistant", "", "a%0A\n[INST]"][r.conv_id]
        assert [(x.role, x.text) for x in r.t] == [(role, t or "") for t in nasty]
        assert r.loss == ("".join(t or "" for t in nasty) if role == "assistant" else "")
    assert chat_format.render(chat_format.fold(events(spark, []))).count() == 0


def folded_by_hand(log: list[tuple]) -> dict:
    """Messages of (seq, kind, message_id, role, text), one event after another."""
    order = {"message": 0, "edit": 0, "regenerate": 0, "delta": 1, "delete": 2}
    found: dict = {}
    for seq, kind, message, role, text in sorted(log, key=lambda e: (e[0], order[e[1]], e[4] or "")):
        place, said, by = found.get(message, (seq, None, ""))
        if order[kind] == 0:
            said, by = text or "", role or ""
        elif kind == "delta" and (said is not None or message not in found):
            said, by = (said or "") + (text or ""), by or role or ""
        elif kind == "delete":
            said = None
        found[message] = (place, said, by)
    return {p: (r, t) for p, t, r in found.values() if t is not None}


@pytest.mark.parametrize("seed", range(3))
def test_chat_fold_against_brute_force(spark, seed):
    """Random logs with a start for every message; no deltas follow a deletion before the next start."""
    r, logs = random.Random(seed), {}
    for conv in range(8):
        log, live = [], {}
        for seq in range(1, 60):
            message = r.choice("abcdef")
            kind = r.choice(["edit", "regenerate", "delta", "delta", "delete"]) if live.get(message) else "message"
            live[message] = kind != "delete"
            log.append((seq, kind, message, r.choice(["user", "assistant"]) if kind != "delta" else None, r.choice(["", "x", "hey ", "</s>", None])))
        logs[conv] = log
    rows_ = [(conv, *e) for conv, log in logs.items() for e in log]
    r.shuffle(rows_)
    got = {(x.conv_id, x.place): (x.role, x.text) for x in chat_format.fold(events(spark, rows_)).collect()}
    assert got == {(conv, p): said for conv, log in logs.items() for p, said in folded_by_hand(log).items()}


def test_chat_log_gives_its_turns_back(spark):
    said = [(c, t, role, text) for c in range(3) for t, (role, text) in enumerate([("user", "hello"), ("assistant", "é日本🎉!"), (None, None), ("assistant", ""), ("user", "a"), ("tool", "<s>"), ("assistant", "x" * 3001)])]
    conv = spark.createDataFrame([*said, (0, 0, "user", "hello"), (None, None, None, None)], "conv_id long, turn long, role string, text string")
    log = chat_format.as_log(conv)
    assert {r.kind for r in log.select("kind").distinct().collect()} == {"message", "delta", "edit", "regenerate", "delete"}
    plain, folded = (sorted((r.conv_id, r.formatted, r.n_turns) for r in chat_format.render(chat_format.fold(e)).collect() if r.conv_id is not None) for e in (chat_format.as_events(conv), log))
    assert plain == folded and len(folded) == 3


def test_chat_repeated_rows(spark):
    conv = spark.createDataFrame([(1, 0, "user", "a"), (1, 0, "user", "a"), (1, None, None, None)], "conv_id long, turn long, role string, text string")
    assert chat_format.render(chat_format.fold(chat_format.as_events(conv))).first().n_turns == 3


# --- 2: exact copies


def test_exact_dedup(spark):
    got = exact_dedup.dedup(awkward(spark)).collect()
    assert len(got) == len(rows())
    groups = defaultdict(list)
    for d, t in texts():
        groups[SPACE.sub("", t)].append((-len(t), d is None, d))
    by = defaultdict(list)
    for r in got:
        by[r.digest.hex() if isinstance(r.digest, bytes) else bytes(r.digest).hex()].append(r)
    for t, own in groups.items():
        found = by[hashlib.sha256(t.encode()).hexdigest()]
        keep = min(own, key=lambda x: (x[0], x[1], x[2] or 0))[2]
        assert {r.keep_id for r in found} == {keep} and {r.group_size for r in found} == {len(own)}
        assert sum(r.kept for r in found) == 1
    kept = exact_dedup.keep_first(awkward(spark))
    assert kept.count() == len(groups) and kept.columns == awkward(spark).columns
    assert exact_dedup.dedup(empty(spark)).count() == 0 and exact_dedup.keep_first(empty(spark)).count() == 0


def test_exact_dedup_index_is_persistent(spark, tmp_path):
    index = exact_dedup.DigestIndex(spark, f"file://{tmp_path}/index")
    df = spark.createDataFrame([(1, "a b"), (2, "c")], "doc_id long, text string")
    assert {r.doc_id for r in index.ingest(exact_dedup.digests(df)).collect() if r.kept} == {1, 2}
    again = exact_dedup.DigestIndex(spark, f"file://{tmp_path}/index")
    more = spark.createDataFrame([(3, "ab"), (4, "d"), (5, "d")], "doc_id long, text string")
    got = {r.doc_id: (r.kept, r.keep_id) for r in again.ingest(exact_dedup.digests(more)).collect()}
    assert got == {3: (False, 1), 4: (True, 4), 5: (False, 4)}
    assert again.read().count() == 3


def test_exact_dedup_batch_again(spark, tmp_path):
    """A batch that is taken again gets its answer again and appends nothing; its digests count against other batches."""
    index = exact_dedup.DigestIndex(spark, f"file://{tmp_path}/index")
    df = exact_dedup.digests(spark.createDataFrame([(1, "a b"), (2, "c"), (3, "c")], "doc_id long, text string"))
    first, again = (sorted((r.doc_id, r.keep_id, r.kept) for r in index.ingest(df, "one").collect()) for _ in range(2))
    assert first == again == [(1, 1, True), (2, 2, True), (3, 2, False)] and index.read().count() == 2
    assert not any(r.kept for r in index.ingest(df, "two").collect()) and index.read().count() == 2
    index.close()


def test_exact_dedup_index_grows(spark, tmp_path):
    """Buckets that have outgrown their rows are laid out anew, with one file each, and lose nothing."""
    index = exact_dedup.DigestIndex(spark, f"file://{tmp_path}/index", bucket_rows=4)
    for k, (a, b, new) in enumerate([(0, 20, 20), (100, 250, 150), (200, 350, 100)]):
        df = spark.range(a, b).select(F.col("id").alias("doc_id"), F.col("id").cast("string").alias("text"))
        assert sum(r.kept for r in index.ingest(exact_dedup.digests(df), str(k)).collect()) == new
    again = exact_dedup.DigestIndex(spark, f"file://{tmp_path}/index", bucket_rows=4)
    assert again.buckets == index.buckets == 64 and again.read().count() == 270 and again.version == index.version == 2


@pytest.mark.parametrize("name", ["stay_id", "stay_hash", "stay_rows", "Stay_ID"])
def test_rows_stay_with_any_columns(spark, name):
    """Columns named like working columns pass through the dedup stages."""
    docs = awkward(spark).withColumn(name, F.lit("mine"))
    for keep in (exact_dedup.keep_first, near_copies.keep_one):
        assert {r[name] for r in keep(docs).collect()} == {"mine"}


# --- 3: token files


def test_token_files(spark, tmp_path):
    from itemlattice import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    path = f"file://{tmp_path}/tokens"
    manifest = token_files.write(awkward(spark), path, shard_docs=3)
    assert len(manifest) > 2
    got = token_files.read(spark, path).collect()
    wanted = Counter((d, tuple([*library.encode(t, add_special_tokens=False).ids, 1])) for d, t in texts())
    assert Counter((r.doc_id, tuple(np.frombuffer(r.ids, "<u4").tolist())) for r in got) == wanted
    in_order = sorted(got, key=lambda r: r.start)
    assert [r.doc_id is None for r in in_order][:2] == [True, True]
    ids = [r.doc_id for r in in_order if r.doc_id is not None]
    assert ids == sorted(ids) and [r.start for r in in_order] == np.cumsum([0, *(len(r.ids) // 4 for r in in_order)])[:-1].tolist()
    assert {(r.start, r.ids_crc32) for r in token_files.read_digests(spark, path).collect()} == {(r.start, zlib.crc32(r.ids)) for r in got}
    assert token_files.write(empty(spark), f"file://{tmp_path}/none") == [] and token_files.read(spark, f"file://{tmp_path}/none").count() == 0


def test_pack():
    r = np.random.default_rng(0)
    for n in (0, 1, 3, 4, 5, 1000):
        v = (r.integers(0, 1 << 32, n, dtype=np.uint64) >> r.integers(0, 32, n).astype(np.uint64)).astype("<u4")
        control, data = token_files.pack(v)
        assert len(control) == -(-n // 4) and (token_files.unpack(np.frombuffer(control, np.uint8), np.frombuffer(data, np.uint8))[:n] == v).all()


def test_word_encoder_is_the_library():
    from itemlattice import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library, own, r = Tokenizer.from_file(path), token_files.WordEncoder(open(path).read(), limit=50), random.Random(3)
    alphabet = ["a", "B", "the", " ", "\n", "é", "É", "é", "J̌", "日", "<|endoftext|>", "'s", "'", "1", "23", "!!", "—", "　", "\x1c", "\x85", "\xa0", "×", "÷", "ſ", "İ", "Σ", "🎉", "|", "<"]
    found = ["".join(r.choices(alphabet, k=r.randint(0, 40))) for _ in range(600)]
    for t, ids in zip(found, own.encode([t.encode() for t in found]), strict=True):
        assert ids.tolist() == library.encode(t, add_special_tokens=False).ids, t


# --- 4: shards


def test_shards(spark, tmp_path):
    df = spark.range(4000).select("id", F.sha2(F.col("id").cast("string"), 512).alias("text"))
    store = shard_store.ShardStore(spark, f"file://{tmp_path}/s", df.schema, target_bytes=200_000, base_bytes=1000)
    for k in range(9):
        store.append(df.filter(F.col("id") % 9 == k))
    before = store.manifest()
    assert before[0] == 9 and len(before[1]) == 9
    store.compact()
    version, runs = store.manifest()
    assert len(runs) < 4 and version > 9
    assert store.read().exceptAll(df).count() == 0 and store.read().count() == 4000 == store.read(9).count()
    assert all(n <= 1.5 * store.target for r in runs for _, n in r.files)
    store.vacuum()
    assert store.versions() == [version] and store.read().count() == 4000
    left = [p for p in (tmp_path / "s/data").rglob("*.parquet")]
    assert len(left) == sum(len(r.files) for r in runs)


def test_shards_of_awkward_rows(spark, tmp_path):
    """All rows come back, nulls, repeats and odd names included; an arrival without rows changes nothing."""
    docs = awkward(spark).withColumn("arrival", F.lit("mine"))
    store = shard_store.ShardStore(spark, f"file://{tmp_path}/s", docs.schema, base_bytes=1 << 20)
    for _ in range(4):
        store.append(docs)
    version = store.manifest()[0]
    store.append(docs.limit(0))
    rows_, held = store.manifest()[1], store.read().count()
    assert held == 4 * len(rows()) and len([r for r in rows_ if r.bytes]) >= 4 and store.manifest()[0] <= version + 1
    store.compact()
    want = Counter(map(repr, (tuple(r) for _ in range(4) for r in docs.collect())))
    assert Counter(repr(tuple(r)) for r in store.read().select(*(F.col(f"`{c}`") for c in docs.columns)).collect()) == want and len(store.manifest()[1]) == 1
    none = shard_store.ShardStore(spark, f"file://{tmp_path}/none", docs.schema)
    none.append(docs.limit(0))
    none.compact()
    assert none.read().count() == 0


def test_shards_conflict_and_empty(spark, tmp_path):
    df = spark.createDataFrame([(None, "x")], "id long, text string")
    store = shard_store.ShardStore(spark, f"file://{tmp_path}/s", df.schema)
    assert store.read().count() == 0
    store.append(df)
    with pytest.raises(shard_store.Conflict):
        store._commit(1, [])
    other = shard_store.ShardStore(spark, f"file://{tmp_path}/s", df.schema)
    other.append(df)
    store.append(df)
    assert store.manifest()[0] == 3 and store.read().count() == 3
    gone = store.manifest()[1][0]
    store.merge([gone])
    with pytest.raises(shard_store.Conflict):
        store.merge([gone])


# --- 5: mixing


def water(sizes: dict, weights: dict, budget: float, epochs: float) -> dict:
    target, free, left = {}, set(sizes), budget
    while free:
        total = sum(weights[s] for s in free)
        over = {s for s in free if left * weights[s] / total > epochs * sizes[s]}
        if not over:
            return target | {s: left * weights[s] / total for s in free}
        for s in over:
            target[s] = epochs * sizes[s]
        left -= sum(target[s] for s in over)
        free -= over
    return target


@pytest.mark.parametrize("cut", [True, False])
def test_mix(spark, cut):
    planned = source_mix.mix(awkward(spark), cut=cut)
    got = planned.collect()
    assert len(got) == len(rows())
    sizes = defaultdict(int)
    for r in rows():
        sizes[r[3]] += len([w for w in SPACE.split(r[1] or "") if w])
    names = sorted((s for s in sizes if s is not None)) + [None]
    target = water(sizes, {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}, 1.5 * sum(sizes.values()), 2)
    taken = defaultdict(int)
    for r in got:
        assert r.source_size == sizes[r.source] and abs(r.target - target[r.source]) < 1e-6 and 0 <= r.taken <= 2 * r.size
        taken[r.source] += r.taken
    if cut:
        assert all(abs(taken[s] - target[s]) <= 1 for s in target)
    assert sorted(map(tuple, got), key=repr) == sorted(map(tuple, source_mix.mix(awkward(spark), cut=cut).collect()), key=repr)
    if not cut:
        out = source_mix.materialise(awkward(spark), planned)
        assert out.columns == awkward(spark).columns and out.count() > 0
    assert source_mix.mix(empty(spark)).count() == 0


def test_materialise_takes_what_is_planned(spark):
    """Null sources and ids are themselves, not the name ``-``; columns named like working columns pass through."""
    docs = spark.createDataFrame([(k, words(k, 10 + k), [None, "-", "a"][k % 3], "mine") for k in range(60)] + [(None, words(99, 30), "-", "mine")], "doc_id long, text string, source string, mix_size string")
    planned = source_mix.mix(docs, cut=False)
    wanted = Counter({(r.doc_id, r.source): r.repeats + (r.part > 0) for r in planned.collect()})
    got = source_mix.materialise(docs, planned).collect()
    assert Counter((r.doc_id, r.source) for r in got) == +wanted and {r.mix_size for r in got} == {"mine"}


def test_many_sources_take_weights_in_turn(spark):
    names = [f"s{k:04d}" for k in range(700)]
    df = spark.createDataFrame([(s,) for s in [*names, None]], "source string").repartition(7)
    got = {r.source: r.weight for r in source_mix.repeating_weights(df).collect()}
    assert got == {s: (5.0, 2.0, 1.0)[k % 3] for k, s in enumerate([*names, None])}


@pytest.mark.parametrize("seed", range(5))
def test_water_fill(spark, seed):
    r = random.Random(seed)
    sizes = {f"s{k}": r.randint(0, 1000) for k in range(8)}
    weights = {s: float(r.randint(1, 9)) for s in sizes}
    df = spark.createDataFrame([(s, n, weights[s]) for s, n in sizes.items()], "source string, source_size long, weight double")
    for share in (0.3, 1.5, 3.0):
        budget = share * sum(sizes.values())
        got = {x.source: x.target for x in source_mix.water_fill(df, budget, 2.0).collect()}
        wanted = water(sizes, weights, budget, 2.0)
        assert all(abs(got[s] - wanted[s]) < 1e-6 for s in sizes)


# --- 6: near copies


def simhash(t: str) -> int:
    w = [x for x in SPACE.split(re.sub("[A-Z]", lambda m: m[0].lower(), t)) if x]
    if not w:
        return 0
    hs = [xxhash.xxh64_intdigest(x.encode(), 42) for x in ([" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or [" ".join(w)])]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs))


def test_simhash(spark):
    got = simhash_dedup.near_dedup(awkward(spark)).collect()
    wanted = Counter((d, simhash(t)) for d, t in texts())
    assert Counter((r.doc_id, r.fp[0] % (1 << 64)) for r in got) == wanted
    zero = {r.doc_id for r in got if r.fp[0] == 0}
    assert zero == {4, 5, 6, None} and {r.component_id for r in got if r.fp[0] == 0} == {4}
    kept = near_copies.keep_one(awkward(spark))
    assert kept.columns == awkward(spark).columns
    ids = [r.doc_id for r in kept.collect()]
    assert 0 in ids and not {1, 2, 3} & set(ids) and {8, 9, 10, 11, -5} <= set(ids) and len([i for i in ids if i in (4, 5, 6)]) == 1
    assert simhash_dedup.near_dedup(empty(spark)).count() == 0 and near_copies.keep_one(empty(spark)).count() == 0


@pytest.mark.parametrize(("tile", "hot", "blocks"), [(4, 5, 4), (16, 1000, 5), (512, 4096, 6)])
def test_links_are_all_found(spark, tile, hot, blocks):
    """Clusters of near fingerprints and random ones; small tiles and hot groups split the work, the components stay."""
    r = random.Random(tile)
    fps = {r.getrandbits(64) for _ in range(60)}
    for base in list(fps)[:12]:
        for _ in range(12):
            base ^= 1 << r.randrange(64) | 1 << r.randrange(64)
            fps.add(base)
    fps = sorted(fps)
    signed = [f - (1 << 64) if f >= 1 << 63 else f for f in fps]
    nodes = spark.createDataFrame([(f, [f]) for f in signed], "node long, fp array<long>")
    got = {x.node: x.root for x in components(simhash_dedup.links(nodes, tile=tile, hot=hot, blocks=blocks)).collect()}
    x = np.array(fps, np.uint64)
    label, near = np.arange(len(x)), [np.flatnonzero(np.bitwise_count(x ^ v) <= 3) for v in x]
    while (new := np.array([label[a].min() for a in near])).tolist() != label.tolist():
        label = new
    mine = [got.get(s, s) for s in signed]
    assert len(set(zip(mine, label.tolist(), strict=True))) == len(set(mine)) == len(set(label.tolist()))


def test_tiles_are_skipped_by_population(monkeypatch):
    """Of one group's tile pairs only those are compared whose population counts come within the radius; no link is lost."""
    r = random.Random(4)
    fps = sorted({sum(1 << b for b in r.sample(range(64), r.choice([8, 20, 32, 44, 56]))) for _ in range(400)}, key=lambda f: (f.bit_count(), f))
    fps += sorted(f ^ 1 << 5 for f in fps[::9])
    fps = sorted(set(fps), key=lambda f: (f.bit_count(), f))
    signed = np.array(fps, np.uint64).view(np.int64)
    columns = {"g": np.zeros(len(fps), np.int64), "pop": np.array([f.bit_count() for f in fps], np.int32), "node": signed, "fp0": signed}
    batch = pa.RecordBatch.from_arrays([pa.array(c) for c in columns.values()], list(columns))
    calls, compare = [], simhash_dedup.compare
    monkeypatch.setattr(simhash_dedup, "compare", lambda a, b, radius: calls.append(1) or compare(a, b, radius))
    found = list(simhash_dedup.tile_links([batch], 3, 1, 16))
    tiles = -(-len(fps) // 16)
    assert len(calls) < tiles * (tiles + 1) / 4
    pairs = {(a, b) for t in found for a, b in zip(t.column("a").to_pylist(), t.column("b").to_pylist(), strict=True)}
    label = {f: f for f in signed.tolist()}
    for links, target in ((pairs, label), ([(a, b) for k, a in enumerate(signed.tolist()) for b in signed[:k].tolist() if ((a ^ b) & (1 << 64) - 1).bit_count() <= 3], other := {f: f for f in signed.tolist()})):
        changed = True
        while changed:
            changed = False
            for a, b in links:
                if target[a] != target[b]:
                    target[a] = target[b] = min(target[a], target[b])
                    changed = True
    assert label == other


def test_components_of_a_chain(spark):
    edges = spark.createDataFrame([(k, k + 1) for k in range(200)] + [(500, 501), (7, 7)], "a long, b long")
    got = {r.node: r.root for r in components(edges).collect()}
    assert {got[k] for k in range(201)} == {0} and got[501] == got[500] == 500 and len(got) == 203


# --- 7: quality


def test_quality(spark):
    docs = spark.createDataFrame([(k, words(k, 120) + "." if k % 2 else "BUY!! " + " ".join(w.upper() + "!!" for w in words(k, 60).split())) for k in range(300)], "doc_id long, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(300)] + [(None, 1), (5, None), (5, 1), (999, 0)], "doc_id long, quality int")
    model = quality_cnn.train(docs, labels)
    got = quality_cnn.score(docs, model).collect()
    held = [r for r in got if zlib.crc32(str(r.doc_id).encode()) % 5 == 0]
    assert sum((r.score >= 0.3) == bool(r.doc_id % 2) for r in held) >= 0.95 * len(held)
    odd = quality_cnn.score(awkward(spark), model).collect()
    assert len(odd) == len(rows()) and all(0 <= r.score <= 1 for r in odd)
    assert quality_cnn.score(empty(spark), model).count() == 0
    kept = quality_cnn.keep_good(awkward(spark), labels.limit(0))
    assert kept.count() == len(rows()) and kept.columns == awkward(spark).columns  # nothing learned: 0.5 for all
    marks = {r.doc_id: r.h for r in docs.select("doc_id", quality_cnn.held_out(F.col("doc_id")).alias("h")).collect()}
    assert all(h == (zlib.crc32(str(k).encode()) % 5 == 0) for k, h in marks.items())


def test_quality_against_brute_force():
    """Scores of fitted filters, place by place and chunk by chunk."""
    texts_ = [t.encode() for t in ("", "a", "ab\ncd", words(1, 60), words(2, 400), "é" * 300)]
    model = quality_cnn.ByteCNN(5).fit([t for t in texts_ if t], np.array([0, 1, 0, 1, 1], np.float32), steps=20)
    tables, bias, dense, dense_bias, out, out_bias = (p.astype(np.float64) for p in model.p)
    for t, got in zip(texts_, model.scores(texts_), strict=True):
        vectors, s = [], 0
        while t and (s == 0 or s + quality_cnn.SPAN - quality_cnn.STEP < len(t)):
            chunk = t[s : s + quality_cnn.SPAN].ljust(quality_cnn.SPAN, b"\0")
            each = [sum(tables[k, chunk[i + k]] for k in range(quality_cnn.TAPS)) for i in range(quality_cnn.SPAN - quality_cnn.TAPS + 1)]
            vectors.append(np.maximum(np.tanh(np.max(each, 0) + bias) @ dense + dense_bias, 0))
            s += quality_cnn.STEP
        both = np.concatenate([np.mean(vectors, 0), np.max(vectors, 0)]) if vectors else np.zeros(2 * quality_cnn.HIDDEN)
        assert abs(got - 1 / (1 + np.exp(-(both @ out + out_bias[0])))) < 1e-5


def test_quality_gradients():
    """Against differences, on a small batch."""
    model, r = quality_cnn.ByteCNN(3), np.random.default_rng(0)
    model.p = [p.astype(np.float64) for p in model.p]
    chunks = r.integers(97, 105, (5, quality_cnn.SPAN)).astype(np.uint8)
    owner, y, weight = np.array([0, 0, 1, 1, 1]), np.array([1.0, 0.0]), np.ones(2)

    def loss():
        hidden = np.maximum(np.tanh(model.convolve(chunks).max(1) + model.p[1]) @ model.p[2] + model.p[3], 0)
        both = np.stack([np.concatenate([hidden[owner == k].mean(0), hidden[owner == k].max(0)]) for k in range(2)])
        z = both @ model.p[4] + model.p[5][0]
        return np.mean(np.log1p(np.exp(-z)) * y + np.log1p(np.exp(z)) * (1 - y))

    for p, g in zip(model.p, model.gradients(chunks, owner, y, weight), strict=True):
        at = np.unravel_index(np.abs(g).argmax(), g.shape)
        old = p[at]
        p[at] = old + 1e-5
        up = loss()
        p[at] = old - 1e-5
        down = loss()
        p[at] = old
        assert abs((up - down) / 2e-5 - g[at]) < 1e-4


def test_chunks_cover_everything():
    for n in (1, 5, 191, 192, 193, 352, 353, 5000):
        raw = bytes(1 + k % 250 for k in range(n))
        found = quality_cnn.cut(raw)
        back = b"".join(bytes(c[: quality_cnn.STEP]) for c in found[:-1]) + bytes(found[-1])
        assert back.rstrip(b"\0") == raw
    assert len(quality_cnn.cut(b"")) == 0


# --- 8: fingerprints


def test_multiset_hash_against_brute_force(spark):
    def words_of(t):
        lines = [x.strip() for x in re.split("\n", t) if x.strip()]
        runs = [p for p in re.findall(r"[^ \t\n\x0b\f\r]+(?:[ \t\x0b\f\r]+[^ \t\n\x0b\f\r]+){0,3}", t)]
        p = [xxhash.xxh64_intdigest(x.encode(), 42) for x in lines]
        a = [xxhash.xxh64_intdigest(x.encode(), 42) for x in runs]
        again = lambda hs: [xxhash.xxh64_intdigest(struct.pack("<Q", h), 42) for h in hs]
        m = multiset_hash.MASK
        lanes = [sum(h >> i & multiset_hash.BIT for h in x) & m for x in (a, again(a)) for i in range(30)]
        return [len(lines), *(sum(h & m for h in x) & m for x in (p, again(p))), len(runs), *lanes]

    def fp(t):
        return "".join(f"{x:015x}" for x in words_of(t))

    def likeness(t, u):
        x, y = (np.array([2 * (w >> s & (1 << 30) - 1) - v[3] for w in v[4:] for s in (0, 30)], float) for v in (words_of(t), words_of(u)))
        return 1.0 if x @ x + y @ y == 0 else min(1.0, max(0.0, 2 * (x @ y) / (x @ x + y @ y)))

    ordered = sorted(((d, t) for d, t in texts()), key=lambda x: (x[0] is not None, x[0] or 0, x[1].encode()))
    for part_docs in (2000, 2):
        df = multiset_hash.with_next(awkward(spark), part_docs)
        got = Counter((r.doc_id, r.text, r.next_text) for r in df.collect())
        assert got == Counter((d, t, ordered[(k + 1) % len(ordered)][1]) for k, (d, t) in enumerate(ordered))
    for r in multiset_hash.compare_edits(awkward(spark)).collect():
        options = [k for k, (d, t) in enumerate(ordered) if d == r.doc_id and len(t) == r.n_chars]
        edits = {}
        for k in options:
            t, after = ordered[k][1], ordered[(k + 1) % len(ordered)][1]
            e = t[: len(t) - len(t) // 2] + after[: len(t) // 2]
            edits[hashlib.sha256(e.encode()).hexdigest()] = (fp(t), fp(e), likeness(t, e), likeness(t, after))
        *prints, edited, beside = edits[r.edited_sha256]
        assert [r.fingerprint, r.edited_fingerprint] == prints and abs(r.near_edited - edited) < 1e-9 and abs(r.near_next - beside) < 1e-9
    assert multiset_hash.compare_edits(empty(spark)).count() == 0


def test_multiset_hash_tells_paragraphs_apart(spark):
    """Runs of a line in another order, or a line broken at a run's end, are other paragraphs; many equal runs don't spill over."""
    pairs = [("a b c d e f g h", "e f g h a b c d"), ("a b c d e", "a b c d\ne"), ("x y\nz", "z\r\n \nx y"), ("q\n" * 1_200_000, "q\n" * 1_200_000 + "r")]
    df = multiset_hash.with_fingerprint(multiset_hash.with_fingerprint(spark.createDataFrame(pairs, "a string, b string"), "a", "fa"), "b", "fb")
    near = multiset_hash.likeness(*(multiset_hash.product(multiset_hash.signs(F.col(x)), multiset_hash.signs(F.col(y))) for x, y in (("fa", "fb"), ("fa", "fa"), ("fb", "fb"))))
    got = [(r.same, r.near) for r in df.select((F.col("fa") == F.col("fb")).alias("same"), near.alias("near")).collect()]
    assert [g[0] for g in got] == [False, False, True, False] and got[0][1] == 1 and got[3][1] > 0.999


def test_multiset_hash_is_homomorphic(spark):
    lines = [words(k, 9) for k in range(5)]
    df = spark.createDataFrame([("\n".join(lines), "\n".join(lines[::-1]), "\n".join(lines[:3]), "\n".join(lines[3:]))], "a string, b string, c string, d string")
    for c in "abcd":
        df = multiset_hash.with_fingerprint(df, c, f"f{c}")
    fa, fb, fc, fd = (F.col(f"f{c}") for c in "abcd")
    r = df.select((fa == fb).alias("order"), (multiset_hash.add(fc, fd) == fa).alias("add"), (multiset_hash.subtract(fa, fd) == fc).alias("subtract"), (multiset_hash.from_text(multiset_hash.as_text(fa)) == fa).alias("text")).first()
    assert all(r)


# --- 9: byte-pair encoding


@pytest.fixture(scope="module")
def codec():
    from itemlattice import _tokenizer_assets

    return byte_bpe.Codec(byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken")), _tokenizer_assets.PATTERN, memo=200)


def test_bpe_is_the_library(spark, codec):
    from itemlattice import _tokenizer_assets
    import tiktoken

    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=codec.ranks, special_tokens={})
    r = random.Random(5)
    alphabet = ["a", "ab", "the", " ", "  ", "\n", "é", "日", "<|endoftext|>", "'s", "1", "!!", "　", "🎉", "\x1c", "İ", "\x00"]
    found = ["".join(r.choices(alphabet, k=r.randint(0, 50))) for _ in range(600)] + ["a" * 100_000]
    for t, ids in zip(found, codec.encode_batch(found), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == library.encode_ordinary(t) and codec.decode(ids) == t.encode()
    got = Counter((r.doc_id, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in byte_bpe.round_trip(awkward(spark)).collect())
    wanted = Counter()
    for d, t in texts():
        ids = np.array(library.encode_ordinary(t), "<u4").tobytes()
        wanted[d, len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256(t.encode()).hexdigest()] += 1
    assert got == wanted and byte_bpe.round_trip(empty(spark)).count() == 0
    assert {r.doc_id: r.n_tokens for r in byte_bpe.encode(awkward(spark)).collect()}[7] == 1


def colliding() -> list[str]:
    """Words of a and b that every polynomial hash modulo 2^64 takes for each other, and words about as long as a table's longest."""
    found = []
    for n in (10, 11, 12):
        one = "a"
        for _ in range(n):
            one += one.translate(str.maketrans("ab", "ba"))
        found += [one, one.translate(str.maketrans("ab", "ba"))]
    return found + ["x" * n for n in range(60, 70)] + ["é" * n for n in range(28, 36)]


def test_colliding_pieces(codec):
    from itemlattice import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=codec.ranks, special_tokens={})
    for t, ids in zip(colliding(), codec.encode_batch(colliding()), strict=True):
        assert np.frombuffer(ids, "<u4").tolist() == library.encode_ordinary(t)
    words_library, own = Tokenizer.from_file(path), token_files.WordEncoder(open(path).read())
    for t, ids in zip(colliding(), own.encode([t.encode() for t in colliding()]), strict=True):
        assert ids.tolist() == words_library.encode(t, add_special_tokens=False).ids


def test_pieces_of_one_hash(monkeypatch):
    """With hashes that all collide, each piece still has its own ids."""
    kind = piece_table.Pieces

    class Same(kind):
        def __init__(self, *parts):
            super().__init__(*parts)
            self.hashes = np.full(len(self.hashes), 7, np.uint64)

    monkeypatch.setattr(piece_table, "Pieces", Same)
    table, r = piece_table.IdTable(bits=2), random.Random(1)
    for _ in range(4):
        pieces = [bytes(r.choices(b"ab", k=r.choice([1, 2, 8, 9, 70]))) for _ in range(40)]
        ends = np.cumsum([len(p) for p in pieces])
        ids, each = table.ids_of(np.frombuffer(b"".join(pieces), np.uint8), ends - [len(p) for p in pieces], ends, lambda new: [list(p[:5]) for p in new])
        assert ids.tolist() == [c for p in pieces for c in p[:5]] and each.tolist() == [min(5, len(p)) for p in pieces]


def test_perfect_hash():
    for n in (0, 1, 2, 5, 1000):
        keys = [f"k{k}".encode() for k in range(n)]
        table = byte_bpe.PerfectHash(keys)
        assert sorted(table.find(keys).tolist()) == list(range(n))  # minimal and perfect
        assert (table.find([b"other", b""]) == -1).all()


# --- 10: languages


def test_language(spark):
    def text(lang, k):
        r = random.Random(f"{lang}{k}")
        return " ".join(r.choice({"en": ["the", "and", "of", "was", "night"], "de": ["der", "und", "nicht", "über", "straße"], "fr": ["le", "été", "où", "leçon", "que"]}[lang]) for _ in range(r.randint(3, 60)))

    docs = spark.createDataFrame([(k, text(lang, k), lang) for k in range(300) for lang in [("en", "de", "fr")[k % 3]]] + [(1000, "x y", None)], "doc_id long, text string, lang string")
    model = language_id.train(docs)
    assert sorted(set(model.langs)) == ["de", "en", "fr"] and len(model.langs) == 12
    got = {r.doc_id: r for r in language_id.identify(docs, model).collect()}
    held = [k for k in range(300) if zlib.crc32(str(k).encode()) % 4 == 2]
    nearest = {r.doc_id: r for r in language_id.identify(docs, model, reject=False).collect()}
    assert sum(nearest[k].lang_pred == ("en", "de", "fr")[k % 3] for k in held) >= 0.97 * len(held)
    assert all(got[k].lang_pred == ("und" if got[k].rejected else nearest[k].lang_pred) and got[k].score == nearest[k].score for k in got)
    odd = language_id.identify(awkward(spark), model, reject=False).collect()
    assert len(odd) == len(rows()) and {r.doc_id for r in odd if r.lang_pred == "und"} == {4, 5, 6, 10, None} and all(0 <= r.score <= 1 for r in odd)
    foreign = ["这是一个中文句子，用来测试语言识别。", "Это русское предложение для проверки.", "zzzz qqqq xxxx"]
    assert [far for t in foreign for far in model.predict([t])[2].tolist()] == [True] * 3
    unknown = spark.createDataFrame(list(enumerate(foreign)), "doc_id long, text string")
    assert {r.lang_pred for r in language_id.identify(unknown, model).collect()} == {"und"}
    assert {(r.lang_pred == "und", r.rejected) for r in language_id.identify(unknown, model, reject=False).collect()} == {(False, True)}
    assert sum(got[k].rejected for k in held) <= 0.05 * len(held)
    nothing = language_id.train(docs.filter("lang IS NULL"))
    assert {r.lang_pred for r in language_id.identify(docs, nothing).collect()} == {"und"}
    assert language_id.identify(empty(spark), model).count() == 0


def grams_by_hand(text: str) -> Counter:
    """Hashed bytes of two and three letters, one by one."""
    body = " " + " ".join(x.decode("latin-1") for x in re.findall(rb"[A-Za-z\x80-\xff]+", text.lower().encode())) + " "
    out: Counter = Counter()
    for n in (2, 3):
        for k in range(len(body) - n + 1):
            code = n
            for c in body[k : k + n]:
                code = (code * 257 + ord(c)) % (1 << 32)
            out[code * 2654435761 % (1 << 32) >> 19] += 1
    return out


def test_language_against_brute_force():
    """The whole fit's outcome is given; vectors, cosines, the nearest centroid and the verdict are computed one by one."""
    texts_ = [words(k, 40) + (" über straße" if k % 2 else " été où") for k in range(40)] + ["x", "12 !!", "", "这是", words(9, 3000)]
    rows_ = [(np.array(sorted(g), np.int64), np.array([g[d] for d in sorted(g)])) for g in map(grams_by_hand, texts_[:40])]
    model = language_id.Centroids.fit(["de" if k % 2 else "fr" for k in range(40)], rows_)
    df = Counter(d for at, _ in rows_ for d in at.tolist())
    names, scores, far = model.predict(texts_)
    for k, t in enumerate(texts_):
        if not any(map(str.isalpha, t)):
            assert (names[k], scores[k], far[k]) == ("und", 0, True)
            continue
        g = grams_by_hand(t)
        v = {d: np.log1p(n) * (np.log(41 / (1 + df[d])) + 1) for d, n in g.items()}
        norm = sum(x * x for x in v.values()) ** 0.5
        near = [sum(x * float(point[d]) for d, x in v.items()) / norm for point in model.points]
        best = max(range(len(near)), key=near.__getitem__)
        assert names[k] == model.langs[best] or abs(near[best] - near[model.langs.index(names[k])]) < 1e-5
        assert abs(scores[k] - min(1, max(0, near[best]))) < 1e-5
        radius = model.radii[best][min(23, sum(g.values()).bit_length() - 1)]
        assert far[k] == (1 - near[best] > radius) or abs(1 - near[best] - radius) < 1e-5


def test_language_sample_is_bounded(spark):
    """No more than asked for of any language or in all, and a language of few documents whole."""
    docs = spark.createDataFrame([(k, words(k, 5), "big" if k % 20 else "small") for k in range(2000)], "doc_id long, text string, lang string")
    asked, fit = [], language_id.Centroids.fit
    language_id.Centroids.fit = classmethod(lambda cls, langs, rows, *a: asked.append(Counter(langs)) or fit(langs, rows, *a))
    try:
        language_id.train(docs, per_lang=100)
        language_id.train(docs, per_lang=100, total=40)
    finally:
        language_id.Centroids.fit = fit
    small = sum(zlib.crc32(str(k).encode()) % 4 != 2 for k in range(0, 2000, 20))
    assert asked == [{"big": 100, "small": small}, {"big": 20, "small": 20}]


# --- near copies of the pipeline


def five_words(t: str) -> set:
    w = t.lower().split()
    return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()


def jaccard(a: str, b: str) -> float:
    x, y = five_words(a), five_words(b)
    return len(x & y) / len(x | y) if x | y else 1.0


def altered(seed: int, text: str, at_least: float, block: bool) -> str:
    """``text`` with as many changed words, in one passage or scattered, as leave five-word similarity ``at_least``."""
    r, w = random.Random(seed), text.split()
    first = 10 if len(w) > 100 else 0  # in a short text only words at an end change few shingles
    order = list(range(first, len(w))) if block or not first else r.sample(range(len(w)), len(w))
    best = text
    for k, p in enumerate(order):
        w[p] = f"new{seed}x{k}"
        if jaccard(text, " ".join(w)) < at_least:
            return best
        best = " ".join(w)
    return best


def kept_by_brute_force(docs: list[tuple[int, str]]) -> set:
    label = {d: d for d, _ in docs}
    pairs = [(a, b) for k, (a, s) in enumerate(docs) for b, t in docs[:k] if jaccard(s, t) >= 0.8]
    while new := [(a, b) for a, b in pairs if label[a] != label[b]]:
        for a, b in new:
            label[a] = label[b] = min(label[a], label[b])
    return {d for d, root in label.items() if d == root}


def test_radius_of_near_copies():
    """Chances that a bit differs, for all sizes of small sets alike to 0.8, and what they leave beyond the radius."""
    most = max(near_copies.chance(c, x, y) for c in range(1, 41) for x in range(c // 4 + 1) for y in range(c // 4 - x + 1))
    assert abs(most - 0.1875) < 1e-9
    bits = 64 * near_copies.LANES
    assert sum(math.comb(bits, k) * most**k * (1 - most) ** (bits - k) for k in range(near_copies.RADIUS + 1, bits + 1)) < 1e-6


def test_overlaps():
    r = random.Random(2)
    sets = [np.unique(np.array(r.choices(range(300), k=r.randint(0, 200)), np.uint64)) for _ in range(30)]
    got = near_copies.overlaps(sets[:10], sets)
    assert got.tolist() == [[len(set(a.tolist()) & set(b.tolist())) for b in sets] for a in sets[:10]]


def test_near_copies_are_all_found(spark):
    """Isolated pairs at five-word similarity 0.8 to 0.9, changed in one passage or in scattered words; short texts too."""
    docs = []
    for k, (least, block, n) in enumerate([(s, b, n) for s in (0.8, 0.82, 0.85, 0.9) for b in (True, False) for n in (40, 120, 300, 300, 700)]):
        base = words(1000 + k, n)
        docs += [(2 * k, base), (2 * k + 1, altered(k, base, least, block))]
    assert sum(0.8 <= jaccard(docs[k][1], docs[k + 1][1]) < 1 for k in range(0, len(docs), 2)) == len(docs) // 2
    kept = {r.doc_id for r in near_copies.keep_one(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert kept == kept_by_brute_force(docs) == set(range(0, len(docs), 2))


def test_texts_below_the_similarity_stay(spark):
    """Pairs just below 0.8, and texts that share a line repeated many times or a common passage, are no copies."""
    docs = []
    for k, (least, block) in enumerate([(s, b) for s in (0.65, 0.7, 0.75) for b in (True, False)] * 5):
        base = words(2000 + k, 300)
        docs += [(2 * k, base), (2 * k + 1, altered(k, base, least, block))]
    assert all(0.6 < jaccard(docs[k][1], docs[k + 1][1]) < 0.8 for k in range(0, len(docs), 2))
    line, passage = words(1, 6), words(2, 60)
    docs += [(1000 + k, "\n".join([words(3000 + k, 30), *[line] * 60])) for k in range(10)]
    docs += [(2000 + k, words(4000 + k, 40) + " " + passage) for k in range(100)]
    kept = {r.doc_id for r in near_copies.keep_one(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert kept == kept_by_brute_force(docs) == {d for d, _ in docs}


def test_hot_keys_of_near_copies(spark):
    """Keys dealt into parts, and chains of links that a first forest misses, give the components of brute force."""
    base, docs = words(7, 120).split(), []
    for k in range(60):
        r = random.Random(k)
        docs.append((k, " ".join(base[r.randint(0, 22) :] + words(k, r.randint(0, 8)).split())))
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    groups = {}
    for r in near_copies.groups(frame, hot=7).collect():
        groups.setdefault(r.root, set()).add(r.doc_id)
    assert {min(g) for g in groups.values()} == kept_by_brute_force(docs)
