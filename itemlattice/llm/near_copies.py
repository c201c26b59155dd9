"""SimHash near-dedup with confirmed pairs: one document for each group of texts alike to ``least`` or more.

A text is the set of the 64-bit hashes of its runs of ``words`` words; two texts are alike if their sets' Jaccard
similarity is ``least`` or more.  Each set has a SimHash fingerprint of 64 bits in each of ``LANES`` lanes.

* Which fingerprints meet.  All shingles are put in one order, those common in a sample last.  Of two sets of sizes a and
  b alike to t, each has a shingle in its first a - ceil(t a) + 1 (b - ceil(t b) + 1) that both share, whatever the order
  is; so the texts that share one of these make a group, and every pair wanted is in some group.  The sample decides the
  cost, never the result.
* Fingerprints of a group are compared exactly, tile against tile, by exclusive-or and bit counts; tiles whose population
  counts differ beyond the radius, and tiles of one component, are skipped.  A bit differs with a chance of at most 0.1875
  for sets alike to 0.8 (``chance``; 0.152 for large ones), so that of 256 bits more than ``RADIUS`` differ for fewer than
  one such pair in a million.
* Every pair within the radius is confirmed on the two whole sets before it links anything.

Large groups would give all their pairs, so links are looked for in rounds.  In the first ones each component looks at the
head of its groups only and asks for its nearest one; this joins the copies of one text at a cost that is linear in
them.  The last round takes all pairs within the radius that still lie in different components.  It only lists links that
span them: texts so connected are a cluster, whose sets are brought together, part by part, and all its pairs within the
radius are counted there by products of 0-1 matrices.  So pairs that fail are never rows of a table.

Defined results.  Null text counts as empty; all texts without words are one group.  A text of fewer words is one shingle.
A null doc_id comes after all others.  Of rows that repeat doc_id and text one stays.  An empty table gives an empty
result.  Only ``doc_id`` and ``text`` are read; other columns are kept, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil, comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from itemlattice.functions.shipping import map_arrow
from itemlattice.llm.common import first_rows, scratch, sliced, written
from itemlattice.llm.graph import components, spanning
from itemlattice.llm.simhash_dedup import LOWER, distance, folded

#: Similarity as a fraction, words of a shingle, lanes and radius of the fingerprints, rows of a key above which it's dealt into parts.
LEAST, WORDS, LANES, RADIUS, HOT, SEED, TILE = (4, 5), 5, 4, 82, 4096, 42, 512
#: One text in so many is sampled for the order; shingles as often in the sample come last, up to so many.
SAMPLE, COMMON, LATE = 16, 4, 200_000
#: Rows of (text, pair) up to which they're broadcast to where the texts are read; above, both are shuffled.
SENT = 200_000
#: Rounds before the last, pairs of one head in a task, and shingles of a part of a cluster: the least, the parts at first, the most.
ROUNDS, FAN, PART = 2, 64, (1 << 14, 16, 1 << 19)
COLUMNS = 4096
FPS = [f"fp{k}" for k in range(LANES)]


def chance(common: int, first: int, second: int) -> float:
    """That a bit differs between sets with ``common`` shared elements and so many of their own, hashes being random."""

    def over(k: int, own: int) -> float:
        """That the bit is 1, with ``k`` ones among the shared."""
        return sum(comb(own, j) for j in range(own + 1) if 2 * (k + j) > common + own) / 2**own

    each = ((comb(common, k) / 2**common, over(k, first), over(k, second)) for k in range(common + 1))
    return sum(p * (x * (1 - y) + y * (1 - x)) for p, x, y in each)


def shingles(raw: bytes, words: int = WORDS) -> np.ndarray:
    """Distinct hashes, sorted; a text of fewer words is one shingle, one without words has none."""
    found = raw.translate(LOWER).split()
    if not found:
        return np.zeros(0, np.uint64)
    joined, digest = b" ".join(found), xxhash.xxh64_intdigest
    ends = np.cumsum(np.fromiter(map(len, found), np.int64, len(found)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    words = min(words, len(found))
    n = len(found) - words + 1
    return np.unique(np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts[:n].tolist(), ends[words - 1 :].tolist(), strict=True)), np.uint64, n))


class Order:
    """The common shingles of a sample, by how often they occur; all others come before them."""

    def __init__(self, hashes: np.ndarray, counts: np.ndarray):
        at = np.argsort(hashes)
        self.hashes, self.place = hashes[at], np.lexsort((hashes, counts)).argsort()[at]

    def prefix(self, own: np.ndarray, least: tuple[int, int] = LEAST) -> tuple[np.ndarray, np.ndarray]:
        """The first shingles of a sorted set, of which a similar set shares one: the rare and the common among them."""
        if not len(own):
            return own, own
        keep = len(own) - ceil(len(own) * least[0] / least[1] - 1e-9) + 1
        if not len(self.hashes):
            return own[:keep], own[:0]
        at = np.minimum(np.searchsorted(self.hashes, own), len(self.hashes) - 1)
        common = self.hashes[at] == own
        rare = own[~common][:keep]
        last = own[common][np.argsort(self.place[at[common]])]
        return rare, last[: keep - len(rare)]


def lists(arrays: list[np.ndarray]) -> pa.ListArray:
    ends = np.concatenate([[0], np.cumsum([len(a) for a in arrays])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate([np.zeros(0, np.uint64), *arrays]).view(np.int64)))


def _sets(batch: pa.RecordBatch, words: int) -> list[np.ndarray]:
    return [shingles(t or b"", words) for t in batch.column("text").cast(pa.binary()).to_pylist()]


def common_shingles(texts: DataFrame, words: int) -> Order:
    """From a sample of the texts.  At most ``LATE`` numbers and their counts reach the driver and the workers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([np.zeros(0, np.uint64), *_sets(batch, words)]).view(np.int64))], ["h"])

    sample = map_arrow(texts.filter(F.pmod("text_hash", F.lit(SAMPLE)) == 0).select("text"), run, "h long").groupBy("h").count()
    found = sample.filter(F.col("count") >= COMMON).orderBy(F.desc("count"), "h").limit(LATE).collect()
    return Order(np.array([r["h"] for r in found], np.int64).view(np.uint64), np.array([r["count"] for r in found], np.int64))


def signed(texts: DataFrame, words: int, least: tuple[int, int], order: Order) -> DataFrame:
    """doc_id, text_hash, node (names a set), n, the fingerprint, and the prefix: rare and common."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            found = _sets(batch, words)
            node = np.array([xxhash.xxh64_intdigest(h.tobytes()) for h in found], np.uint64).view(np.int64)
            bits = np.array([folded(h, LANES) for h in found], np.uint64).reshape(-1, LANES).view(np.int64)
            first = [order.prefix(h, least) for h in found]
            columns = [pa.array(node), pa.array([len(h) for h in found], pa.int64()), *(pa.array(np.ascontiguousarray(bits[:, k])) for k in range(LANES))]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text_hash"), *columns, *(lists([f[k] for f in first]) for k in range(2))], ["doc_id", "text_hash", "node", "n", *FPS, "rare", "common"])

    each = ", ".join(f"{c} long" for c in FPS)
    return map_arrow(texts, run, f"doc_id long, text_hash long, node long, n long, {each}, rare array<long>, common array<long>")


def shared_keys(nodes: DataFrame, hot: int) -> DataFrame:
    """h, parts, node, n, fingerprint: the shingles that several nodes have in their prefixes.

    Rare shingles are counted where they meet.  Common ones, which a large part of all texts can have, are at most
    ``LATE`` and pre-aggregated, and their counts are joined where the nodes are.
    """
    parts = F.ceil(F.col("count") / hot).cast("int").alias("parts")
    rare = nodes.select(F.explode("rare").alias("h"), "node").withColumn("count", F.count(F.lit(1)).over(Window.partitionBy("h"))).filter("count > 1").select("node", "h", parts)
    common = nodes.select(F.explode("common").alias("h"), "node")
    often = F.broadcast(common.groupBy("h").count().filter("count > 1").select("h", parts))
    return rare.unionByName(common.join(often, "h").select("node", "h", "parts")).join(nodes.select("node", "n", *FPS), "node")


def _fits(n: np.ndarray, m: np.ndarray, least: tuple[int, int]) -> np.ndarray:
    """Whether sets of such sizes can be as similar."""
    return np.minimum(n, m) * least[1] >= np.maximum(n, m) * least[0]


def head_links(batches: Iterator[pa.RecordBatch], radius: int, least: tuple[int, int]) -> Iterator[pa.RecordBatch]:
    """Of rows (g, root, node, n, fingerprint) sorted so: those of another component than their group's head and within the radius of it."""
    held = None
    for batch in batches:
        g, root, node, n, *fp = (batch.column(c).to_numpy() for c in ("g", "root", "node", "n", *FPS))
        if not len(g):
            continue
        now = [g, root, node, n, *(x.view(np.uint64) for x in fp)]
        new = np.concatenate([[True], g[1:] != g[:-1]])
        at = np.maximum.accumulate(np.where(new, np.arange(len(g)), 0))
        head = [x[at] for x in now]
        if held is not None and held[0] == g[0]:
            for x, y in zip(head, held, strict=True):
                x[at == 0] = y
        far = distance([x[None] for x in now[4:]], [x[None] for x in head[4:]])[0]
        ok = (far <= radius) & (root != head[1]) & _fits(n, head[3], least)
        yield pa.RecordBatch.from_arrays([pa.array(root[ok]), pa.array(far[ok].astype(np.int32)), pa.array(node[ok]), pa.array(head[2][ok])], ["root", "far", "a", "b"])
        held = [x[-1] for x in head]


def pair_links(batches: Iterator[pa.RecordBatch], radius: int, least: tuple[int, int], tile: int) -> Iterator[pa.RecordBatch]:
    """Of rows (g, root, pop, node, n, fingerprint) sorted so: links that span the pairs of a group within the radius whose components differ."""
    earlier: list[tuple] = []
    for batch in batches:
        g, root, pop, node, n, *fp = (batch.column(c).to_numpy() for c in ("g", "root", "pop", "node", "n", *FPS))
        fp, left, right = [x.view(np.uint64) for x in fp], [], []
        for s in range(0, len(g), tile):
            now = tuple(x[s : s + tile] for x in (g, root, pop, node, n)) + ([x[s : s + tile] for x in fp],)
            span = (now[2].min(), now[2].max())
            for old in [*(t for t in earlier if t[0][0][-1] == now[0][0]), (now, span)]:
                (h, r, _, m, k, q), (low, high) = old
                if low - span[1] > radius or span[0] - high > radius or r[0] == r[-1] == now[1][0] == now[1][-1] and h[0] == now[0][-1]:
                    continue
                far = distance([x[:, None] for x in q], [x[None, :] for x in now[5]])
                i, j = np.nonzero(far <= radius)
                ok = (h[i] == now[0][j]) & (r[i] != now[1][j]) & _fits(k[i], now[4][j], least)
                left.append(m[i[ok]]), right.append(now[3][j[ok]])
            earlier = [t for t in earlier if t[0][0][-1] == now[0][-1]] + [(now, span)]
        if left:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in spanning(np.concatenate(left), np.concatenate(right))], ["a", "b"])


def nearest_heads(rows: DataFrame, radius: int, least: tuple[int, int]) -> DataFrame:
    """For each component the nearest head (a: its own node, b: the head) that its nodes have met."""
    dealt = rows.withColumn("g", F.xxhash64("h", F.pmod(F.xxhash64("node"), "parts"))).select("g", "root", "node", "n", *FPS)
    found = map_arrow(dealt.repartition("g").sortWithinPartitions("g", "root", "node"), lambda it: head_links(it, radius, least), "root long, far int, a long, b long")
    return found.groupBy("root").agg(F.min(F.struct("far", "b", "a")).alias("near")).select("near.a", "near.b")


def all_links(rows: DataFrame, radius: int, least: tuple[int, int], tile: int) -> DataFrame:
    """Links (a, b) that span all pairs within the radius; keys dealt into parts have them meet pairwise."""
    met = rows.withColumn("own", F.pmod(F.xxhash64("node"), "parts")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    pop = sum((F.bit_count(c) for c in FPS[1:]), F.bit_count(FPS[0])).cast("int").alias("pop")
    dealt = met.select(F.xxhash64("h", F.least("own", "other"), F.greatest("own", "other")).alias("g"), "root", pop, "node", "n", *FPS)
    return map_arrow(dealt.repartition("g").sortWithinPartitions("g", "root", "pop", "node"), lambda it: pair_links(it, radius, least, tile), "a long, b long").distinct()


def similar(batches: Iterator[pa.RecordBatch], least: tuple[int, int]) -> Iterator[pa.RecordBatch]:
    """Pairs (node, key) of rows (key, part, place, node, hashes) sorted so, where place 0 holds the key's own set."""
    at, own = None, np.zeros(0, np.int64)
    for batch in batches:
        key, part, place, node = (batch.column(c).to_pylist() for c in ("key", "part", "place", "node"))
        column = batch.column("hashes")
        ends, flat = column.offsets.to_numpy(), column.values.to_numpy().view(np.uint64)
        out = []
        for k in range(len(key)):
            now = flat[ends[k] : ends[k + 1]]
            if not place[k]:
                at, own = (key[k], part[k]), now.copy()
            elif at == (key[k], part[k]):
                shared = int((own[np.minimum(np.searchsorted(own, now), max(len(own) - 1, 0))] == now).sum()) if len(own) else 0
                if shared * (least[0] + least[1]) >= (len(own) + len(now)) * least[0]:
                    out.append((node[k], key[k]))
        yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in range(2)], ["a", "b"])


def _near_texts(wanted: DataFrame, texts: DataFrame) -> DataFrame:
    """The texts of (of, hash, ..), each row beside its own; the wanted rows are sent to the texts if they're few."""
    few = F.broadcast(wanted) if wanted.count() <= SENT else wanted
    return texts.join(few, (F.col("text_hash") == F.col("hash")) & F.col("doc_id").eqNullSafe(F.col("of")))


def _owner(nodes: DataFrame) -> DataFrame:
    """node, and the doc_id and text_hash of a row that has its set."""
    return nodes.select("node", F.col("first.doc_id").alias("of"), F.col("first.text_hash").alias("hash"))


def confirmed(pairs: DataFrame, nodes: DataFrame, texts: DataFrame, words: int, least: tuple[int, int]) -> DataFrame:
    """The pairs whose whole sets are as similar as asked.

    Each ``a`` is sent to its ``b``, one set beside another in memory; a ``b`` of many pairs is dealt into parts.
    """
    many = pairs.groupBy("b").agg(F.ceil(F.count(F.lit(1)) / FAN).cast("int").alias("parts"))
    asked = pairs.join(many, "b").select(F.col("a").alias("node"), F.col("b").alias("key"), F.pmod(F.xxhash64("a"), "parts").cast("int").alias("part"), F.lit(1).alias("place"))
    heads = many.select(F.col("b").alias("node"), F.col("b").alias("key"), F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(0).alias("place"))
    orders = written(asked.unionByName(heads).join(_owner(nodes), "node"), "near-orders")
    found = _near_texts(orders, texts).select("key", "part", "place", "node", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("key", "part", "place", "node")), lists(_sets(batch, words))], ["key", "part", "place", "node", "hashes"])

    sets = map_arrow(found, run, "key long, part int, place int, node long, hashes array<long>")
    return map_arrow(sets.repartition("key", "part").sortWithinPartitions("key", "part", "place", "node"), lambda it: similar(it, least), "a long, b long")


def overlaps(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """How many elements each set of the one list shares with each of the other, by products of 0-1 matrices of the shared elements."""
    left, right = np.concatenate(a), np.concatenate(b)
    shared = np.intersect1d(left, right)
    out = np.zeros((len(a), len(b)), np.float32)
    places = []
    for sets, flat in ((a, left), (b, right)):
        at = np.minimum(np.searchsorted(shared, flat), max(len(shared) - 1, 0))
        ok = shared[at] == flat if len(shared) else np.zeros(len(flat), bool)
        places.append((np.repeat(np.arange(len(sets)), [len(s) for s in sets])[ok], at[ok]))
    for s in range(0, len(shared), COLUMNS):
        dense = []
        for (row, at), n in zip(places, (len(a), len(b)), strict=True):
            own = (at >= s) & (at < s + COLUMNS)
            block = np.zeros((n, min(COLUMNS, len(shared) - s)), np.float32)
            block[row[own], at[own] - s] = 1
            dense.append(block)
        out += dense[0] @ dense[1].T
    return out


def cluster_links(batches: Iterator[pa.RecordBatch], radius: int, least: tuple[int, int], tile: int) -> Iterator[pa.RecordBatch]:
    """Of rows (cluster, i, j, node, root, n, fingerprint, hashes) sorted so: links that span the confirmed pairs of each (cluster, i, j), which is held whole."""

    def links(held: list[tuple]) -> pa.RecordBatch:
        node, root, n = (np.array([r[k] for r in held], np.int64) for k in range(3))
        fp = [np.array([r[3 + k] for r in held], np.int64).view(np.uint64) for k in range(LANES)]
        sets, left, right = [r[-1] for r in held], [], []
        for s in range(0, len(held), tile):
            for t in range(s, len(held), tile):
                x, y = slice(s, s + tile), slice(t, t + tile)
                near = (distance([f[x, None] for f in fp], [f[None, y] for f in fp]) <= radius) & (root[x, None] != root[None, y]) & _fits(n[x, None], n[None, y], least)
                if near.any():
                    i, j = np.nonzero(near & (overlaps(sets[x], sets[y]) * (least[0] + least[1]) >= (n[x, None] + n[None, y]) * least[0]))
                    left.append(node[x][i]), right.append(node[y][j])
        a, b = spanning(*(np.concatenate([np.zeros(0, np.int64), *v]) for v in (left, right)))
        return pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    held, now = [], None
    for batch in batches:
        column = batch.column("hashes")
        ends, flat = column.offsets.to_numpy(), column.values.to_numpy().view(np.uint64)
        for k, (key, *row) in enumerate(zip(zip(*(batch.column(c).to_pylist() for c in ("cluster", "i", "j")), strict=True), *(batch.column(c).to_pylist() for c in ("node", "root", "n", *FPS)), strict=True)):
            if key != now and held:
                yield links(held)
                held = []
            now = key
            held.append((*row, flat[ends[k] : ends[k + 1]].copy()))
    if held:
        yield links(held)


def in_clusters(found: DataFrame, roots: DataFrame, nodes: DataFrame, texts: DataFrame, words: int, least: tuple[int, int], radius: int, tile: int) -> DataFrame:
    """Links (a, b) that span the confirmed pairs of different components within the clusters (node, root) of ``found``."""
    some = written(found.select("node", F.col("root").alias("cluster")).join(nodes.select("node", "n", *FPS), "node").join(_owner(nodes), "node").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")), "near-clusters")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            yield pa.RecordBatch.from_arrays([batch.column("node"), lists(_sets(batch, words))], ["node", "hashes"])

    wanted = _near_texts(some.select("node", "of", "hash"), texts).select("node", "text")
    sets = written(map_arrow(wanted, run, "node long, hashes array<long>").dropDuplicates(["node"]), "near-sets")
    low, first, high = PART
    total = F.sum("n")
    parts = F.greatest(F.ceil(total / high), F.least(F.lit(first), F.ceil(total / low))).cast("int").alias("parts")
    dealt = some.join(some.groupBy("cluster").agg(parts), "cluster").withColumn("own", F.pmod(F.xxhash64("node"), "parts")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    rows = dealt.join(sets, "node").select("cluster", F.least("own", "other").cast("int").alias("i"), F.greatest("own", "other").cast("int").alias("j"), "node", "root", "n", *FPS, "hashes")
    return map_arrow(rows.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j", "root", "node"), lambda it: cluster_links(it, radius, least, tile), "a long, b long")


def groups(docs: DataFrame, words: int = WORDS, least: tuple[int, int] = LEAST, hot: int = HOT, radius: int = RADIUS, tile: int = TILE) -> DataFrame:
    """doc_id, text_hash, root of every row: the same root for all rows that similar pairs connect."""
    texts = docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_hash"), F.col("text").cast("string"))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), F.col("doc_id"), F.col("text_hash"))).alias("first")
    with scratch(docs.sparkSession):
        rows = written(signed(texts, words, least, common_shingles(texts, words)), "near-signed")
        nodes = written(rows.groupBy("node").agg(first, *(F.first(c).alias(c) for c in ("n", *FPS, "rare", "common"))), "near-nodes")
        shared = written(shared_keys(nodes, hot), "near-keys")
        links, roots = None, None
        for k in range(ROUNDS + 1):
            known = shared.withColumn("root", F.col("node")) if roots is None else shared.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
            if k < ROUNDS:
                sure = confirmed(written(nearest_heads(known, radius, least), "near-pairs"), nodes, texts, words, least)
            else:
                sure = in_clusters(components(written(all_links(known, radius, least, tile), "near-links")), roots, nodes, texts, words, least, radius, tile)
            links = written(sure if links is None else links.union(sure), "near-links")
            roots = written(components(links), "near-roots")
        named = nodes.select("node").join(roots, "node", "left").select("node", F.coalesce("root", "node").alias("root"))
        return written(rows.select("doc_id", "text_hash", "node").join(named, "node").select("doc_id", "text_hash", "root"), "near-groups", keep=True)


def keep_one(docs: DataFrame, words: int = WORDS, least: tuple[int, int] = LEAST) -> DataFrame:
    """The rows of ``docs`` that stay, one for each group, with all their columns: the smallest doc_id."""
    rows = groups(docs, words, least).groupBy("root", "doc_id", "text_hash").agg(F.count(F.lit(1)).alias("rows"))
    first = F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), F.col("doc_id"), F.col("text_hash"), F.col("rows"))).alias("first")
    stay = rows.groupBy("root").agg(first).select("first.doc_id", "first.text_hash", "first.rows")
    return first_rows(docs, written(stay, "near-kept"))
