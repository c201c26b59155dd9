"""SimHash near-deduplication by tiled exact comparison.

A fingerprint has 64 bits, or 64 for each of several ``lanes``: a bit is 1 if it is set in over half of the hashes of
the text's word shingles.  Distinct fingerprints are compared exactly, tile against tile, with exclusive-or and bit
counts in numpy; a tile pair whose population counts differ by more than the radius is skipped unseen.

Which tiles can meet.  Each lane is parted into ``blocks`` groups of bits, more than the radius, so two fingerprints
within it agree on ``blocks - radius`` of them at least.  A fingerprint is sent to one group of fingerprints for each
choice of so many blocks, and only tiles of the same group are compared: no link is lost.  With four blocks and radius 3
that is 4 groups of 16 bits, with six 20 groups of 32 bits: more rows, but far fewer pairs, so ``blocks_for`` takes more
blocks for more fingerprints.  A group above ``HOT`` fingerprints is dealt into parts that meet pairwise in tasks of their own.  Tiles give a spanning forest of their links, never all pairs.

Defined results.  A null or empty text, or one of white space only, has fingerprint zero and is linked like any other.
Null doc_ids take part; a component of nothing else has a null component_id.  Repeated rows come back once each.  An
empty table gives an empty result.  Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.functions.shipping import map_arrow
from itemlattice.llm.common import documents, sliced, written
from itemlattice.llm.graph import components, spanning

RADIUS, WORDS, SEED = 3, 3, 42
TILE, HOT = 512, 4096
#: Fingerprints up to which one, two blocks more than the radius are enough.
FEW, MANY = 1 << 24, 1 << 31
LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
CHUNK = 1 << 16


def lane(hashes: np.ndarray, k: int) -> np.ndarray:
    """The k-th hash of each shingle: the hash itself, or one made from it."""
    if not k:
        return hashes
    x = (hashes ^ np.uint64(k * 0x9E3779B97F4A7C15 & (1 << 64) - 1)) * np.uint64(0xD6E8FEB86659FD93)
    return (x ^ x >> np.uint64(32)) * np.uint64(0xD6E8FEB86659FD93)


def folded(hashes: np.ndarray, lanes: int = 1) -> list[int]:
    """The fingerprint of a sequence of hashes, 64 bits for each lane; of none it's zero."""
    counts = np.zeros((lanes, 64), np.int64)
    for s in range(0, len(hashes), CHUNK):
        for k in range(lanes):
            counts[k] += np.unpackbits(lane(hashes[s : s + CHUNK], k).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.packbits(2 * counts > len(hashes), axis=1, bitorder="little").view(np.uint64)[:, 0].tolist()


def fingerprint(raw: bytes, words: int = WORDS, lanes: int = 1) -> list[int]:
    """SimHash of a UTF-8 text, 64 bits for each lane."""
    found = raw.translate(LOWER).split()
    if not found:
        return [0] * lanes
    joined, digest = b" ".join(found), xxhash.xxh64_intdigest
    ends = np.cumsum(np.fromiter(map(len, found), np.int64, len(found)) + 1) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    words = min(words, len(found))
    spans = zip(starts[: len(found) - words + 1].tolist(), ends[words - 1 :].tolist(), strict=True)
    return folded(np.fromiter((digest(joined[a:b], SEED) for a, b in spans), np.uint64, len(found) - words + 1), lanes)


def distance(a: list[np.ndarray], b: list[np.ndarray]) -> np.ndarray:
    """Differing bits of fingerprints that are given lane by lane, in arrays that broadcast."""
    far = np.bitwise_count(a[0] ^ b[0])
    for x, y in zip(a[1:], b[1:], strict=True):
        far = far + np.bitwise_count(x ^ y).astype(np.uint16)
    return far


def fingerprints(docs: DataFrame, words: int = WORDS, lanes: int = 1) -> DataFrame:
    """doc_id, text_hash (tells rows of one doc_id apart), fp (an array of signed longs, one a lane)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts = batch.column("text").cast(pa.binary()).to_pylist()
            values = np.array([fingerprint(t or b"", words, lanes) for t in texts], np.uint64).reshape(-1).view(np.int64)
            fp = pa.ListArray.from_arrays(pa.array(np.arange(0, len(values) + 1, lanes, dtype=np.int32)), pa.array(values))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text_hash"), fp], ["doc_id", "text_hash", "fp"])

    return map_arrow(docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_hash"), F.col("text").cast("string")), run, "doc_id long, text_hash long, fp array<bigint>")


def compare(a: tuple, b: tuple, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Spanning links of all pairs of two tiles (.., nodes, lanes) within the radius."""
    i, j = np.nonzero(distance([x[:, None] for x in a[3]], [x[None, :] for x in b[3]]) <= radius)
    apart = a[2][i] != b[2][j]
    return spanning(a[2][i[apart]], b[2][j[apart]])


def tile_links(batches: Iterator[pa.RecordBatch], radius: int, lanes: int, tile: int) -> Iterator[pa.RecordBatch]:
    """Rows (g, pop, node, fp0, ..) sorted by g and pop: tiles of the sorted run are compared with themselves and with the earlier tiles that reach into the same g."""
    earlier: list[tuple] = []
    for batch in batches:
        g, pop, node = (batch.column(k).to_numpy() for k in ("g", "pop", "node"))
        fp, left, right = [batch.column(f"fp{k}").to_numpy().view(np.uint64) for k in range(lanes)], [], []
        for s in range(0, len(node), tile):
            now = (g[s : s + tile], pop[s : s + tile], node[s : s + tile], [x[s : s + tile] for x in fp])
            near = [old for old in earlier if old[0][-1] == now[0][0] and now[1][0] - old[1][-1] <= radius]
            for old in [*near, now]:
                a, b = compare(old, now, radius)
                left.append(a), right.append(b)
            earlier = [old for old in earlier if old[0][-1] == now[0][-1]] + [now]
        if left:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(v)) for v in (left, right)], ["a", "b"])


def node_id(lanes: int):
    """One long that names a fingerprint."""
    return F.element_at("fp", 1) if lanes == 1 else F.xxhash64("fp")


def blocks_for(count: int, radius: int = RADIUS) -> int:
    """Blocks for so many fingerprints; any number above the radius gives the same links."""
    return radius + (1 if count <= FEW else 2 if count <= MANY else 3)


def links(nodes: DataFrame, radius: int = RADIUS, lanes: int = 1, blocks: int | None = None, tile: int = TILE, hot: int = HOT) -> DataFrame:
    """Links (a, b) between distinct fingerprints (node, fp) that span the components of "at most ``radius`` differing bits"."""
    blocks = blocks or blocks_for(0, radius)
    if not radius < blocks <= 64:
        raise ValueError(f"{blocks} blocks lose links at radius {radius}")
    edges = [round(64 * k / blocks) for k in range(blocks + 1)]
    chosen = list(combinations(range(blocks), blocks - radius))
    masks = [sum((1 << edges[k + 1]) - (1 << edges[k]) for k in c) for c in chosen]
    keys = [F.struct(F.lit(n * len(masks) + k).alias("block"), F.element_at("fp", n + 1).bitwiseAND(F.lit(m - (1 << 64) if m >> 63 else m)).alias("bits")) for n in range(lanes) for k, m in enumerate(masks)]
    each = [F.element_at("fp", n + 1).alias(f"fp{n}") for n in range(lanes)]
    names = ["node", *(f"fp{n}" for n in range(lanes))]
    sent = nodes.select("node", *each, F.explode(F.array(*keys)).alias("k")).select(*names, "k.block", "k.bits")
    large = sent.groupBy("block", "bits").count().filter(F.col("count") > hot).select("block", "bits", F.ceil(F.col("count") / hot).cast("int").alias("parts"))
    parts = F.coalesce("parts", F.lit(1))
    dealt = sent.join(large, ["block", "bits"], "left").select(*names, "block", "bits", parts.alias("parts"), F.pmod(F.xxhash64("node"), parts).cast("int").alias("own"))
    met = dealt.select(*names, "block", "bits", "own", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("other"))
    pop = sum((F.bit_count(f"fp{n}") for n in range(1, lanes)), F.bit_count("fp0")).cast("int")
    rows = met.select(F.xxhash64("block", "bits", F.least("own", "other"), F.greatest("own", "other")).alias("g"), pop.alias("pop"), *names)
    return map_arrow(rows.repartition("g").sortWithinPartitions("g", "pop", "node"), lambda it: tile_links(it, radius, lanes, tile), "a long, b long")


def near_dedup(docs: DataFrame, radius: int = RADIUS, words: int = WORDS, lanes: int = 1) -> DataFrame:
    """One row per document: doc_id, text_hash, fp, component_id (smallest doc_id reachable), and in ``keep_hash`` the text_hash of the row that stays."""
    found = written(fingerprints(docs, words, lanes).withColumn("node", node_id(lanes)), "simhash")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("unnamed"), F.col("doc_id"), F.col("text_hash"))).alias("first")
    nodes = written(found.groupBy("node", "fp").agg(first), "simhash-nodes")
    roots = components(links(nodes.select("node", "fp"), radius, lanes, blocks_for(nodes.count(), radius))).select("node", "root")
    owned = written(nodes.select("node", "first").join(roots, "node", "left").select("node", "first", F.coalesce("root", "node").alias("root")), "simhash-roots")
    # written first: both sides of the join are then plain tables, and a component of any size can be split
    heads = written(owned.groupBy("root").agg(F.min("first").alias("head")), "simhash-heads")
    names = owned.select("node", "root").join(heads, "root").select("node", F.col("head.doc_id").alias("component_id"), F.col("head.text_hash").alias("keep_hash"))
    return found.join(written(names, "simhash-names"), "node").select("doc_id", "text_hash", "fp", "component_id", "keep_hash")


def op6_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup(documents(spark, sf_dir)).select("doc_id", F.lpad(F.lower(F.hex(F.element_at("fp", 1))), 16, "0").alias("fingerprint"), "component_id")


QUERIES = {"op6_simhash_dedup": op6_simhash_dedup}
ORACLES: dict[str, str] = {}
