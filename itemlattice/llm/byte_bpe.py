"""Byte-level BPE encoding and decoding with a two-tier lookup.

Tier one: a minimal perfect hash over the vocabulary resolves, for a whole array of pre-tokens at once, those that are
vocabulary entries.  Tier two: the others are merged with a heap of ranked neighbour pairs over linked byte segments,
O(n log n) in the length of a pre-token.  A bounded table keeps the ids of the pre-tokens that a worker has met, each
compared byte for byte before its ids are used.

Defined results.  Null text counts as empty and has no ids.  Special tokens in a text are ordinary text.  Bytes that
are not UTF-8 count as U+FFFD.  Repeated rows come back once each; an empty table gives an empty result; only
``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.functions.shipping import map_arrow
from itemlattice.llm.common import documents, sliced
from itemlattice.llm.piece_table import IdTable

MEMO, GROUP_CHARS = 1_000_000, 1_000_000


def read_ranks(path: str) -> dict[bytes, int]:
    """Token bytes to rank, from a file of base64 tokens and ranks."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class PerfectHash:
    """Minimal perfect hash of byte strings: n keys to the slots 0..n-1, two arrays and no stored keys but their 64-bit hashes.

    Keys fall into buckets; from the largest down, each bucket gets the first displacement that puts its keys on free
    slots.  Buckets of one key name a free slot directly, so the last ones need no search.
    """

    def __init__(self, keys: list[bytes], load: int = 4):
        self.n, self.buckets = len(keys), max(1, len(keys) // load)
        hashes = self.hashes(keys)
        if len(np.unique(hashes)) < self.n:
            raise ValueError("two keys share a hash")
        bucket = (hashes % np.uint64(self.buckets)).astype(np.int64)
        order = np.argsort(bucket, kind="stable")
        groups = np.split(order, np.cumsum(np.bincount(bucket, minlength=self.buckets))[:-1])
        self.displace = np.zeros(self.buckets, np.int64)
        taken = np.zeros(self.n, bool)
        singles = []
        for b in sorted(range(self.buckets), key=lambda b: -len(groups[b])):
            own = hashes[groups[b]]
            if len(own) < 2:
                singles += [b] * len(own)
                continue
            tries = np.arange(1, 257)
            while True:
                slots = self._mix(own[None, :], tries[:, None])
                ok = ~taken[slots].any(1) & (np.diff(np.sort(slots, 1), axis=1) > 0).all(1)
                if ok.any():
                    at = int(ok.argmax())
                    self.displace[b], taken[slots[at]] = tries[at], True
                    break
                tries = tries + 256
        self.displace[singles] = -1 - np.flatnonzero(~taken)
        self.stored = np.zeros(self.n, np.uint64)
        self.stored[self._slots(hashes)] = hashes

    @staticmethod
    def hashes(keys: Iterable[bytes]) -> np.ndarray:
        return np.fromiter((xxhash.xxh64_intdigest(k) for k in keys), np.uint64)

    def _mix(self, h: np.ndarray, d: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            x = (h ^ (d.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))) * np.uint64(0xD6E8FEB86659FD93)
            return ((x ^ (x >> np.uint64(32))) % np.uint64(self.n)).astype(np.int64)

    def _slots(self, h: np.ndarray) -> np.ndarray:
        d = self.displace[(h % np.uint64(self.buckets)).astype(np.int64)]
        return np.where(d < 0, -1 - d, self._mix(h, np.maximum(d, 0)))

    def find(self, keys: list[bytes]) -> np.ndarray:
        """Slot of each key, -1 for others."""
        if not self.n or not keys:
            return np.full(len(keys), -1)
        h = self.hashes(keys)
        slots = self._slots(h)
        return np.where(self.stored[slots] == h, slots, -1)


def merge(piece: bytes, ranks: dict[bytes, int]) -> list[int]:
    """Ids of one pre-token: the neighbour pair of lowest rank, leftmost first, becomes one segment until no pair is ranked."""
    n = len(piece)
    after, before, live = list(range(1, n + 2)), list(range(-1, n)), [True] * n
    heap = [(r, i, i + 1, i + 2) for i in range(n - 1) if (r := ranks.get(piece[i : i + 2])) is not None]
    heapq.heapify(heap)
    while heap:
        _, i, j, stop = heapq.heappop(heap)
        if not live[i] or after[i] != j or after[j] != stop:
            continue
        after[i], live[j] = stop, False
        if stop < n:
            before[stop] = i
            if (r := ranks.get(piece[i : after[stop]])) is not None:
                heapq.heappush(heap, (r, i, stop, after[stop]))
        if (p := before[i]) >= 0 and (r := ranks.get(piece[p:stop])) is not None:
            heapq.heappush(heap, (r, p, i, stop))
    out, i = [], 0
    while i < n:
        out.append(ranks[piece[i : after[i]]])
        i = after[i]
    return out


class Codec:
    """Encoder and decoder for one vocabulary; ids travel as little-endian unsigned 32-bit integers."""

    def __init__(self, ranks: dict[bytes, int], pattern: str, memo: int = MEMO):
        self.ranks, self.pattern, self.limit = ranks, regex.compile(pattern), memo
        tokens = list(ranks)
        self.table = PerfectHash(tokens)
        slots = self.table.find(tokens)
        self.slot_token, self.slot_id = [b""] * len(tokens), np.zeros(len(tokens), np.uint32)
        for s, t in zip(slots.tolist(), tokens, strict=True):
            self.slot_token[s], self.slot_id[s] = t, ranks[t]
        self.by_id = [b""] * (max(ranks.values(), default=-1) + 1)
        for t, r in ranks.items():
            self.by_id[r] = t
        self.known = IdTable()

    def lookup(self, pieces: list[bytes]) -> list[list[int]]:
        """Ids of each pre-token by the two tiers."""
        out = []
        for b, s in zip(pieces, self.table.find(pieces).tolist(), strict=True):
            out.append([int(self.slot_id[s])] if s >= 0 and self.slot_token[s] == b else merge(b, self.ranks))
        return out

    def encode_batch(self, texts: list[str]) -> Iterator[bytes]:
        """Ids of each text.  Texts are taken in groups of bounded size, a very long one alone."""
        s = 0
        while s < len(texts):
            e, chars = s, 0
            while e < len(texts) and (e == s or chars + len(texts[e]) <= GROUP_CHARS):
                chars, e = chars + len(texts[e]), e + 1
            yield from self._encode_group(texts[s:e])
            s = e

    def _encode_group(self, texts: list[str]) -> Iterator[bytes]:
        found = [self.pattern.findall(t) for t in texts]
        pieces = [p for x in found for p in x]
        stop = np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces)))
        joined = "".join(pieces)
        raw = np.frombuffer(joined.encode("utf-8", "surrogatepass"), np.uint8)
        if len(raw) > len(joined):  # code points to bytes
            points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), "<u4")
            stop = np.cumsum(1 + (points > 0x7F).astype(np.int64) + (points > 0x7FF) + (points > 0xFFFF))[stop - 1]
        if self.known.full(self.limit):
            self.known = IdTable()
        ids, each = self.known.ids_of(raw, np.concatenate([[0], stop[:-1]]) if len(stop) else stop, stop, self.lookup)
        ends = np.concatenate([[0], np.cumsum(each)])[np.cumsum([0, *map(len, found)])].tolist()
        for i, j in zip(ends, ends[1:], strict=False):
            yield ids[i:j].astype("<u4").tobytes()

    def encode(self, text: str) -> list[int]:
        return np.frombuffer(next(self.encode_batch([text])), "<u4").tolist()

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.by_id.__getitem__, np.frombuffer(ids, "<u4").tolist()))


_CODECS: dict[bytes, Codec] = {}


def shared_codec(ranks: dict[bytes, int], pattern: str, key: bytes) -> Codec:
    """One codec for each vocabulary and Python worker."""
    if key not in _CODECS:
        _CODECS[key] = Codec(ranks, pattern)
    return _CODECS[key]


def as_texts(column: pa.Array) -> list[str]:
    return [(b or b"").decode("utf-8", "replace") for b in column.cast(pa.binary()).to_pylist()]


def _mapped(docs: DataFrame, vocabulary: str | None, pattern: str | None, schema: str, columns) -> DataFrame:
    from itemlattice import _tokenizer_assets

    ranks = read_ranks(vocabulary or _tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    pattern = pattern or _tokenizer_assets.PATTERN
    key = hashlib.sha256(repr((pattern, sorted(ranks.items()))).encode()).digest()
    # the vocabulary doesn't grow with the data: about 1 MB
    sent = docs.sparkSession.sparkContext.broadcast(ranks)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = shared_codec(sent.value, pattern, key)
        for batch in sliced(batches):
            found = columns(codec, codec.encode_batch(as_texts(batch.column("text"))))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *found.values()], ["doc_id", *found])

    return map_arrow(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, schema)


def encode(docs: DataFrame, vocabulary: str | None = None, pattern: str | None = None) -> DataFrame:
    """doc_id, ids (binary, little-endian unsigned 32-bit), n_tokens."""

    def columns(codec: Codec, encoded: Iterator[bytes]) -> dict:
        ids = list(encoded)
        return {"ids": pa.array(ids, pa.binary()), "n_tokens": pa.array([len(x) // 4 for x in ids], pa.int64())}

    return _mapped(docs, vocabulary, pattern, "doc_id long, ids binary, n_tokens long", columns)


def round_trip(docs: DataFrame, vocabulary: str | None = None, pattern: str | None = None) -> DataFrame:
    """doc_id, n_tokens, SHA-256 of the ids and of the bytes they decode to; the ids don't leave the worker."""

    def columns(codec: Codec, encoded: Iterator[bytes]) -> dict:
        n, a, b = [], [], []
        for ids in encoded:
            n.append(len(ids) // 4)
            a.append(hashlib.sha256(ids).hexdigest())
            b.append(hashlib.sha256(codec.decode(ids)).hexdigest())
        return {"n_tokens": pa.array(n, pa.int64()), "ids_sha256": pa.array(a, pa.string()), "decoded_sha256": pa.array(b, pa.string())}

    return _mapped(docs, vocabulary, pattern, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string", columns)


def op9_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(documents(spark, sf_dir))


QUERIES = {"op9_byte_bpe": op9_byte_bpe}
ORACLES: dict[str, str] = {}
