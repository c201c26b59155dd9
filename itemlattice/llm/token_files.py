"""Token-id files: frequency-ranked ids in byte-aligned variable-length coding with separate control bytes.

Ids are replaced by their rank in the corpus, so frequent ones take one byte.  Four ranks share a control byte of four
2-bit lengths; control bytes and data bytes stand apart, and numpy decodes a whole block by looking up, for each
control byte, where its sixteen output bytes come from.

A shard file is a run of blocks and a footer: see ``write_shard``.  Shards hold consecutive doc_ids; the manifest names
the files that count, so leftovers of lost or repeated tasks are never read.  ``start`` of a document is the number of
ids before it, from the manifest's and the files' own counts.

Defined results.  Null text counts as empty: only the end id.  Null doc_ids come first, equal doc_ids stand next to
each other in order of their coded bytes.  Repeated rows come back once each.  An empty table gives an empty manifest
and an empty result.  Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

import hashlib
import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterator
from pathlib import Path

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.functions.shipping import map_arrow
from itemlattice.llm.common import documents, remove, sliced, work_path
from itemlattice.llm.piece_table import IdTable

MAGIC, END_ID = b"RANKTOK1", 1
SHARD_DOCS, BLOCK_IDS, GROUP, MEMO = 4000, 1 << 18, 1 << 20, 1_500_000

# For each control byte: data bytes of its group, and the source of each of its 16 output bytes (16: none, a zero).
_LENGTHS = (np.arange(256)[:, None] >> np.array([0, 2, 4, 6]) & 3) + 1
_GROUP = _LENGTHS.sum(1)
_FIRST = np.cumsum(_LENGTHS, 1) - _LENGTHS
_BYTE = np.arange(4)
_USED = (_BYTE < _LENGTHS[:, :, None]).reshape(256, 16)
_SOURCE = np.where(_USED, (_FIRST[:, :, None] + _BYTE).reshape(256, 16), 0)


def pack(values: np.ndarray) -> tuple[bytes, bytes]:
    """Control and data bytes of unsigned 32-bit values; zeros fill up the last group of four."""
    padded = np.zeros(-(-len(values) // 4) * 4, "<u4")
    padded[: len(values)] = values
    code = (padded > 0xFF).astype(np.uint8) + (padded > 0xFFFF) + (padded > 0xFFFFFF)
    four = code.reshape(-1, 4)
    control = four[:, 0] | four[:, 1] << 2 | four[:, 2] << 4 | four[:, 3] << 6
    return control.astype(np.uint8).tobytes(), padded.view(np.uint8).reshape(-1, 4)[_BYTE <= code[:, None]].tobytes()


def unpack(control: np.ndarray, data: np.ndarray) -> np.ndarray:
    """All values of the groups, fill included."""
    if not len(control):
        return np.zeros(0, "<u4")
    start = np.cumsum(_GROUP[control]) - _GROUP[control]
    return (data[start[:, None] + _SOURCE[control]] * _USED[control]).astype(np.uint8).reshape(-1).view("<u4")


_SPACE, _LETTER, _OTHER = 0, 1, 2
_CLASS = np.full(256, _OTHER, np.uint8)
_CLASS[[9, 10, 11, 12, 13, 32]] = _SPACE
_CLASS[[*range(65, 91), *range(97, 123), *range(128, 256)]] = _LETTER
_LOWER = np.array([c + 32 if 65 <= c <= 90 else c for c in range(256)], np.uint8)


class WordEncoder:
    """The tokenizers library behind a table of the pieces it has met.

    Its pre-tokens never span white space, so a text's ids are those of its words in a row.  A word of ASCII and Latin-1
    letters is parted further, into runs of letters and of anything else, and its ASCII letters count as small ones: no
    pre-token spans those runs either, and the tokenizer makes letters small itself.  A word with an apostrophe (which
    begins pre-tokens that go on with letters), with ``<|`` (special tokens) or with any other character stays whole.
    Pieces are found with numpy; the library encodes each new one.
    """

    def __init__(self, definition: str, limit: int = MEMO):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.limit = Tokenizer.from_str(definition), limit
        self.size = self.tokenizer.get_vocab_size(with_added_tokens=True)
        self.dtype = "<u2" if self.size <= 1 << 16 else "<u4"
        self.table = IdTable()

    def _library(self, pieces: list[bytes]) -> list[list[int]]:
        return [x.ids for x in self.tokenizer.encode_batch([p.decode("utf-8", "replace") for p in pieces], add_special_tokens=False)]

    def _pieces(self, raw: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Bytes as they are encoded, and the ends of each piece."""
        kind = _CLASS[raw]
        odd = (raw == 0x27) | (raw >= 0xC0) & (raw != 0xC3)
        odd[1:] |= (raw[:-1] == 0xC3) & ((raw[1:] == 0x97) | (raw[1:] == 0xB7)) | (raw[:-1] == 0x3C) & (raw[1:] == 0x7C)
        gap = kind == _SPACE
        word = np.cumsum(gap)
        whole = np.zeros(int(word[-1]) + 1, bool)
        whole[word[odd]] = True
        whole = whole[word]
        bytes_ = np.where(whole, raw, _LOWER[raw])
        new = np.empty(len(raw), bool)
        new[0] = True
        new[1:] = gap[1:] | gap[:-1] | (kind[1:] != kind[:-1]) & ~whole[1:]
        start = np.flatnonzero(new & ~gap)
        edge = np.flatnonzero(np.append(new, True))
        return bytes_, start, edge[np.searchsorted(edge, start, "right")]

    def _segments(self, raw: np.ndarray) -> Iterator[tuple[int, int]]:
        """Parts of a byte stream that end at white space, of about GROUP bytes; a longer word stays in one part."""
        s = 0
        while s < len(raw):
            e = min(len(raw), s + GROUP)
            while e < len(raw) and not len(cut := np.flatnonzero(_CLASS[raw[s:e]] == _SPACE)):
                e = min(len(raw), e + GROUP)
            e = e if e == len(raw) else s + int(cut[-1]) + 1
            yield s, e
            s = e

    def encode(self, texts: list[bytes]) -> Iterator[np.ndarray]:
        """The ids of each UTF-8 text."""
        if not texts:
            return
        raw = np.frombuffer(b" ".join(texts), np.uint8)
        bounds = np.cumsum([len(t) + 1 for t in texts])
        each, found = np.zeros(len(texts), np.int64), []
        for s, e in self._segments(raw):
            b, start, stop = self._pieces(raw[s:e])
            if not len(start):
                continue
            if self.table.full(self.limit):
                self.table = IdTable()
            ids, n = self.table.ids_of(b, start, stop, self._library)
            each += np.bincount(np.searchsorted(bounds, start + s, "right"), n, len(texts)).astype(np.int64)
            found.append(ids)
        ids = np.concatenate(found) if found else np.zeros(0, np.uint32)
        stop = np.cumsum(each)
        for i, j in zip((stop - each).tolist(), stop.tolist(), strict=True):
            yield ids[i:j]


_ENCODERS: dict[bytes, WordEncoder] = {}


def shared_encoder(definition: str) -> WordEncoder:
    """One encoder for each tokenizer and Python worker."""
    key = hashlib.sha256(definition.encode()).digest()
    if key not in _ENCODERS:
        _ENCODERS[key] = WordEncoder(definition)
    return _ENCODERS[key]


def tokenised(docs: DataFrame, definition: str, path: str) -> DataFrame:
    """Writes and rereads doc_id and ids of every document in scan order, and in rows of their own ``counts``: how often each id occurs in a task's share."""
    bits = np.dtype(shared_encoder(definition).dtype).itemsize * 8

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = shared_encoder(definition)
        total, names = np.zeros(encoder.size, np.int64), ["doc_id", "ids", "counts"]
        for batch in sliced(batches):
            texts = [(b or b"") for b in batch.column("text").cast(pa.binary()).to_pylist()]
            rows = []
            for ids in encoder.encode(texts):
                np.add.at(total, ids, 1)
                rows.append(ids.astype(encoder.dtype).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(rows, pa.binary()), pa.nulls(len(rows), pa.binary())], names)
        yield pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, pa.binary()), pa.array([total.tobytes()], pa.binary())], names)

    rows = map_arrow(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, "doc_id long, ids binary, counts binary")
    rows.withColumn("bits", F.lit(bits)).write.option("compression", "zstd").parquet(path)
    return docs.sparkSession.read.schema("doc_id long, ids binary, counts binary, bits int").parquet(path)


def ranking(tokens: DataFrame, size: int, end_id: int = END_ID) -> np.ndarray:
    """Ids in order of falling frequency over the whole corpus, ties by id.  At most one number for each vocabulary entry reaches the driver."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size, np.int64)
        for batch in batches:
            for c in batch.column("counts").to_pylist():
                total += np.frombuffer(c, np.int64)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(total[some])], ["id", "n"])

    rows = map_arrow(tokens.select("counts").filter("counts IS NOT NULL"), run, "id int, n long").groupBy("id").agg(F.sum("n").alias("n")).collect()
    n = np.zeros(size, np.int64)
    n[[r.id for r in rows]] = [r.n for r in rows]
    n[end_id] += tokens.filter("counts IS NULL").count()
    return np.argsort(-n, kind="stable").astype("<u4")


def coded(tokens: DataFrame, by_rank: np.ndarray, bounds: np.ndarray, end_id: int = END_ID) -> DataFrame:
    """shard, doc_id, n_ids, control, data of every document; ``bounds``: the doc_ids at which a new shard begins."""
    rank_of = np.empty(len(by_rank), "<u4")
    rank_of[by_rank] = np.arange(len(by_rank))
    # a number for each vocabulary entry and each shard
    sent = tokens.sparkSession.sparkContext.broadcast((rank_of, bounds))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ranks, edges = sent.value
        for batch in batches:
            n, control, data = [], [], []
            for ids, bits in zip(batch.column("ids").to_pylist(), batch.column("bits").to_pylist(), strict=True):
                values = np.append(ranks[np.frombuffer(ids, f"<u{bits // 8}")], ranks[end_id])
                c, d = pack(values)
                n.append(len(values)), control.append(c), data.append(d)
            doc_id = batch.column("doc_id")
            shard = np.searchsorted(edges, doc_id.fill_null(np.iinfo(np.int64).min).to_numpy(zero_copy_only=False), "right")
            yield pa.RecordBatch.from_arrays([pa.array(shard, pa.int32()), doc_id, pa.array(n, pa.int32()), pa.array(control, pa.binary()), pa.array(data, pa.binary())], ["shard", "doc_id", "n_ids", "control", "data"])

    return map_arrow(tokens.filter("counts IS NULL").select("doc_id", "ids", "bits"), run, "shard int, doc_id long, n_ids int, control binary, data binary")


def store(path: str) -> tuple[pafs.FileSystem, str]:
    return pafs.FileSystem.from_uri(path) if "://" in path else (pafs.LocalFileSystem(), path)


class ShardWriter:
    """One shard file: MAGIC, blocks, footer.

    Block: n_docs, n_ids, control bytes, data bytes (four unsigned 32-bit numbers), the doc_ids (signed 64-bit), a byte
    for each that is 1 if it is null, the ids of each document (unsigned 32-bit), all control bytes, all data bytes.
    Each document starts a new group of four.  Footer: the offset of each block (unsigned 64-bit), their number, the
    documents and the ids of the file (unsigned 64-bit), MAGIC.
    """

    def __init__(self, path: str):
        fs, at = store(path)
        fs.create_dir(os.path.dirname(at), recursive=True)
        self.path, self.file = path, fs.open_output_stream(at, compression=None)
        self.at = self.file.write(MAGIC)
        self.offsets, self.docs, self.ids, self.held, self.held_ids = [], 0, 0, [], 0

    def add(self, doc_id: int | None, n: int, control: bytes, data: bytes) -> None:
        self.held.append((doc_id, n, control, data))
        self.held_ids += n
        if self.held_ids >= BLOCK_IDS:
            self.flush()

    def flush(self) -> None:
        if not self.held:
            return
        doc_ids, n, control, data = zip(*self.held, strict=True)
        control, data = b"".join(control), b"".join(data)
        names = np.array([d or 0 for d in doc_ids], "<i8").tobytes() + bytes(d is None for d in doc_ids)
        block = struct.pack("<4I", len(n), self.held_ids, len(control), len(data)) + names + np.array(n, "<u4").tobytes() + control + data
        self.offsets.append(self.at)
        self.at += self.file.write(block)
        self.docs, self.ids, self.held, self.held_ids = self.docs + len(n), self.ids + self.held_ids, [], 0

    def close(self) -> tuple[str, int, int, int]:
        self.flush()
        self.at += self.file.write(np.array([*self.offsets, len(self.offsets), self.docs, self.ids], "<u8").tobytes() + MAGIC)
        self.file.close()
        return self.path, self.docs, self.ids, self.at


def write_shards(rows: DataFrame, path: str) -> DataFrame:
    """Writes a file for each shard of ``coded`` rows; returns shard, file, docs, ids, bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, writer, done = None, None, []
        for batch in batches:
            for shard, *doc in zip(*(batch.column(k).to_pylist() for k in ("shard", "doc_id", "n_ids", "control", "data")), strict=True):
                if shard != now:
                    if writer:
                        done.append((now, *writer.close()))
                    now, writer = shard, ShardWriter(f"{path}/shard-{shard:06d}-{uuid.uuid4().hex}.tok")
                writer.add(*doc)
        if writer:
            done.append((now, *writer.close()))
        if done:
            kinds = (pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*done, strict=True), kinds, strict=True)], ["shard", "file", "docs", "ids", "bytes"])

    return map_arrow(rows.repartition("shard").sortWithinPartitions("shard", "doc_id", "n_ids", "data"), run, "shard int, file string, docs long, ids long, bytes long")


def write(docs: DataFrame, path: str, tokenizer: str | None = None, end_id: int = END_ID, shard_docs: int = SHARD_DOCS) -> list[dict]:
    """Encodes ``docs`` into shard files under ``path``; returns the manifest, also written there.

    The manifest has one entry for each shard, so it's bounded by the documents over ``shard_docs``.
    """
    from itemlattice import _tokenizer_assets

    definition = Path(tokenizer or _tokenizer_assets.path("word_bpe_49k.json")).read_text()
    scratch = work_path(docs.sparkSession, "token-ids")
    tokens = tokenised(docs, definition, scratch)
    by_rank = ranking(tokens, shared_encoder(definition).size, end_id)
    n = docs.count()
    shards = max(1, -(-n // shard_docs))
    bounds = docs.select(F.col("doc_id").cast("long")).stat.approxQuantile("doc_id", [k / shards for k in range(1, shards)], 0.1 / shards) if shards > 1 else []
    found = write_shards(coded(tokens, by_rank, np.unique(np.array(bounds, np.int64)), end_id), path).collect()
    remove(docs.sparkSession, scratch)
    manifest, start = [], 0
    for r in sorted(found):
        manifest.append(r.asDict() | {"start": start})
        start += r.ids
    fs, at = store(path)
    fs.create_dir(at, recursive=True)
    for name, body in (("ranks.u32", by_rank.tobytes()), ("manifest.json", json.dumps(manifest).encode())):
        with fs.open_output_stream(f"{at}/{name}.new", compression=None) as f:
            f.write(body)
        fs.move(f"{at}/{name}.new", f"{at}/{name}")
    return manifest


def read_shard(path: str, by_rank: np.ndarray) -> Iterator[tuple[int | None, np.ndarray]]:
    """doc_id and ids of each document of a file, a block in memory at a time."""
    fs, at = store(path)
    with fs.open_input_file(at) as f:
        size = f.size()
        blocks, *_ = np.frombuffer(f.read_at(24, size - 32), "<u8").tolist()
        if f.read_at(8, size - 8) != MAGIC or f.read_at(8, 0) != MAGIC:
            raise ValueError(f"{path} is no token file")
        for offset in np.frombuffer(f.read_at(8 * blocks, size - 32 - 8 * blocks), "<u8").tolist():
            docs, _, controls, datas = struct.unpack("<4I", f.read_at(16, offset))
            body = np.frombuffer(f.read_at(13 * docs + controls + datas, offset + 16), np.uint8)
            doc_ids, missing, n = body[: 8 * docs].view("<i8").tolist(), body[8 * docs : 9 * docs].tolist(), np.frombuffer(body[9 * docs : 13 * docs].tobytes(), "<u4").astype(np.int64)
            ids = by_rank[unpack(body[13 * docs : 13 * docs + controls], body[13 * docs + controls :])]
            starts = np.cumsum(-(-n // 4) * 4) - -(-n // 4) * 4
            for d, gone, s, k in zip(doc_ids, missing, starts.tolist(), n.tolist(), strict=True):
                yield None if gone else d, ids[s : s + k]


def read(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, ids (little-endian unsigned 32-bit) of all documents under ``path``."""
    return _read(spark, path, "ids binary", lambda ids: [ids.astype("<u4").tobytes()])


def read_digests(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of all documents under ``path``."""
    return _read(spark, path, "n_tokens long, ids_crc32 long", lambda ids: [len(ids), zlib.crc32(ids.astype("<u4").tobytes())])


def _read(spark: SparkSession, path: str, columns: str, of) -> DataFrame:
    fs, at = store(path)
    with fs.open_input_file(f"{at}/manifest.json") as f:
        manifest = json.loads(f.read())
    with fs.open_input_file(f"{at}/ranks.u32") as f:
        sent = spark.sparkContext.broadcast(np.frombuffer(f.read(), "<u4"))
    schema = f"doc_id long, start long, {columns}"
    names = ["doc_id", "start", *(c.split()[0] for c in columns.split(", "))]
    kinds = [pa.int64(), pa.int64(), *({"binary": pa.binary(), "long": pa.int64()}[c.split()[1]] for c in columns.split(", "))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for file, start in zip(batch.column("file").to_pylist(), batch.column("start").to_pylist(), strict=True):
                rows, held = [], 0
                for doc_id, ids in read_shard(file, sent.value):
                    rows.append((doc_id, start, *of(ids)))
                    start, held = start + len(ids), held + len(ids)
                    if held >= 1 << 21:
                        yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)
                        rows, held = [], 0
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    files = spark.createDataFrame([(m["file"], m["start"]) for m in manifest], "file string, start long")
    return map_arrow(files.repartition(max(1, len(manifest))), run, schema)


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = work_path(spark, "token-files")
    write(documents(spark, sf_dir), path)
    return read_digests(spark, path)


QUERIES = {"op3_token_files": op3_token_files}
ORACLES: dict[str, str] = {}
