"""Quality classifier: a byte-level convolutional network in numpy.

A document's UTF-8 bytes are cut into chunks of ``SPAN`` bytes, each overlapping the next by ``SPAN - STEP``, so that
the chunks cover the whole document.  Learned filters ``TAPS`` bytes wide slide over every chunk; each filter's maximum
over the chunk goes through one dense layer, and the mean and the maximum over the chunks are combined into one
probability.  Convolution over one-hot bytes is a sum of table rows, so no embedding is stored.

Fitting takes a bounded, documented sample: at most ``per_class`` labelled documents of each class outside the held-out
fold, as whole texts.  Each time a document comes up in a batch, ``chunks`` of its chunks are drawn from all that it has,
so a step's cost doesn't depend on the length of its documents.  Scoring reads every byte of every document.

Defined results.  Null text counts as empty; a text without bytes gets the score of the combining layer for no
evidence.  With no labelled rows of both classes, each score is the share of class 1 (0.5 without labels).  A null
doc_id is not held out and has no label.  Of repeated labels the largest counts; null labels are ignored.  Repeated
rows come back once each; an empty table gives an empty result.  Only ``doc_id`` and ``text`` are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.functions.shipping import map_arrow
from itemlattice.llm.common import documents, sliced

SPAN, STEP, TAPS, FILTERS, HIDDEN = 192, 160, 5, 24, 16
PER_CLASS, CHUNKS, STEPS, BATCH, RATE, SEED = 1500, 12, 1500, 32, 3e-3, 7
BLOCK = 256
FOLDS, HELD_OUT, THRESHOLD = 5, 0, 0.3


def cut(raw: bytes) -> np.ndarray:
    """All chunks of a document, (n, SPAN); zero bytes fill the last one.  No bytes, no chunks."""
    if not raw:
        return np.zeros((0, SPAN), np.uint8)
    n = max(1, -(-(len(raw) - (SPAN - STEP)) // STEP))
    padded = np.zeros((n - 1) * STEP + SPAN, np.uint8)
    padded[: len(raw)] = np.frombuffer(raw, np.uint8)
    return np.lib.stride_tricks.sliding_window_view(padded, SPAN)[::STEP]


class ByteCNN:
    """tables (TAPS, 256, FILTERS), bias; dense (FILTERS, HIDDEN), its bias; out (2 HIDDEN), its bias."""

    def __init__(self, seed: int = SEED):
        rng = np.random.default_rng(seed)
        self.p = [
            rng.normal(0, 0.3, (TAPS, 256, FILTERS)).astype(np.float32),
            np.zeros(FILTERS, np.float32),
            rng.normal(0, FILTERS**-0.5, (FILTERS, HIDDEN)).astype(np.float32),
            np.zeros(HIDDEN, np.float32),
            rng.normal(0, HIDDEN**-0.5, 2 * HIDDEN).astype(np.float32),
            np.zeros(1, np.float32),
        ]

    def convolve(self, chunks: np.ndarray) -> np.ndarray:
        """(n, SPAN - TAPS + 1, FILTERS) of byte chunks."""
        width = SPAN - TAPS + 1
        out = np.take(self.p[0][0], chunks[:, :width], axis=0)
        for k in range(1, TAPS):
            out += np.take(self.p[0][k], chunks[:, k : k + width], axis=0)
        return out

    def chunk_vectors(self, chunks: np.ndarray) -> np.ndarray:
        """(n, HIDDEN); a block at a time, so memory doesn't grow with the document."""
        out = np.empty((len(chunks), HIDDEN), np.float32)
        for s in range(0, len(chunks), BLOCK):
            pooled = np.tanh(self.convolve(chunks[s : s + BLOCK]).max(1) + self.p[1])
            out[s : s + BLOCK] = np.maximum(pooled @ self.p[2] + self.p[3], 0)
        return out

    def scores(self, texts: list[bytes]) -> np.ndarray:
        """One probability for each text."""
        out = np.empty(len(texts))
        s = 0
        while s < len(texts):  # short texts share a block
            parts, e = [], s
            while e < len(texts) and (e == s or sum(map(len, parts)) < 4 * BLOCK):
                parts.append(cut(texts[e]))
                e += 1
            counts = np.array([len(x) for x in parts])
            vectors = self.chunk_vectors(np.concatenate(parts))
            both = np.zeros((len(parts), 2 * HIDDEN), np.float32)
            if len(vectors):
                full = counts > 0
                at = np.concatenate([[0], np.cumsum(counts[full])[:-1]])
                both[full, :HIDDEN] = np.add.reduceat(vectors, at, axis=0) / counts[full, None]
                both[full, HIDDEN:] = np.maximum.reduceat(vectors, at, axis=0)
            out[s:e] = 1 / (1 + np.exp(-(both @ self.p[4] + self.p[5][0]).astype(np.float64)))
            s = e
        return out

    def gradients(self, chunks: np.ndarray, owner: np.ndarray, y: np.ndarray, weight: np.ndarray) -> list[np.ndarray]:
        """Of the weighted mean logistic loss of documents whose chunks are ``chunks``; owner: each chunk's document."""
        tables, bias, dense, dense_bias, out, out_bias = self.p
        conv = self.convolve(chunks)
        top = conv.argmax(1)
        pooled = np.tanh(np.take_along_axis(conv, top[:, None], 1)[:, 0] + bias)
        hidden = np.maximum(pooled @ dense + dense_bias, 0)
        n, counts = len(y), np.bincount(owner, minlength=len(y))
        starts = np.concatenate([[0], np.cumsum(counts)[:-1]])
        mean = np.add.reduceat(hidden, starts, axis=0) / counts[:, None]
        most = np.maximum.reduceat(hidden, starts, axis=0)
        both = np.concatenate([mean, most], 1)
        slope = ((1 / (1 + np.exp(-(both @ out + out_bias[0]))) - y) * weight / n).astype(np.float32)
        d_both = slope[:, None] * out
        is_most = hidden == most[owner]
        ties = np.add.reduceat(is_most.astype(np.float32), starts, axis=0)
        d_hidden = d_both[owner, :HIDDEN] / counts[owner, None] + is_most * d_both[owner, HIDDEN:] / ties[owner]
        d_hidden = d_hidden * (hidden > 0)
        d_pooled = (d_hidden @ dense.T) * (1 - pooled**2)
        d_tables = np.zeros_like(tables)
        rows, cols = np.arange(len(chunks))[:, None], np.broadcast_to(np.arange(FILTERS), top.shape)
        for k in range(TAPS):
            np.add.at(d_tables[k], (chunks[rows, top + k], cols), d_pooled)
        return [d_tables, d_pooled.sum(0), pooled.T @ d_hidden, d_hidden.sum(0), both.T @ slope, slope.sum(keepdims=True)]

    def fit(self, texts: list[bytes], labels: np.ndarray, steps: int = STEPS, chunks: int = CHUNKS, rate: float = RATE, seed: int = SEED) -> ByteCNN:
        """Adam over about ``steps`` batches of texts, none empty, in whole passes; both classes weigh the same."""
        rng = np.random.default_rng(seed)
        weight = np.where(labels == 1, 0.5 / labels.mean(), 0.5 / (1 - labels.mean()))
        m, v, t = [np.zeros_like(p) for p in self.p], [np.zeros_like(p) for p in self.p], 0
        passes = -(-steps // -(-len(texts) // BATCH))
        steps = passes * -(-len(texts) // BATCH)
        for _ in range(passes):
            order = rng.permutation(len(texts))
            for s in range(0, len(order), BATCH):
                own = order[s : s + BATCH]
                drawn = [x if len(x) <= chunks else x[np.sort(rng.choice(len(x), chunks, replace=False))] for x in (cut(texts[i]) for i in own)]
                some, owner = np.concatenate(drawn), np.repeat(np.arange(len(own)), [len(x) for x in drawn])
                t += 1
                now = rate * (1 - t / (steps + 1))
                for k, g in enumerate(self.gradients(some, owner, labels[own], weight[own])):
                    m[k] = 0.9 * m[k] + 0.1 * g
                    v[k] = 0.999 * v[k] + 0.001 * g * g
                    self.p[k] -= now * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)
        return self


class Constant:
    """The model of a sample that doesn't hold both classes."""

    def __init__(self, score: float):
        self.score = score

    def scores(self, texts: list[bytes]) -> np.ndarray:
        return np.full(len(texts), self.score)


def held_out(doc_id: Column, folds: int = FOLDS, fold: int = HELD_OUT) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds == fold, F.lit(False))


def training_sample(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS) -> DataFrame:
    """doc_id, quality, text: at most ``per_class`` documents of each class outside the held-out fold, the smallest by a hash of doc_id."""
    known = labels.filter(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1) & ~held_out(F.col("doc_id")))
    known = known.groupBy("doc_id").agg(F.max("quality").alias("quality"))
    picked = [known.filter(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class) for q in (0, 1)]
    # the picked ids are at most 2 per_class rows, whatever the input
    few = F.broadcast(picked[0].unionAll(picked[1]).select(F.col("doc_id").cast("long"), F.col("quality").cast("int")))
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary")).join(few, "doc_id").select("doc_id", "quality", "text")


def train(docs: DataFrame, labels: DataFrame, per_class: int = PER_CLASS, chunks: int = CHUNKS) -> ByteCNN | Constant:
    rows = [r for r in training_sample(docs, labels, per_class).collect() if r.text]
    rows.sort(key=lambda r: (r.doc_id, r.quality, bytes(r.text)))
    y = np.array([r.quality for r in rows], np.float32)
    if len(set(y.tolist())) < 2:
        return Constant(float(y.mean()) if len(y) else 0.5)
    return ByteCNN().fit([bytes(r.text) for r in rows], y, chunks=chunks)


def score(docs: DataFrame, model: ByteCNN | Constant) -> DataFrame:
    """doc_id, text_hash (tells rows of one doc_id apart), score.  The model has about 31,000 numbers."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            found = sent.value.scores([b or b"" for b in batch.column("text").cast(pa.binary()).to_pylist()])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("text_hash"), pa.array(found)], ["doc_id", "text_hash", "score"])

    return map_arrow(docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_hash"), F.col("text").cast("string")), run, "doc_id long, text_hash long, score double")


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` that score ``threshold`` or more, with all their columns.  Rows pass through the scoring tasks; nothing is shuffled."""
    sent, at = docs.sparkSession.sparkContext.broadcast(train(docs, labels)), f"c{docs.columns.index('text')}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches, at):
            found = sent.value.scores([b or b"" for b in batch.column(at).cast(pa.binary()).to_pylist()])
            yield batch.filter(pa.array(found >= threshold))

    plain = docs.toDF(*(f"c{k}" for k in range(len(docs.columns))))  # names with dots can't be handed to the workers
    return map_arrow(plain, run, plain.schema).toDF(*docs.columns)


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    found = score(docs, model)
    return found.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


QUERIES = {"op7_quality": op7_quality}
ORACLES: dict[str, str] = {}
