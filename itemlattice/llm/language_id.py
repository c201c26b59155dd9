"""Language identification by nearest centroid.

A text becomes a vector of hashed byte n-grams of its letters (runs of anything else are one space), weighted by
1 + log count and inverse document frequency and scaled to length one.  Each language has several centroids, found by
spherical k-means on its sample; the centroid of largest cosine names the language.

Rejection.  Fitting also learns how far the texts of a language lie from their centroid: a centroid's radius is the
distance (1 - cosine) that all but a share of ``1 - REACH`` of them keep, and a text outside of the radius of its nearest
centroid is rejected.  Short texts lie far from any centroid, so distances are measured by length: a radius for each
power of two of the number of n-grams.

Fitting takes a bounded, documented sample: at most ``per_lang`` documents of each language outside the held-out fold and
about ``total`` in all, whole texts.  Prediction reads whole texts.

Defined results.  A null text and one without a letter are ``und`` with score 0 and rejected, and so is every text if
nothing was learned.  Documents with a null lang teach nothing.  A null doc_id is not held out and teaches nothing.  Ties
go to the language first by name.  Repeated rows come back once each; an empty table gives an empty result; only
``doc_id``, ``text`` and (for learning) ``lang`` are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from itemlattice.functions.shipping import map_arrow
from itemlattice.llm.common import documents, sliced

DIMS, GRAMS = 1 << 13, (2, 3)
PER_LANG, TOTAL, CENTROIDS, ROUNDS, SEED = 400, 6400, 4, 12, 11
#: Share of a language's sample within the radius, share of the way to distance 1 that a radius is wider, and size classes.
REACH, WIDER, CLASSES = 0.999, 0.15, 24
FOLDS, HELD_OUT, UNKNOWN = 4, 2, "und"
BLOCK, PIECE = 64, 1 << 20
#: ASCII letters and all bytes of other characters stay, the rest become spaces.
LETTERS = bytes(c if 97 <= c <= 122 or 65 <= c <= 90 or c >= 128 else 32 for c in range(256))


def has_letter(text: str) -> bool:
    return any(map(str.isalpha, text))


def counts(text: str) -> np.ndarray:
    """Hashed n-gram counts of a whole text."""
    raw = b" " + b" ".join(text.lower().encode("utf-8", "replace").translate(LETTERS).split()) + b" "
    out = np.zeros(DIMS, np.int64)
    widest = max(GRAMS)
    for s in range(0, len(raw), PIECE):
        b = np.frombuffer(raw[s : s + PIECE + widest - 1], np.uint8).astype(np.uint32)
        for n in GRAMS:
            # the n-grams that start in this piece
            m = min(len(b) - n + 1, PIECE)
            if m <= 0:
                continue
            code = np.full(m, n, np.uint32)
            for k in range(n):
                code = code * np.uint32(257) + b[k : k + m]
            out += np.bincount((code * np.uint32(2654435761)) >> np.uint32(19), minlength=DIMS)
    return out


def unit(rows: np.ndarray) -> np.ndarray:
    return rows / np.maximum(np.linalg.norm(rows, axis=-1, keepdims=True), 1e-12)


def sizes(grams: np.ndarray) -> np.ndarray:
    """Size class of vectors of n-gram counts, (.., DIMS): the power of two below their sum."""
    return np.minimum(np.log2(np.maximum(grams.sum(-1), 1)).astype(np.int64), CLASSES - 1)


class Centroids:
    """langs: of each centroid; weights: inverse document frequencies; points: (centroids, DIMS), each of length one; radii: (centroids, CLASSES)."""

    def __init__(self, langs: list[str], weights: np.ndarray, points: np.ndarray, radii: np.ndarray | None = None):
        self.langs, self.weights, self.points = langs, weights, points
        self.radii = np.ones((len(langs), CLASSES)) if radii is None else radii

    def vectors(self, rows: np.ndarray) -> np.ndarray:
        return unit(np.log1p(rows.astype(np.float32)) * self.weights)

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Nearest language, cosine, and whether the text lies outside of the radius."""
        names, scores, far = [UNKNOWN] * len(texts), np.zeros(len(texts)), np.ones(len(texts), bool)
        asked = [k for k, t in enumerate(texts) if t and has_letter(t)] if self.langs else []
        for s in range(0, len(asked), BLOCK):
            own = asked[s : s + BLOCK]
            rows = np.stack([counts(texts[k]) for k in own])
            near = self.vectors(rows) @ self.points.T
            best = near.argmax(1)
            cosine = np.clip(near[np.arange(len(own)), best].astype(np.float64), 0, 1)
            scores[own], far[own] = cosine, 1 - cosine > self.radii[best, sizes(rows)]
            for k, at in zip(own, best.tolist(), strict=True):
                names[k] = self.langs[at]
        return names, scores, far

    @classmethod
    def fit(cls, langs: list[str], rows: list[tuple[np.ndarray, np.ndarray]], centroids: int = CENTROIDS, seed: int = SEED) -> Centroids:
        """Spherical k-means within each language, started from random members.  rows: places and counts of each document's n-grams."""
        df = np.zeros(DIMS)
        for at, _ in rows:
            df[at] += 1
        model, rng, points, radii = cls([], (np.log((1 + len(langs)) / (1 + df)) + 1).astype(np.float32), np.zeros((0, DIMS), np.float32)), np.random.default_rng(seed), [], []
        for lang in sorted(set(langs)):
            grams = np.zeros((langs.count(lang), DIMS), np.int64)
            for line, (at, n) in zip(grams, (r for r, name in zip(rows, langs, strict=True) if name == lang), strict=True):
                line[at] = n
            own = model.vectors(grams)
            found = own[rng.choice(len(own), min(centroids, len(own)), replace=False)]
            for _ in range(ROUNDS):
                nearest = (own @ found.T).argmax(1)
                found = np.stack([unit(own[nearest == k].sum(0)) if (nearest == k).any() else found[k] for k in range(len(found))])
            points.append(found)
            radii.append(np.tile(reach(1 - (own @ found.T).max(1), sizes(grams)), (len(found), 1)))
            model.langs += [lang] * len(found)
        if points:
            model.points, model.radii = np.concatenate(points).astype(np.float32), np.concatenate(radii)
        return model


def reach(distances: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """Radius of each size class, no smaller than that of a larger one; a class that the sample hasn't takes the next smaller one's that it has, or else the next larger one's."""
    out = np.full(CLASSES, np.nan)
    for c in set(classes.tolist()):
        q = np.quantile(distances[classes == c], REACH)
        out[c] = q + WIDER * (1 - q)
    known = np.flatnonzero(~np.isnan(out))
    out[known] = np.maximum.accumulate(out[known][::-1])[::-1]
    return out[known[np.maximum(np.searchsorted(known, np.arange(CLASSES), "right") - 1, 0)]]


def held_out(doc_id: Column, folds: int = FOLDS, fold: int = HELD_OUT) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string")) % folds == fold, F.lit(False))


def _texts(batch: pa.RecordBatch) -> list[str | None]:
    return [None if b is None else b.decode("utf-8", "replace") for b in batch.column("text").cast(pa.binary()).to_pylist()]


def train(docs: DataFrame, per_lang: int = PER_LANG, total: int = TOTAL, centroids: int = CENTROIDS) -> Centroids:
    """Fits on at most ``per_lang`` documents of each language outside the held-out fold, the smallest by a hash of doc_id.

    Only counts of languages are shuffled: each language's count tells which hashes to take, and the scan that reads the
    texts takes them.  It takes a few more than asked for, and the driver drops those.
    """
    known = F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))
    # the most frequent languages, if there are more than the sample may have documents
    langs = docs.filter(known).groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(total).collect()
    share = min(per_lang, max(1, total // max(1, len(langs))))
    limits = docs.sparkSession.createDataFrame([(r.lang, min(1.0, (share + 4 * share**0.5 + 4) / r.n)) for r in langs], "known_lang string, below double")
    u = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 40)) / F.lit(float(1 << 40))
    rows = docs.filter(known).select(F.col("doc_id").cast("long"), F.col("lang").alias("known_lang"), u.alias("u"), F.col("text").cast("string"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            grams = [counts(t or "") for t in _texts(batch)]
            places = [np.flatnonzero(g).astype("<u2") for g in grams]
            values = [g[p].astype("<u4").tobytes() for g, p in zip(grams, places, strict=True)]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("known_lang", "u", "doc_id")), pa.array([p.tobytes() for p in places], pa.binary()), pa.array(values, pa.binary())], ["known_lang", "u", "doc_id", "places", "counts"])

    taken = map_arrow(rows.join(F.broadcast(limits), "known_lang").filter("u < below").select(*rows.columns), run, "known_lang string, u double, doc_id long, places binary, counts binary")
    names, found = [], []
    for r in sorted(taken.collect()):
        if names.count(r.known_lang) < share:
            names.append(r.known_lang)
            found.append((np.frombuffer(r.places, "<u2"), np.frombuffer(r.counts, "<u4")))
    return Centroids.fit(names, found, centroids)


def identify(docs: DataFrame, model: Centroids, reject: bool = True) -> DataFrame:
    """doc_id, lang_pred, score, rejected of every document; with ``reject`` a rejected text is ``und``."""
    sent = docs.sparkSession.sparkContext.broadcast(model)  # centroids x DIMS numbers

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            names, scores, far = sent.value.predict(_texts(batch))
            names = [UNKNOWN if reject and f else n for n, f in zip(names, far.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(names, pa.string()), pa.array(scores), pa.array(far)], ["doc_id", "lang_pred", "score", "rejected"])

    return map_arrow(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, "doc_id long, lang_pred string, score double, rejected boolean")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lang_pred is the nearest language for every text with a letter; the column ``rejected`` says which lie too far from it."""
    docs = documents(spark, sf_dir)
    return identify(docs, train(docs), reject=False).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score", "rejected")


QUERIES = {"op10_language_id": op10_language_id}
ORACLES: dict[str, str] = {}
