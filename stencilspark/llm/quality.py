"""Quality classifier: logistic regression over hashed word n-grams, trained with follow-the-regularised-leader updates.

Features of a text: its words, pairs of neighbouring words, and the same of word shapes (runs of capitals, small
letters, digits and each other sign), all hashed into 2**bits columns; a feature's value is its share of the text's
n-grams, scaled.  Scores are sparse dot products: the weights of all features of a batch are fetched at once and added
up by document.

The fit runs on the driver over at most `most` labelled rows (those with the smallest hash of doc_id), the fit's only
bound.  Defined cases: null and empty texts have no features and get the score of the bias; labels of
null or without a document are not used; several labels of a doc_id are several examples, as are several rows of it;
repeated rows get equal scores each; long texts are scored whole; without any label every score is 0.5.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import U64, lean, materialize, mix, small_batches, text_batches

_RUNS = ((re.compile(rb"[A-Z]+"), b"A"), (re.compile(rb"[a-z\x80-\xff]+"), b"a"), (re.compile(rb"[0-9]+"), b"0"))


def shape(word: bytes) -> bytes:
    for run, sign in _RUNS:
        word = run.sub(sign, word)
    return word


class Features:
    """Column indices of the n-grams of texts."""

    def __init__(self, bits: int, most: int = 200_000):
        self.bits, self.most, self.known = bits, most, {}

    def _hash(self, word: bytes) -> tuple[int, int]:
        return xxhash.xxh64_intdigest(word.lower(), 1), xxhash.xxh64_intdigest(shape(word), 2)

    def of(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(columns of all texts, number of columns of each)."""
        each = [t.split() for t in texts]
        sizes = np.fromiter(map(len, each), np.int64, len(each))
        if len(self.known) > self.most:
            self.known = {}
        known, words = self.known, [w for x in each for w in x]
        long = {}  # not kept
        for w in set(words).difference(known):
            (known if len(w) <= 200 else long)[w] = self._hash(w)
        got = np.array([known.get(w) or long[w] for w in words], U64).reshape(-1, 2)
        n = len(words)
        if not n:
            return np.empty(0, np.int64), np.zeros(len(texts), np.int64)
        doc = np.repeat(np.arange(len(texts)), sizes)
        inside = np.r_[doc[1:] == doc[:-1], False]
        after = np.r_[got[1:], np.zeros((1, 2), U64)]
        pairs = mix(got * U64(3) + after * U64(0x9E3779B97F4A7C15))
        out = np.concatenate([mix(got), np.where(inside[:, None], pairs, U64(5))], axis=1) >> U64(64 - self.bits)
        return out.astype(np.int64).ravel(), 4 * sizes


def _sums(values: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """The sum of each document's values, whatever its neighbours in the batch are."""
    out = np.zeros(len(counts))
    full = np.flatnonzero(counts)
    if len(full):
        out[full] = np.add.reduceat(values, (np.cumsum(counts) - counts)[full])
    return out


class Leader:
    """Follow-the-proximally-regularised-leader for logistic loss; weights exist only where an example has been."""

    def __init__(self, bits: int = 20, alpha: float = 0.3, beta: float = 1.0, l1: float = 0.02, l2: float = 0.2, scale: float = 20.0):
        self.bits, self.alpha, self.beta, self.l1, self.l2, self.scale = bits, alpha, beta, l1, l2, scale
        self.z, self.n = np.zeros((1 << bits) + 1), np.zeros((1 << bits) + 1)

    def weights(self, at=slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        w = -(z - np.sign(z) * self.l1) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2)
        return np.where(np.abs(z) <= self.l1, 0.0, w)

    def learn(self, at: np.ndarray, count: np.ndarray, label: int) -> None:
        """at, count: an example's columns, each once, and how often each occurs."""
        x = np.r_[count * (self.scale / max(1, int(count.sum()))), 1.0]
        at = np.r_[at, len(self.z) - 1]  # the last one is the bias
        w = self.weights(at)
        p = 1 / (1 + np.exp(-np.clip(w @ x, -35, 35)))
        g = (p - label) * x
        s = (np.sqrt(self.n[at] + g * g) - np.sqrt(self.n[at])) / self.alpha
        self.z[at] += g - s * w
        self.n[at] += g * g


def train(docs: DataFrame, labels: DataFrame, text: str = "text", label: str = "quality", bits: int = 20, most: int = 8_000, epochs: int = 3) -> np.ndarray:
    """Weights (float32, the bias last) learned from labels (doc_id, label) of docs, by whole texts."""
    spark = docs.sparkSession
    small_batches(spark)
    wanted = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).select("doc_id", F.col(label).cast("int").alias("label"))
    picked = wanted.orderBy(F.xxhash64("doc_id"), "doc_id", "label").limit(most)
    rows = docs.select("doc_id", F.coalesce(F.col(text), F.lit("")).alias("text")).join(F.broadcast(picked), "doc_id")

    def columns(batches):
        made = Features(bits)
        for ids, marks, texts in ((b.column(0), b.column(1), b.column(2).cast(pa.binary()).to_pylist()) for b in batches):
            cols, counts = made.of(texts)
            edges = np.cumsum(np.r_[0, counts])
            pairs = [np.unique(cols[a:b], return_counts=True) for a, b in zip(edges[:-1], edges[1:], strict=True)]
            at, times = ([x.astype(np.int32).tobytes() for x in xs] for xs in zip(*pairs, strict=True)) if pairs else ([], [])
            yield pa.RecordBatch.from_arrays([ids, marks, pa.array(at, pa.binary()), pa.array(times, pa.binary())], ["doc_id", "label", "columns", "counts"])

    # written first, so that all tasks run at once; the driver then reads a row at a time
    found = materialize(rows.select("doc_id", "label", "text").mapInArrow(lean(columns), "doc_id long, label int, columns binary, counts binary"), "quality-examples").toLocalIterator()
    examples = sorted((r["doc_id"], r["label"], bytes(r["columns"]), bytes(r["counts"])) for r in found)
    model = Leader(bits)
    rng = np.random.default_rng(1)
    for _ in range(epochs):
        for k in rng.permutation(len(examples)):
            _, mark, at, times = examples[k]
            model.learn(np.frombuffer(at, np.int32).astype(np.int64), np.frombuffer(times, np.int32).astype(np.int64), int(mark > 0))
    return model.weights().astype(np.float32)


class Scorer:
    """Scores of texts by weights whose last one is the bias."""

    def __init__(self, weights: np.ndarray, scale: float = 20.0):
        self.weights, self.scale = weights, scale
        self.features = Features(int(np.log2(len(weights) - 1)))

    def of(self, texts: list[bytes]) -> np.ndarray:
        cols, counts = self.features.of(texts)
        z = _sums(self.weights[cols].astype(np.float64), counts) * self.scale / np.maximum(counts, 1) + float(self.weights[-1])
        return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def score(docs: DataFrame, weights: np.ndarray, text: str = "text", scale: float = 20.0) -> DataFrame:
    """doc_id, score (0 to 1) of every whole text."""
    spark = docs.sparkSession
    small_batches(spark)
    held = spark.sparkContext.broadcast(weights)  # 2**bits numbers

    def run(batches):
        scorer = Scorer(held.value, scale)
        for ids, texts in text_batches(batches):
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(scorer.of(texts))], ["doc_id", "score"])

    return docs.select("doc_id", F.col(text).alias("text")).mapInArrow(lean(run), "doc_id long, score double")


def accepted(docs: DataFrame, weights: np.ndarray, text: str = "text", least: float = 0.5, scale: float = 20.0) -> DataFrame:
    """The rows of docs, with all their columns, whose text scores `least` or more; nothing is shuffled."""
    spark = docs.sparkSession
    small_batches(spark)
    held = spark.sparkContext.broadcast(weights)
    at = docs.columns.index(text)

    def run(batches):
        scorer = Scorer(held.value, scale)
        for batch in batches:
            good = []
            for _, texts in text_batches([batch], column=at):
                good.append(scorer.of(texts) >= least)
            if good:
                yield batch.filter(pa.array(np.concatenate(good)))

    return docs.mapInArrow(lean(run), docs.schema)
