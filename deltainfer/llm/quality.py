"""Quality classifier: random-indexing word vectors, pooled, then a small network.

Every word hashes to one of ``WORDS`` rows and has a sparse random index vector
of signs. A pass over all documents adds the index vectors of the words beside
each word in its document to its row: that is its context vector, in whole numbers,
so it does not depend on the order or partitioning of the rows. A word's vector is
its unit context vector beside its index vector. A document pools the vectors of
its words: their mean, and the means of their element-wise products with the vectors
one to ``LAGS`` words before, which tell running text from lists and repetitions. A
network of two layers, trained with numpy on a bounded sample of labelled documents,
gives a logit; a temperature fitted on a part it did not train on turns it into a
probability. The pooling was chosen on the documents whose id hashes to 1 modulo 5;
those that hash to 0 took no part in it.

Labels, language, source and doc_id are never inputs of a score.

Edge cases: null and empty texts have an all-zero document vector and get the
score of that; very long texts are pooled whole, piece by piece; a repeated row
repeats its score; documents without a label are only scored; null labels are
left out; of a sampled id that repeats the smallest text counts; a null doc_id is
scored and is not held out; with no usable labels every score is 0.5.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.llm.common import fold, release, slices, sum_vectors, table, vector_blocks

WORDS = 1 << 15
WIDTH = 32
SIGNS = 4
WINDOW = 2
SAMPLE = 12_000
HIDDEN = 32
THRESHOLD = 0.3
LAGS = 4
_BLOCKS = 32
_PIECE = 1 << 16  # words pooled or counted at once
_ROWS = 1000  # documents pooled or scored at once
_TOKEN = re.compile(r"\w+|[^\w\s]+")


class Numbers(dict):
    """Token to its row; forgets everything when it has grown to *limit*."""

    limit = 400_000

    def __missing__(self, t: str) -> int:
        if len(self) >= self.limit:
            self.clear()
        n = self[t] = xxhash.xxh3_64_intdigest(t.encode("utf-8", "surrogatepass")) % WORDS
        return n


def numbers(text: str | None, known: Numbers) -> np.ndarray:
    tokens = _TOKEN.findall(text or "")
    return np.fromiter(map(known.__getitem__, tokens), np.int64, len(tokens))


def index_vectors(seed: int = 7) -> np.ndarray:
    """(WORDS + 1, WIDTH) with SIGNS entries of -1 or 1 a row; the last row, which
    stands between documents, is zero."""
    rng = np.random.default_rng(seed)
    out = np.zeros((WORDS + 1, WIDTH), np.float32)
    for row in out[:WORDS]:
        row[rng.choice(WIDTH, SIGNS, replace=False)] = rng.choice([-1.0, 1.0], SIGNS)
    return out


def add_contexts(rows: np.ndarray, index: np.ndarray, acc: np.ndarray) -> None:
    """Add to acc[w] the index vectors of the words within WINDOW of each w."""
    if len(rows) < 2:
        return
    x = index[rows]
    near = np.zeros_like(x)
    for d in range(1, min(WINDOW, len(rows) - 1) + 1):
        near[d:] += x[:-d]
        near[:-d] += x[d:]
    for j in range(acc.shape[1]):
        acc[:, j] += np.bincount(rows, near[:, j], len(acc)).astype(np.int64)


def word_vectors(docs: DataFrame) -> np.ndarray:
    """(WORDS, 2 * WIDTH) float32 over all documents: the unit context vector beside
    the unit index vector."""
    index = index_vectors()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, acc = Numbers(), np.zeros((WORDS + 1, WIDTH), np.int64)
        gap = np.full(WINDOW, WORDS)
        held: list[np.ndarray] = []
        size = 0
        for b in slices(batches, _ROWS):
            for t in b.column(0).to_pylist():
                n = numbers(t, known)
                if len(n) < 2:
                    continue
                held += [n, gap]
                size += len(n)
                if size > _PIECE:
                    add_contexts(np.concatenate(held), index, acc)
                    held, size = [], 0
        if held:
            add_contexts(np.concatenate(held), index, acc)
        yield from vector_blocks(acc[:WORDS].ravel(), _BLOCKS)

    acc = sum_vectors(docs.select(F.col("text").cast("string")).mapInArrow(run, "block int, vec binary"), "i8", _BLOCKS)
    acc = acc.reshape(WORDS, WIDTH).astype(float) if len(acc) else np.zeros((WORDS, WIDTH))
    norm = np.sqrt((acc * acc).sum(axis=1, keepdims=True))
    return np.concatenate((acc / np.maximum(norm, 1e-9), index[:WORDS] / SIGNS**0.5), axis=1).astype(np.float32)


def pooled(text: str | None, vectors: np.ndarray, known: Numbers) -> np.ndarray:
    """Means of the words' vectors and of their products at each lag."""
    n = numbers(text, known)
    out = np.zeros((LAGS + 1, vectors.shape[1]))
    for lo in range(0, len(n), _PIECE):
        # a piece starts with the words before it that its products need
        before = min(lo, LAGS)
        v = vectors[n[lo - before : lo + _PIECE]]
        out[0] += v[before:].sum(axis=0, dtype=float)
        for d in range(1, LAGS + 1):
            own = max(before, d)
            out[d] += np.einsum("ij,ij->j", v[own:], v[own - d : len(v) - d], dtype=float) if len(v) > own else 0
    return (out / np.maximum(len(n) - np.arange(LAGS + 1), 1)[:, None]).ravel()


@dataclass
class Network:
    shift: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.tanh(((x - self.shift) / self.scale) @ self.w1 + self.b1) @ self.w2 + self.b2

    def scores(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -30, 30)))


def fit(x: np.ndarray, y: np.ndarray, hidden: int = HIDDEN, epochs: int = 60, rate: float = 0.01, decay: float = 1e-4, seed: int = 1) -> Network:
    """Adam on mini-batches of four fifths; the temperature on the rest."""
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(x))
    rest = len(x) // 5
    check, own = order[:rest], order[rest:]
    net = Network(
        x[own].mean(axis=0), x[own].std(axis=0) + 1e-6,
        rng.normal(0, 1 / np.sqrt(x.shape[1]), (x.shape[1], hidden)), np.zeros(hidden), rng.normal(0, 1 / np.sqrt(hidden), hidden), 0.0,
    )
    z = (x - net.shift) / net.scale
    state = {k: [np.zeros_like(np.asarray(getattr(net, k), float)), np.zeros_like(np.asarray(getattr(net, k), float))] for k in ("w1", "b1", "w2", "b2")}
    step = 0
    for epoch in range(epochs):
        lr = rate * (1 - epoch / epochs)
        mixed = rng.permutation(own)
        for lo in range(0, len(mixed), 128):
            at = mixed[lo : lo + 128]
            h = np.tanh(z[at] @ net.w1 + net.b1)
            p = 1 / (1 + np.exp(-np.clip(h @ net.w2 + net.b2, -30, 30)))
            g = (p - y[at]) / len(at)
            gh = np.outer(g, net.w2) * (1 - h * h)
            grads = {"w1": z[at].T @ gh + decay * net.w1, "b1": gh.sum(axis=0), "w2": h.T @ g + decay * net.w2, "b2": g.sum()}
            step += 1
            for k, gk in grads.items():
                m, v = state[k]
                m += 0.1 * (gk - m)
                v += 0.001 * (gk * gk - v)
                setattr(net, k, getattr(net, k) - lr * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8))
    if rest:
        raw = net.logits(x[check])
        grid = np.exp(np.linspace(np.log(0.25), np.log(8), 60))
        loss = [np.mean(np.logaddexp(0, raw / t) - y[check] * raw / t) for t in grid]
        net.temperature = float(grid[int(np.argmin(loss))])
    return net


def train(docs: DataFrame, labels: DataFrame, vectors: np.ndarray, sample: int = SAMPLE, holdout: int = 5) -> Network | None:
    """Fit on at most *sample* labelled documents outside the held-out fold,
    the ones with the smallest hash of their id."""
    own = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("y"))
    own = own.where("doc_id is not null and y in (0, 1)").where(fold("doc_id", holdout) != 0)
    own = own.groupBy("doc_id").agg(F.max("y").alias("y")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    shared = docs.sparkSession.sparkContext.broadcast(vectors)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Numbers()
        for b in slices(batches, _ROWS):
            x = [pooled(t, shared.value, known).astype(np.float32).tobytes() for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(x, pa.binary())], ["doc_id", "y", "x"])

    few = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    few = few.join(F.broadcast(own), "doc_id").groupBy("doc_id", "y").agg(F.min("text").alias("text"))  # one row of an id
    got = few.mapInArrow(run, "doc_id long, y int, x binary").collect()
    got.sort(key=lambda r: (r["doc_id"], r["x"]))
    y = np.array([r["y"] for r in got], float)
    if len(set(y)) < 2:
        return None
    return fit(np.stack([np.frombuffer(r["x"], np.float32) for r in got]).astype(float), y)


def scores(texts: pd.Series, vectors: np.ndarray, net: Network | None, known: Numbers) -> np.ndarray:
    """A score for each text; the pooled vectors of ``_ROWS`` texts stand at once."""
    out = np.full(len(texts), 0.5)
    for lo in range(0, len(texts) if net is not None else 0, _ROWS):
        part = texts.iloc[lo : lo + _ROWS]
        out[lo : lo + _ROWS] = net.scores(np.stack([pooled(t, vectors, known) for t in part]))
    return out


def scored(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> DataFrame:
    """*docs* with a column quality_score."""
    vectors = word_vectors(docs)
    shared = docs.sparkSession.sparkContext.broadcast((vectors, train(docs, labels, vectors, sample)))

    @F.pandas_udf("double")
    def score(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        vec, net = shared.value
        known = Numbers()
        for texts in parts:
            yield pd.Series(scores(texts, vec, net, known))
        known.clear()
        release()

    return docs.withColumn("quality_score", score(F.col("text").cast("string")))


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The documents the classifier accepts."""
    return scored(docs, labels).where(F.col("quality_score") >= threshold).select(*docs.columns)


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = scored(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"))
    return got.select(
        "doc_id", F.coalesce(fold("doc_id", 5) == 0, F.lit(False)).alias("held_out"), F.col("quality_score").alias("score"),
        (F.col("quality_score") >= THRESHOLD).cast("int").alias("predicted"),
    )
