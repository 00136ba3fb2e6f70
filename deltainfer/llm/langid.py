"""Language identification: sparse multinomial logistic regression on TF-IDF
character n-grams, fitted by follow-the-regularised-leader with elastic-net
penalties, then temperature calibration.

Character n-grams of one to three code points of the lower-cased text hash to
``FEATURES`` columns. Document frequencies are counted over all documents that
may be learned from; the weights are fitted on a bounded sample of them, the
ones with the smallest hash of their id. The L1 part keeps the weights sparse.

Only text, and the language of learnable documents, are read; source and doc_id
(but for the fold) never are inputs of a prediction.

Edge cases: a text that is null or holds no letter is ``und`` with score 0; very
long texts are counted whole, piece by piece; a repeated row repeats its result;
null languages are never learned from; with no learnable document every text is
``und``; with one language learned, that language has score 1.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from deltainfer.llm.common import fold, sum_vectors, table, vector_blocks

BITS = 14
FEATURES = 1 << BITS
SAMPLE = 4_000
UNDETERMINED = "und"
_BLOCKS = 16
_MULT = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D], np.uint32)


def term_counts(text: str | None, piece: int = 1 << 18) -> np.ndarray:
    """Counts of the hashed n-grams of the whole text."""
    code = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    out = np.zeros(FEATURES, np.int64)
    for lo in range(0, len(code), piece):
        c = code[lo : lo + piece + 2]
        for n in (1, 2, 3):
            m = min(piece, len(c) - n + 1)
            if m <= 0:
                continue
            h = c[:m] * _MULT[0] + np.uint32(n)
            for j in range(1, n):
                h = (h ^ (h >> np.uint32(15))) * _MULT[j] + c[j : j + m]
            h = (h ^ (h >> np.uint32(13))) * np.uint32(0x27D4EB2F)
            out += np.bincount(h >> np.uint32(32 - BITS), minlength=FEATURES)
    return out


def tfidf(count: np.ndarray, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Non-zero columns and their unit-length values."""
    on = np.flatnonzero(count)
    v = (1 + np.log(count[on])) * idf[on]
    norm = np.sqrt((v * v).sum())
    return on, v / norm if norm else v


def has_letter(text: str | None) -> bool:
    return any(map(str.isalpha, text)) if text else False


@dataclass
class Model:
    names: list[str]
    idf: np.ndarray
    weights: np.ndarray  # (FEATURES, len(names))
    bias: np.ndarray
    temperature: float = 1.0

    def logits(self, on: np.ndarray, v: np.ndarray) -> np.ndarray:
        return v @ self.weights[on] + self.bias


def _soft(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def fit(rows: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, names: list[str], idf: np.ndarray,
        alpha: float = 1.0, beta: float = 1.0, l1: float = 0.02, l2: float = 0.1, epochs: int = 3, seed: int = 1) -> Model:
    """Per-coordinate FTRL-proximal on four fifths; the temperature on the rest."""
    k = len(names)
    z, n = np.zeros((FEATURES, k)), np.zeros((FEATURES, k))
    bias, bn = np.zeros(k), np.full(k, 1e-6)

    def weights(zi: np.ndarray, ni: np.ndarray) -> np.ndarray:
        w = -(zi - np.sign(zi) * l1) / ((beta + np.sqrt(ni)) / alpha + l2)
        return np.where(np.abs(zi) <= l1, 0.0, w)

    rng = np.random.default_rng(seed)
    order = rng.permutation(len(rows))
    rest = len(rows) // 5
    check, own = order[:rest], order[rest:]
    target = np.eye(k)
    for _ in range(epochs):
        for i in rng.permutation(own):
            on, v = rows[i]
            zi, ni = z[on], n[on]
            w = weights(zi, ni)
            gap = _soft(v @ w + bias) - target[y[i]]
            g = v[:, None] * gap
            sigma = (np.sqrt(ni + g * g) - np.sqrt(ni)) / alpha
            z[on] = zi + g - sigma * w
            n[on] = ni + g * g
            bn += gap * gap
            bias -= 0.5 * gap / (1 + np.sqrt(bn))
    model = Model(names, idf, weights(z, n).astype(np.float32), bias)
    if rest:
        raw = np.stack([model.logits(*rows[i]) for i in check])
        grid = np.exp(np.linspace(np.log(0.1), np.log(8), 60))
        loss = [-np.log(_soft(raw / t)[np.arange(rest), y[check]] + 1e-12).mean() for t in grid]
        model.temperature = float(grid[int(np.argmin(loss))])
    return model


def document_frequency(docs: DataFrame) -> tuple[np.ndarray, int]:
    """Over all rows of *docs*: rows holding each feature, and rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df = np.zeros(FEATURES + 1, np.int64)
        for b in batches:
            for t in b.column(0).to_pylist():
                df[:-1] += term_counts(t) > 0
                df[-1] += 1
        yield from vector_blocks(df, _BLOCKS)

    df = sum_vectors(docs.select("text").mapInArrow(run, "block int, vec binary"), "i8", _BLOCKS)
    return (df[:-1], int(df[-1])) if len(df) else (np.zeros(FEATURES, np.int64), 0)


def train(learnable: DataFrame, sample: int = SAMPLE) -> Model | None:
    """From *learnable* (doc_id, text, lang)."""
    learnable = learnable.where("lang is not null and text is not null")
    df, total = document_frequency(learnable)
    if not total:
        return None
    idf = np.log((1 + total) / (1 + df)) + 1
    ids = learnable.select("doc_id", "lang").distinct()
    each = max(1, sample // ids.select("lang").distinct().count())  # as many of each language, whatever its share
    # a language's rows of the sample are found part by part, twice what an even share would
    # be, then among those few
    order, n = [F.xxhash64("doc_id"), "doc_id"], 64
    parts = ids.withColumn("part", F.pmod(F.xxhash64(F.lit("part"), "doc_id"), F.lit(n)))
    for by, most in ((["lang", "part"], 2 * each // n + 16), (["lang"], each)):
        parts = parts.withColumn("r", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("r") <= most)
    few = parts.orderBy("r", "lang").limit(sample).select("doc_id", "lang")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = [tfidf(term_counts(t), idf) for t in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), b.column(1), pa.array([r[0].astype("u2").tobytes() for r in rows], pa.binary()), pa.array([r[1].astype("f4").tobytes() for r in rows], pa.binary())],
                ["doc_id", "lang", "on", "v"],
            )

    one = learnable.join(F.broadcast(few), ["doc_id", "lang"]).groupBy("doc_id", "lang").agg(F.min("text").alias("text"))  # one row of an id
    got = one.mapInArrow(run, "doc_id long, lang string, on binary, v binary").collect()
    got.sort(key=lambda r: (r["doc_id"], r["lang"], r["on"], r["v"]))
    names = sorted({r["lang"] for r in got})
    rows = [(np.frombuffer(r["on"], "u2").astype(np.int64), np.frombuffer(r["v"], "f4").astype(float)) for r in got]
    return fit(rows, np.array([names.index(r["lang"]) for r in got]), names, idf)


def identify(docs: DataFrame, model: Model | None) -> DataFrame:
    """*docs* with a column lang_found: struct of lang_pred and score."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("lang_pred string, score double")
    def predict(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        m = shared.value
        for texts in parts:
            out = []
            for t in texts:
                if m is None or not has_letter(t):
                    out.append((UNDETERMINED, 0.0))
                    continue
                p = _soft(m.logits(*tfidf(term_counts(t), m.idf)) / m.temperature)
                k = int(p.argmax())
                out.append((m.names[k], float(p[k])))
            yield pd.DataFrame(out, columns=["lang_pred", "score"])

    return docs.withColumn("lang_found", predict(F.col("text").cast("string")))


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text", "lang")
    held_out = fold("doc_id", 4) == 2
    model = train(docs.where(~held_out))
    got = identify(docs.select("doc_id", "text"), model)
    return got.select("doc_id", F.coalesce(held_out, F.lit(False)).alias("held_out"), "lang_found.lang_pred", "lang_found.score")
