"""Benchmark decontamination: n-gram seeds, then local alignment.

Texts and test items are lower-cased and cut into words of letters and digits.
One pass over all documents counts, for each n-gram of the test items, how many
documents hold it. Every n-gram that some document holds is a seed, however often
it occurs, so neither a passage that leaked a thousand times nor one that leaked
in edited form alone loses its seeds. A second pass looks up the seeds in whole
texts; wherever one lies, or several near one diagonal, Smith-Waterman aligns the item
with the words around and scores the alignment against a perfect copy, so edited
and paraphrased copies are found. Common n-grams make many such places; a place
whose words, in any order, are too few for the threshold is left unaligned, which
loses nothing.

The test items travel to the tasks in slices of at most ``slice_words`` words;
more items mean more slices, each a pass of its own, and never a larger one.

Edge cases: null or empty texts and items never match; items shorter than a seed
are matched by all their words as one seed; repeated items and rows repeat their
hits; only doc_id, text and item_id, text are read.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.llm.common import sum_vectors, table, vector_blocks

SEED = 3
THRESHOLD = 0.4
SLICE_WORDS = 500_000
HITS = "doc_id long, item_id long, score double, matched int, start_word int, end_word int"
_WORD = re.compile(r"[^\W_]+")
_SEPARATE = bytes(c if c >= 128 or chr(c).isalnum() else 32 for c in range(256))


def words(text: str | None) -> list[bytes]:
    """Runs of letters and digits; punctuation and blanks of any script separate."""
    low = (text or "").lower()
    if low.isascii():
        return low.encode().translate(_SEPARATE).split()
    return [w.encode("utf-8", "surrogatepass") for w in _WORD.findall(low)]


class Items:
    """Test items as word numbers, with a sorted table of their n-grams."""

    def __init__(self, rows: list[tuple[int, str | None]], seed: int = SEED):
        self.seed, self.vocab = seed, {}
        self.ids, self.words = [], []
        for i, t in rows:
            w = words(t)
            if w:
                self.ids.append(i)
                self.words.append(np.array([self.vocab.setdefault(x, len(self.vocab) + 1) for x in w], np.int64))
        code, owner, at = [], [], []
        for k, w in enumerate(self.words):
            n = max(1, len(w) - seed + 1)
            code.append(self.codes(w))
            owner.append(np.full(n, k))
            at.append(np.arange(n))
        self.code = np.concatenate(code) if code else np.zeros(0, np.int64)
        self.owner = np.concatenate(owner) if owner else np.zeros(0, np.int64)
        self.at = np.concatenate(at) if at else np.zeros(0, np.int64)
        self.short = sorted({len(w) for w in self.words if len(w) < seed})
        self.grams = np.unique(self.code)

    def codes(self, w: np.ndarray, n: int | None = None) -> np.ndarray:
        """Codes of the n-grams of word numbers; 0 where a word is of no item."""
        n = min(self.seed, len(w)) if n is None else n
        base, m = len(self.vocab) + 2, len(w) - n + 1
        out, good = np.zeros(max(m, 0), np.int64), np.ones(max(m, 0), bool)
        for j in range(n):
            out = out * base + w[j : j + m]
            good &= w[j : j + m] > 0
        return np.where(good, out * 8 + n, 0)

    def number(self, text: str | None) -> np.ndarray:
        w = words(text)
        get = self.vocab.get
        return np.fromiter((get(x, 0) for x in w), np.int64, len(w))

    def found(self, w: np.ndarray, grams: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(position in w, index in grams) of every known n-gram."""
        pos, idx = [], []
        for n in [*self.short, self.seed]:
            if len(w) < n or not len(grams):
                continue
            c = self.codes(w, n)
            p = np.flatnonzero(c)
            k = np.searchsorted(grams, c[p])
            hit = (k < len(grams)) & (grams[np.minimum(k, len(grams) - 1)] == c[p])
            pos.append(p[hit])
            idx.append(k[hit])
        return (np.concatenate(pos), np.concatenate(idx)) if pos else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def align(item: np.ndarray, text: np.ndarray, match: int = 2, miss: int = -1, gap: int = -1) -> tuple[int, int, int]:
    """Smith-Waterman: best score, and the first and last word of *text* in it."""
    n = len(text)
    row, begin = np.zeros(n + 1, np.int64), np.arange(n + 1)
    steps, best = np.arange(n + 1) * gap, (0, 0, 0)
    for w in item:
        diag = row[:-1] + np.where(text == w, match, miss)
        up = row[1:] + gap
        cell, origin = np.zeros(n + 1, np.int64), np.arange(n + 1)
        take = (diag > 0) & (diag >= up)
        cell[1:] = np.where(take, diag, np.maximum(up, 0))
        origin[1:] = np.where(take, begin[:-1], np.where(up > 0, begin[1:], origin[1:]))
        lead = cell - steps  # a run of gaps in the item: the best earlier cell less its distance
        top = np.maximum.accumulate(lead)
        source = np.maximum.accumulate(np.where(lead == top, np.arange(n + 1), 0))
        spread = top + steps
        wins = spread > cell
        row = np.where(wins, spread, cell)
        begin = np.where(wins, origin[source], origin)
        k = int(row.argmax())
        if row[k] > best[0]:
            best = (int(row[k]), int(begin[k]), k)
    return best


class Matcher:
    def __init__(self, items: Items, held: np.ndarray, threshold: float):
        """held: for each entry of items.code, whether it is a seed."""
        self.items, self.threshold = items, threshold
        order = np.argsort(items.code[held], kind="stable")
        self.code = items.code[held][order]
        self.owner, self.at = items.owner[held][order], items.at[held][order]
        self.grams, first = np.unique(self.code, return_index=True)
        self.first = np.append(first, len(self.code))
        self.bags = [np.unique(w, return_counts=True) for w in items.words]

    def most(self, k: int, text: np.ndarray) -> int:
        """Words that item *k* and *text* have in common in any order: no alignment matches more."""
        own, count = self.bags[k]
        at = np.minimum(np.searchsorted(own, text), len(own) - 1)
        return int(np.minimum(np.bincount(at[own[at] == text], minlength=len(own)), count).sum())

    def hits(self, text: str | None) -> Iterator[tuple[int, float, int, int, int]]:
        it = self.items
        w = it.number(text)
        pos, idx = it.found(w, self.grams)
        if not len(pos):
            return
        count = self.first[idx + 1] - self.first[idx]
        pos = np.repeat(pos, count)
        entry = np.concatenate([np.arange(self.first[k], self.first[k + 1]) for k in idx])
        owner, diag = self.owner[entry], pos - self.at[entry]
        order = np.lexsort((diag, owner))
        owner, diag = owner[order], diag[order]
        start = 0
        ends = np.flatnonzero(np.diff(owner, append=-1) != 0) + 1
        for end in ends:
            k, d = int(owner[start]), diag[start:end]
            start = end
            item = it.words[k]
            slack = max(4, len(item) // 4)
            runs = np.split(d, np.flatnonzero(np.diff(d) > slack) + 1)
            best = None
            for r in runs:
                lo, hi = max(0, int(r[0]) - slack), min(len(w), int(r[-1]) + len(item) + slack)
                if self.most(k, w[lo:hi]) / len(item) < self.threshold:
                    continue
                score, a, b = align(item, w[lo:hi])
                share = score / (2 * len(item))
                if share >= self.threshold and (best is None or share > best[1]):
                    best = (it.ids[k], share, (score + 1) // 2, lo + a, lo + b)
            if best:
                yield best


def _slices(bench: DataFrame, slice_words: int) -> Iterator[list[tuple[int, str]]]:
    """Test items in slices of a bounded number of words, streamed to the driver."""
    part, size = [], 0
    for r in bench.select(F.col("item_id").cast("long").alias("i"), F.col("text").cast("string").alias("t")).toLocalIterator():
        n = len(words(r["t"]))
        if part and size + n > slice_words:
            yield part
            part, size = [], 0
        part.append((r["i"], r["t"]))
        size += n
    if part:
        yield part


def contaminated(
    docs: DataFrame, bench: DataFrame, threshold: float = THRESHOLD, slice_words: int = SLICE_WORDS
) -> DataFrame:
    """One row per (document, test item) whose alignment reaches *threshold*."""
    spark = docs.sparkSession
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = None
    for rows in _slices(bench, slice_words):
        items = Items(rows)
        if not items.ids:
            continue
        got = _slice_hits(docs, items, threshold)
        out = got if out is None else out.unionByName(got)
    return out if out is not None else spark.createDataFrame([], HITS)


def _matcher(docs: DataFrame, items: Items, threshold: float):
    """A broadcast matcher with the seeds that some document holds."""
    sc = docs.sparkSession.sparkContext
    shared = sc.broadcast(items)
    blocks = 16

    def count(batches):
        it = shared.value
        df = np.zeros(len(it.grams), np.int64)
        for b in batches:
            for t in b.column(0).to_pylist():
                df[np.unique(it.found(it.number(t), it.grams)[1])] += 1
        yield from vector_blocks(df, blocks)

    df = sum_vectors(docs.select("text").mapInArrow(count, "block int, vec binary"), "i8", blocks)
    df = df if len(df) else np.zeros(len(items.grams), np.int64)
    held = df[np.searchsorted(items.grams, items.code)] > 0
    return sc.broadcast(Matcher(items, held, threshold))


def _slice_hits(docs: DataFrame, items: Items, threshold: float) -> DataFrame:
    matcher = _matcher(docs, items, threshold)

    def search(batches):
        m = matcher.value
        for b in batches:
            rows = [(i, *h) for i, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist()) for h in m.hits(t)]
            if rows:
                kinds = (pa.int64(), pa.int64(), pa.float64(), pa.int32(), pa.int32(), pa.int32())
                names = [x.split()[0] for x in HITS.split(", ")]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), kinds)], names)

    return docs.mapInArrow(search, HITS)


def decontaminate(docs: DataFrame, bench: DataFrame, threshold: float = THRESHOLD, slice_words: int = SLICE_WORDS) -> DataFrame:
    """*docs* without the rows whose own text holds a copy of a test item."""
    kept, text = docs, F.col("text").cast("string")
    for rows in _slices(bench, slice_words):
        items = Items(rows)
        if items.ids:
            kept = kept.where(~_leaks(_matcher(docs.select(text.alias("text")), items, threshold))(text))
    return kept


def _leaks(matcher):
    @F.pandas_udf("boolean")
    def leaks(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        m = matcher.value
        for texts in parts:
            yield pd.Series([next(m.hits(t), None) is not None for t in texts], dtype=bool)

    return leaks


def op7_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
