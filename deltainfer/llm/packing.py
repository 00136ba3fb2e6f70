"""Packing by lexical retrieval: windows filled with a seed and its neighbours.

Documents become token ids, closed by a separator each. Shards of a bounded
number of ids, taken as the token table's tasks read it, get an inverted index
of BM25 weights over token ids; document frequencies and the mean length are
those of the whole corpus. The oldest unused document seeds a window; its most
telling ids query the index, and the best unused neighbours fill the window, the
last one cut at its end. Where they do not fill it, four times as many ids of the
seed query for the next ones, and so on up to all its ids. What is left of the cut
one seeds the next window; once no unused document shares an id with the seed, the
next unused document follows. So every window of a shard but its last is full.

Edge cases: a null text is empty and is its separator alone; a document longer
than a window spans several; a repeated row is packed again; an empty table
packs to nothing; only doc_id and text are read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.llm.common import materialize, sum_vectors, table, vector_blocks
from deltainfer.llm.tokens import SEPARATOR, tokenizer

WINDOW = 2048
SHARD_IDS = 3_000_000
QUERY_TERMS = 12
NEIGHBOURS = 16
_VOCABULARY = 1 << 16
_BLOCKS = 16
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def token_table(docs: DataFrame) -> DataFrame:
    """doc_id and ids of 2 bytes each, the separator included."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tok = tokenizer()
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([tok.ids(t).tobytes() for t in b.column(1).to_pylist()], pa.binary())], ["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, ids binary")


def corpus_statistics(tokens: DataFrame) -> tuple[np.ndarray, int, float]:
    """Document frequency of each id, documents and mean length, over all rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        df = np.zeros(_VOCABULARY + 2, np.int64)
        for b in batches:
            for x in b.column(0).to_pylist():
                ids = np.frombuffer(x, "<u2")
                seen = np.zeros(_VOCABULARY, bool)
                seen[ids] = True
                df[np.flatnonzero(seen)] += 1
                df[-2] += 1
                df[-1] += len(ids)
        yield from vector_blocks(df, _BLOCKS)

    df = sum_vectors(tokens.select("ids").mapInArrow(run, "block int, vec binary"), "i8", _BLOCKS)
    if not len(df):
        return np.zeros(_VOCABULARY, np.int64), 0, 1.0
    return df[:-2], int(df[-2]), df[-1] / max(1, df[-2])


class Index:
    """BM25 over one shard: for each id its documents and weights, by document."""

    def __init__(self, docs: list[np.ndarray], idf: np.ndarray, mean: float, k1: float = 1.2, b: float = 0.75):
        flat = np.concatenate(docs).astype(np.int64)
        owner = np.repeat(np.arange(len(docs)), [len(d) for d in docs])
        both, tf = np.unique(flat * len(docs) + owner, return_counts=True)
        term, doc = np.divmod(both, len(docs))
        length = np.array([len(d) for d in docs])
        self.doc = doc
        self.weight = (idf[term] * tf * (k1 + 1) / (tf + k1 * (1 - b + b * length[doc] / mean))).astype(np.float32)
        self.bound = np.searchsorted(term, np.arange(_VOCABULARY + 1))
        self.idf, self.n = idf, len(docs)
        self.docs = docs

    def neighbours(self, seed: int, unused: np.ndarray, terms: int, most: int) -> Iterator[int]:
        """All unused documents that share an id with the seed: those that share one
        of its *terms* most telling ids, best first, then those of four times as many
        ids, up to all. Sorted *most* at a time. What is used meanwhile is left out."""
        own, tf = np.unique(self.docs[seed], return_counts=True)
        size = self.bound[own + 1] - self.bound[own]
        on = (size > 1) & (own != SEPARATOR)  # ids that no other document of the shard has, or all by their make, lead nowhere
        own, tf = own[on], tf[on]
        own = own[np.argsort(-self.idf[own] * np.sqrt(tf), kind="stable")]
        score, done = np.zeros(self.n, np.float32), 0
        while done < len(own):
            for t in own[done:terms]:
                at = slice(self.bound[t], self.bound[t + 1])
                score[self.doc[at]] += self.weight[at]
            done, terms = terms, 4 * terms
            left, k = np.flatnonzero(unused & (score > 0)), most
            while len(left):
                by = np.argpartition(-score[left], k - 1) if k < len(left) else np.arange(len(left))
                best, left = left[by[:k]], left[by[k:]]
                yield from best[np.lexsort((best, -score[best]))].tolist()
                k *= 4


def pack_shard(docs: list[np.ndarray], idf: np.ndarray, mean: float, window: int = WINDOW, terms: int = QUERY_TERMS, most: int = NEIGHBOURS) -> Iterator[tuple[int, int, int, int, int]]:
    """(document, start, length, window number, offset) of every piece."""
    index = Index(docs, idf, mean)
    unused = np.ones(len(docs), bool)
    left, number, room, oldest = None, 0, window, 0  # left: (document, start) of a cut document

    def put(d: int, start: int) -> tuple[int, int, int, int, int]:
        nonlocal left, number, room
        n = min(room, len(docs[d]) - start)
        piece = (d, start, n, number, window - room)
        left = (d, start + n) if start + n < len(docs[d]) else None
        room -= n
        if not room:
            number, room = number + 1, window
        return piece

    while True:
        if left is not None:
            seed, start = left
        else:
            while oldest < len(docs) and not unused[oldest]:
                oldest += 1
            if oldest == len(docs):
                return
            seed, start = oldest, 0
            unused[seed] = False
        here = number
        yield put(seed, start)
        if number != here:
            continue  # the window is full; what is left of the seed opens the next
        for d in index.neighbours(seed, unused, terms, most):
            unused[d] = False
            yield put(d, 0)
            if number != here:
                break


def pack_tokens(tokens: DataFrame, window: int = WINDOW, shard_ids: int = SHARD_IDS) -> DataFrame:
    """Pieces of (doc_id, ids) rows, see PIECES."""
    df, n, mean = corpus_statistics(tokens)
    idf = np.log(1 + (n - df + 0.5) / (df + 0.5)).astype(np.float32)
    shared = tokens.sparkSession.sparkContext.broadcast(idf)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first = TaskContext.get().partitionId() << 40
        names: list[int] = []
        docs: list[np.ndarray] = []
        size = 0

        def flush() -> pa.RecordBatch:
            nonlocal first
            d, start, length, seq, offset = (np.array(c, np.int64) for c in zip(*pack_shard(docs, shared.value, mean, window)))
            crc = [zlib.crc32(docs[i][s : s + k].astype("<u4").tobytes()) for i, s, k in zip(d, start, length)]
            whole = np.array([len(x) for x in docs], np.int64)[d]
            out = [pa.array([names[i] for i in d], pa.int64()), *map(pa.array, (start, length)), pa.array(crc, pa.int64()), pa.array(whole), pa.array(first + seq), pa.array(offset)]
            first += int(seq.max()) + 1
            return pa.RecordBatch.from_arrays(out, [x.split()[0] for x in PIECES.split(", ")])

        for b in batches:
            for i, x in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                names.append(i)
                docs.append(np.frombuffer(x, "<u2"))
                size += len(docs[-1])
                if size >= shard_ids:
                    yield flush()
                    names, docs, size = [], [], 0
        if docs:
            yield flush()

    return tokens.mapInArrow(run, PIECES)


def pack(docs: DataFrame, window: int = WINDOW, shard_ids: int = SHARD_IDS) -> DataFrame:
    tokens, _ = materialize(token_table(docs), "tokens")
    return pack_tokens(tokens, window, shard_ids)


def op6_retrieval_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))
