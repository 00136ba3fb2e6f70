"""Token ids, and their materialisation in training order.

Documents become ids of a public byte-level vocabulary, each closed by one
separator id, and are cut into sequences of ``LENGTH`` ids. All sequences of the
corpus are numbered without gaps; a keyed Feistel permutation with cycle-walking
maps each number to its global slot in training order. Slots are dealt to tasks by
range, each a run of at most ``TASK_SHARDS`` shards, so the files of the table are in
training order too. A shard is one blob of fixed-stride records in slot order: record
r of shard s holds slot s * records + r at byte r * stride, so a reader resumes
at any slot by arithmetic alone. A record is a 4-byte count of ids and ``LENGTH``
ids of 2 bytes, all little-endian.

Blobs are rows of a Parquet table in the cluster's own store, since tasks reach
no other shared files; ``export`` writes them as plain files where the target is
mounted.

Edge cases: a null text is empty; an empty text is one sequence with only the
separator; a null doc_id stays null; a repeated row is stored again; an empty table makes no shard; very
long texts become many sequences; only doc_id and text are read.
"""

from __future__ import annotations

import base64
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.llm.common import materialize, remove, slices, table

LENGTH = 2048
RECORDS = 512
TASK_SHARDS = 64  # consecutive shards that one task writes at most
SEPARATOR = 1
_SPECIAL = "<|endoftext|>"


class Tokenizer:
    """Ids of ``byte_bpe_50k.json``: by its ranks, which give the same ids faster,
    and by the file itself for texts that hold the special token's string."""

    def __init__(self, json_path: str, ranks_path: str, pattern: str):
        import tiktoken

        self.json_path, self._full = json_path, None
        with open(ranks_path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.fast = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})

    def ids(self, text: str | None) -> np.ndarray:
        """Ids of *text* and the separator."""
        if not text:
            return np.array([SEPARATOR], np.uint16)
        if _SPECIAL in text:
            if self._full is None:
                from tokenizers import Tokenizer as Full

                self._full = Full.from_file(self.json_path)
            out = self._full.encode(text, add_special_tokens=False).ids
        else:
            out = self.fast.encode_ordinary(text)
        out.append(SEPARATOR)
        return np.array(out, np.uint16)


_LOADED: dict[tuple, Tokenizer] = {}


def tokenizer(json_path: str | None = None, ranks_path: str | None = None, pattern: str | None = None) -> Tokenizer:
    """One tokenizer per worker; the paths default to the public files."""
    key = (json_path, ranks_path, pattern)
    if key not in _LOADED:
        from deltainfer import _tokenizer_assets as P

        _LOADED[key] = Tokenizer(json_path or P.path("byte_bpe_50k.json"), ranks_path or P.path("byte_bpe_50k.tiktoken"), pattern or P.PATTERN)
    return _LOADED[key]


def feistel(number: np.ndarray, n: int, key: int, rounds: int = 6) -> np.ndarray:
    """A keyed permutation of range(n): a balanced Feistel network on the next
    even number of bits, walked along its cycle until back inside the range."""
    half = max(1, (max(n - 1, 1).bit_length() + 1) // 2)
    mask = np.uint64((1 << half) - 1)
    keys = np.random.default_rng(key).integers(1, 2**63, rounds, dtype=np.uint64)

    def once(x: np.ndarray) -> np.ndarray:
        left, right = x >> np.uint64(half), x & mask
        for k in keys:
            f = (right + k) * np.uint64(0x9E3779B97F4A7C15)
            f = (f ^ (f >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
            left, right = right, left ^ ((f ^ (f >> np.uint64(32))) & mask)
        return (left << np.uint64(half)) | right

    out = once(np.asarray(number, np.uint64))
    far = out >= n
    while far.any():
        out[far] = once(out[far])
        far = out >= n
    return out.astype(np.int64)


def tokenized(docs: DataFrame, length: int = LENGTH) -> DataFrame:
    """doc_id, part (the task), first (its sequences before this row), ids."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, before, tok = TaskContext.get().partitionId(), 0, tokenizer()
        for b in slices(batches):
            first, ids = [], []
            for t in b.column(1).to_pylist():
                x = tok.ids(t)
                first.append(before)
                ids.append(x.tobytes())
                before += -(-len(x) // length)
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([part] * len(ids), pa.int32()), pa.array(first, pa.int64()), pa.array(ids, pa.binary())], ["doc_id", "part", "first", "ids"]
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string")).mapInArrow(run, "doc_id long, part int, first long, ids binary")


@dataclass(frozen=True)
class Shards:
    """A table of shards (shard, blob, doc_ids, seq_nos) and its layout."""

    spark: SparkSession
    path: str
    total: int
    length: int
    records: int

    @property
    def stride(self) -> int:
        return 4 + 2 * self.length

    def table(self) -> DataFrame:
        return self.spark.read.schema("shard long, blob binary, doc_ids array<long>, seq_nos array<long>").parquet(self.path)

    def read(self, slot: int = 0) -> DataFrame:
        """Records from *slot* on: slot, doc_id, seq_no, shard, byte_offset,
        n_tokens, ids_crc32; shards before it are skipped by their statistics."""
        stride, records = self.stride, self.records

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for r in range(b.num_rows):
                    shard, blob = b.column(0)[r].as_py(), b.column(1)[r].as_py()
                    rows = []
                    for k, (d, s) in enumerate(zip(b.column(2)[r].as_py(), b.column(3)[r].as_py())):
                        n = int.from_bytes(blob[k * stride : k * stride + 4], "little")
                        ids = np.frombuffer(blob, "<u2", n, k * stride + 4).astype("<u4")
                        rows.append((shard * records + k, d, s, shard, k * stride, n, zlib.crc32(ids.tobytes())))
                    names = ["slot", "doc_id", "seq_no", "shard", "byte_offset", "n_tokens", "ids_crc32"]
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], names)

        got = self.table().where(F.col("shard") >= slot // records)
        schema = "slot long, doc_id long, seq_no long, shard long, byte_offset long, n_tokens long, ids_crc32 long"
        return got.mapInArrow(run, schema).where(F.col("slot") >= slot)

    def export(self, folder: str) -> int:
        """Write the blobs as plain files into a *folder* that every task has mounted."""
        import os

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for s, blob in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                    name = os.path.join(folder, f"shard-{s:09d}.bin")
                    with open(f"{name}.part", "wb") as f:
                        f.write(blob)
                    os.replace(f"{name}.part", name)  # a repeated attempt leaves the same file
                yield pa.RecordBatch.from_arrays([b.column(0)], ["shard"])

        return self.table().select("shard", "blob").mapInArrow(run, "shard long").count()


def write_shards(docs: DataFrame, key: int = 42, length: int = LENGTH, records: int = RECORDS, path: str | None = None) -> Shards:
    """Tokenise *docs* and write all sequences in training order."""
    spark = docs.sparkSession
    held, held_path = materialize(tokenized(docs, length), "tokens")
    per = held.groupBy("part").agg(F.sum(F.ceil((F.octet_length("ids") / 2) / length)).alias("n"))
    # one row for each input task
    starts, total = {}, 0
    for r in sorted(per.collect(), key=lambda r: r["part"]):
        starts[r["part"]] = total
        total += int(r["n"])
    shared = spark.sparkContext.broadcast(starts)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows: list[tuple[int, int, int, bytes]] = []
            number: list[int] = []
            for d, part, first, ids in zip(*(c.to_pylist() for c in b.columns)):
                for s in range(-(-len(ids) // (2 * length))):
                    number.append(shared.value[part] + first + s)
                    rows.append((d, s, ids[2 * length * s : 2 * length * (s + 1)]))
            if rows:
                slot = feistel(np.array(number, np.int64), total, key)
                d, s, x = zip(*rows)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(slot), pa.array(d, pa.int64()), pa.array(s, pa.int64()), pa.array(x, pa.binary())], ["slot", "doc_id", "seq_no", "ids"]
                )

    stride = 4 + 2 * length

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def row(shard, own):
            blob = bytearray(stride * len(own))
            for k, (_, _, x) in enumerate(own):
                blob[k * stride : k * stride + 4] = (len(x) // 2).to_bytes(4, "little")
                blob[k * stride + 4 : k * stride + 4 + len(x)] = x
            kind = pa.list_(pa.int64())
            return pa.RecordBatch.from_arrays(
                [pa.array([shard], pa.int64()), pa.array([bytes(blob)], pa.binary()), pa.array([[r[0] for r in own]], kind), pa.array([[r[1] for r in own]], kind)],
                ["shard", "blob", "doc_ids", "seq_nos"],
            )

        shard, own = None, []
        for b in slices(batches):
            for slot, d, s, x in zip(*(c.to_pylist() for c in b.columns)):
                if slot // records != shard and own:
                    yield row(shard, own)
                    own = []
                shard = slot // records
                own.append((d, s, x))
        if own:
            yield row(shard, own)

    shards = max(1, -(-total // records))
    # slots are dense, so the ranges are known without a sample of them
    each = max(1, min(TASK_SHARDS, shards // (4 * spark.sparkContext.defaultParallelism)))
    placed = held.mapInArrow(place, "slot long, doc_id long, seq_no long, ids binary")
    ranges = placed.repartitionById(-(-shards // each), F.floor(F.col("slot") / (records * each)).cast("int"))
    ordered = ranges.sortWithinPartitions("slot")
    out = ordered.mapInArrow(build, "shard long, blob binary, doc_ids array<long>, seq_nos array<long>")
    if path is None:
        _, path = materialize(out, "shards")
    else:
        out.write.mode("overwrite").parquet(path)
    remove(spark, held_path)
    return Shards(spark, path, total, length, records)


def op2_token_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return write_shards(table(spark, sf_dir, "documents")).read()
