"""Helpers shared by the corpus operators: bounded vector sums, fold rules, text
splitting, and the scratch tables of the engine."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.sources.scratch import cut as materialize  # noqa: F401
from deltainfer.sources.scratch import remove  # noqa: F401

def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fold(col: str, mod: int) -> "F.Column":
    """crc32 of the id's decimal text, modulo *mod*."""
    return F.crc32(F.col(col).cast("string").cast("binary")) % F.lit(mod)


def fold_of(doc_id: int, mod: int) -> int:
    return zlib.crc32(str(doc_id).encode()) % mod


def vector_blocks(parts: Iterator[np.ndarray] | np.ndarray, blocks: int) -> Iterator[pa.RecordBatch]:
    """Cut one dense vector into *blocks* rows (block, vec)."""
    cut = np.array_split(parts, blocks)
    yield pa.RecordBatch.from_arrays(
        [pa.array(range(blocks), pa.int32()), pa.array([c.tobytes() for c in cut], pa.binary())], ["block", "vec"]
    )


def sum_vectors(df: DataFrame, dtype: str, blocks: int, fan: int = 64) -> np.ndarray:
    """Sum the dense vectors that tasks emitted as (block, vec) rows.

    Every block is added up in a streaming pass over its rows, so a task holds one
    block whatever the number of emitting tasks. More than *fan* of them are first
    added up in groups, so that no task reads more than about the square root of
    all. The driver gets the vector once; its length is a parameter of the model,
    not of the data. Integers come out the same whatever the partitions are."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        acc: dict[int, np.ndarray] = {}
        for b in batches:
            for k, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                x = np.frombuffer(v, dtype)
                acc[k] = acc[k] + x if k in acc else x
        if acc:
            yield pa.RecordBatch.from_arrays(
                [pa.array(list(acc), pa.int32()), pa.array([v.tobytes() for v in acc.values()], pa.binary())], ["block", "vec"]
            )

    parts = df.rdd.getNumPartitions()
    if parts > fan:
        groups = int(parts**0.5)
        spread = df.withColumn("at", F.pmod(F.spark_partition_id(), F.lit(groups)) * blocks + F.col("block"))
        df = spread.repartitionById(groups * blocks, "at").select("block", "vec").mapInArrow(add, "block int, vec binary")
    got = df.repartitionById(blocks, "block").mapInArrow(add, "block int, vec binary").collect()
    acc = {r["block"]: np.frombuffer(r["vec"], dtype) for r in got}
    return np.concatenate([acc[k] for k in sorted(acc)]) if acc else np.zeros(0, dtype)


def chunks(texts: list[str | None], limit: int = 1 << 20) -> Iterator[tuple[int, int]]:
    """Ranges of *texts* of about *limit* characters each; a longer text stands alone."""
    start, size = 0, 0
    for i, t in enumerate(texts):
        n = len(t) if t else 0
        if size and size + n > limit:
            yield start, i
            start, size = i, 0
        size += n
    if start < len(texts):
        yield start, len(texts)


def slices(batches: Iterator[pa.RecordBatch], rows: int = 1000) -> Iterator[pa.RecordBatch]:
    """The same rows in smaller batches, and freed memory given back at the end:
    a worker is reused, and what it keeps counts against the executor."""
    for b in batches:
        for lo in range(0, b.num_rows, rows):
            yield b.slice(lo, rows)
    release()


def release() -> None:
    pa.default_memory_pool().release_unused()
    try:
        import ctypes

        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass
