"""Intermediate tables in the folder that the cluster shares for checkpoints."""

from __future__ import annotations

import atexit
import tempfile
import uuid
import weakref
from dataclasses import dataclass

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_HELD: list[tuple[weakref.ref, str]] = []
_LOCAL: list[str] = []
SMALL_BYTES = 16 << 20  # what a driver may hold of one intermediate table


def root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a local folder only where it is unset and the
    executors are threads of this process, as in tests."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        if not _LOCAL:
            _LOCAL.append("file://" + tempfile.mkdtemp(prefix="scratch-"))
        found = _LOCAL[0]
    return found.rstrip("/")


def remove(spark: SparkSession, path: str) -> None:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def _sweep() -> None:
    for ref, path in _HELD:
        spark = ref()
        try:
            if spark is not None and spark.sparkContext._jsc is not None:
                remove(spark, path)
        except Exception:  # the session may be gone at interpreter exit
            pass


atexit.register(_sweep)


def cut(df: DataFrame, name: str, codec: str = "zstd") -> tuple[DataFrame, str]:
    """Cut the lineage: write *df* to the shared folder and read it back. A lost
    executor costs a reread at most. The path lets a caller remove it early; the
    rest goes at exit."""
    spark = df.sparkSession
    path = f"{root(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", codec).parquet(path)
    _HELD.append((weakref.ref(spark), path))
    return spark.read.schema(df.schema).parquet(path), path


@dataclass
class Held:
    """A table computed once, of which the driver knows the rows and, where they are
    few, holds them."""

    df: DataFrame
    rows: int
    path: str | None = None
    table: pa.Table | None = None

    def sums(self, where: str, col: str) -> tuple[int, int]:
        """Rows whose flag *where* is set, and their sum of *col*."""
        if self.table is None:
            n, total = self.df.where(where).agg(F.count(F.lit(1)), F.sum(col)).first()
            return n, total or 0
        on = self.table.filter(self.table[where])
        return on.num_rows, pc.sum(on[col]).as_py() or 0


def hold(df: DataFrame, name: str, most: int | None, row_bytes: int) -> Held:
    """*df* computed once. Where *most* rows, a bound known beforehand, fit in
    ``SMALL_BYTES``, the rows become a local relation, which costs no files and is
    broadcast wherever it is joined; otherwise, or without a bound, they are cut into
    the shared folder."""
    if fits(most, row_bytes):
        rows = df.toArrow()
        return Held(df.sparkSession.createDataFrame(rows, df.schema), rows.num_rows, None, rows)
    seen = Observation()
    out, path = cut(df.observe(seen, F.count(F.lit(1)).alias("n")), name)
    return Held(out, seen.get["n"], path)


def fits(most: int | None, row_bytes: int) -> bool:
    return most is not None and most * row_bytes <= SMALL_BYTES


def hold_few(df: DataFrame, name: str, most: int, row_bytes: int) -> Held:
    """The same for a table of unknown size: the driver reads *most* rows and one at most."""
    rows = df.limit(most + 1).toArrow()
    if rows.num_rows <= most:
        return Held(df.sparkSession.createDataFrame(rows, df.schema), rows.num_rows, None, rows)
    return hold(df, name, None, row_bytes)
