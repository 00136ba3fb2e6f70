"""Events: what a change means for the aggregates of its targets.

Monotonic functions see deletions of old and additions of new vectors as two
columns of one row; accumulative ones a signed vector and a change of degree.
Grouping by target is one aggregate, so Spark reduces the events of a target on
the side where they arise and only reduced rows are shuffled.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltainfer.functions.vectors import grouped

BROADCAST_BYTES = 64 << 20


def row_bytes(vectors: int, width: int) -> int:
    """Bytes of a row with an id and so many vectors, as a hash table holds it."""
    return 64 + vectors * (8 * width + 32)


def maybe_broadcast(df: DataFrame, rows: int | None, each: int = 64, limit: int = BROADCAST_BYTES) -> DataFrame:
    """A broadcast hint only where *rows* of *each* bytes, counted or bounded
    beforehand, stay under the limit."""
    return F.broadcast(df) if rows is not None and rows * each <= limit else df


def from_edges(delta: DataFrame, messages: DataFrame, monotonic: bool) -> DataFrame:
    """Events of changed edges. *delta* is directed (src, dst, op); *messages*
    holds (v, m_old, m_new) of its sources. A deletion cancels the old message,
    an insertion brings the current one."""
    d = delta.join(messages.withColumnRenamed("v", "src"), "src")
    ddeg = "IF(op = 'DEL', -1, 1) AS ddeg"
    if monotonic:
        return d.selectExpr("dst", "CASE WHEN op = 'DEL' THEN m_old END AS del", "CASE WHEN op = 'INS' THEN m_new END AS add", ddeg)
    return d.selectExpr("dst", "CASE WHEN op = 'DEL' THEN transform(m_old, p -> -p) ELSE m_new END AS vec", ddeg)


def drop_changed_edges(out_edges: DataFrame, delta: DataFrame) -> DataFrame:
    """Edges of the old graph that survive: changed edges are served by their own
    events. The exclusion is per edge, so a source of a changed edge still
    reaches its other neighbours."""
    return out_edges.join(delta.where("op = 'DEL'").select("src", "dst"), ["src", "dst"], "left_anti")


def from_vertices(near: DataFrame, delta: DataFrame, monotonic: bool) -> DataFrame:
    """Events of changed messages along surviving edges: *near* holds the out-edges
    of the changed vertices with (m_old, m_new)."""
    near = drop_changed_edges(near.where("m_old is not null"), delta)
    if monotonic:
        return near.selectExpr("dst", "m_old AS del", "m_new AS add", "0 AS ddeg")
    return near.selectExpr("dst", "zip_with(m_new, m_old, (p, q) -> p - q) AS vec", "0 AS ddeg")


def no_events(vertices: DataFrame, monotonic: bool) -> DataFrame:
    """Rows of vertices (v) that have no event, beside those that have: what
    changed of their own travels with them."""
    none = "CAST(NULL AS ARRAY<DOUBLE>)"
    vecs = [f"{none} AS del", f"{none} AS add"] if monotonic else [f"{none} AS vec"]
    return vertices.selectExpr("v AS dst", *vecs, "CAST(NULL AS INT) AS ddeg")


def group(events: DataFrame, fn: str, width: int) -> DataFrame:
    """One row per target: reduced vectors, change of degree, number of events."""
    if "ddeg" in events.columns:
        counts = [F.expr("CAST(coalesce(sum(ddeg), 0) AS BIGINT) AS ddeg"), F.expr("count(ddeg) AS n_events")]
    else:
        counts = [F.expr("count(1) AS n_events")]
    vecs = ["del", "add"] if fn in ("max", "min") else ["vec"]
    return grouped(events, "dst", vecs, width, fn if fn in ("max", "min") else "sum", counts)


def split(events: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Metadata and vectors apart: (dst, add_id, del_id) and (vec_id, vec). Many
    edges share one message; it travels once."""
    key = lambda c: F.when(F.col(c).isNotNull(), F.xxhash64(c)).alias(f"{c}_id")
    meta = events.select("dst", key("add"), key("del"))
    one = lambda c: events.where(F.col(c).isNotNull()).select(F.xxhash64(c).alias("vec_id"), F.col(c).alias("vec"))
    return meta, one("add").unionByName(one("del")).dropDuplicates(["vec_id"])


def materialize(meta: DataFrame, pool: DataFrame) -> DataFrame:
    """The events back from metadata and vector pool."""
    side = lambda c: pool.select(F.col("vec_id").alias(f"{c}_id"), F.col("vec").alias(c))
    return meta.join(side("add"), "add_id", "left").join(side("del"), "del_id", "left").select("dst", "del", "add")


def sequential(old: list[float] | None, neighbours: dict, events: list[tuple[str, int, list[float]]], fn: str = "max") -> tuple[list[float] | None, int]:
    """One target's events one by one, without grouping: a deletion that carries
    an extreme value reads the whole neighbourhood again. A small-scale baseline:
    returns the aggregate and how many vectors were read."""
    pick = max if fn == "max" else min
    now, reads = dict(neighbours), 0
    for op, source, vec in events:
        reads += 1
        if op == "DEL":
            now.pop(source)
            if old is not None and any(a == b for a, b in zip(old, vec)):
                reads += len(now)
                old = [pick(c) for c in zip(*now.values())] if now else None
        else:
            now[source] = vec
            old = list(vec) if old is None else [pick(a, b) for a, b in zip(old, vec)]
    return old, reads
