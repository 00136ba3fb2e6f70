"""Increments of max and min aggregates.

A target's old aggregate is compared with its reduced deletions: no channel at
its extreme is *no reset*; if every such channel is matched by an addition the
reset is *covered* and the increment still exact; otherwise it is *exposed* and
only a recomputation from the current neighbourhood restores it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deltainfer.functions.vectors import extreme_sql, grouped
from deltainfer.operators.events import maybe_broadcast

NO_RESET, COVERED, EXPOSED = "no_reset", "covered", "exposed"


def classify_sql(old: str, gone: str, come: str, fn: str) -> str:
    """The condition of a target from three vector columns, each of which may be NULL."""
    hit = f"zip_with({old}, {gone}, (p, q) -> p = q)"
    held = f"zip_with({old}, coalesce({come}, transform({old}, p -> CAST(NULL AS DOUBLE))), (p, q) -> coalesce(q {'>=' if fn == 'max' else '<='} p, false))"
    return (
        f"CASE WHEN {old} IS NULL OR {gone} IS NULL OR NOT exists({hit}, h -> h) THEN '{NO_RESET}' "
        f"WHEN forall(zip_with({hit}, {held}, (h, c) -> NOT h OR c), k -> k) THEN '{COVERED}' ELSE '{EXPOSED}' END"
    )


def classify(old: str, gone: str, come: str, fn: str) -> Column:
    return F.expr(classify_sql(old, gone, come, fn))


def update_sql(old: str, come: str, condition: str, recomputed: str, fn: str, check: bool = True) -> str:
    """The new aggregate; ``check=False`` increments blindly, which is wrong
    for exposed targets and serves as a negative control."""
    step = extreme_sql(old, come, fn)
    return f"CASE WHEN {condition} = '{EXPOSED}' THEN {recomputed} ELSE {step} END" if check else step


def update(old: str, come: str, condition: str, recomputed: str, fn: str, check: bool = True) -> Column:
    return F.expr(update_sql(old, come, condition, recomputed, fn, check))


def recompute(edges: DataFrame, base: DataFrame, own: DataFrame | None, fn: str, width: int, rows: int | None) -> DataFrame:
    """(v, again, reads): the aggregate of exposed targets. *edges* are their
    in-edges, at most *rows*; *base* holds stored messages (v, m), *own*, if any, the
    changed ones (v, m_old, m_new), of which those without an old one are of new
    vertices. Hubs are reduced where their messages arise, and only then shuffled."""
    current, near = base.select("v", "m"), edges.selectExpr("src AS v", "dst")
    if own is not None:
        current = current.union(own.where("m_old is null").select("v", "m_new"))
    moved = current.join(maybe_broadcast(near, rows), "v")
    if own is not None:
        moved = moved.join(own.select("v", "m_new"), "v", "left").selectExpr("dst", "coalesce(m_new, m) AS m")
    return grouped(moved, "dst", ["m"], width, fn, [F.expr("count(1) AS reads")]).withColumnRenamed("m", "again")
