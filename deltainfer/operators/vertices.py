"""Changes of vertices: new features, new vertices with their edges, removals."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltainfer.plans import engine
from deltainfer.plans.full import State

_NONE = "src bigint, dst bigint, op string"


def update(state: State, dv: DataFrame, **options) -> engine.Result:
    """New features *dv* (v, x) of present vertices."""
    none = state.out.sparkSession.createDataFrame([], _NONE)
    return engine.apply(state, none, updated=dv, **options)


def insert(state: State, dv: DataFrame, edges: DataFrame | None = None, **options) -> engine.Result:
    """New vertices *dv* (v, x), with their canonical edges (src, dst)."""
    if dv.where("x is null").limit(1).count():
        raise ValueError("a new vertex needs features")
    none = state.out.sparkSession.createDataFrame([], _NONE)
    come = none if edges is None else edges.select("src", "dst", F.lit("INS").alias("op"))
    return engine.apply(state, come, inserted=dv, **options)


def incident(state: State, ids: DataFrame) -> DataFrame:
    """The deletion of all edges of the vertices *ids* (v)."""
    e = state.graph.edges.select("src", "dst")
    a = e.join(ids.withColumnRenamed("v", "src"), "src", "left_semi")
    b = e.join(ids.withColumnRenamed("v", "dst"), "dst", "left_semi")
    return a.select("src", "dst").union(b.select("src", "dst")).distinct().withColumn("op", F.lit("DEL"))


def remove(state: State, ids: DataFrame, **options) -> engine.Result:
    """Vertices *ids* (v) leave with all their edges."""
    return engine.apply(state, incident(state, ids), removed=ids, **options)
