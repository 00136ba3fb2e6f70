"""Neighbour aggregation: one join along the edges and one two-step reduce."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deltainfer.functions.vectors import grid, grouped, scale
from deltainfer.plans.models import ModelSpec


def degree_factor(deg: Column) -> Column:
    """Weight of an end by its degree, on the grid so that sums stay exact."""
    return F.floor(F.lit(256.0) / F.sqrt(F.greatest(deg.cast("double"), F.lit(1.0)))) / 256


def reduced(fn: str) -> str:
    """What is summed or compared: mean and weighted sum keep sums."""
    return fn if fn in ("max", "min") else "sum"


def finished(fn: str, s: Column, deg: Column) -> Column:
    """The aggregate from the stored vector and the degree; NULL when empty."""
    if fn == "mean":
        return F.when(deg > 0, F.transform(s, lambda x: grid(x / deg)))
    if fn == "wsum":
        return F.when(deg > 0, F.transform(s, lambda x: grid(x * degree_factor(deg))))
    return F.when(deg > 0, s)


def neighbors(edges: DataFrame, msgs: DataFrame, fn: str, width: int, degree: DataFrame | None = None) -> DataFrame:
    """(v, s, deg): the reduced vector over in-neighbours of every vertex that
    has one. *edges* are directed; *msgs* is (v, m). For a weighted sum *degree*
    (v, n) gives the factor that belongs inside the message."""
    if fn == "wsum":
        msgs = msgs.join(degree, "v", "left").select("v", scale(F.col("m"), degree_factor(F.coalesce("n", F.lit(1)))).alias("m"))
    moved = edges.join(msgs, edges.src == msgs.v).select(F.col("dst").alias("v"), "m")
    return grouped(moved, "v", ["m"], width, reduced(fn), [F.count("*").alias("deg")]).withColumnRenamed("m", "s")


def propagate(model: ModelSpec, l: int, edges: DataFrame, msgs: DataFrame, degree: DataFrame | None = None) -> DataFrame:
    """(v, m, s, deg, a) for every vertex of *msgs* at layer *l*."""
    got = neighbors(edges, msgs, model.fn, model.layers[l - 1].width, degree)
    both = msgs.join(got, "v", "left").select("v", "m", "s", F.coalesce("deg", F.lit(0).cast("bigint")).alias("deg"))
    return both.withColumn("a", finished(model.fn, F.col("s"), F.col("deg")))
