"""Samplers. A sample is a structure of its own, so its change between two
snapshots is a change set like any other, which may differ by layer."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from deltainfer.sources.dynamics import PRIME, diff


def rank_key(seed: int, layer: int):
    """An order of the in-edges of a vertex that survives changes elsewhere."""
    return ((F.col("src") % PRIME) * 7919 + (F.col("dst") % PRIME) * 31337 + F.lit(seed * 104729 + layer * 611953)) % PRIME


def neighbor(edges: DataFrame, fanout: int, seed: int = 1, layer: int = 1) -> DataFrame:
    """At most *fanout* in-edges per vertex; Spark limits each group before the shuffle."""
    order = Window.partitionBy("dst").orderBy(rank_key(seed, layer), "src")
    return edges.select("src", "dst").withColumn("r", F.row_number().over(order)).where(F.col("r") <= fanout).select("src", "dst")


def random_walk(edges: DataFrame, length: int, walks: int, seed: int = 1) -> DataFrame:
    """(start, walk, step, v): walks of arithmetic pseudo-random steps. A step
    picks among a vertex's out-edges by its position in their order."""
    order = Window.partitionBy("src").orderBy("dst")
    numbered = edges.select("src", "dst").distinct().withColumn("i", F.row_number().over(order) - 1)
    size = numbered.groupBy("src").agg(F.count("*").alias("n"))
    at = edges.select(F.col("src").alias("start")).distinct().select("start", F.explode(F.sequence(F.lit(0), F.lit(walks - 1))).alias("walk"))
    at = at.select("start", "walk", F.lit(0).alias("step"), F.col("start").alias("v"))
    out = at
    for step in range(1, length + 1):
        pick = ((F.col("v") % PRIME) * 31337 + F.col("walk") * 7919 + (F.col("start") % PRIME) * 17 + F.lit(step * 104729 + seed)) % F.col("n")
        at = at.join(size, at.v == size.src).withColumn("i", pick).drop("src").alias("a")
        e = numbered.alias("e")
        at = at.join(e, (F.col("a.v") == F.col("e.src")) & (F.col("a.i") == F.col("e.i"))).select("a.start", "a.walk", F.lit(step).alias("step"), F.col("e.dst").alias("v"))
        out = out.unionByName(at)
    return out


def walk_neighbors(edges: DataFrame, length: int, walks: int, top: int, seed: int = 1) -> DataFrame:
    """(src, dst): the *top* vertices that walks from dst visit most."""
    seen = random_walk(edges, length, walks, seed).where("step > 0 and v <> start").groupBy("start", "v").agg(F.count("*").alias("n"))
    order = Window.partitionBy("start").orderBy(F.desc("n"), "v")
    return seen.withColumn("r", F.row_number().over(order)).where(F.col("r") <= top).select(F.col("v").alias("src"), F.col("start").alias("dst"))


def delta(old: DataFrame, new: DataFrame) -> DataFrame:
    return diff(old, new)
