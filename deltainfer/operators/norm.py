"""Normalisation over all vertices of a graph, per channel.

Exact statistics depend on every vertex, which an incremental inference can't
afford; frozen ones, taken at training time, make the layer local again."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltainfer.operators.aggregate import propagate
from deltainfer.operators.transform import first_message, next_message
from deltainfer.plans.models import ModelSpec
from deltainfer.sources.graphs import Graph, degrees, features
from deltainfer.sources.scratch import cut, remove

EPS = 1e-5


def statistics(df: DataFrame, width: int, col: str = "h") -> DataFrame:
    """One row: mu, var (arrays) and n."""
    mu = F.array(*[F.avg(F.col(col)[i]) for i in range(width)])
    var = F.array(*[F.var_pop(F.col(col)[i]) for i in range(width)])
    return df.agg(mu.alias("mu"), var.alias("var"), F.count("*").alias("n"))


def frozen(df: DataFrame, stats: DataFrame, col: str = "h") -> DataFrame:
    """Normalise by given statistics, which are one row."""
    both = df.crossJoin(F.broadcast(stats.select("mu", "var")))
    scaled = F.zip_with(F.zip_with(col, "mu", lambda x, m: x - m), "var", lambda x, v: x / F.sqrt(v + EPS))
    return both.withColumn(col, scaled).drop("mu", "var")


def exact(df: DataFrame, width: int, col: str = "h") -> tuple[DataFrame, DataFrame]:
    stats = statistics(df, width, col)
    return frozen(df, stats, col), stats


FINE = 65536.0


def constants(df: DataFrame, width: int, col: str = "h") -> tuple[tuple[float, ...], tuple[float, ...]]:
    """(means, inverse deviations) on grids, so that a layer's values stay on theirs."""
    c = lambda i: F.col(col)[i]
    mu = [(F.floor(F.avg(c(i)) * 256) / 256).alias(f"m{i}") for i in range(width)]
    inv = [(F.floor(FINE / F.sqrt(F.avg(c(i) * c(i)) - F.avg(c(i)) * F.avg(c(i)) + EPS)) / FINE).alias(f"i{i}") for i in range(width)]
    row = df.agg(*mu, *inv).first()
    return tuple(row[:width]), tuple(row[width:])


def freeze(graph: Graph, model: ModelSpec, x: DataFrame | None = None) -> ModelSpec:
    """*model* with the statistics of *graph* in its normalised layers: what a
    training leaves behind. Inference on the same graph is then exact; on a changed
    one it uses them until the next training."""
    edges = graph.both()
    degree = degrees(edges, "src") if model.fn == "wsum" else None
    msgs, done = first_message(model, features(graph.vertices, model.features) if x is None else x), replace(model, stats=())
    for l in range(1, model.k + 1):
        rows, path = cut(propagate(model, l, edges, msgs, degree), "layer")
        bare = replace(done, layers=(*model.layers[: l - 1], replace(model.layers[l - 1], norm=None)))
        done = replace(done, stats=(*done.stats, constants(next_message(bare, l, rows, ["v"], "h"), model.layers[l - 1].out)))
        if l < model.k:
            msgs, _ = cut(next_message(done, l, rows, ["v"], "m"), "msgs")
        remove(edges.sparkSession, path)
    return done.validate()
