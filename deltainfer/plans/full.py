"""Full inference: every vertex, every layer. The ground truth and the start of
incremental inference, which keeps what stands before and after aggregation."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltainfer.operators.aggregate import propagate
from deltainfer.operators.transform import first_message, next_message
from deltainfer.plans.models import ModelSpec
from deltainfer.sources.graphs import Graph, degrees, features
from deltainfer.sources.scratch import cut, remove


@dataclass
class State:
    """Per layer: layers[l] holds (v, m, s, deg, a); out holds (v, h). A stored state
    can also give the rows of a layer *at* some vertices without reading the others'
    buckets."""

    model: ModelSpec
    graph: Graph
    layers: dict[int, DataFrame]
    out: DataFrame
    paths: list[str] = field(default_factory=list)
    at: Callable[[int, list[int]], DataFrame] | None = None

    def drop(self) -> None:
        for p in self.paths:
            remove(self.out.sparkSession, p)


def bootstrap(graph: Graph, model: ModelSpec, x: DataFrame | None = None, keep: bool = True) -> State:
    """Infer everything and keep the state of all layers; ``keep=False`` leaves
    the plan lazy, one plan for all layers."""
    edges = graph.both()
    x = features(graph.vertices, model.features) if x is None else x
    paths: list[str] = []

    def held(df: DataFrame, name: str) -> DataFrame:
        if not keep:
            return df
        df, path = cut(df, name)
        paths.append(path)
        return df

    degree = degrees(edges, "src") if model.fn == "wsum" else None
    msgs, layers = first_message(model, x), {}
    for l in range(1, model.k + 1):
        layers[l] = held(propagate(model, l, edges, msgs, degree), f"layer{l}")
        msgs = next_message(model, l, layers[l], ["v"], "m")
    return State(model, graph, layers, held(msgs.withColumnRenamed("m", "h"), "out"), paths)


def infer(graph: Graph, model: ModelSpec, x: DataFrame | None = None) -> DataFrame:
    """(v, h) of every vertex from the snapshot alone."""
    return bootstrap(graph, model, x, keep=False).out.select("v", F.col("h"))
