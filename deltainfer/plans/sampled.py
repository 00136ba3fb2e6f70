"""Full inference over sampled neighbourhoods: a fixed number per vertex and layer."""

from __future__ import annotations

from pyspark.sql import DataFrame

from deltainfer.operators.aggregate import propagate
from deltainfer.operators.sampling import neighbor
from deltainfer.operators.transform import first_message, next_message
from deltainfer.plans.full import State
from deltainfer.plans.models import ModelSpec
from deltainfer.sources.graphs import Graph, features
from deltainfer.sources.scratch import cut


def bootstrap(graph: Graph, model: ModelSpec, fanout: int = 10, seed: int = 1, samples: dict[int, DataFrame] | None = None) -> State:
    edges, x = graph.both(), features(graph.vertices, model.features)
    msgs, layers = first_message(model, x), {}
    for l in range(1, model.k + 1):
        own = samples[l] if samples else neighbor(edges, fanout, seed, l)
        layers[l], _ = cut(propagate(model, l, own, msgs), f"layer{l}")
        msgs = next_message(model, l, layers[l], ["v"], "m")
    return State(model, graph, layers, msgs.withColumnRenamed("m", "h"))


def infer(graph: Graph, model: ModelSpec, fanout: int = 10, seed: int = 1) -> DataFrame:
    return bootstrap(graph, model, fanout, seed).out
