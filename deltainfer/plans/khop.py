"""Affected-area inference: find what a change can reach, infer only there.

The area is the targets of the change and what lies up to k - 1 hops beyond, over
old and new edges. Inference inside it fetches all in-neighbours, layer by
layer, from the snapshot alone: no state is kept."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltainfer.operators.aggregate import propagate
from deltainfer.operators.transform import first_message, next_message
from deltainfer.plans.models import ModelSpec
from deltainfer.sources.dynamics import apply_delta
from deltainfer.sources.graphs import Graph, both_ways, degrees, features
from deltainfer.sources.scratch import cut


def _both(graph: Graph, edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst") if graph.directed else both_ways(edges.select("src", "dst"))


def area_by_hops(graph: Graph, delta: DataFrame, k: int, loose: bool = False) -> DataFrame:
    """(v, hop): the hop at which a vertex is first reached. Tight: hop 1 is the
    targets; loose: the ends of the change are hop 0."""
    union = _both(graph, graph.edges.select("src", "dst").unionByName(delta.where("op = 'INS'").select("src", "dst")))
    ends = _both(graph, delta)
    if loose:
        reached = ends.select(F.explode(F.array("src", "dst")).alias("v")).distinct().select("v", F.lit(0).alias("hop"))
        steps = range(1, k + 1)
    else:
        reached = ends.select(F.col("dst").alias("v")).distinct().select("v", F.lit(1).alias("hop"))
        steps = range(2, k + 1)
    reached, _ = cut(reached, "hop")
    for hop in steps:
        near = union.join(reached.where(F.col("hop") == hop - 1).select(F.col("v").alias("src")), "src").select(F.col("dst").alias("v")).distinct()
        fresh = near.join(reached, "v", "left_anti").select("v", F.lit(hop).alias("hop"))
        reached, _ = cut(reached.unionByName(fresh), "hop")
    return reached


def affected(graph: Graph, delta: DataFrame, k: int, loose: bool = False) -> DataFrame:
    return area_by_hops(graph, delta, k, loose).select("v")


def needed(edges: DataFrame, area: DataFrame, k: int) -> dict[int, DataFrame]:
    """Backwards: need[k] is the area, need[l - 1] adds the in-neighbours."""
    need = {k: area}
    for l in range(k, 0, -1):
        up = edges.join(need[l].select(F.col("v").alias("dst")), "dst", "left_semi").select(F.col("src").alias("v"))
        need[l - 1], _ = cut(need[l].unionByName(up).distinct(), "need")
    return need


def infer(graph: Graph, delta: DataFrame, model: ModelSpec, x: DataFrame | None = None) -> DataFrame:
    """(v, h) of the affected area on the new snapshot."""
    new = _both(graph, apply_delta(graph.edges, delta))
    new, _ = cut(new, "edges")
    need = needed(new, affected(graph, delta, model.k, loose=model.fn == "wsum"), model.k)
    x = features(need[0], model.features) if x is None else x.join(need[0], "v", "left_semi")
    degree = degrees(new, "src") if model.fn == "wsum" else None
    msgs = first_message(model, x)
    for l in range(1, model.k + 1):
        inner = new.join(need[l].select(F.col("v").alias("dst")), "dst", "left_semi").select("src", "dst")
        rows = propagate(model, l, inner, msgs, degree).join(need[l], "v", "left_semi")
        msgs, _ = cut(next_message(model, l, rows, ["v"], "m"), "msgs")
    return msgs.withColumnRenamed("m", "h")
