"""Compiled-style inference: every channel is a column of its own, so all layers are
one plan of generated code over plain numbers, nothing is written between layers,
and a run beyond the memory budget is refused, not spilled."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deltainfer.functions.vectors import grid
from deltainfer.operators.aggregate import degree_factor, reduced
from deltainfer.operators.transform import act
from deltainfer.plans.models import ModelSpec, matrix
from deltainfer.sources.graphs import Graph, degrees, features


class OutOfBudget(MemoryError):
    """The working set of the fused plan is larger than allowed."""


def working_set(n_vertices: int, n_edges: int, model: ModelSpec) -> int:
    """Bytes: messages along all edges of a layer, and every layer's vectors."""
    return max(s.width for s in model.layers) * 8 * n_edges + sum(2 * s.width * 8 for s in model.layers) * n_vertices


def _dense(prefix: str, weights: list[list[float]]) -> list[Column]:
    """Columns prefix0, prefix1, … times a matrix."""
    per = [[F.col(f"{prefix}{i}") * F.lit(row[j]) for i, row in enumerate(weights) if row[j]] for j in range(len(weights[0]))]
    return [reduce(lambda a, b: a + b, terms) if terms else F.lit(0.0) for terms in per]


def _named(prefix: str, cols: list[Column]) -> list[Column]:
    return [c.alias(f"{prefix}{i}") for i, c in enumerate(cols)]


def _all(prefix: str, n: int) -> list[str]:
    return [f"{prefix}{i}" for i in range(n)]


def _layer(model: ModelSpec, l: int, rows: DataFrame) -> DataFrame:
    """(v, h0, …) from (v, m0, …, a0, …): the combination after layer *l*."""
    spec = model.layers[l - 1]
    if spec.kind in ("gcn", "light"):
        return rows.select("v", *_named("h", [act(F.col(f"a{i}"), model.act if spec.kind == "gcn" else "identity") for i in range(spec.width)]))
    if spec.kind == "sage":
        near, own = _dense("a", matrix(l, 0, spec.width, spec.out)), _dense("m", matrix(l, 1, spec.width, spec.out))
        return rows.select("v", *_named("h", [act(grid(x + y), model.act) for x, y in zip(near, own)]))
    rows = rows.select("v", *_named("x", [grid(F.col(f"m{i}") * (1 + spec.eps) + F.col(f"a{i}")) for i in range(spec.width)]))
    rows = rows.select("v", *_named("y", [act(grid(c), model.act) for c in _dense("x", matrix(l, 0, spec.width, spec.out))]))
    return rows.select("v", *_named("h", [act(grid(c), model.act) for c in _dense("y", matrix(l, 1, spec.out, spec.out))]))


def infer(graph: Graph, model: ModelSpec, mem_limit: int = 48 << 30, x: DataFrame | None = None) -> DataFrame:
    """(v, h) of every vertex."""
    edges = graph.both()
    need = working_set(graph.vertices.count(), graph.edges.count() * (1 if graph.directed else 2), model.validate())
    if need > mem_limit:
        raise OutOfBudget(f"{need} bytes needed, {mem_limit} allowed")
    x = features(graph.vertices, model.features) if x is None else x
    degree = degrees(edges, "src") if model.fn == "wsum" else None
    msgs = x.select("v", *[F.col("x")[i].alias(f"h{i}") for i in range(model.features)])
    fn = {"max": F.max, "min": F.min, "sum": F.sum}[reduced(model.fn)]
    for l, spec in enumerate(model.layers, 1):
        wide, names = spec.width, _all("m", spec.width)
        first = [grid(c) for c in _dense("h", matrix(l, 0, model.features if l == 1 else model.layers[l - 2].out, wide))] if spec.order == "transform_first" else [F.col(f"h{i}") for i in range(wide)]
        msgs = msgs.select("v", *_named("m", first))
        sent = msgs
        if degree is not None:
            sent = msgs.join(degree, "v", "left").select("v", *[(F.col(c) * degree_factor(F.coalesce("n", F.lit(1)))).alias(c) for c in names])
        got = edges.join(sent, edges.src == sent.v).groupBy("dst").agg(*[fn(c).alias(f"s{i}") for i, c in enumerate(names)], F.count(F.lit(1)).alias("deg"))
        finish = {"mean": lambda c: grid(c / F.col("deg")), "wsum": lambda c: grid(c * degree_factor(F.col("deg")))}.get(model.fn, lambda c: c)
        both = msgs.join(got, msgs.v == got.dst, "left")
        rows = both.select("v", *names, *[F.coalesce(finish(F.col(f"s{i}")), F.lit(0.0)).alias(f"a{i}") for i in range(wide)])
        msgs = _layer(model, l, rows)
        if spec.norm:
            mu, inv = model.stats[l - 1]
            msgs = msgs.select("v", *_named("h", [grid((F.col(f"h{i}") - mu[i]) * inv[i]) for i in range(spec.out)]))
    return msgs.select("v", F.array(*_all("h", model.layers[-1].out)).alias("h"))
