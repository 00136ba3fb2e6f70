"""Layer and model specifications, and the models of the experiments.

Layer l aggregates messages m_l over in-neighbours into a_l and combines
``a_l`` with the vertex's own ``m_l``. ``transform_first`` layers put the dense
step before aggregation (the message is already transformed); otherwise it
follows. The next message must depend on the vertex's own message and aggregate
only: that is what an incremental inference can keep up to date.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import functions as F

MONOTONIC, ACCUMULATIVE = ("max", "min"), ("sum", "mean", "wsum")


class NotReversible(ValueError):
    """The aggregation can't be evolved from its previous value."""


class NotLocal(ValueError):
    """The next message would depend on more than the vertex's own state."""


def reversibility(fn: str) -> str:
    """full (accumulative), partial (monotonic) or none."""
    return "full" if fn in ACCUMULATIVE else "partial" if fn in MONOTONIC else "none"


@dataclass(frozen=True)
class LayerSpec:
    width: int  # of the message that is aggregated
    out: int  # of what the layer hands on
    order: str = "transform_first"  # or "aggregate_first"
    self_weight: bool = False  # whether the own message enters the combination
    kind: str = "gcn"  # gcn, sage, gin, light
    eps: float = 0.0
    norm: str | None = None  # None, or "frozen": by statistics the model carries


@dataclass(frozen=True)
class ModelSpec:
    name: str
    features: int
    layers: tuple[LayerSpec, ...]
    fn: str = "max"
    act: str = "relu"
    hooks: tuple = ()
    stats: tuple = ()  # per layer (means, inverse deviations), see norm.freeze

    @property
    def k(self) -> int:
        return len(self.layers)

    def with_aggregation(self, fn: str) -> "ModelSpec":
        return replace(self, fn=fn)

    def validate(self) -> "ModelSpec":
        if reversibility(self.fn) == "none":
            raise NotReversible(self.fn)
        if any(s.norm == "exact" for s in self.layers):
            raise NotLocal("exact normalisation needs all vertices; freeze its statistics")
        if any(s.norm not in (None, "frozen") for s in self.layers):
            raise ValueError(f"norm is one of {[s.norm for s in self.layers]}")
        if any(s.norm and l >= len(self.stats) for l, s in enumerate(self.layers)):
            raise ValueError("a normalised layer has no statistics yet: norm.freeze gives them")
        return self


def weight(layer: int, which: int, i: int, j: int) -> float:
    """Deterministic dyadic weights."""
    return ((i * 7 + j * 13 + layer * 5 + which * 3) % 17 - 8) / 16


def matrix(layer: int, which: int, rows: int, cols: int) -> list[list[float]]:
    return [[weight(layer, which, i, j) for j in range(cols)] for i in range(rows)]


@dataclass(frozen=True)
class CustomEvent:
    """A user's own event type, apart from the native ones: *emit* makes events
    (dst, payload) from a layer's changed messages (v, m_old, m_new), *reduce* groups
    them per target, *apply* turns them into (v, payload): the vertices that must be
    handed on, and the vector that takes the place of their own message there."""

    emit: Callable
    reduce: Callable
    apply: Callable


def normalized(model: ModelSpec) -> ModelSpec:
    """The model with a normalisation after each layer, whose statistics are still open."""
    return replace(model, name=f"{model.name}_norm", layers=tuple(replace(s, norm="frozen") for s in model.layers), stats=())


def gcn(width: int = 8, agg: str = "max", k: int = 2, features: int = 8) -> ModelSpec:
    """Transform, aggregate, activate; no part of a vertex's own message."""
    return ModelSpec("gcn", features, tuple(LayerSpec(width, width) for _ in range(k)), agg).validate()


def sage(width: int = 8, agg: str = "max", k: int = 2) -> ModelSpec:
    """Aggregate, then a neighbour part plus a part of the own message."""
    layer = LayerSpec(width, width, "aggregate_first", True, "sage")
    return ModelSpec("sage", width, (layer,) * k, agg).validate()


def gin(width: int = 8, agg: str = "max", k: int = 5, eps: float = 0.5) -> ModelSpec:
    """A perceptron of two layers over (1 + eps) times the own message plus the aggregate."""
    layer = LayerSpec(width, width, "aggregate_first", True, "gin", eps)
    return ModelSpec("gin", width, (layer,) * k, agg).validate()


def light(width: int = 8, k: int = 2) -> ModelSpec:
    """Weighted propagation by the degrees of both ends, no dense step."""
    return ModelSpec("light", width, (LayerSpec(width, width, "aggregate_first", False, "light"),) * k, "wsum", "identity").validate()


def sage_hooks() -> CustomEvent:
    """The own part of the neighbour-plus-self layer, as user events: a vertex
    whose message changed tells itself."""
    return CustomEvent(
        emit=lambda frontier, layer: frontier.selectExpr("v AS dst", "m_new AS payload"),
        reduce=lambda events: events.groupBy("dst").agg(F.max("payload").alias("payload")),  # one event a target
        apply=lambda events, state, layer: events.selectExpr("dst AS v", "payload"),
    )


def sage_with_hooks(width: int = 8, agg: str = "max", k: int = 2) -> ModelSpec:
    return replace(sage(width, agg, k), hooks=(sage_hooks(),))
