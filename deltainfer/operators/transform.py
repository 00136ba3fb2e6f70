"""Dense steps: the first message, the next message, and activations.

Widths up to ``UNROLL`` stay in generated code as sums of products. Wider ones
go through Arrow batches and one matrix product a batch.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from deltainfer.functions.vectors import dots, fill, linear, on_grid
from deltainfer.plans.models import ModelSpec, matrix

UNROLL = 16
ACTIVATIONS = ("relu", "identity", "leaky", "tanh")


def act(x: Column, name: str) -> Column:
    if name == "relu":
        return F.greatest(x, F.lit(0.0))
    if name == "leaky":
        return F.when(x > 0, x).otherwise(x / 16)
    return F.tanh(x) if name == "tanh" else x


def _act(x: str, name: str) -> str:
    return {"relu": f"greatest({x}, 0.0D)", "leaky": f"CASE WHEN {x} > 0 THEN {x} ELSE {x} / 16 END", "tanh": f"tanh({x})", "identity": x}[name]


def _hidden(model: ModelSpec, l: int, rows: DataFrame, keep: list[str]) -> DataFrame:
    """Adds _h, the hidden state after layer *l* (from 1), to rows (…, _a, _m)."""
    rows = _combined(model, l, rows, keep)
    if not model.layers[l - 1].norm:
        return rows
    mu, inv = (f"array({', '.join(f'{x}D' for x in part)})" for part in model.stats[l - 1])
    scaled = on_grid("p * q")
    return _pinned(rows, "_h", f"zip_with(zip_with(_h, {mu}, (p, q) -> p - q), {inv}, (p, q) -> {scaled})", keep)


def _combined(model: ModelSpec, l: int, rows: DataFrame, keep: list[str]) -> DataFrame:
    """The hidden state before any normalisation. Each dense step is a projection of
    its own, so that no expression is repeated inside another."""
    spec = model.layers[l - 1]
    if spec.kind == "gcn":
        return _pinned(rows, "_h", f"transform(_a, p -> {_act('p', model.act)})", keep)
    if spec.kind == "light":
        return _pinned(rows, "_h", "_a", keep)
    if spec.kind == "sage":
        both = zip(linear("_a", matrix(l, 0, spec.width, spec.out)), linear("_m", matrix(l, 1, spec.width, spec.out)))
        return _pinned(rows, "_h", _array([_act(on_grid(f"{x} + {y}"), model.act) for x, y in both]), keep)
    mixed = on_grid(f"p * {1 + spec.eps}D + q")
    rows = _pinned(rows, "_x", f"zip_with(_m, _a, (p, q) -> {mixed})", keep)
    for which, size in ((0, spec.width), (1, spec.out)):
        rows = _pinned(rows, "_x", _array([_act(on_grid(x), model.act) for x in dots("_x", matrix(l, which, size, spec.out))]), keep)
    return rows.withColumnRenamed("_x", "_h")


def _array(cols: list[str]) -> str:
    return f"array({', '.join(cols)})"


def _pinned(df: DataFrame, out: str, sql: str, keep: list[str]) -> DataFrame:
    return df.selectExpr(*keep, f"{sql} AS {out}")


def first_message(model: ModelSpec, x: DataFrame) -> DataFrame:
    """(v, m) of layer 1 from features (v, x)."""
    spec = model.layers[0]
    if spec.order == "aggregate_first":
        return x.select("v", F.col("x").alias("m"))
    if spec.width > UNROLL or model.features > UNROLL:
        return _arrow(x.select("v", F.col("x").alias("a")), [("linear", matrix(1, 0, model.features, spec.width))], "m", ["v"])
    return _pinned(x, "m", _array([on_grid(c) for c in linear("x", matrix(1, 0, model.features, spec.width))]), ["v"])


def next_message(model: ModelSpec, l: int, rows: DataFrame, keep: list[str], out: str = "z") -> DataFrame:
    """Adds *out* to rows (…, a, m): the message of layer l + 1, or the final
    hidden state after the last layer. An empty aggregate counts as zeros."""
    spec = model.layers[l - 1]
    last = l == model.k
    if max(spec.width, spec.out) > UNROLL:
        return _wide(model, l, rows, keep, out)
    none = ", ".join(["0.0D"] * spec.width)
    rows = rows.selectExpr(*keep, f"coalesce(a, array({none})) AS _a", "m AS _m")
    rows = _hidden(model, l, rows, keep)
    if last or model.layers[l].order == "aggregate_first":
        return rows.select(*keep, F.col("_h").alias(out))
    nxt = model.layers[l]
    return _pinned(rows, out, _array([on_grid(c) for c in linear("_h", matrix(l + 1, 0, spec.out, nxt.width))]), keep)


def _wide(model: ModelSpec, l: int, rows: DataFrame, keep: list[str], out: str) -> DataFrame:
    spec = model.layers[l - 1]
    steps: list = [("combine", (spec.kind, spec.eps, model.act, matrix(l, 0, spec.width, spec.out), matrix(l, 1, spec.width if spec.kind == "sage" else spec.out, spec.out)))]
    if spec.norm:
        steps.append(("norm", model.stats[l - 1]))
    if l < model.k and model.layers[l].order == "transform_first":
        steps.append(("linear", matrix(l + 1, 0, spec.out, model.layers[l].width)))
    return _arrow(rows.select(*keep, fill(F.col("a"), spec.width).alias("a"), "m"), steps, out, keep)


def _arrow(rows: DataFrame, steps: list, out: str, keep: list[str]) -> DataFrame:
    """Matrix products on Arrow batches; the weights travel with the plan."""
    import numpy as np
    import pyarrow as pa
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import ArrayType, DoubleType, StructField, StructType

    fields = [f for f in rows.schema.fields if f.name in keep]
    schema = StructType([*fields, StructField(out, ArrayType(DoubleType()))])
    arrow = to_arrow_schema(schema)

    def down(x):
        return np.floor(x * 256.0) / 256.0

    def turn(x, name):
        return np.maximum(x, 0) if name == "relu" else np.where(x > 0, x, x / 16) if name == "leaky" else np.tanh(x) if name == "tanh" else x

    def dense(batch, name):
        col = batch.column(batch.schema.get_field_index(name))
        return np.stack(col.to_pylist()) if len(col) else np.zeros((0, 0))

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            x = dense(b, "a")
            for kind, arg in steps:
                if kind == "linear":
                    x = down(x @ np.array(arg))
                    continue
                if kind == "norm":
                    x = down((x - np.array(arg[0])) * np.array(arg[1]))
                    continue
                layer, eps, name, w0, w1 = arg
                if layer == "gcn":
                    x = turn(x, name)
                elif layer == "sage":
                    x = turn(down(x @ np.array(w0) + dense(b, "m") @ np.array(w1)), name)
                elif layer == "gin":
                    x = turn(down(turn(down(down(dense(b, "m") * (1 + eps) + x) @ np.array(w0)), name) @ np.array(w1)), name)
            own = [b.column(b.schema.get_field_index(f.name)) for f in fields]
            flat = pa.array(np.ascontiguousarray(x).ravel())
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, x.shape[1]), pa.int32()), flat)
            yield pa.RecordBatch.from_arrays([*own, lists.cast(arrow.field(out).type)], schema=arrow)

    return rows.mapInArrow(run, schema)
