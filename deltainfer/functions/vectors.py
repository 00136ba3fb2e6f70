"""Element-wise functions on vectors held as ARRAY<DOUBLE>.

Spark orders arrays lexicographically, so its own ``max`` of an array column is
not element-wise; every reduction here unrolls the channels into one aggregate
each, which Catalyst splits into a partial and a final part around the exchange.
An empty neighbourhood is NULL and never a neutral element.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

GRID = 256.0  # exact mode: all stored values are multiples of 1 / GRID


def grid(x: Column) -> Column:
    return F.floor(x * GRID) / GRID


def grid_vector(v: Column) -> Column:
    return F.transform(v, grid)


def reduce_vectors(col: str, width: int, fn: str) -> Column:
    """Element-wise max, min or sum of a group's vectors; NULL for none. Beyond the
    end of a last block a channel is NULL."""
    return F.expr(f"CASE WHEN count({col}) > 0 THEN array({', '.join(f'{fn}(get({col}, {i}))' for i in range(width))}) END")


BLOCK = 32  # channels that one aggregation holds as columns of generated code


def grouped(df: DataFrame, key: str, vecs: list[str], width: int, fn: str, extras: list[Column] = (), size: int = BLOCK) -> DataFrame:
    """(v, the reduced *vecs*, *extras*) of each *key*: one aggregate a channel where
    the vectors are narrow; wide ones are reduced in blocks of *size* channels, each a
    row of its own in the shuffle, and put together again per key."""
    if width <= size:
        return df.groupBy(F.col(key).alias("v")).agg(*[reduce_vectors(c, width, fn).alias(c) for c in vecs], *extras)
    cut = F.transform(F.sequence(F.lit(0), F.lit(-(-width // size) - 1)), lambda b: F.struct(b.alias("blk"), *[F.slice(F.col(c), b * size + 1, size).alias(c) for c in vecs]))
    rest = [c for c in df.columns if c not in vecs]
    rows = df.select(*rest, F.explode(cut).alias("b")).select(*rest, "b.*")
    part = rows.groupBy(F.col(key).alias("v"), "blk").agg(*[reduce_vectors(c, size, fn).alias(c) for c in vecs], *extras)
    names = [c for c in part.columns if c not in ("v", "blk", *vecs)]
    whole = part.groupBy("v").agg(F.array_sort(F.collect_list(F.struct("blk", *vecs))).alias("bs"), *[F.max(c).alias(c) for c in names])  # a fixed, small number of blocks
    put = lambda c: F.slice(F.flatten(F.transform("bs", lambda b: b[c])), 1, width)
    return whole.select("v", *[put(c).alias(c) for c in vecs], *names)


def extreme(a: Column, b: Column, fn: str) -> Column:
    """Element-wise max or min of two vectors, either of which may be NULL."""
    pick = F.greatest if fn == "max" else F.least
    return F.coalesce(F.zip_with(a, b, lambda x, y: pick(x, y)), a, b)


def extreme_sql(a: str, b: str, fn: str) -> str:
    pick = "greatest" if fn == "max" else "least"
    return f"coalesce(zip_with({a}, {b}, (p, q) -> {pick}(p, q)), {a}, {b})"


def add(a: Column, b: Column) -> Column:
    return F.coalesce(F.zip_with(a, b, lambda x, y: x + y), a, b)


def subtract(a: Column, b: Column) -> Column:
    return F.zip_with(a, b, lambda x, y: x - y)


def scale(a: Column, by: Column) -> Column:
    return F.transform(a, lambda x: x * by)


def fill(a: Column, width: int, value: float = 0.0) -> Column:
    return F.coalesce(a, F.array(*[F.lit(value)] * width))


def on_grid(x: str) -> str:
    return f"(floor(({x}) * {GRID}D) / {GRID}D)"


def linear(name: str, weights: list[list[float]]) -> list[str]:
    """Unrolled vector times matrix; weights[i][j] from channel i to channel j. As SQL,
    which is one call to the planner however many terms there are."""
    return [" + ".join(f"{name}[{i}] * {row[j]}D" for i, row in enumerate(weights) if row[j]) or "0.0D" for j in range(len(weights[0]))]


def dots(name: str, weights: list[list[float]]) -> list[str]:
    """The same product with one compact expression per output channel: for
    steps that follow each other without an exchange, where unrolled sums would
    be substituted into one another."""
    cols = [", ".join(f"{row[j]}D" for row in weights) for j in range(len(weights[0]))]
    return [f"aggregate(zip_with({name}, array({c}), (p, q) -> p * q), 0.0D, (t, p) -> t + p)" for c in cols]


def long_form(df: DataFrame, key: str, vec: str) -> DataFrame:
    """(v, ch, val), one row per channel; NULL vectors give no row."""
    return df.select(F.col(key).alias("v"), F.posexplode(vec).alias("ch", "val")).select("v", "ch", (F.col("val") + 0.0).alias("val"))


def blocks(df: DataFrame, key: str, vec: str, size: int = 32) -> DataFrame:
    """Channel blocks (key, blk, vec) of at most *size* channels: keeps wide
    vectors under the field limit of code generation."""
    n = F.ceil(F.size(vec) / size)
    cut = F.transform(F.sequence(F.lit(0), (n - 1).cast("int")), lambda b: F.struct(b.alias("blk"), F.slice(F.col(vec), b * size + 1, size).alias("vec")))
    return df.where(F.size(vec) > 0).select(key, F.explode(cut).alias("b")).select(key, "b.blk", "b.vec")


def unblocks(df: DataFrame, key: str) -> DataFrame:
    """Blocks back to whole vectors; a vertex has a fixed, small number of them."""
    return df.groupBy(key).agg(F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("blk", "vec"))), lambda b: b["vec"])).alias("vec"))
