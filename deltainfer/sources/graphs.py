"""Graphs on the given tables.

A vertex id is ``kind * 10**12 + key``. Builders return canonical undirected
edges (src < dst) with a creation time; a graph adds the vertices and, on
demand, both directions of its edges and deterministic features.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from deltainfer.sources.tables import read

KIND = 10**12
# The vertex kinds.
KINDS = {
    "order": 1, "part": 2, "customer": 3, "supplier": 4, "user": 5, "key": 6, "page": 7, "target": 8,
    "turn": 9, "document": 10, "line": 11, "vector": 12, "nation": 13, "region": 14,
}


def vid(kind: str, key: Column | str) -> Column:
    return F.lit(KINDS[kind] * KIND) + (F.col(key) if isinstance(key, str) else key).cast("bigint")


def text_key(c: Column) -> Column:
    """A 39-bit key of a string, the same in other engines: leading md5 digits."""
    return F.conv(F.substring(F.md5(c), 1, 9), 16, 10).cast("bigint") % F.lit(999_999_999_989)


@dataclass(frozen=True)
class Graph:
    vertices: DataFrame  # v
    edges: DataFrame  # src, dst: canonical if undirected
    directed: bool = False

    def both(self) -> DataFrame:
        """Directed edges: both directions of an undirected graph."""
        return self.edges.select("src", "dst") if self.directed else both_ways(self.edges)

    def with_edges(self, edges: DataFrame) -> "Graph":
        return replace(self, edges=edges)


def edges_at(edges: DataFrame, directed: bool, ids: DataFrame, side: str) -> DataFrame:
    """(src, dst, …) of the directed edges whose *side* is among *ids* (v, …). An
    undirected edge is looked up at either end, so no second copy of it is made."""
    rest = [c for c in ids.columns if c != "v"]
    other = "dst" if side == "src" else "src"
    near = ids.withColumnRenamed("v", side)
    here = edges.select("src", "dst").join(near, side).select("src", "dst", *rest)
    if directed:
        return here
    there = edges.selectExpr(f"{other} AS {side}", f"{side} AS {other}").join(near, side).select("src", "dst", *rest)
    return here.union(there)


def both_ways(edges: DataFrame) -> DataFrame:
    """One pass over *edges*, each given in both directions."""
    pair = F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))
    rest = [c for c in edges.columns if c not in ("src", "dst")]
    return edges.select(F.explode(pair).alias("e"), *rest).select("e.src", "e.dst", *rest)


def _edges(df: DataFrame, a: Column, b: Column, at: Column) -> DataFrame:
    return df.groupBy(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")).agg(F.min(at).alias("created_at"))


def order_part(spark: SparkSession, d: str) -> DataFrame:
    li = read(spark, d, "lineitem")
    return _edges(li, vid("order", "l_orderkey"), vid("part", "l_partkey"), F.col("l_shipdate"))


def customer_part(spark: SparkSession, d: str) -> DataFrame:
    li = read(spark, d, "lineitem").join(read(spark, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    return _edges(li, vid("customer", "o_custkey"), vid("part", "l_partkey"), F.col("l_shipdate"))


def supplier_part(spark: SparkSession, d: str) -> DataFrame:
    return _edges(read(spark, d, "lineitem"), vid("supplier", "l_suppkey"), vid("part", "l_partkey"), F.col("l_shipdate"))


def copurchase(spark: SparkSession, d: str) -> DataFrame:
    li = read(spark, d, "lineitem").select("l_orderkey", "l_partkey", "l_shipdate")
    a, b = li.alias("a"), li.alias("b")
    both = a.join(b, (F.col("a.l_orderkey") == F.col("b.l_orderkey")) & (F.col("a.l_partkey") < F.col("b.l_partkey")))
    return _edges(both, vid("part", "a.l_partkey"), vid("part", "b.l_partkey"), F.greatest("a.l_shipdate", "b.l_shipdate"))


def user_key(spark: SparkSession, d: str) -> DataFrame:
    ev = read(spark, d, "events").withColumn("k", F.get_json_object("props", "$.k").cast("bigint"))
    return _edges(ev.where("k is not null and event_type <> 'error'"), vid("user", "user_id"), vid("key", "k"), F.col("ts"))


def page_link(spark: SparkSession, d: str) -> DataFrame:
    pages = read(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return _edges(pages, vid("page", "page_id"), vid("target", text_key(F.col("href"))), F.lit(None).cast("timestamp"))


def dialog_chain(spark: SparkSession, d: str) -> DataFrame:
    t = read(spark, d, "conversations")
    key = lambda shift: F.col("conv_id") * 1000 + F.col("turn") + shift
    rank = Window.partitionBy("conv_id").orderBy("turn")
    linked = t.select("conv_id", "turn").distinct().withColumn("next", F.lead("turn").over(rank)).where("next = turn + 1")
    return _edges(linked, vid("turn", key(0)), vid("turn", key(1)), F.lit(None).cast("timestamp"))


def doc_line(spark: SparkSession, d: str) -> DataFrame:
    lines = read(spark, d, "documents").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where("line <> ''")
    lines = lines.select("doc_id", text_key(F.col("line")).alias("k")).distinct()
    shared = lines.groupBy("k").count().where("count > 1").select("k")
    return _edges(lines.join(shared, "k"), vid("document", "doc_id"), vid("line", "k"), F.lit(None).cast("timestamp"))


def vec_knn(spark: SparkSession, d: str, k: int = 10, block: int = 512) -> DataFrame:
    """Directed: each vector to its *k* nearest, exactly: every block of vectors meets
    every block, and only a block's nearest leave a task. A block holds about *block*
    vectors whatever the table's size. Meant for a reference set of vectors; the work
    grows with its square."""
    import numpy as np

    vecs = read(spark, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    blocks = max(1, -(-vecs.count() // block))
    packed = vecs.groupBy(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).alias("b")).agg(F.sort_array(F.collect_list(F.struct("vec_id", "x"))).alias("rows"))
    left = packed.select("b", F.col("rows").alias("a"))
    right = packed.select(F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("b"), F.col("rows").alias("o"))

    def near(batches):
        import pandas as pd

        for pdf in batches:
            for a, o in zip(pdf["a"], pdf["o"]):
                ia, io = np.array([r["vec_id"] for r in a]), np.array([r["vec_id"] for r in o])
                xa, xo = np.array([list(r["x"]) for r in a]), np.array([list(r["x"]) for r in o])
                s = (xa[:, None, :] * xo[None, :, :]).sum(axis=2) / np.sqrt((xa**2).sum(1))[:, None] / np.sqrt((xo**2).sum(1))[None, :]
                s[ia[:, None] == io[None, :]] = -9
                best = np.argsort(-s, axis=1, kind="stable")[:, : k]
                yield pd.DataFrame({"src": np.repeat(ia, best.shape[1]), "dst": io[best].ravel(), "s": np.take_along_axis(s, best, 1).ravel()})

    part = left.join(right, "b").select("a", "o").mapInPandas(near, "src bigint, dst bigint, s double").where("s > -9")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("s"), "dst"))
    top = part.withColumn("r", rank).where(F.col("r") <= k)
    return top.select(vid("vector", "src").alias("src"), vid("vector", "dst").alias("dst"), F.lit(None).cast("timestamp").alias("created_at"))


def geo_tree(spark: SparkSession, d: str) -> DataFrame:
    c, n = read(spark, d, "customer"), read(spark, d, "nation")
    none = F.lit(None).cast("timestamp")
    up = _edges(c, vid("customer", "c_custkey"), vid("nation", "c_nationkey"), none)
    return up.unionByName(_edges(n, vid("nation", "n_nationkey"), vid("region", "n_regionkey"), none))


BUILDERS = {
    "order_part": order_part, "customer_part": customer_part, "supplier_part": supplier_part, "copurchase": copurchase, "user_key": user_key,
    "page_link": page_link, "dialog_chain": dialog_chain, "doc_line": doc_line, "vec_knn": vec_knn, "geo_tree": geo_tree,
}


def build(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    """The named graph; its vertices are the ends of its edges."""
    edges = BUILDERS[name](spark, sf_dir)
    ends = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
    return Graph(ends, edges, directed=name == "vec_knn")


def features(vertices: DataFrame, width: int) -> DataFrame:
    """(v, x): arithmetic pseudo-random features on the grid."""
    at = lambda i: ((F.col("v") * 7919 + F.lit(i) * 104729) % 33 - 16) / F.lit(16.0)
    return vertices.select("v", F.array(*[at(i) for i in range(width)]).alias("x"))


def degrees(edges: DataFrame, side: str = "dst") -> DataFrame:
    return edges.groupBy(F.col(side).alias("v")).agg(F.count("*").alias("n"))
