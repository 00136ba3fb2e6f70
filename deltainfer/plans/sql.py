"""SQL surface: views of a graph and its change, and functions on vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from deltainfer.sources.graphs import Graph, both_ways


def register(spark: SparkSession, graph: Graph, delta: DataFrame | None = None, state=None, result=None) -> None:
    """Temporary views: vertices, edges, delta (directed), msg_state, agg_state, trace."""
    graph.vertices.createOrReplaceTempView("vertices")
    graph.both().createOrReplaceTempView("edges")
    if delta is not None:
        (delta if graph.directed else both_ways(delta)).createOrReplaceTempView("delta")
    if state is not None:
        from pyspark.sql import functions as F

        msg = agg = None
        for l, df in state.layers.items():
            m, a = df.select(F.lit(l).alias("layer"), "v", "m"), df.select(F.lit(l).alias("layer"), "v", "a", "s", "deg")
            msg, agg = (m, a) if msg is None else (msg.unionByName(m), agg.unionByName(a))
        msg.createOrReplaceTempView("msg_state")
        agg.createOrReplaceTempView("agg_state")
    if result is not None:
        result.trace.createOrReplaceTempView("trace")
    functions(spark)


def functions(spark: SparkSession) -> None:
    """classify_max(a, del, add) and element_max(x, y) as SQL functions."""
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION classify_max(a ARRAY<DOUBLE>, del ARRAY<DOUBLE>, add ARRAY<DOUBLE>) RETURNS STRING RETURN
        CASE WHEN a IS NULL OR del IS NULL OR NOT exists(zip_with(a, del, (x, y) -> x = y), h -> h) THEN 'no_reset'
        WHEN add IS NOT NULL AND forall(zip_with(zip_with(a, del, (x, y) -> x = y), zip_with(a, add, (x, y) -> y >= x), (h, c) -> NOT h OR c), ok -> ok) THEN 'covered'
        ELSE 'exposed' END"""
    )
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION element_max(x ARRAY<DOUBLE>, y ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE> RETURN coalesce(zip_with(x, y, (p, q) -> greatest(p, q)), x, y)"
    )
