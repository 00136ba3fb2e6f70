"""Cost and accuracy measures of a refresh."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltainfer.plans import engine, khop
from deltainfer.plans.full import State
from deltainfer.plans.models import ModelSpec
from deltainfer.sources.dynamics import apply_delta
from deltainfer.sources.graphs import Graph, both_ways


def theoretical_area(graph: Graph, delta: DataFrame, k: int) -> DataFrame:
    """(hops, n_vertices, ratio) for 1..k hops."""
    reach = khop.area_by_hops(graph, delta, k)
    total = graph.vertices.agg(F.count("*").alias("total"))
    per = reach.join(F.broadcast(reach.sparkSession.range(1, k + 1).withColumnRenamed("id", "hops")), F.col("hop") <= F.col("hops"))
    got = per.groupBy(F.col("hops").cast("int").alias("hops")).agg(F.count("*").alias("n_vertices"))
    return got.crossJoin(F.broadcast(total)).select("hops", "n_vertices", (F.col("n_vertices") / F.col("total")).alias("ratio"))


def changed_rows(old: DataFrame, new: DataFrame) -> DataFrame:
    """(v, n_changed_channels) of vertices whose vectors differ."""
    both = old.select("v", F.col("h").alias("a")).join(new.select("v", F.col("h").alias("b")), "v", "full_outer")
    n = F.when(F.col("a").isNull() | F.col("b").isNull(), F.coalesce(F.size("a"), F.size("b"))).otherwise(
        F.size(F.filter(F.zip_with("a", "b", lambda x, y: x != y), lambda d: d))
    )
    return both.select("v", n.cast("int").alias("n_changed_channels")).where("n_changed_channels > 0")


def real_area(result: engine.Result, area: DataFrame) -> DataFrame:
    """(theoretical, real, ratio): vertices whose final vector differs, in the area."""
    real = changed_rows(result.state.out.join(result.out, "v", "left_semi"), result.out).agg(F.count("*").alias("real"))
    return area.agg(F.count("*").alias("theoretical")).crossJoin(real).select("theoretical", "real", (F.col("real") / F.col("theoretical")).alias("ratio"))


def time_ms(run: Callable[[], DataFrame], times: int = 1) -> float:
    """Mean wall time of forcing a result, in milliseconds."""
    spent = 0.0
    for _ in range(times):
        begin = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        spent += time.perf_counter() - begin
    return 1000 * spent / times


def speedup(baseline_ms: float, method_ms: float) -> float:
    return baseline_ms / method_ms


def khop_cost(graph: Graph, delta: DataFrame, model: ModelSpec) -> DataFrame:
    """(layer, area, vectors) that affected-area inference computes and reads."""
    new = apply_delta(graph.edges, delta)
    new = new if graph.directed else both_ways(new)
    need = khop.needed(new, khop.affected(graph, delta, model.k), model.k)
    out = None
    for l in range(1, model.k + 1):
        reads = new.join(need[l].select(F.col("v").alias("dst")), "dst", "left_semi").agg(F.count("*").alias("vectors"))
        one = need[l].agg(F.count("*").alias("area")).crossJoin(reads).select(F.lit(l).alias("layer"), "area", "vectors")
        out = one if out is None else out.unionByName(one)
    return out


def visits(result: engine.Result) -> DataFrame:
    """(layer, visited, vectors) of an incremental refresh: targets with events,
    and the vectors read for them: events, old aggregates, exposed gathers."""
    return result.trace.groupBy("layer").agg(F.sum((F.col("n_events") > 0).cast("bigint")).alias("visited"), F.sum("vec_reads").alias("vectors"))


def rnvv(result: engine.Result, cost: DataFrame) -> DataFrame:
    """Reduction of visited vertices against affected-area inference, per layer."""
    both = visits(result).join(cost.select("layer", "area"), "layer")
    return both.select("layer", "visited", "area", (100 * (1 - F.col("visited") / F.col("area"))).alias("pct"))


def bypassed(result: engine.Result, area: DataFrame) -> DataFrame:
    """(area, visited, pct): the share of the theoretically affected area that a refresh
    never visits. ``rnvv`` counts layer by layer against all that affected-area
    inference computes, which includes what it needs besides the area."""
    seen = result.trace.where("n_events > 0").agg(F.count_distinct("v").alias("visited"))
    both = area.agg(F.count("*").alias("area")).crossJoin(F.broadcast(seen))  # one row each
    return both.select("area", "visited", (100 * (1 - F.col("visited") / F.col("area"))).alias("pct"))


def table_bytes(spark, path: str) -> int:
    """Bytes of the files under *path*, as stored."""
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


def stored_overhead(state: State, x: DataFrame) -> DataFrame:
    """(state_bytes, data_bytes, ratio) as stored: all layers and outputs against
    features (v, x) and edges."""
    from deltainfer.sources.scratch import cut, remove

    spark = state.out.sparkSession
    data = [cut(x.select("v", "x"), "x")[1], cut(state.graph.edges.select("src", "dst"), "edges")[1]]
    kept, size = sum(table_bytes(spark, p) for p in state.paths), sum(table_bytes(spark, p) for p in data)
    for p in data:
        remove(spark, p)
    return spark.createDataFrame([(kept, size, kept / max(size, 1))], "state_bytes bigint, data_bytes bigint, ratio double")


def rmc(result: engine.Result, cost: DataFrame) -> DataFrame:
    """Reduction of vectors read, per layer."""
    both = visits(result).withColumnRenamed("vectors", "read").join(cost.select("layer", F.col("vectors").alias("read_khop")), "layer")
    return both.select("layer", "read", "read_khop", (100 * (1 - F.col("read") / F.col("read_khop"))).alias("pct"))


def conditions(result: engine.Result) -> DataFrame:
    """(layer, condition, changed, n) over targets."""
    return result.trace.where("n_events > 0").groupBy("layer", "condition", "changed").agg(F.count("*").alias("n"))


def state_overhead(n_vertices: int, n_edges: int, features: int, widths: tuple[int, ...] = (256, 32), k: int = 2, bytes_each: int = 8) -> list[tuple]:
    """(width, state bytes, data bytes, ratio): messages and aggregates of all
    layers against features and edges."""
    data = n_vertices * features * bytes_each + n_edges * 16
    return [(w, 2 * k * w * bytes_each * n_vertices, data, 2 * k * w * bytes_each * n_vertices / data) for w in widths]


def exactness(a: DataFrame, b: DataFrame) -> DataFrame:
    """(rows_differ, max_abs_error) of two outputs (v, h)."""
    both = a.select("v", F.col("h").alias("x")).join(b.select("v", F.col("h").alias("y")), "v", "full_outer")
    err = F.aggregate(F.zip_with("x", "y", lambda p, q: F.abs(p - q)), F.lit(0.0), lambda m, e: F.greatest(m, e))
    return both.agg(F.sum((~F.col("x").eqNullSafe(F.col("y"))).cast("bigint")).alias("rows_differ"), F.coalesce(F.max(err), F.lit(0.0)).alias("max_abs_error"))


def event_counts(raw: DataFrame, grouped: DataFrame, width: int) -> DataFrame:
    """(events, targets, bytes_raw, bytes_split): reduction, and what storing
    shared vectors once would move."""
    n = raw.agg(F.count("*").alias("events"), F.count("add").alias("n_add"), F.count("del").alias("n_del"), F.count_distinct("add").alias("u_add"), F.count_distinct("del").alias("u_del"))
    both = n.crossJoin(grouped.agg(F.count("*").alias("targets")))
    return both.select(
        "events", "targets", ((F.col("n_add") + F.col("n_del")) * width * 8).alias("bytes_raw"),
        ((F.col("u_add") + F.col("u_del")) * width * 8 + F.col("events") * 24).alias("bytes_split"),
    )


def ablation(state: State, delta: DataFrame) -> dict[str, float]:
    """Milliseconds of affected-area inference, increment alone, and both parts."""
    return {
        "khop": time_ms(lambda: khop.infer(state.graph, delta, state.model)),
        "increment": time_ms(lambda: engine.apply(state, delta, prune="off").out),
        "increment_prune": time_ms(lambda: engine.apply(state, delta).out),
    }


def delta_sweep(state: State, deltas: dict[int, DataFrame]) -> list[tuple[int, float, float]]:
    """(size, method ms, affected-area ms)."""
    return [(n, time_ms(lambda: engine.apply(state, d).out), time_ms(lambda: khop.infer(state.graph, d, state.model))) for n, d in deltas.items()]


def predicted(n_events: int, targets: int, exposed: int, in_degree: float, width: int) -> float:
    """Vector reads of one incremental layer, in values."""
    return (n_events + targets + exposed * in_degree) * width


def choose(delta_size: int, mean_degree: float, n_vertices: int, n_edges: int, k: int) -> str:
    """Cost rule: incremental while the events expected stay below the edges a
    full inference reads; affected-area while its fetch does; else full."""
    reach, events = 2.0 * delta_size, 0.0
    for _ in range(k):
        events += min(reach, n_edges)
        reach = min(reach * mean_degree, float(n_edges))
    if events < 0.5 * k * n_edges:
        return "incremental"
    return "khop" if reach < 0.5 * n_edges else "full"
