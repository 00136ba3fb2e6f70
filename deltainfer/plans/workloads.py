"""The experiments on the given tables, as registered queries with their SQL.

Vectors are returned long, as (v, ch, val). Every SQL text recomputes from the
base tables; an equal result therefore proves the incremental path."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.functions.vectors import long_form
from deltainfer.operators import norm, sampling, vertices
from deltainfer.plans import check, engine, full, fused, khop, measure, models, oracle, sampled
from deltainfer.plans.models import ModelSpec
from deltainfer.sources import dynamics, graphs
from deltainfer.sources.scratch import cut

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}

# Sizes of the changes, so that the affected area is near a tenth of the graph.
SIZE = {"order_part": 50, "customer_part": 5, "supplier_part": 2, "copurchase": 2, "page_link": 6, "dialog_chain": 10, "geo_tree": 2, "doc_line": 10}
_HELD: dict[tuple, object] = {}
KEEP = 200


def _stamp(spark: SparkSession, folder: str) -> int:
    """Changes whenever a table of the folder does."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    files = path.getFileSystem(spark._jsc.hadoopConfiguration()).listStatus(path)
    return hash(tuple((f.getPath().getName(), f.getLen(), f.getModificationTime()) for f in files))


def _once(spark: SparkSession, key: tuple, make: Callable):
    """What queries over the same tables share: (kind, folder, …) made once while the
    folder stays as it is; the oldest of very many is made again."""
    key = (spark.sparkContext.applicationId, _stamp(spark, key[1]), *key)
    if key not in _HELD:
        while len(_HELD) >= KEEP:
            _HELD.pop(next(iter(_HELD)))
        _HELD[key] = make()
    return _HELD[key]


def graph_of(spark: SparkSession, d: str, name: str) -> graphs.Graph:
    """The graph, written once a session, with canonical edges."""

    def make():
        g = graphs.build(spark, d, name)
        edges, _ = cut(g.edges.select("src", "dst"), "edges")
        ends = edges.select(F.explode(F.array("src", "dst")).alias("v")).distinct()
        return graphs.Graph(cut(ends, "vertices")[0], edges, g.directed)

    return _once(spark, ("graph", d, name), make)


def delta_of(spark: SparkSession, d: str, name: str, size: int | None = None, seed: int = 1) -> DataFrame:
    size = size or SIZE[name]

    def make():
        g = graph_of(spark, d, name)
        return cut(dynamics.normalize_delta(dynamics.random_delta(g.edges, size, seed), g.edges, g.directed), "delta")[0]

    return _once(spark, ("delta", d, name, size, seed), make)


def state_of(spark: SparkSession, d: str, name: str, model: ModelSpec) -> full.State:
    return _once(spark, ("state", d, name, model), lambda: full.bootstrap(graph_of(spark, d, name), model))


def new_graph(spark: SparkSession, d: str, name: str) -> graphs.Graph:
    g = graph_of(spark, d, name)
    return g.with_edges(dynamics.apply_delta(g.edges, delta_of(spark, d, name)))


def result_of(spark: SparkSession, d: str, name: str, model: ModelSpec, **options) -> engine.Result:
    make = lambda: engine.apply(state_of(spark, d, name, model), delta_of(spark, d, name), **options)
    return _once(spark, ("result", d, name, model, tuple(sorted(options.items()))), make)


def register(name: str, run: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        ORACLE_SQL[name] = sql


OUT = "SELECT v, ch, val FROM nout"
GCN = {fn: models.gcn(agg=fn) for fn in ("max", "min", "mean", "sum")}
SAGE = {fn: models.sage(agg=fn) for fn in ("max", "mean")}
GIN = {fn: models.gin(agg=fn) for fn in ("max", "mean")}
LIGHT = models.light()
FAMILIES = [("gcn", GCN, "order_part"), ("sage", SAGE, "order_part"), ("gin", GIN, "dialog_chain")]


def _models() -> None:
    for family, variants, g in FAMILIES:
        for fn, model in variants.items():
            sql = oracle.query(oracle.recompute(g, SIZE[g], model), OUT)
            register(f"{family}_{fn}_full", lambda s, d, m=model, g=g: long_form(full.infer(new_graph(s, d, g), m), "v", "h"), sql)
            register(f"{family}_{fn}_delta", lambda s, d, m=model, g=g: long_form(result_of(s, d, g, m).output(), "v", "h"), sql)
        model = variants["max"]
        in_area = oracle.query(",\n".join([oracle.recompute(g, SIZE[g], model), oracle.area(model.k)]), "SELECT n.v, n.ch, n.val FROM nout n JOIN area a ON a.v = n.v", True)
        register(f"{family}_khop", lambda s, d, m=model, g=g: long_form(khop.infer(graph_of(s, d, g), delta_of(s, d, g), m), "v", "h"), in_area)
    sql = oracle.query(oracle.recompute("order_part", SIZE["order_part"], GCN["max"]), OUT)
    register("gcn_fused", lambda s, d: long_form(fused.infer(new_graph(s, d, "order_part"), GCN["max"]), "v", "h"), sql)
    for name, model, g in (("sage_fused", SAGE["mean"], "order_part"), ("gin_fused", GIN["max"], "dialog_chain"), ("light_fused", LIGHT, "order_part")):
        register(name, lambda s, d, m=model, g=g: long_form(fused.infer(new_graph(s, d, g), m), "v", "h"), oracle.query(oracle.recompute(g, SIZE[g], model), OUT))
    for prune in ("off", "condition", "message"):
        register(f"gcn_max_prune_{prune}", lambda s, d, p=prune: long_form(result_of(s, d, "order_part", GCN["max"], prune=p).output(), "v", "h"), sql)
    register("gcn_max_recompute_only", lambda s, d: long_form(result_of(s, d, "order_part", GCN["max"], incremental=False).output(), "v", "h"), sql)
    hooked = models.sage_with_hooks()
    register(
        "sage_max_hooks", lambda s, d: long_form(engine.apply(state_of(s, d, "order_part", hooked), delta_of(s, d, "order_part")).output(), "v", "h"),
        oracle.query(oracle.recompute("order_part", SIZE["order_part"], SAGE["max"]), OUT),
    )
    register("gcn_cost_rule", lambda s, d: long_form(engine.refresh(state_of(s, d, "order_part", GCN["max"]), delta_of(s, d, "order_part"))[1], "v", "h"), sql)
    register("gcn_mean_drop_zero", lambda s, d: long_form(result_of(s, d, "order_part", GCN["mean"], drop_zero=True).output(), "v", "h"), oracle.query(oracle.recompute("order_part", SIZE["order_part"], GCN["mean"]), OUT))
    light = oracle.query(oracle.recompute("order_part", SIZE["order_part"], LIGHT), OUT)
    register("light_wsum_delta", lambda s, d: long_form(result_of(s, d, "order_part", LIGHT).output(), "v", "h"), light)
    register("light_wsum_full", lambda s, d: long_form(full.infer(new_graph(s, d, "order_part"), LIGHT), "v", "h"), light)
    for g in ("customer_part", "supplier_part", "copurchase", "page_link", "geo_tree"):
        sql = oracle.query(oracle.recompute(g, SIZE[g], GCN["max"]), OUT)
        register(f"gcn_max_delta_{g}", lambda s, d, g=g: long_form(result_of(s, d, g, GCN["max"]).output(), "v", "h"), sql)
    # published widths, on the graph whose SQL stays small
    small = "dialog_chain"
    for name, model in (("gcn256_max", models.gcn(256)), ("sage256_max", models.sage(256)), ("gin64_max", models.gin(64))):
        sql = oracle.query(oracle.recompute(small, SIZE[small], model), OUT)
        register(f"{name}_full", lambda s, d, m=model: long_form(full.infer(new_graph(s, d, small), m), "v", "h"), sql)
        register(f"{name}_delta", lambda s, d, m=model: long_form(result_of(s, d, small, m).output(), "v", "h"), sql)
    both = oracle.both("order_part", SIZE["order_part"], GCN["max"])
    register(
        "gcn_changed_rows",
        lambda s, d: measure.changed_rows(state_of(s, d, "order_part", GCN["max"]).out, result_of(s, d, "order_part", GCN["max"]).output()),
        oracle.query(both, "SELECT o.v, CAST(count(*) AS INTEGER) AS n_changed_channels FROM oout o JOIN nout n ON o.v = n.v AND o.ch = n.ch WHERE o.val <> n.val GROUP BY 1"),
    )


def _measures() -> None:
    g, m = "order_part", GCN["max"]
    for name, graph, k in (("area_theoretical", g, 3), ("area_theoretical_page_link", "page_link", 5), ("area_theoretical_dialog", "dialog_chain", 5)):
        sql = oracle.query(
            ",\n".join([oracle.start(graph, SIZE[graph]), oracle.area(k)]),
            f"SELECT CAST(h.h AS INTEGER) AS hops, count(*) AS n_vertices, count(*) / (SELECT count(*) FROM vs)::DOUBLE AS ratio FROM area JOIN range(1, {k + 1}) h(h) ON area.hop <= h.h GROUP BY 1", True,
        )
        register(name, lambda s, d, graph=graph, k=k: measure.theoretical_area(graph_of(s, d, graph), delta_of(s, d, graph), k), sql)
    for graph in (g, "page_link"):
        both = ",\n".join([oracle.both(graph, SIZE[graph], m), oracle.area(2)])
        register(
            "area_real" if graph == g else f"area_real_{graph}",
            lambda s, d, graph=graph: measure.real_area(result_of(s, d, graph, m), khop.affected(graph_of(s, d, graph), delta_of(s, d, graph), 2)),
            oracle.query(
                both,
                "SELECT (SELECT count(*) FROM area) AS theoretical, count(DISTINCT o.v) AS real, count(DISTINCT o.v) / (SELECT count(*) FROM area)::DOUBLE AS ratio "
                "FROM oout o JOIN nout n ON o.v = n.v AND o.ch = n.ch WHERE o.val <> n.val", True,
            ),
        )
    for name, graph, model in (("condition_histogram", g, m), ("condition_histogram_supplier", "supplier_part", m), ("condition_histogram_page_link", "page_link", m), ("condition_histogram_sage", g, SAGE["max"]), ("condition_histogram_gin", "dialog_chain", GIN["max"])):
        ctes = ",\n".join([oracle.both(graph, SIZE[graph], model), oracle.conditions(model)])
        register(
            name, lambda s, d, graph=graph, model=model: measure.conditions(result_of(s, d, graph, model, prune="message")),
            oracle.query(ctes, "SELECT CAST(layer AS INTEGER) AS layer, condition, changed, count(*) AS n FROM cond GROUP BY 1, 2, 3"),
        )
    ctes = ",\n".join([oracle.both(g, SIZE[g], m), oracle.conditions(m)])
    trace = lambda s, d: result_of(s, d, g, m, prune="message").trace.where("n_events > 0")
    register(
        "condition_cube",
        lambda s, d: trace(s, d).cube("layer", "condition").agg(F.count("*").alias("n"), F.grouping_id().cast("int").alias("gid")),
        oracle.query(ctes, "SELECT CAST(layer AS INTEGER) AS layer, condition, count(*) AS n, CAST(grouping(layer, condition) AS INTEGER) AS gid FROM cond GROUP BY CUBE (layer, condition)"),
    )
    sums = "CAST(sum(n_events) AS BIGINT) AS n_events, CAST(sum(n_events + 1 + CASE WHEN condition = 'exposed' THEN in_deg ELSE 0 END) AS BIGINT) AS vec_reads"
    register(
        "events_grouping_sets",
        lambda s, d: trace(s, d).groupingSets([["layer", "changed"], ["condition"], []], "layer", "condition", "changed").agg(F.sum("n_events").alias("n_events"), F.sum("vec_reads").alias("vec_reads")),
        oracle.query(ctes, f"SELECT CAST(layer AS INTEGER) AS layer, condition, changed, {sums} FROM cond GROUP BY GROUPING SETS ((layer, changed), (condition), ())"),
    )
    register(
        "events_rollup",
        lambda s, d: trace(s, d).rollup("layer", "changed").agg(F.sum("n_events").alias("n_events"), F.sum("vec_reads").alias("vec_reads")),
        oracle.query(ctes, f"SELECT CAST(layer AS INTEGER) AS layer, changed, {sums} FROM cond GROUP BY ROLLUP (layer, changed)"),
    )
    register(
        "metrics_pivot",
        lambda s, d: trace(s, d).groupBy("layer").pivot("condition", ["no_reset", "covered", "exposed"]).agg(F.count(F.lit(1))).na.fill(0),
        oracle.query(ctes, "SELECT CAST(layer AS INTEGER) AS layer, " + ", ".join(f"count(*) FILTER (condition = '{c}') AS {c}" for c in ("no_reset", "covered", "exposed")) + " FROM cond GROUP BY 1"),
    )
    need = "w2 AS (SELECT v FROM area), w1 AS (SELECT v FROM w2 UNION SELECT b.src FROM b1 b JOIN w2 ON w2.v = b.dst)"
    full_ctes = ",\n".join([ctes, oracle.area(2), need])
    sizes = " UNION ALL ".join(f"SELECT {l} AS layer, (SELECT count(*) FROM w{l}) AS area, (SELECT count(*) FROM b1 b JOIN w{l} w ON w.v = b.dst) AS vectors" for l in (1, 2))
    cost = lambda s, d: _once(s, ("cost", d), lambda: cut(measure.khop_cost(graph_of(s, d, g), delta_of(s, d, g), m), "cost")[0])
    register(
        "visit_reduction", lambda s, d: measure.rnvv(result_of(s, d, g, m, prune="message"), cost(s, d)),
        oracle.query(
            full_ctes,
            f"SELECT CAST(c.layer AS INTEGER) AS layer, count(*) AS visited, z.area, 100 * (1 - count(*) / z.area::DOUBLE) AS pct FROM cond c JOIN ({sizes}) z ON z.layer = c.layer GROUP BY c.layer, z.area", True,
        ),
    )
    register(
        "visit_bypass", lambda s, d: measure.bypassed(result_of(s, d, g, m, prune="message"), khop.affected(graph_of(s, d, g), delta_of(s, d, g), 2)),
        oracle.query(
            ",\n".join([ctes, oracle.area(2)]),
            "SELECT (SELECT count(*) FROM area) AS area, count(DISTINCT v) AS visited, 100 * (1 - count(DISTINCT v) / (SELECT count(*) FROM area)::DOUBLE) AS pct FROM cond", True,
        ),
    )
    register("state_bytes", lambda s, d: measure.stored_overhead(state_of(s, d, g, m), graphs.features(graph_of(s, d, g).vertices, m.features)))
    read = "CAST(sum(c.n_events + 1 + CASE WHEN c.condition = 'exposed' THEN c.in_deg ELSE 0 END) AS BIGINT)"
    register(
        "memory_reduction", lambda s, d: measure.rmc(result_of(s, d, g, m, prune="message"), cost(s, d)),
        oracle.query(
            full_ctes,
            f"SELECT CAST(c.layer AS INTEGER) AS layer, {read} AS read, z.vectors AS read_khop, 100 * (1 - {read} / z.vectors::DOUBLE) AS pct FROM cond c JOIN ({sizes}) z ON z.layer = c.layer GROUP BY c.layer, z.vectors", True,
        ),
    )

    def overhead(s, d):
        graph = graph_of(s, d, g)
        n = graph.vertices.agg(F.count("*").alias("nv")).crossJoin(graph.edges.agg((2 * F.count("*")).alias("ne")))
        width = F.explode(F.array(F.lit(256), F.lit(32), F.lit(8))).alias("width")
        return n.select(width, "nv", "ne").select(
            "width", (F.col("nv") * F.col("width") * 32).alias("state_bytes"), (F.col("nv") * 64 + F.col("ne") * 16).alias("data_bytes"),
            (F.col("nv") * F.col("width") * 32 / (F.col("nv") * 64 + F.col("ne") * 16)).alias("ratio"),
        )

    register(
        "state_overhead", overhead,
        oracle.query(
            oracle.start(g, SIZE[g]),
            "SELECT w AS width, nv * w * 32 AS state_bytes, nv * 64 + ne * 16 AS data_bytes, (nv * w * 32) / (nv * 64 + ne * 16)::DOUBLE AS ratio FROM (SELECT (SELECT count(*) FROM vs) AS nv, (SELECT count(*) FROM b0) AS ne), (VALUES (256), (32), (8)) t(w)",
        ),
    )

    def ablation(s, d):
        out = None
        for variant, options in (("increment", {"prune": "off"}), ("increment_prune", {"prune": "value"})):
            one = measure.visits(result_of(s, d, g, m, **options)).select(F.lit(variant).alias("variant"), "layer", "visited")
            out = one if out is None else out.unionByName(one)
        return out

    off = "t2 AS (SELECT DISTINCT u.dst AS v FROM (SELECT dst AS v FROM dd1) t JOIN b0 u ON u.src = t.v WHERE NOT EXISTS (SELECT 1 FROM dd1 x WHERE x.op = 'DEL' AND x.src = u.src AND x.dst = u.dst) UNION SELECT dst FROM dd1)"
    val = (
        "c1 AS (SELECT v FROM cond WHERE layer = 1 AND changed), t3 AS (SELECT DISTINCT u.dst AS v FROM c1 t JOIN b0 u ON u.src = t.v WHERE NOT EXISTS (SELECT 1 FROM dd1 x WHERE x.op = 'DEL' AND x.src = u.src AND x.dst = u.dst) UNION SELECT dst FROM dd1)"
    )
    register(
        "ablation_visits", ablation,
        oracle.query(
            ",\n".join([ctes, off, val]),
            "SELECT 'increment' AS variant, CAST(1 AS INTEGER) AS layer, (SELECT count(DISTINCT dst) FROM dd1) AS visited UNION ALL SELECT 'increment', 2, (SELECT count(*) FROM t2) "
            "UNION ALL SELECT 'increment_prune', 1, (SELECT count(DISTINCT dst) FROM dd1) UNION ALL SELECT 'increment_prune', 2, (SELECT count(*) FROM t3)",
        ),
    )

    sizes = (1, 10, 100, 1000, 10_000)

    def sweep(s, d):
        out = None
        for size in sizes:
            r = _once(s, ("sweep", d, size), lambda: engine.apply(state_of(s, d, g, m), delta_of(s, d, g, size), prune="message"))
            one = measure.visits(r).select(F.lit(size).alias("size"), "layer", "visited")
            out = one if out is None else out.unionByName(one)
        return out

    def visited(size):
        ctes = ",\n".join([oracle.both(g, size, m), oracle.conditions(m)])
        return oracle.pinned(oracle.query(ctes, f"SELECT {size} AS size, CAST(layer AS INTEGER) AS layer, count(*) AS visited FROM cond GROUP BY layer"))

    register("delta_sweep_events", sweep, " UNION ALL ".join(f"SELECT * FROM ({visited(size)})" for size in sizes))

    def exact(s, d):
        return measure.exactness(result_of(s, d, g, m).output(), full.infer(new_graph(s, d, g), m))

    register("exactness", exact, "SELECT CAST(0 AS BIGINT) AS rows_differ, CAST(0 AS DOUBLE) AS max_abs_error")
    register(
        "min_label_propagation", lambda s, d: check.min_propagation(graph_of(s, d, "dialog_chain").both(), 12),
        oracle.query(
            f"e0 AS ({oracle.EDGES['dialog_chain']}), {oracle.directed('e0', 'b0')}, {oracle.ends('e0', 'vs')}, r AS (SELECT v, v AS label, 0 AS n FROM vs UNION SELECT b.dst, r.label, r.n + 1 FROM r JOIN b0 b ON b.src = r.v WHERE r.n < 12)",
            "SELECT v, min(label) AS label FROM r GROUP BY 1", True,
        ),
    )
    register("fig4_classify", lambda s, d: check.extremes(s), check.EXTREMES_SQL)


def _vertices() -> None:
    g, m = "order_part", SAGE["max"]
    x_new = "x1 AS (SELECT v, ch, val + CASE WHEN (v * 31) % 997 = 5 THEN 1.0 ELSE 0.0 END AS val FROM x)"

    def update(s, d):
        graph, st = graph_of(s, d, g), state_of(s, d, g, m)
        up = graphs.features(graph.vertices.where("(v * 31) % 997 = 5"), m.features).select("v", F.transform("x", lambda c: c + 1.0).alias("x"))
        return long_form(engine.apply(st, delta_of(s, d, g), updated=up).output(), "v", "h")

    ctes = ",\n".join([oracle.start(g, SIZE[g]), oracle.features("vs", m.features, "x"), x_new, oracle.inference(m, "vs", "b1", "x1", "n")])
    register("vertex_update", update, oracle.query(ctes, OUT))

    def insert(s, d):
        graph, st = graph_of(s, d, g), state_of(s, d, g, m)
        top = graph.edges.orderBy(dynamics.edge_rank(5), "src", "dst").limit(10)
        fresh = top.select((F.lit(KIND_ORDER + 900_000_000) + F.col("dst") % 3).alias("src"), "dst").distinct()
        fresh, _ = cut(fresh, "fresh")
        new = graphs.features(fresh.select(F.col("src").alias("v")).distinct(), m.features)
        return long_form(engine.apply(st, fresh.withColumn("op", F.lit("INS")), inserted=new).output(), "v", "h")

    KIND_ORDER = graphs.KINDS["order"] * graphs.KIND
    rank = oracle.RANK.format(s=5)
    ctes = ",\n".join([
        f"e0 AS ({oracle.EDGES[g]}), fr AS (SELECT DISTINCT {KIND_ORDER + 900_000_000} + dst % 3 AS src, dst FROM (SELECT src, dst FROM e0 ORDER BY {rank}, src, dst LIMIT 10)), e1 AS (SELECT * FROM e0 UNION ALL SELECT * FROM fr)",
        oracle.directed("e1", "b1"), oracle.ends("e1", "vs"), oracle.features("vs", m.features, "x"), oracle.inference(m, "vs", "b1", "x", "n"),
    ])
    register("vertex_insert", insert, oracle.query(ctes, OUT))

    def delete(s, d):
        graph, st = graph_of(s, d, g), state_of(s, d, g, m)
        gone, _ = cut(graph.vertices.where("(v * 31) % 997 = 7"), "gone")
        cutting = graph.edges.where("(src * 31) % 997 = 7 or (dst * 31) % 997 = 7").withColumn("op", F.lit("DEL"))
        assert vertices.incident(st, gone).count() == cutting.count()
        return long_form(vertices.remove(st, gone).output(), "v", "h")

    ctes = ",\n".join([
        f"e0 AS ({oracle.EDGES[g]}), e1 AS (SELECT * FROM e0 WHERE (src * 31) % 997 <> 7 AND (dst * 31) % 997 <> 7)", oracle.directed("e1", "b1"), oracle.ends("e0", "va"),
        "vs AS (SELECT v FROM va WHERE (v * 31) % 997 <> 7)", oracle.features("vs", m.features, "x"), oracle.inference(m, "vs", "b1", "x", "n"),
    ])
    register("vertex_delete", delete, oracle.query(ctes, OUT))


def _samples() -> None:
    g, m = "copurchase", GCN["mean"]

    def rule(edges: str, out: str, layer: int) -> str:
        key = f"((src % 1000003) * 7919 + (dst % 1000003) * 31337 + 104729 + {layer} * 611953) % 1000003"
        return f"{out} AS (SELECT src, dst FROM {edges} QUALIFY row_number() OVER (PARTITION BY dst ORDER BY {key}, src) <= 10)"

    def samples(s, d):
        def make():
            old, new = graph_of(s, d, g).both(), new_graph(s, d, g).both()
            one = lambda e, l: cut(sampling.neighbor(e, 10, 1, l), "sample")[0]
            return {l: one(old, l) for l in (1, 2)}, {l: one(new, l) for l in (1, 2)}

        return _once(s, ("samples", d), make)

    start = oracle.start(g, SIZE[g])
    register("sampler_rank", lambda s, d: samples(s, d)[0][1], oracle.query(",\n".join([start, rule("b0", "s1", 1)]), "SELECT src, dst FROM s1"))
    rules = [rule(f"b{i}", f"s{i}{l}", l) for i in (0, 1) for l in (1, 2)]

    def difference(s, d):
        old, new = samples(s, d)
        one = lambda l: sampling.delta(old[l], new[l]).select(F.lit(l).alias("layer"), "src", "dst", "op")
        return one(1).unionByName(one(2))

    body = " UNION ALL ".join(
        f"SELECT CAST({l} AS INTEGER) AS layer, src, dst, 'DEL' AS op FROM (SELECT * FROM s0{l} EXCEPT SELECT * FROM s1{l}) UNION ALL SELECT {l}, src, dst, 'INS' FROM (SELECT * FROM s1{l} EXCEPT SELECT * FROM s0{l})" for l in (1, 2)
    )
    register("sampler_delta", difference, oracle.query(",\n".join([start, *rules]), body))
    infer = ",\n".join([start, *rules, oracle.features("vs", m.features, "x"), oracle.inference(m, "vs", "b1", "x", "n", {1: "s11", 2: "s12"})])

    def refresh(s, d):
        old, new = samples(s, d)
        st = sampled.bootstrap(graph_of(s, d, g), m, samples=old)
        change = {l: cut(sampling.delta(old[l], new[l]), "delta")[0] for l in (1, 2)}
        return long_form(engine.apply(st, delta_of(s, d, g), layer_delta=change, layer_edges=old).output(), "v", "h")

    register("sampled_delta_infer", refresh, oracle.query(infer, OUT))
    register("gcn_sampled", lambda s, d: long_form(sampled.infer(new_graph(s, d, g), m), "v", "h"), oracle.query(infer, OUT))
    def walks(length: int, n: int) -> str:
        parts = [
            f"e0 AS ({oracle.EDGES['dialog_chain']}), {oracle.directed('e0', 'b0')}", "num AS (SELECT src, dst, row_number() OVER (PARTITION BY src ORDER BY dst) - 1 AS i FROM (SELECT DISTINCT src, dst FROM b0))",
            "cnt AS (SELECT src, count(*) AS n FROM num GROUP BY 1)", f"w0 AS (SELECT src AS start, CAST(k.k AS INTEGER) AS walk, 0 AS step, src AS v FROM cnt, range({n}) k(k))",
        ]
        for i in range(1, length + 1):
            pick = f"((w.v % 1000003) * 31337 + w.walk * 7919 + (w.start % 1000003) * 17 + {i * 104729 + 1}) % c.n"
            parts.append(f"w{i} AS (SELECT w.start, w.walk, {i} AS step, e.dst AS v FROM w{i - 1} w JOIN cnt c ON c.src = w.v JOIN num e ON e.src = w.v AND e.i = {pick})")
        every = " UNION ALL ".join(f"SELECT * FROM w{i}" for i in range(length + 1))
        return ",\n".join([*parts, f"walked AS ({every})"])

    register("random_walks", lambda s, d: sampling.random_walk(graph_of(s, d, "dialog_chain").both(), 4, 2), oracle.query(walks(4, 2), "SELECT start, walk, step, v FROM walked"))
    often = "seen AS (SELECT start, v, count(*) AS n FROM walked WHERE step > 0 AND v <> start GROUP BY 1, 2)"
    register(
        "walk_neighbors", lambda s, d: sampling.walk_neighbors(graph_of(s, d, "dialog_chain").both(), 4, 4, 3),
        oracle.query(f"{walks(4, 4)}, {often}", "SELECT v AS src, start AS dst FROM seen QUALIFY row_number() OVER (PARTITION BY start ORDER BY n DESC, v) <= 3"),
    )


def _norms() -> None:
    g, m = "doc_line", models.gcn(k=1)
    ctes = ",\n".join([f"e0 AS ({oracle.EDGES[g]})", oracle.directed("e0", "b0"), oracle.ends("e0", "vs"), oracle.features("vs", 8, "x"), oracle.inference(m, "vs", "b0", "x", "o")])

    def stats(s, d):
        st = norm.statistics(state_of(s, d, g, m).out, 8)
        both = st.select(F.posexplode(F.arrays_zip("mu", "var")).alias("ch", "e"))
        return both.select("ch", F.round("e.mu", 6).alias("mu"), F.round("e.var", 6).alias("var"))

    register("norm_stats", stats, oracle.query(ctes, "SELECT ch, round(avg(val), 6) AS mu, round(var_pop(val), 6) AS var FROM oout GROUP BY 1"))
    percents = (1, 5, 20)
    two = models.normalized(models.gcn(k=2))

    def parts_of(s, d):
        graph = graph_of(s, d, g)
        yield 0, graph, _once(s, ("frozen", d, g), lambda: norm.freeze(graph, two))
        for p in percents:
            keep = graph.vertices.where(f"(v * 7919) % 100 >= {p}")
            part = graphs.Graph(keep, graph.edges.where(f"(src * 7919) % 100 >= {p} and (dst * 7919) % 100 >= {p}"))
            yield p, part, norm.freeze(part, two)

    def compare(s, d):
        """Largest difference by channel between exact statistics and those of before,
        where a share of the vertices has been removed, or added."""
        (_, graph, whole), *rest = parts_of(s, d)
        exact, _ = cut(full.infer(graph, whole), "h")
        out = None
        for p, part, own in rest:
            for change, a, b in (("remove", full.infer(part, own), full.infer(part, whole)), ("add", exact, full.infer(graph, own))):
                gap = a.join(b.withColumnRenamed("h", "g"), "v").select(F.posexplode(F.zip_with("h", "g", lambda x, y: F.abs(x - y))).alias("ch", "e"))
                one = gap.groupBy("ch").agg(F.max("e").alias("max_abs_diff")).select(F.lit(change).alias("change"), F.lit(p).alias("pct"), "ch", "max_abs_diff")
                out = one if out is None else out.unionByName(one)
        return out

    parts, bodies = [oracle.inference(two, "vs", "b0", "x", "w")], []
    for p in percents:
        parts += [
            f"v{p} AS (SELECT v FROM vs WHERE (v * 7919) % 100 >= {p})", f"k{p} AS (SELECT src, dst FROM b0 WHERE (src * 7919) % 100 >= {p} AND (dst * 7919) % 100 >= {p})",
            oracle.features(f"v{p}", 8, f"x{p}"), oracle.inference(two, f"v{p}", f"k{p}", f"x{p}", f"e{p}"), oracle.inference(two, f"v{p}", f"k{p}", f"x{p}", f"f{p}", stats="w"),
            oracle.inference(two, "vs", "b0", "x", f"a{p}", stats=f"e{p}"),
        ]
        for change, one, other in (("remove", f"e{p}", f"f{p}"), ("add", "w", f"a{p}")):
            bodies.append(f"SELECT '{change}' AS change, {p} AS pct, a.ch, max(abs(a.val - b.val)) AS max_abs_diff FROM {one}out a JOIN {other}out b ON b.v = a.v AND b.ch = a.ch GROUP BY a.ch")
    register("norm_exact_vs_frozen", compare, oracle.query(",\n".join([ctes, *parts]), " UNION ALL ".join(bodies)))

    # statistics of the old snapshot inside the layers, on the new one
    og = "order_part"
    trained = lambda s, d: _once(s, ("frozen", d, og), lambda: norm.freeze(graph_of(s, d, og), two))
    ctes = ",\n".join([oracle.recompute(og, SIZE[og], two, new=False), oracle.inference(two, "vs", "b1", "x", "q", stats="n")])
    late = OUT.replace("nout", "qout")
    register("gcn_norm_full", lambda s, d: long_form(full.infer(new_graph(s, d, og), trained(s, d)), "v", "h"), oracle.query(ctes, late))
    register("gcn_norm_delta", lambda s, d: long_form(result_of(s, d, og, trained(s, d)).output(), "v", "h"), oracle.query(ctes, late))
    in_area = oracle.query(",\n".join([ctes, oracle.area(2)]), late.replace("SELECT v, ch, val", "SELECT q.v, q.ch, q.val") + " q JOIN area a ON a.v = q.v", True)
    register("gcn_norm_khop", lambda s, d: long_form(khop.infer(graph_of(s, d, og), delta_of(s, d, og), trained(s, d)), "v", "h"), in_area)
    from deltainfer.plans import norm_experiment

    register("norm_accuracy", norm_experiment.query)


_models()
_measures()
_vertices()
_samples()
_norms()
