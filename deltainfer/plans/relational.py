"""Operators around the methods, as queries with the SQL they must equal:
snapshots, set operations, joins, windows, sorts, text, vectors, and streams."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from deltainfer.functions import vectors
from deltainfer.plans import models, oracle, workloads
from deltainfer.plans.workloads import SIZE, delta_of, graph_of, result_of
from deltainfer.sources import dynamics, graphs
from deltainfer.sources.tables import read

QUERIES: dict = {}
ORACLE_SQL: dict[str, str] = {}
G = "order_part"
T0, T1 = "1995-01-01 00:00:00", "1996-01-01 00:00:00"
HISTORY = (
    f"h AS (SELECT least({oracle.vid('order', 'l_orderkey')}, {oracle.vid('part', 'l_partkey')}) AS src, greatest({oracle.vid('order', 'l_orderkey')}, {oracle.vid('part', 'l_partkey')}) AS dst, "
    "min(l_shipdate) AS created_at FROM lineitem GROUP BY 1, 2)"
)
DIES = "created_at + to_days(CAST(1 + (((src % 1000003) * 31337 + (dst % 1000003) * 7919 + 2 * 104729) % 1000003) % 1600 AS INTEGER))"
LIVES = f"{HISTORY}, l AS (SELECT src, dst, created_at, CASE WHEN {DIES} <= TIMESTAMP '2020-01-01' + to_days(1000) THEN {DIES} END AS deleted_at FROM h)"


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLE_SQL[name] = sql
        return f

    return add


for _g in graphs.BUILDERS:
    query(f"edges_{_g}", f"SELECT src, dst FROM ({oracle.EDGES[_g]})")(lambda s, d, g=_g: graphs.BUILDERS[g](s, d).select("src", "dst"))


def _history(s: SparkSession, d: str) -> DataFrame:
    return dynamics.assign_lifetimes(graphs.order_part(s, d))


def _alive(at: str) -> str:
    return f"created_at <= TIMESTAMP '{at}' AND (deleted_at IS NULL OR deleted_at > TIMESTAMP '{at}')"


@query("edge_lifetimes", f"WITH {LIVES} SELECT * FROM l")
def _(s, d):
    return _history(s, d)


@query("snapshot_filter", f"WITH {LIVES} SELECT src, dst FROM l WHERE {_alive(T1)}")
def _(s, d):
    return dynamics.snapshot(_history(s, d), T1)


@query("latest_edges", f"WITH {LIVES} SELECT src, dst FROM l WHERE {_alive(T1)} ORDER BY created_at DESC, src, dst LIMIT 1000")
def _(s, d):
    return dynamics.snapshot(_history(s, d), T1, 1000)


@query("delta_between", f"WITH {LIVES} SELECT src, dst, CASE WHEN {_alive(T0)} THEN 'DEL' ELSE 'INS' END AS op FROM l WHERE ({_alive(T0)}) <> ({_alive(T1)})")
def _(s, d):
    return dynamics.delta_between(_history(s, d), T0, T1)


_DIFF = f"WITH {LIVES}, a AS (SELECT src, dst FROM l WHERE {_alive(T0)}), b AS (SELECT src, dst FROM l WHERE {_alive(T1)}) "


@query("delta_except", _DIFF + "SELECT src, dst, 'DEL' AS op FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT src, dst, 'INS' FROM (SELECT * FROM b EXCEPT SELECT * FROM a)")
def _(s, d):
    h = _history(s, d)
    return dynamics.diff(dynamics.snapshot(h, T0), dynamics.snapshot(h, T1))


@query("edges_intersect", _DIFF + "SELECT * FROM a INTERSECT SELECT * FROM b")
def _(s, d):
    h = _history(s, d)
    return dynamics.snapshot(h, T0).intersect(dynamics.snapshot(h, T1))


@query("delta_union", _DIFF + "SELECT * FROM a UNION SELECT * FROM b")
def _(s, d):
    h = _history(s, d)
    return dynamics.snapshot(h, T0).union(dynamics.snapshot(h, T1)).distinct()


@query("random_delta", oracle.query(oracle.start(G, 50), "SELECT src, dst, op FROM d"))
def _(s, d):
    return delta_of(s, d, G)


_SCENARIOS = [(k, size, seed) for k, (size, seed) in enumerate([(1, 0), (1, 1), (1, 2), (10, 0), (10, 1)])]


@query("scenarios", f"WITH e0 AS ({oracle.EDGES[G]}) " + " UNION ALL ".join(f"SELECT {k} AS scenario_id, {size} AS size, src, dst, op FROM (WITH {oracle.delta(size, 1000 + seed)} SELECT * FROM d)" for k, size, seed in _SCENARIOS))
def _(s, d):
    return dynamics.scenarios(graph_of(s, d, G).edges, {1: 3, 10: 2})


_REQ = (
    f"q AS (SELECT event_id AS request_id, ts, {oracle.vid('user', 'user_id')} AS src, {oracle.vid('key', chr(39).join(['CAST(props AS JSON)->>', '$.k', '']))} AS dst, "
    "CASE WHEN event_type = 'error' THEN 'DEL' ELSE 'INS' END AS op FROM events)"
)


def requests(s: SparkSession, d: str) -> DataFrame:
    """Edge requests from events: an error removes the pair, all else adds it."""
    k = F.get_json_object("props", "$.k").cast("bigint")
    return read(s, d, "events").select(
        F.col("event_id").alias("request_id"), "ts", graphs.vid("user", "user_id").alias("src"), graphs.vid("key", k).alias("dst"),
        F.when(F.col("event_type") == "error", "DEL").otherwise("INS").alias("op"),
    )


_NET = _REQ + ", last AS (SELECT src, dst, arg_max(op, (ts, request_id)) AS op FROM q WHERE dst IS NOT NULL GROUP BY 1, 2)"


@query("delta_normalized", f"WITH {_NET} SELECT src, dst, op FROM last WHERE op = 'INS'")
def _(s, d):
    return dynamics.normalize_delta(requests(s, d).where("dst is not null"), s.createDataFrame([], "src bigint, dst bigint"))


@query("event_props_edges", f"WITH {_REQ} SELECT src, dst, count(*) AS n FROM q WHERE dst IS NOT NULL GROUP BY 1, 2")
def _(s, d):
    return requests(s, d).where("dst is not null").groupBy("src", "dst").agg(F.count("*").alias("n"))


@query("edge_flips", f"WITH {_REQ} SELECT src, dst, request_id, op, lag(op) OVER w AS previous, epoch_us(ts) - epoch_us(lag(ts) OVER w) AS gap_us FROM q WHERE dst IS NOT NULL WINDOW w AS (PARTITION BY src, dst ORDER BY ts, request_id)")
def _(s, d):
    w = Window.partitionBy("src", "dst").orderBy("ts", "request_id")
    return requests(s, d).where("dst is not null").select("src", "dst", "request_id", "op", F.lag("op").over(w).alias("previous"), (F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag(F.col("ts").cast("timestamp")).over(w))).alias("gap_us"))


@query("asof_version", f"WITH {_REQ}, v AS (SELECT DISTINCT date_trunc('day', ts) AS committed_at FROM q WHERE dayofyear(ts) % 3 = 0) SELECT q.request_id, v.committed_at FROM q ASOF LEFT JOIN v ON q.ts >= v.committed_at")
def _(s, d):
    """The state version valid at each request: inside a day the last version carried
    on, before the day's first one the last of any earlier day. The days are few, so
    what each inherits is a small table of its own."""
    q = requests(s, d).select("request_id", "ts", F.date_trunc("day", "ts").alias("day"))
    v = q.where("dayofyear(ts) % 3 = 0").select(F.col("day").alias("committed_at")).distinct()
    none = F.lit(None).cast("timestamp")
    both = q.select("ts", "day", "request_id", none.alias("committed_at"), F.lit(1).alias("side")).unionByName(
        v.select(F.col("committed_at").alias("ts"), F.date_trunc("day", "committed_at").alias("day"), F.lit(None).cast("bigint").alias("request_id"), "committed_at", F.lit(0).alias("side"))
    )
    w = Window.partitionBy("day").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    own = both.withColumn("committed_at", F.last("committed_at", ignorenulls=True).over(w)).where("side = 1")
    per = both.groupBy("day").agg(F.max(F.when(F.col("side") == 0, F.col("ts"))).alias("last_own"))
    before = Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)
    inherited = per.select("day", F.max("last_own").over(before).alias("inherited"))  # a row a day
    return own.join(F.broadcast(inherited), "day").select("request_id", F.coalesce("committed_at", "inherited").alias("committed_at"))


@query("interval_alive", f"WITH {LIVES}, t AS (SELECT TIMESTAMP '1994-01-01' + to_days(CAST(90 * i AS INTEGER)) AS at FROM range(12) r(i)) SELECT t.at, count(*) AS n FROM t JOIN l ON l.created_at <= t.at AND (l.deleted_at IS NULL OR l.deleted_at > t.at) GROUP BY 1")
def _(s, d):
    at = s.range(12).select((F.expr("timestamp'1994-01-01'") + F.make_dt_interval((F.col("id") * 90).cast("int"))).alias("at"))
    h = _history(s, d)
    return h.join(F.broadcast(at), (F.col("created_at") <= F.col("at")) & (F.col("deleted_at").isNull() | (F.col("deleted_at") > F.col("at")))).groupBy("at").agg(F.count("*").alias("n"))


@query("range_snapshots", f"WITH {LIVES} SELECT date_trunc('month', created_at) AS month, count(*) AS born, count(deleted_at) AS dying FROM l GROUP BY 1")
def _(s, d):
    return _history(s, d).groupBy(F.date_trunc("month", "created_at").alias("month")).agg(F.count("*").alias("born"), F.count("deleted_at").alias("dying"))


@query("degree_over_time", f"WITH {HISTORY}, m AS (SELECT dst AS v, date_trunc('month', created_at) AS month, count(*) AS n FROM h GROUP BY 1, 2) SELECT v, month, CAST(sum(n) OVER (PARTITION BY v ORDER BY month ROWS UNBOUNDED PRECEDING) AS BIGINT) AS degree FROM m")
def _(s, d):
    m = graphs.order_part(s, d).groupBy(F.col("dst").alias("v"), F.date_trunc("month", "created_at").alias("month")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("v").orderBy("month").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return m.select("v", "month", F.sum("n").over(w).alias("degree"))


@query("change_rate", f"WITH {_REQ} SELECT request_id, count(*) OVER (PARTITION BY src ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS n FROM q")
def _(s, d):
    w = Window.partitionBy("src").orderBy("us").rangeBetween(-3_600_000_000, 0)
    return requests(s, d).withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).select("request_id", F.count("*").over(w).alias("n"))


@query("change_rate_tumbling", f"WITH {_REQ} SELECT time_bucket(INTERVAL '1 hour', ts) AS start, count(*) AS n FROM q GROUP BY 1")
def _(s, d):
    return requests(s, d).groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


@query("change_rate_sliding", f"WITH {_REQ} SELECT start, count(*) AS n FROM (SELECT time_bucket(INTERVAL '30 minutes', ts) - INTERVAL '30 minutes' * i AS start FROM q, range(2) r(i)) GROUP BY 1")
def _(s, d):
    return requests(s, d).groupBy(F.window("ts", "1 hour", "30 minutes").alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


@query("change_bursts_session", f"WITH {_REQ}, m AS (SELECT src, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL '1 hour' THEN 0 ELSE 1 END AS fresh FROM q WINDOW w AS (PARTITION BY src ORDER BY ts)), g AS (SELECT src, ts, sum(fresh) OVER (PARTITION BY src ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM m) SELECT src, min(ts) AS start, count(*) AS n FROM g GROUP BY src, k")
def _(s, d):
    return requests(s, d).groupBy("src", F.session_window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n")).select("src", F.col("w.start").alias("start"), "n")


_B = f"WITH {oracle.start(G, SIZE[G])} "


@query("degrees", _B + "SELECT dst AS v, count(*) AS n FROM b0 GROUP BY 1")
def _(s, d):
    return graphs.degrees(graph_of(s, d, G).both())


@query("top_hubs", _B + "SELECT dst AS v, count(*) AS n FROM b0 GROUP BY 1 ORDER BY n DESC, v LIMIT 20")
def _(s, d):
    return graphs.degrees(graph_of(s, d, G).both()).orderBy(F.desc("n"), "v").limit(20)


@query("distinct_degree", f"SELECT {oracle.vid('part', 'l_partkey')} AS v, count(DISTINCT l_orderkey) AS n FROM lineitem GROUP BY 1")
def _(s, d):
    return read(s, d, "lineitem").groupBy(graphs.vid("part", "l_partkey").alias("v")).agg(F.count_distinct("l_orderkey").alias("n"))


@query("isolated_vertices", f"SELECT {oracle.vid('order', 'o_orderkey')} AS v FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)")
def _(s, d):
    return read(s, d, "orders").join(read(s, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"), "left_anti").select(graphs.vid("order", "o_orderkey").alias("v"))


@query("hop_distance", "WITH RECURSIVE " + ",\n".join([oracle.start(G, SIZE[G]), oracle.area(2, loose=True)]) + " SELECT v, CAST(hop AS INTEGER) AS hop FROM area")
def _(s, d):
    from deltainfer.plans import khop

    return khop.area_by_hops(graph_of(s, d, G), delta_of(s, d, G), 2, loose=True)


@query("frontier_semi", _B + "SELECT src, dst FROM b0 WHERE src IN (SELECT dst FROM d UNION SELECT src FROM d)")
def _(s, d):
    ends = graphs.both_ways(delta_of(s, d, G).select("src", "dst")).select("src").distinct()
    return graph_of(s, d, G).both().join(ends, "src", "left_semi").select("src", "dst")


@query("delta_anti", _B + "SELECT src, dst FROM e1")
def _(s, d):
    return dynamics.apply_delta(graph_of(s, d, G).edges, delta_of(s, d, G))


_X = _B + ", " + oracle.features("vs", 8, "x") + " "


@query("join_messages", _X + "SELECT b.dst AS v, x.ch, max(x.val) AS mx, min(x.val) AS mn, sum(x.val) AS sm FROM b0 b JOIN x ON x.v = b.src GROUP BY 1, 2")
def _(s, d):
    g = graph_of(s, d, G)
    m = g.both().join(graphs.features(g.vertices, 8).withColumnRenamed("v", "src"), "src").select(F.col("dst").alias("v"), "x")
    parts = {k: vectors.reduce_vectors("x", 8, f) for k, f in (("mx", "max"), ("mn", "min"), ("sm", "sum"))}
    red = m.groupBy("v").agg(*[c.alias(k) for k, c in parts.items()])
    return red.select("v", F.posexplode(F.arrays_zip("mx", "mn", "sm")).alias("ch", "e")).select("v", "ch", "e.mx", "e.mn", "e.sm")


@query("feature_assembly", _X + "SELECT v, ch, val FROM x")
def _(s, d):
    return vectors.long_form(graphs.features(graph_of(s, d, G).vertices, 8), "v", "x")


@query("vector_ops", _X + "SELECT v, max(val) AS hi, min(val) AS lo, sum(val) AS total, bool_or(val > 0) AS some, bool_and(val > 0) AS every FROM x GROUP BY 1")
def _(s, d):
    x = graphs.features(graph_of(s, d, G).vertices, 8)
    return x.select("v", F.array_max("x").alias("hi"), F.array_min("x").alias("lo"), F.aggregate("x", F.lit(0.0), lambda a, b: a + b).alias("total"), F.exists("x", lambda c: c > 0).alias("some"), F.forall("x", lambda c: c > 0).alias("every"))


@query("vector_unpivot", _X + "SELECT v, blk, sum(val) AS total FROM (SELECT v, CAST(ch // 4 AS INTEGER) AS blk, val FROM x) GROUP BY 1, 2")
def _(s, d):
    b = vectors.blocks(graphs.features(graph_of(s, d, G).vertices, 8), "v", "x", 4)
    return b.select("v", "blk", F.aggregate("vec", F.lit(0.0), lambda a, c: a + c).alias("total"))


@query("vector_norms", "SELECT vec_id, round(sqrt(list_sum(list_transform(CAST(embedding AS DOUBLE[]), lambda c: c * c))), 9) AS norm FROM embeddings")
def _(s, d):
    x = F.col("embedding").cast("array<double>")
    return read(s, d, "embeddings").select("vec_id", F.round(F.sqrt(F.aggregate(x, F.lit(0.0), lambda a, c: a + c * c)), 9).alias("norm"))


@query("adjacency_lists", _B + "SELECT dst AS v, string_agg(CAST(src AS VARCHAR), ',' ORDER BY src) AS neighbours FROM b0 GROUP BY 1")
def _(s, d):
    w = graph_of(s, d, G).both().groupBy(F.col("dst").alias("v")).agg(F.array_join(F.transform(F.sort_array(F.collect_list("src")), lambda x: x.cast("string")), ",").alias("neighbours"))
    return w


@query("edges_per_month", f"WITH {HISTORY} SELECT date_trunc('month', created_at) AS month, count(*) AS n FROM h GROUP BY 1")
def _(s, d):
    return graphs.order_part(s, d).groupBy(F.date_trunc("month", "created_at").alias("month")).agg(F.count("*").alias("n"))


@query("area_rollup", "WITH RECURSIVE " + ",\n".join([oracle.start(G, SIZE[G]), oracle.area(2)]) + f" SELECT CAST(v // {graphs.KIND} AS BIGINT) AS kind, CAST(hop AS INTEGER) AS hop, count(*) AS n FROM area GROUP BY ROLLUP (1, 2)")
def _(s, d):
    from deltainfer.plans import khop

    a = khop.area_by_hops(graph_of(s, d, G), delta_of(s, d, G), 2)
    return a.select(F.floor(F.col("v") / graphs.KIND).cast("bigint").alias("kind"), "hop").rollup("kind", "hop").agg(F.count("*").alias("n"))


@query("events_signed_sum", _X + ", g AS (SELECT src, dst, op FROM d UNION ALL SELECT dst, src, op FROM d) SELECT g.dst AS v, x.ch, sum(CASE WHEN g.op = 'INS' THEN x.val ELSE -x.val END) AS val FROM g JOIN x ON x.v = g.src GROUP BY 1, 2")
def _(s, d):
    from deltainfer.operators import events

    g = graph_of(s, d, G)
    x = graphs.features(g.vertices, 8)
    ev = events.from_edges(graphs.both_ways(delta_of(s, d, G)), x.select("v", F.col("x").alias("m_old"), F.col("x").alias("m_new")), False)
    return vectors.long_form(events.group(ev, "sum", 8), "v", "vec")


@query("group_events", _X + ", g AS (SELECT src, dst, op FROM d UNION ALL SELECT dst, src, op FROM d) SELECT g.dst AS v, x.ch, max(x.val) FILTER (g.op = 'DEL') AS del, max(x.val) FILTER (g.op = 'INS') AS add FROM g JOIN x ON x.v = g.src GROUP BY 1, 2")
def _(s, d):
    from deltainfer.operators import events

    g = graph_of(s, d, G)
    x = graphs.features(g.vertices, 8)
    ev = events.from_edges(graphs.both_ways(delta_of(s, d, G)), x.select("v", F.col("x").alias("m_old"), F.col("x").alias("m_new")), True)
    red = events.group(events.materialize(*events.split(ev)), "max", 8)
    none = F.array(*[F.lit(None).cast("double")] * 8)
    return red.select("v", F.posexplode(F.arrays_zip(F.coalesce("del", none).alias("del"), F.coalesce("add", none).alias("add"))).alias("ch", "e")).select("v", "ch", "e.del", "e.add")


@query("sql_affected_exists", _B + "SELECT v FROM vs WHERE EXISTS (SELECT 1 FROM d WHERE d.dst = vs.v OR d.src = vs.v)")
def _(s, d):
    from deltainfer.plans import sql

    sql.register(s, graph_of(s, d, G), delta_of(s, d, G))
    return s.sql("SELECT v FROM vertices WHERE EXISTS (SELECT 1 FROM delta WHERE delta.dst = vertices.v)")


@query("sql_classify", "SELECT CAST(c AS INTEGER) AS case_id, k AS condition FROM (VALUES (1, 'no_reset'), (2, 'covered'), (3, 'exposed')) t(c, k)")
def _(s, d):
    from deltainfer.plans import sql

    sql.functions(s)
    return s.sql(
        "SELECT case_id, classify_max(a, del, add) AS condition FROM VALUES (1, array(3D, 4D), array(1D, 1D), array(0D, 0D)), (2, array(3D, 4D), array(3D, 1D), array(3D, 0D)), "
        "(3, array(3D, 4D), array(3D, 4D), array(9D, 0D)) t(case_id, a, del, add)"
    )


@query("page_links", "SELECT page_id, href FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)")
def _(s, d):
    return read(s, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))


@query("scan_edges", "SELECT l_returnflag, count(*) AS n, min(l_orderkey) AS first_order FROM lineitem WHERE l_shipdate > TIMESTAMP '1995-06-01' GROUP BY 1")
def _(s, d):
    return read(s, d, "lineitem").where("l_shipdate > timestamp'1995-06-01'").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.min("l_orderkey").alias("first_order"))


@query("approx_area")
def _(s, d):
    return graph_of(s, d, G).both().agg(F.approx_count_distinct("dst").alias("about"), F.count_distinct("dst").alias("exact"))


@query("overlay_state", _X + "SELECT v, ch, CASE WHEN v IN (SELECT src FROM d) THEN 9.0 ELSE val END AS val FROM x")
def _(s, d):
    from deltainfer.plans import engine

    g = graph_of(s, d, G)
    x = graphs.features(g.vertices, 8)
    hit = delta_of(s, d, G).select(F.col("src").alias("v")).distinct().withColumn("x", F.array(*[F.lit(9.0)] * 8))
    return vectors.long_form(engine.overlay(x, hit, "x"), "v", "x")


@query("metrics_map", f"WITH {_REQ} SELECT src, count(*) FILTER (op = 'INS') AS ins, count(*) FILTER (op = 'DEL') AS del FROM q GROUP BY 1")
def _(s, d):
    per = requests(s, d).groupBy("src", "op").agg(F.count("*").alias("n"))
    m = per.groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("op", "n"))).alias("m"))  # two operations at most
    return m.select("src", F.coalesce(F.col("m")["INS"], F.lit(0)).alias("ins"), F.coalesce(F.col("m")["DEL"], F.lit(0)).alias("del"))


@query("cosine_pairs", "SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 8) AS cosine FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id WHERE a.vec_id % 20 = 0")
def _(s, d):
    """The stated query set, ids divisible by 20, against all rows of equal label."""
    e = read(s, d, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("x"))
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda x, y: x * y), F.lit(0.0), lambda t, v: t + v)
    a = e.where("vec_id % 20 = 0").select(F.col("vec_id").alias("a"), "label", F.col("x").alias("xa"))
    b = e.select(F.col("vec_id").alias("b"), "label", F.col("x").alias("xb"))
    return a.join(b, "label").where("a <> b").select("a", "b", F.round(dot("xa", "xb") / F.sqrt(dot("xa", "xa")) / F.sqrt(dot("xb", "xb")), 8).alias("cosine"))


@query("cosine_pairs_all")
def _(s, d):
    """All pairs of equal label, ids ascending. Left rows are salted and right rows
    repeated a salt, so a label, of which there are few, is no task of its own."""
    salts = 32
    dot = lambda p, q: F.aggregate(F.zip_with(p, q, lambda x, y: x * y), F.lit(0.0), lambda t, v: t + v)
    e = read(s, d, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("x")).withColumn("n", F.sqrt(dot("x", "x")))
    a = e.select(F.col("vec_id").alias("a"), "label", F.pmod(F.xxhash64("vec_id"), F.lit(salts)).cast("int").alias("salt"), F.col("x").alias("xa"), F.col("n").alias("na"))
    b = e.select(F.col("vec_id").alias("b"), "label", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), F.col("x").alias("xb"), F.col("n").alias("nb"))
    return a.join(b, ["label", "salt"]).where("a < b").select("a", "b", F.round(dot("xa", "xb") / F.col("na") / F.col("nb"), 8).alias("cosine"))


@query("udf_matmul", _X + "SELECT v, j AS ch, sum(x.val * (((x.ch * 7 + j * 13 + 5) % 17 - 8) / 16.0::DOUBLE)) AS val FROM x, (SELECT CAST(j AS INTEGER) AS j FROM range(8) r(j)) GROUP BY 1, 2")
def _(s, d):
    """The dense step as an Arrow function, beside the unrolled one."""
    import numpy as np

    from deltainfer.plans.models import matrix

    w = np.array(matrix(1, 0, 8, 8))

    @F.pandas_udf("array<double>")
    def product(x: pd.Series) -> pd.Series:
        return pd.Series(list(np.stack(x.to_numpy()) @ w)) if len(x) else pd.Series([], dtype=object)

    x = graphs.features(graph_of(s, d, G).vertices, 8)
    return vectors.long_form(x.select("v", product("x").alias("y")), "v", "y")


@query("state_layout", _B + "SELECT CAST(v % 8 AS INTEGER) AS bucket, count(*) AS n FROM vs GROUP BY 1")
def _(s, d):
    """Rows per bucket of a stored layer."""
    import uuid

    from deltainfer.plans import models
    from deltainfer.plans.workloads import state_of
    from deltainfer.sources.scratch import root
    from deltainfer.sources.state import Store

    store = Store(s, f"{root(s)}/layout-{uuid.uuid4().hex}")
    store.create(state_of(s, d, G, models.gcn(2, "max", 1, 2)))
    return s.read.schema("v bigint, bucket int").parquet(f"{store.manifest()['parts'][0]}/layer1").groupBy("bucket").agg(F.count("*").alias("n"))


_SENT = "c AS (SELECT v, string_agg(CAST(val AS VARCHAR), ',' ORDER BY ch) AS vec FROM x GROUP BY 1), g AS (SELECT src, dst, op FROM d UNION ALL SELECT dst, src, op FROM d), s AS (SELECT g.dst, g.op, c.vec FROM g JOIN c ON c.v = g.src)"


@query("event_reduction", _X + f", {_SENT} SELECT count(*) AS events, count(DISTINCT dst) AS targets, count(*) * 64 AS bytes_raw, (count(DISTINCT vec) FILTER (op = 'INS') + count(DISTINCT vec) FILTER (op = 'DEL')) * 64 + count(*) * 24 AS bytes_split FROM s")
def _(s, d):
    from deltainfer.operators import events
    from deltainfer.plans import measure

    g = graph_of(s, d, G)
    x = graphs.features(g.vertices, 8)
    ev = events.from_edges(graphs.both_ways(delta_of(s, d, G)), x.select("v", F.col("x").alias("m_old"), F.col("x").alias("m_new")), True)
    return measure.event_counts(ev, events.group(ev, "max", 8), 8)


_SHIFT = oracle.both(G, SIZE[G], models.gcn())


@query("top_shift", oracle.query(_SHIFT, "SELECT o.v, sum(abs(n.val - o.val)) AS shift FROM oout o JOIN nout n ON n.v = o.v AND n.ch = o.ch GROUP BY 1 HAVING sum(abs(n.val - o.val)) > 0 ORDER BY shift DESC, o.v LIMIT 20"))
def _(s, d):
    """The vertices that a change moves furthest."""
    r = result_of(s, d, G, models.gcn())
    both = r.state.out.join(r.out.withColumnRenamed("h", "g"), "v")
    moved = both.select("v", F.expr("aggregate(zip_with(h, g, (p, q) -> abs(p - q)), 0.0D, (t, p) -> t + p)").alias("shift")).where("shift > 0")
    return moved.orderBy(F.desc("shift"), "v").limit(20)


@query("scan_features", _B + "SELECT f AS format, count(*) AS n, min(src) AS first, max(dst) AS last FROM e0, (VALUES ('csv'), ('json')) t(f) GROUP BY 1")
def _(s, d):
    """Edge lists as CSV and JSON files, read with their schema."""
    import uuid

    from deltainfer.sources.scratch import root
    from deltainfer.sources.tables import edge_list

    out = None
    for kind in ("csv", "json"):
        path = f"{root(s)}/edges-{uuid.uuid4().hex}"
        graph_of(s, d, G).edges.write.format(kind).option("header", True).save(path)
        one = edge_list(s, path, kind).agg(F.count("*").alias("n"), F.min("src").alias("first"), F.max("dst").alias("last")).select(F.lit(kind).alias("format"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query("udtf_walk", workloads.ORACLE_SQL["random_walks"].replace("SELECT start, walk, step, v FROM walked", "SELECT start, walk, step, lag(v) OVER (PARTITION BY start, walk ORDER BY step) AS src, v AS dst FROM walked QUALIFY src IS NOT NULL"))
def _(s, d):
    """The edges that random walks take, by a table function over each walk."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="start bigint, walk int, step int, src bigint, dst bigint")
    class Steps:
        def __init__(self):
            self.before = None

        def eval(self, row):
            if self.before is not None:
                yield row["start"], row["walk"], row["step"], self.before, row["v"]
            self.before = row["v"]

    s.udtf.register("walk_steps", Steps)
    workloads.QUERIES["random_walks"](s, d).createOrReplaceTempView("walked")
    return s.sql("SELECT * FROM walk_steps(TABLE(walked) PARTITION BY (start, walk) ORDER BY step)")
