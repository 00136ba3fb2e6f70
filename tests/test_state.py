"""Stored state, plans and streams."""

import json

from pyspark.sql import functions as F
from test_engine import change, graph, random_case, truth, values

from deltainfer.plans import check, engine, full, models
from deltainfer.sources.state import LAYER, Store, bucketed_layer
from deltainfer.streaming import stream


def test_commits_replays_and_compaction(spark, tmp_path):
    model = models.sage(4, "max")
    pairs, rows = random_case(7)
    g = graph(spark, pairs, 25)
    store = Store(spark, f"file://{tmp_path}/state", 4)
    store.create(full.bootstrap(g, model))
    half = len(rows) // 2
    for batch, part in enumerate((rows[:half], rows[half:])):
        d = change(spark, part)
        st = store.read(model)
        want = truth(spark, st.graph, d, model)
        r = engine.apply(st, d)
        n = store.commit(r, batch)
        assert store.commit(r, batch) == n  # a repeated batch changes nothing
        assert values(store.read(model).out) == want
    now = store.read(model)
    whole = full.bootstrap(now.graph, model)
    assert check.equal_state(now, whole) == 0
    assert values(store.read(model, 0).out) == values(full.infer(g, model))
    store.compact(model)
    assert len(store.manifest()["parts"]) == 1 and check.equal_state(store.read(model), whole) == 0
    few = store.lookup("layer1", LAYER, [3, 7])
    assert {r.v for r in few.collect()} == {3, 7}
    assert json.dumps(store.manifest())


def test_bucketed_join_moves_only_reduced_rows(spark):
    pairs, _ = random_case(8)
    st = full.bootstrap(graph(spark, pairs, 25), models.gcn(4, "max", features=4))
    msg, adj = bucketed_layer(st, 1, "t_state", 4)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        df = spark.table(adj).join(spark.table(msg).hint("shuffle_hash"), F.col("src") == F.col("v")).groupBy("dst").agg(*[F.max(F.col("m")[i]) for i in range(4)])
        plan = df._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert plan.count("Exchange hashpartitioning") == 1 and "Bucketed: true" in plan
    assert plan.count("HashAggregate") == 2
    for t in (msg, adj):
        spark.sql(f"DROP TABLE {t}")


def test_plans_are_as_wanted(spark, small):
    from deltainfer.operators.aggregate import neighbors
    from deltainfer.operators.sampling import neighbor
    from deltainfer.sources.tables import read

    g = graph(spark, {(1, 2), (2, 3)}, 3)
    text = lambda df: df._jdf.queryExecution().executedPlan().toString()
    plan = text(neighbors(g.both(), g.vertices.select("v", F.array(F.lit(1.0), F.lit(2.0)).alias("m")), "max", 2))
    assert "partial_max" in plan and "CartesianProduct" not in plan
    assert "WindowGroupLimit" in text(neighbor(g.both(), 10))
    plan = text(read(spark, small, "lineitem").where("l_orderkey > 100").select("l_partkey"))
    assert "PushedFilters: [IsNotNull(l_orderkey), GreaterThan(l_orderkey,100)]" in plan and "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in plan


def test_stream_equals_batch_and_replays(spark, tmp_path):
    model = models.gcn(4, "max", features=4)
    pairs, rows = random_case(9)
    g = graph(spark, pairs, 25)
    noisy = [(i, 1_600_000_000 + i, a, b, op) for i, (a, b, op) in enumerate([(a, b, "DEL" if op == "INS" else "INS") for a, b, op in rows] + rows)]
    req = spark.createDataFrame(noisy, "request_id bigint, t bigint, src bigint, dst bigint, op string").select("request_id", F.timestamp_seconds("t").alias("ts"), "src", "dst", "op")
    done = stream.run(spark, req, g, model, every=8, folder=f"file://{tmp_path}/s")
    want = truth(spark, g, change(spark, rows), model)
    assert values(done.store.read(model).out) == want
    before = done.store.manifest()
    done(req, before["batch"])
    assert done.store.manifest() == before
    late = req.where("request_id = 0")
    done(late, before["batch"] + 1)
    assert values(done.store.read(model).out) == want
    whole = stream.run(spark, req, g, model, every=100, mode="full", folder=f"file://{tmp_path}/f")
    assert values(whole.store.read(model).out) == want


def test_refresh_reads_touched_buckets_alone(spark, tmp_path):
    """The rows of a stored layer come from the targets' buckets, with a static filter."""
    model, (pairs, _) = models.gcn(4, "max", 1, features=4), random_case(9)
    store = Store(spark, f"file://{tmp_path}/state", 16)
    store.create(full.bootstrap(graph(spark, pairs, 25), model))
    st, d = store.read(model), change(spark, [(*sorted(pairs)[0], "DEL")])
    asked = []
    at = st.at
    st.at = lambda l, ids: asked.append(at(l, ids)) or asked[-1]
    assert values(engine.apply(st, d).output()) == truth(spark, st.graph, d, model)
    plans = [df._jdf.queryExecution().executedPlan().toString() for df in asked]
    assert plans and all("PartitionFilters: [bucket" in p for p in plans) and all(df.count() < 25 for df in asked)


def test_newest_requests_over_many_batches(spark, tmp_path, monkeypatch):
    """Late requests lose, repeated batches change nothing, and merges bound what is read."""
    monkeypatch.setattr(stream, "MERGE_AT", 3)
    held, want = stream.Requests(spark, f"file://{tmp_path}/latest"), {}
    for b in range(8):
        rows = [(10 * b + k, (b * 7 + k * 5) % 11, k % 3, 5 + k % 2, "INS" if (b + k) % 2 else "DEL") for k in range(4)]
        for i, ts, x, y, op in rows:
            if (x, y) not in want or (ts, i) > want[x, y][:2]:
                want[x, y] = (ts, i, op)
        df = spark.createDataFrame(rows, "request_id bigint, t int, src bigint, dst bigint, op string").withColumn("ts", F.timestamp_seconds("t"))
        for _ in range(2 if b == 4 else 1):
            held.take(df, b).count()
    got = {(r.src, r.dst): r.op for r in held.upto(7).collect()}
    assert got == {k: v[2] for k, v in want.items()}


def test_scratch_refuses_local_folders_on_a_cluster(monkeypatch):
    import pytest

    from deltainfer.sources import scratch

    class Fake:
        class conf:
            get = staticmethod(lambda k, d=None: d)

        class sparkContext:
            master = "spark://host:7077"

    with pytest.raises(RuntimeError):
        scratch.root(Fake)
