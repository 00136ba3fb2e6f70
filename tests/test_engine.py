"""Incremental inference against full recomputation, on small random graphs."""

import random

import pytest
from pyspark.sql import functions as F

from deltainfer.functions import vectors
from deltainfer.operators import events, monotone
from deltainfer.plans import check, engine, full, fused, khop, measure, models
from deltainfer.sources import dynamics, graphs


def graph(spark, pairs, n, directed=False):
    return graphs.Graph(spark.range(1, n + 1).withColumnRenamed("id", "v"), spark.createDataFrame(sorted(pairs), "src bigint, dst bigint"), directed)


def change(spark, rows):
    return spark.createDataFrame(rows, "src bigint, dst bigint, op string")


def random_case(seed, n=25, m=60, size=8):
    rng = random.Random(seed)
    pairs = set()
    while len(pairs) < m:
        a, b = rng.sample(range(1, n + 1), 2)
        pairs.add((min(a, b), max(a, b)))
    gone = rng.sample(sorted(pairs), size // 2)
    come = set()
    while len(come) < size // 2:
        a, b = sorted(rng.sample(range(1, n + 1), 2))
        if (a, b) not in pairs:
            come.add((a, b))
    return pairs, [(a, b, "DEL") for a, b in gone] + [(a, b, "INS") for a, b in come]


def values(df):
    return {r.v: [x + 0.0 for x in r.h] for r in df.collect()}


def truth(spark, g, delta, model):
    return values(full.infer(g.with_edges(dynamics.apply_delta(g.edges, delta)), model))


@pytest.mark.parametrize("model", [models.gcn(4, "max", features=4), models.gcn(4, "mean", features=4), models.sage(4, "min"), models.gin(4, "sum", 2), models.light(4)], ids=lambda m: f"{m.name}-{m.fn}")
def test_equal_to_full_recomputation(spark, model):
    pairs, rows = random_case(1)
    g, d = graph(spark, pairs, 25), change(spark, rows)
    st = full.bootstrap(g, model)
    want = truth(spark, g, d, model)
    r = engine.apply(st, d)
    assert values(r.output()) == want
    after = engine.advance(r)
    fresh = full.bootstrap(after.graph, model)
    assert check.equal_state(after, fresh) == 0
    back = change(spark, [(a, b, "INS" if op == "DEL" else "DEL") for a, b, op in rows])
    assert values(engine.apply(after, back).output()) == values(st.out)


def test_prunings_agree_and_visit_less(spark):
    model = models.sage(4, "max")
    pairs, rows = random_case(2)
    g, d = graph(spark, pairs, 25), change(spark, rows)
    st, want = full.bootstrap(g, model), truth(spark, graph(spark, pairs, 25), d, models.sage(4, "max"))
    seen = {}
    for p in engine.PRUNE:
        r = engine.apply(st, d, prune=p)
        assert values(r.output()) == want, p
        seen[p] = sum(x.visited for x in measure.visits(r).collect())
    assert seen["message"] <= seen["value"] <= seen["condition"] <= seen["off"]
    assert values(engine.apply(st, d, incremental=False).output()) == want
    area = {r.v for r in khop.affected(g, d, 2).collect()}
    moved = {r.v for r in measure.changed_rows(st.out, engine.apply(st, d).output()).collect()}
    assert moved <= area
    inside = values(khop.infer(g, d, model))
    assert inside == {v: want[v] for v in area}


def test_wrong_on_purpose(spark):
    """The literal reading of the source rule, a missing self part, and a blind
    increment must fail somewhere, or the tests prove nothing."""
    bad = {"skip": 0, "carry": 0, "blind": 0}
    for seed in (3, 4):
        pairs, rows = random_case(seed, 20, 45, 10)
        g, d = graph(spark, pairs, 20), change(spark, rows)
        model = models.sage(4, "max", 3)
        st = full.bootstrap(g, model)
        want = truth(spark, g, d, model)
        for name, options in (("skip", {"skip_changed": "vertex"}), ("carry", {"carry": False}), ("blind", {"check": False})):
            bad[name] += values(engine.apply(st, d, **options).output()) != want
    assert all(bad.values()), bad


def test_edges_of_the_definition(spark):
    model = models.gcn(2, "max", 1, features=2)
    # a vertex that loses all its edges; an empty change; a star's tied extreme
    g = graph(spark, {(1, 2), (2, 3), (2, 4)}, 5)
    st = full.bootstrap(g, model)
    assert values(engine.apply(st, change(spark, [])).output()) == values(st.out)
    d = change(spark, [(1, 2, "DEL"), (2, 3, "DEL"), (2, 4, "DEL")])
    assert values(engine.apply(st, d).output()) == truth(spark, g, d, model) == {v: [0.0, 0.0] for v in range(1, 6)}
    mean = models.gcn(2, "mean", 1, features=2)
    st = full.bootstrap(g, mean)
    assert values(engine.apply(st, d).output()) == truth(spark, g, d, mean)
    d = change(spark, [(1, 5, "INS"), (3, 5, "INS")])
    assert values(engine.apply(st, d).output()) == truth(spark, g, d, mean)


def test_directed_graph_and_updates(spark):
    rng = random.Random(5)
    pairs = {tuple(rng.sample(range(1, 16), 2)) for _ in range(40)}
    g = graph(spark, pairs, 15, directed=True)
    model = models.gin(3, "max", 2)
    st = full.bootstrap(g, model)
    gone = sorted(pairs)[::9]
    d = change(spark, [(a, b, "DEL") for a, b in gone])
    up = graphs.features(g.vertices.where("v % 4 = 0"), 3).select("v", F.transform("x", lambda c: c - 1.0).alias("x"))
    x = graphs.features(g.vertices, 3).join(up.withColumnRenamed("x", "y"), "v", "left").select("v", F.coalesce("y", "x").alias("x"))
    want = values(full.infer(g.with_edges(dynamics.apply_delta(g.edges, d)), model, x))
    assert values(engine.apply(st, d, updated=up).output()) == want


def test_requests_become_a_net_change(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3)], "src bigint, dst bigint")
    raw = change(spark, [(1, 3, "INS"), (3, 1, "INS"), (1, 2, "INS"), (2, 4, "DEL"), (5, 5, "INS"), (2, 3, "DEL"), (4, 5, "INS"), (5, 4, "DEL")])
    assert {tuple(r) for r in dynamics.normalize_delta(raw, edges).collect()} == {(1, 3, "INS"), (2, 3, "DEL")}
    timed = raw.withColumn("request_id", F.monotonically_increasing_id())
    assert ("INS" not in {r.op for r in dynamics.normalize_delta(timed.where("src in (4, 5) and dst in (4, 5)"), edges).collect()})


def test_extremes_and_mirror(spark):
    for fn in ("max", "min"):
        sign = 1 if fn == "max" else -1
        got = {}
        for r in check.extremes(spark, fn).collect():
            got.setdefault(r.case_id, [r.condition, [None] * 4])[1][r.ch] = sign * r.val
        assert [got[i][0] for i in range(1, 7)] == ["exposed", "covered", "exposed", "no_reset", "no_reset", "no_reset"]
        for i, _, _, want in check.CASES:
            assert got[i][1] == want
    one = spark.createDataFrame([(None, None, [-5.0])], "a array<double>, d array<double>, x array<double>")
    row = one.select(monotone.classify("a", "d", "x", "max").alias("c"), vectors.extreme(F.col("a"), F.col("x"), "max").alias("n")).first()
    assert (row.c, row.n) == ("no_reset", [-5.0])


def test_one_by_one_reads_more_than_grouped():
    near = {1: [13, 13], 2: [11, 16], 3: [14, 16]}
    new, reads = events.sequential([14, 16], near, [("DEL", 3, [14, 16]), ("INS", 4, [15, 17])])
    assert new == [15, 17] and reads > 2


def test_irreversible_and_global_models_are_refused():
    with pytest.raises(models.NotReversible):
        models.gcn(agg="std")
    spec = models.gcn()
    from dataclasses import replace

    with pytest.raises(models.NotLocal):
        replace(spec, layers=(replace(spec.layers[0], norm="exact"),)).validate()
    assert [models.reversibility(f) for f in ("max", "mean", "std")] == ["partial", "full", "none"]
    assert spec.with_aggregation("mean").fn == "mean"


def test_fused_respects_its_budget(spark):
    g = graph(spark, {(1, 2), (2, 3)}, 3)
    model = models.gcn(4, "max", features=4)
    assert values(fused.infer(g, model)) == values(full.infer(g, model))
    with pytest.raises(fused.OutOfBudget):
        fused.infer(g, model, mem_limit=10)


def test_wide_models_go_through_arrow(spark):
    pairs, rows = random_case(6, 20, 40, 4)
    g, d = graph(spark, pairs, 20), change(spark, rows)
    for model in (models.gcn(32, "max", features=20), models.sage(24, "mean"), models.gin(20, "max", 2)):
        st = full.bootstrap(g, model)
        assert values(engine.apply(st, d).output()) == truth(spark, g, d, model)
    x = graphs.features(g.vertices, 70)
    b = vectors.unblocks(vectors.blocks(x, "v", "x", 32), "v")
    assert x.exceptAll(b.withColumnRenamed("vec", "x")).count() == 0


def test_cost_rule():
    assert measure.choose(10, 8, 10**6, 10**7, 2) == "incremental"
    assert measure.choose(10**7, 8, 10**6, 10**7, 2) == "full"
    assert [w for w, *_ in measure.state_overhead(10, 20, 8)] == [256, 32]


def test_large_steps_are_cut_and_equal(spark, monkeypatch):
    """The same plan with every step beyond the driver's bound."""
    from deltainfer.sources import scratch

    monkeypatch.setattr(scratch, "SMALL_BYTES", -1)
    monkeypatch.setattr(engine, "FEW", 0)
    pairs, rows = random_case(11)
    g, d = graph(spark, pairs, 25), change(spark, rows)
    for model in (models.sage(4, "max"), models.gcn(4, "mean", features=4)):
        r = engine.apply(full.bootstrap(g, model), d)
        assert values(r.output()) == truth(spark, g, d, model) and len(r.paths) > 4


def test_wide_vectors_and_compiled_plans(spark):
    pairs, rows = random_case(12)
    g, d = graph(spark, pairs, 25), change(spark, rows)
    wide = models.gcn(40, "max", features=4)
    assert values(engine.apply(full.bootstrap(g, wide), d).output()) == truth(spark, g, d, wide)
    for model in (models.gcn(4, "mean", features=4), models.sage(4, "min"), models.gin(4, "sum", 2), models.light(4)):
        assert values(fused.infer(g, model)) == values(full.infer(g, model)), model.name


def test_frozen_normalisation(spark):
    from deltainfer.operators import norm

    pairs, rows = random_case(13)
    g, d = graph(spark, pairs, 25), change(spark, rows)
    model = models.normalized(models.sage(4, "max"))
    with pytest.raises(ValueError):
        model.validate()
    with pytest.raises(ValueError):
        models.LayerSpec(4, 4, norm="other") and models.ModelSpec("x", 4, (models.LayerSpec(4, 4, norm="other"),)).validate()
    trained = norm.freeze(g, model)
    want = truth(spark, g, d, trained)
    assert want != truth(spark, g, d, models.sage(4, "max"))
    assert values(engine.apply(full.bootstrap(g, trained), d).output()) == want == values(fused.infer(g.with_edges(dynamics.apply_delta(g.edges, d)), trained))
    # by the definition, on the first layer
    bare = values(full.infer(g, models.sage(4, "max", 1)))
    mu, inv = trained.stats[0]
    for c in range(4):
        col = [h[c] for h in bare.values()]
        mean = sum(col) / len(col)
        assert abs(mu[c] - mean) <= 1 / 256 and abs(inv[c] - (sum(x * x for x in col) / len(col) - mean * mean + 1e-5) ** -0.5) < 1e-3


def test_user_events_carry_what_is_applied(spark):
    from dataclasses import replace

    pairs, rows = random_case(14)
    g, d = graph(spark, pairs, 25), change(spark, rows)
    hooked = models.sage_with_hooks(4)
    want = truth(spark, g, d, models.sage(4))
    assert values(engine.apply(full.bootstrap(g, hooked), d).output()) == want
    mute = replace(hooked.hooks[0], apply=lambda events, state, layer: events.selectExpr("dst AS v", "transform(payload, p -> 0.0D) AS payload"))
    assert values(engine.apply(full.bootstrap(g, replace(hooked, hooks=(mute,))), d).output()) != want


def test_models_take_few_lines():
    import inspect

    for build in (models.gcn, models.sage, models.gin):
        body = [x for x in inspect.getsource(build).splitlines() if x.strip() and not x.strip().startswith(('"""', "#", "def "))]
        assert len(body) < 10


def test_head_after_an_observation(spark):
    """Scores also where the session holds observations, which earlier queries leave."""
    from pyspark.ml.functions import array_to_vector
    from pyspark.sql import Observation
    from pyspark.sql import functions as F

    from deltainfer.plans import norm_experiment

    seen = Observation()
    rows = spark.range(40).observe(seen, F.count(F.lit(1)).alias("n")).selectExpr("cast(id % 2 as double) as y", "array(cast(id % 2 as double), 1.0D) as h").select("y", array_to_vector("h").alias("features"))
    assert rows.count() == seen.get["n"] == 40
    model = norm_experiment.head(rows)
    assert not model.hasSummary
    assert model.transform(rows).where("prediction = y").count() == 40


def test_accuracy_broadcasts_no_table_of_vertices(spark, tmp_path):
    """Equal texts give vectors that take little in files and much on the driver."""
    from deltainfer.plans import norm_experiment

    n, limit = 60_000, "spark.sql.maxBroadcastTableSize"
    text = "concat('line ', id % 3, ' of it\\nword ', id % 7) as text"
    spark.range(n).selectExpr("id as doc_id", text, "if(id % 7 < 3, 'de', 'en') as lang", "'s' as source", "12L as n_chars").write.parquet(f"{tmp_path}/documents.parquet")
    spark.range(n).selectExpr("id as doc_id", "cast(id % 3 = 0 as int) as quality", "0 as toxic").write.parquet(f"{tmp_path}/labels.parquet")
    before = spark.conf.get(limit)
    spark.conf.set(limit, "3MB")
    try:
        rows = norm_experiment.run(spark, str(tmp_path), (20,)).collect()
    finally:
        spark.conf.set(limit, before)
    assert len(rows) == 4
    assert all(0 <= r.exact_accuracy <= 1 and 0 <= r.frozen_accuracy <= 1 for r in rows)
