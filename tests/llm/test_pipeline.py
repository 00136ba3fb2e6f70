import re

import corpus_pipeline
from deltainfer.llm import decontaminate, near_dedup, secret_scan
from test_near_dedup import brute
from test_tokens import check_pieces


def test_stages(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet").cache()
    columns, before = docs.columns, {r.doc_id: r.text for r in docs.collect()}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, tiny).cache()
        if name == "packing":
            check_pieces(list(before.items()), out.collect())
            break
        assert out.columns == columns
        after = {r.doc_id: r.text for r in out.collect()}
        assert after and set(after) <= set(before)
        if name == "near_duplicates":
            assert set(after) == {i for i, _, _, kept in brute(list(before.items())) if kept}
        if name == "decontamination":
            bench = spark.read.parquet(f"{tiny}/benchmark.parquet")
            assert set(before) - set(after) == {r.doc_id for r in decontaminate.contaminated(docs, bench).collect()}
        if name == "secrets":
            assert set(after) == set(before)
            assert not any(re.search("token = .?[0-9a-f]{40}", t) for t in after.values())
            assert all(r.n_chars == len(r.text) for r in out.collect())
        else:
            assert all(before[i] == t for i, t in after.items())
        docs, before = out, after
    assert secret_scan.KINDS


def test_decisions_travel_with_the_row(spark):
    """Null and repeated ids: every row is judged by its own text."""
    long = lambda k: " ".join(f"w{k}x{i}" for i in range(40))
    rows = [(1, "a token=abcdefghijkl0 b"), (1, "a clean text"), (1, "password: ABCDEFGHIJKLM9"), (None, "x secret=abcdefghijkl1 y"), (None, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(map(tuple, secret_scan.mask(docs).collect()), key=str) == sorted(
        [(1, "a [assign] b"), (1, "a clean text"), (1, "[assign]"), (None, "x [assign] y"), (None, None)], key=str
    )
    bench = spark.createDataFrame([(7, long(1)), (8, long(2))], "item_id long, text string")
    docs = spark.createDataFrame([(None, long(1)), (None, "clean"), (2, long(2)), (2, "clean too"), (3, None)], "doc_id long, text string")
    for words in (10, 1000):
        kept = decontaminate.decontaminate(docs, bench, slice_words=words).collect()
        assert sorted(map(tuple, kept), key=str) == sorted([(None, "clean"), (2, "clean too"), (3, None)], key=str)
    docs = spark.createDataFrame([(5, long(3)), (5, long(3)), (4, long(3)), (None, long(3)), (5, long(4)), (None, long(5)), (None, long(5))], "doc_id long, text string")
    kept = corpus_pipeline.near_duplicate_stage(spark, docs, "").collect()
    assert sorted(map(tuple, kept), key=str) == sorted([(4, long(3)), (5, long(4)), (None, long(5))], key=str)


def test_kept_texts_are_not_shuffled(spark, monkeypatch):
    """Beyond Spark's own bound for broadcasts, with few rows gone, most gone, and too many ids either way."""
    text = lambda k: " ".join(f"w{k}x{i}" for i in range(20))
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        for copies, few, shuffled in ((1, 100, False), (50, 100, False), (50, 0, True)):
            monkeypatch.setattr(near_dedup, "FEW", few)
            docs = spark.createDataFrame([(k, text(k)) for k in range(5)] + [(10 + k, text(0)) for k in range(copies)], "doc_id long, text string")
            out = corpus_pipeline.near_duplicate_stage(spark, docs, "")
            assert ("hashpartitioning" in out._jdf.queryExecution().executedPlan().toString()) == shuffled
            assert sorted(map(tuple, out.collect())) == [(k, text(k)) for k in range(5)]
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
