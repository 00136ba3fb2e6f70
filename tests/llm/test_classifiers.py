import zlib

import numpy as np

from deltainfer.llm import langid, quality


def test_quality_on_held_out_rows(spark, small):
    got = {r.doc_id: r for r in quality.op1_quality_classifier(spark, small).collect()}
    assert len(got) == spark.read.parquet(f"{small}/documents.parquet").count()
    right = n = ones = 0
    for r in spark.read.parquet(f"{small}/labels.parquet").collect():
        g = got[r.doc_id]
        assert g.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0)
        assert 0 <= g.score <= 1 and g.predicted == int(g.score >= 0.3)
        if g.held_out:
            right, n, ones = right + (g.predicted == r.quality), n + 1, ones + r.quality
    assert right / n > max(0.88, ones / n), (right, n, ones)


def test_contexts_against_counting():
    rng = np.random.default_rng(0)
    index = quality.index_vectors()
    assert (np.abs(index[:-1]).sum(axis=1) == quality.SIGNS).all() and not index[-1].any()
    rows = rng.integers(0, 50, 40)
    acc = np.zeros((quality.WORDS + 1, quality.WIDTH), np.int64)
    quality.add_contexts(rows, index, acc)
    want = np.zeros(acc.shape)
    for i in range(40):
        for j in range(max(0, i - 2), min(40, i + 3)):
            if i != j:
                want[rows[i]] += index[rows[j]]
    assert np.allclose(acc, want)


def test_vectors_do_not_depend_on_rows_around(spark):
    texts = ["alpha beta", "gamma delta", "alpha gamma", "beta delta", "delta alpha", "one", None] * 3
    docs = spark.createDataFrame([(t,) for t in texts], "text string")
    a, b = quality.word_vectors(docs.repartition(1)), quality.word_vectors(docs.orderBy("text").repartition(5))
    assert (a == b).all()
    index, known = quality.index_vectors(), quality.Numbers()
    own = {w: int(quality.numbers(w, known)[0]) for w in ("alpha", "beta", "gamma", "delta")}
    want = 3 * (index[own["beta"]] + index[own["gamma"]] + index[own["delta"]])  # beside alpha in three documents, each thrice
    assert np.allclose(a[own["alpha"], : quality.WIDTH], want / np.linalg.norm(want))


def test_pooling_in_pieces(monkeypatch):
    rng = np.random.default_rng(5)
    vec = rng.normal(size=(quality.WORDS, 6)).astype(np.float32)
    text = " ".join(f"w{i}" for i in rng.integers(0, 30, 50))
    n = quality.numbers(text, quality.Numbers())
    want = [vec[n].mean(axis=0)] + [(vec[n][d:] * vec[n][:-d]).mean(axis=0) for d in range(1, quality.LAGS + 1)]
    for piece in (1, 3, 7, 1000):
        monkeypatch.setattr(quality, "_PIECE", piece)
        assert np.allclose(quality.pooled(text, vec, quality.Numbers()), np.concatenate(want), atol=1e-6)
    assert not quality.pooled("", vec, quality.Numbers()).any() and np.isfinite(quality.pooled("one two", vec, quality.Numbers())).all()


def test_sample_holds_one_row_of_an_id(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(quality, "fit", lambda x, y: seen.append(len(x)))
    rows = [(1, f"text {i}") for i in range(500)] + [(i, "other") for i in range(2, 40)]
    labels = spark.createDataFrame([(i, i % 2) for i in range(1, 40)], "doc_id long, quality int")
    quality.train(spark.createDataFrame(rows, "doc_id long, text string"), labels, np.zeros((quality.WORDS, 4), np.float32))
    assert seen[0] <= 39


def test_rare_languages_are_learned(spark):
    rows = [(i, "the of and" * 3, "en") for i in range(3000)] + [(5000 + i, "der die das " * 3, "de") for i in range(12)] + [(1, f"row {i}", "en") for i in range(200)]
    model = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"), sample=40)
    assert model.names == ["de", "en"]


def test_quality_edges(spark):
    docs = spark.createDataFrame([(1, None, 1), (2, "", 1), (3, "plain " * 50, 1), (3, "plain " * 50, 1), (None, "x", 1)], "doc_id long, text string, quality int")
    none = spark.createDataFrame([(1, None, 0)], "doc_id long, quality int, text int")
    assert [r.quality_score for r in quality.scored(docs, none).collect()] == [0.5] * 5
    assert quality.scored(docs.limit(0), none).collect() == []
    rows = [(i, ("good calm words here " if i % 2 else "BUY!! NOW!! $$$ ") * 9, 0) for i in range(400)]
    many = spark.createDataFrame(rows + [(1000, None, 0), (1001, "", 0)], docs.schema)
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(300)], none.schema)
    got = {r.doc_id: r.quality_score for r in quality.scored(many, labels).collect()}
    assert all((got[i] > 0.5) == bool(i % 2) for i in range(400)) and got[1000] == got[1001]
    assert quality.keep_good(many, labels).columns == many.columns


def test_language_on_held_out_rows(spark, small):
    docs = {r.doc_id: r for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    got = langid.op10_language_id(spark, small).collect()
    held = [r for r in got if r.held_out]
    assert len(got) == len(docs) and held
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert np.mean([r.lang_pred == docs[r.doc_id].lang for r in held]) > 0.93
    assert all(0 <= r.score <= 1 for r in got)


def test_language_edges(spark, tmp_path):
    rows = [(i, ("the of and " if i % 2 else "der die das ") * 9, "en" if i % 2 else "de", 1) for i in range(200)]
    rows += [(300, None, "en", 1), (301, "", None, 1), (302, "12 34 !?", "en", 1), (303, "der die " * 90_000, None, 1), (None, "the", "en", 1), (1, rows[1][1], "en", 1)]
    path = f"{tmp_path}/documents.parquet"
    spark.createDataFrame(rows, "doc_id long, text string, lang string, score int").write.parquet(path)
    got = {r.doc_id: r for r in langid.op10_language_id(spark, str(tmp_path)).collect()}
    assert all(got[i].lang_pred == ("en" if i % 2 else "de") for i in range(200))
    assert [got[i].lang_pred for i in (300, 301, 302)] == ["und"] * 3 and got[303].lang_pred == "de"
    assert len(spark.read.parquet(path).collect()) == len(langid.op10_language_id(spark, str(tmp_path)).collect())
    assert [r.lang_found.lang_pred for r in langid.identify(spark.createDataFrame([(1, "a")], "doc_id long, text string"), None).collect()] == ["und"]


def test_long_texts_are_counted_whole():
    t = "ab c" * 5000
    assert (langid.term_counts(t, piece=777) == langid.term_counts(t)).all()
    assert langid.term_counts("abc").sum() == 6 and langid.term_counts("").sum() == 0


def test_weights_are_sparse_and_calibrated():
    rng = np.random.default_rng(3)
    rows, y = [], []
    for i in range(300):
        k = i % 3
        on = np.unique(np.concatenate((rng.integers(0, 500, 20), [1000 + k, 1003 + k])))
        rows.append((on, np.full(len(on), len(on) ** -0.5)))
        y.append(k)
    m = langid.fit(rows, np.array(y), ["a", "b", "c"], np.ones(langid.FEATURES))
    assert np.mean([m.logits(*r).argmax() == k for r, k in zip(rows, y)]) > 0.99
    assert (m.weights[600:1000] == 0).all() and np.count_nonzero(m.weights) < 1600 and m.temperature > 0


def test_scores_hold_few_documents_at_once():
    """A batch of Spark's is scored in parts; what stands at once has a bound."""
    import pandas as pd

    class Counted:
        sizes = []

        def scores(self, x):
            self.sizes.append(len(x))
            return x[:, 0]

    vec = np.random.default_rng(2).normal(size=(quality.WORDS, 2)).astype(np.float32)
    texts = pd.Series([f"w{i} w{i % 7}" if i % 5 else None for i in range(2500)])
    got = quality.scores(texts, vec, Counted(), quality.Numbers())
    assert Counted.sizes == [1000, 1000, 500]
    assert np.allclose(got, [quality.pooled(t, vec, quality.Numbers())[0] for t in texts])
    assert (quality.scores(texts, vec, None, quality.Numbers()) == 0.5).all() and len(quality.scores(texts[:0], vec, Counted(), quality.Numbers())) == 0
