import random

import numpy as np

from deltainfer.llm import decontaminate as D

DOCS, ITEMS = "doc_id long, text string, item_id string, score int", "item_id long, text string, doc_id int"


def plain_alignment(a, b):
    h = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
    best = 0
    for i in range(1, len(a) + 1):
        for j in range(1, len(b) + 1):
            h[i][j] = max(0, h[i - 1][j - 1] + (2 if a[i - 1] == b[j - 1] else -1), h[i - 1][j] - 1, h[i][j - 1] - 1)
            best = max(best, h[i][j])
    return best


def test_alignment_against_the_full_table():
    rng = random.Random(1)
    for _ in range(200):
        a = [rng.randrange(6) for _ in range(rng.randrange(1, 15))]
        b = [rng.randrange(6) for _ in range(rng.randrange(1, 25))]
        assert D.align(np.array(a), np.array(b))[0] == plain_alignment(a, b)


def test_planted_copies(spark):
    rng = random.Random(2)
    vocab = [f"w{i}" for i in range(3000)]
    text = lambda n: [rng.choice(vocab) for _ in range(n)]
    items = [text(30) for _ in range(20)]
    docs = [text(200) for _ in range(100)]
    truth = set()
    for d in range(0, 60, 3):
        k, copy = d % 20, list(items[d % 20])
        if d % 2:
            for _ in range(5):
                copy[rng.randrange(len(copy))] = rng.choice(vocab)
            del copy[rng.randrange(len(copy))]
        docs[d] = docs[d][:50] + copy + docs[d][50:]
        truth.add((d, k))
    dd = spark.createDataFrame([(i, " ".join(w).upper() + ".", "x", 1) for i, w in enumerate(docs)] + [(900, None, "", 1), (901, "", "", 1), (None, "w1", "", 1)], DOCS)
    bb = spark.createDataFrame([(i, ", ".join(w), 5) for i, w in enumerate(items)] + [(77, None, 1), (78, "", 1)], ITEMS)
    got = D.contaminated(dd, bb).collect()
    assert {(r.doc_id, r.item_id) for r in got} == truth
    assert {(r.doc_id, r.item_id) for r in D.contaminated(dd, bb, slice_words=100).collect()} == truth
    kept = D.decontaminate(dd, bb)
    assert kept.where("doc_id < 100").count() == 100 - len(truth) and kept.count() == 103 - len(truth)


def test_short_items_and_empty_tables(spark):
    dd = spark.createDataFrame([(1, "a very special phrase", "", 1), (2, "alpha omega", "", 1)], DOCS)
    bb = spark.createDataFrame([(5, "alpha omega", 1), (5, "alpha omega", 1)], ITEMS)
    assert [r.doc_id for r in D.contaminated(dd, bb).collect()] == [2, 2]
    assert D.contaminated(dd, bb.limit(0)).collect() == [] and D.contaminated(dd.limit(0), bb).collect() == []


def test_common_passage_keeps_its_seeds(spark):
    """A passage that most documents share is still found in each of them."""
    passage = " ".join(f"p{i}" for i in range(25))
    dd = spark.createDataFrame([(i, f"q{i} q{i+1} {passage} r{i}" if i % 3 else f"q{i} only", "", 1) for i in range(90)], DOCS)
    bb = spark.createDataFrame([(1, passage, 1)], ITEMS)
    assert {r.doc_id for r in D.contaminated(dd, bb).collect()} == {i for i in range(90) if i % 3}


def test_edited_copies_keep_their_seeds(spark):
    """Every fourth or fifth word replaced, once and a thousand times, with and without an intact copy."""
    rng = random.Random(4)
    vocab = [f"w{i}" for i in range(5000)]
    items = [[rng.choice(vocab) for _ in range(n)] for n in (50, 100, 50, 100, 60, 60)]
    edited = lambda k, every: [f"e{rng.randrange(10**6)}" if i % every == every - 1 else w for i, w in enumerate(items[k])]
    copies = [(k, edited(k, every)) for k, every in enumerate((5, 5, 4, 4))]
    copies += [(4, items[4]), (4, edited(4, 5))] + [(5, edited(5, 5)) for _ in range(1000)]
    rows = [(i, " ".join(["before", *copy, "after"]), "", 1) for i, (_, copy) in enumerate(copies)]
    bb = spark.createDataFrame([(k, " ".join(w), 1) for k, w in enumerate(items)], ITEMS)
    got = D.contaminated(spark.createDataFrame(rows, DOCS), bb).collect()
    assert {(r.doc_id, r.item_id) for r in got} == {(i, k) for i, (k, _) in enumerate(copies)}
    assert all(r.score > 0.5 for r in got)


def test_unaligned_places_hold_no_copy():
    """The words in common bound the alignment from above."""
    rng = random.Random(5)
    for _ in range(300):
        words = [[f"v{rng.randrange(9)}" for _ in range(n)] for n in (rng.randrange(3, 20), rng.randrange(3, 40))]
        items = D.Items([(0, " ".join(words[0]))])
        m = D.Matcher(items, np.ones(len(items.code), bool), 0.4)
        text = items.number(" ".join(words[1]))
        assert D.align(items.words[0], text)[0] <= 2 * m.most(0, text)


def test_recall_over_edit_rates():
    """Share of edited copies found, by the share of words replaced at random; clean texts stay."""
    rng = random.Random(6)
    vocab = [f"w{i}" for i in range(4000)]
    items = [(k, " ".join(rng.choice(vocab) for _ in range(40))) for k in range(60)]
    held = D.Items(items)
    m = D.Matcher(held, np.ones(len(held.code), bool), D.THRESHOLD)
    least = {0.0: 1.0, 0.1: 1.0, 0.2: 1.0, 0.3: 0.95, 0.4: 0.5}
    for rate, want in least.items():
        found = 0
        for k, t in items:
            copy = [rng.choice(vocab) if rng.random() < rate else w for w in t.split()]
            around = [rng.choice(vocab) for _ in range(100)]
            found += k in {h[0] for h in m.hits(" ".join(around[:50] + copy + around[50:]))}
        assert found / len(items) >= want, (rate, found)
    assert not any(list(m.hits(" ".join(rng.choice(vocab) for _ in range(150)))) for _ in range(60))


def test_one_seed_is_enough():
    item = " ".join(f"a{i}" for i in range(9))
    held = D.Items([(1, item)])
    m = D.Matcher(held, np.ones(len(held.code), bool), 0.4)
    assert [h[0] for h in m.hits("x a0 y a2 a3 a4 z a6 a7 u")] == [1]  # one intact 3-gram
    assert D.words("«Élan» d’été — naïve_x") == [w.encode() for w in ("élan", "d", "été", "naïve", "x")] and D.words("A_b-C") == [b"a", b"b", b"c"]
