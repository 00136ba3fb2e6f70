import re

import numpy as np

from deltainfer.llm import near_dedup
from deltainfer.llm.near_dedup import common_counts, linking, near_duplicates

SCHEMA = "doc_id long, text string, id string, n long"


def brute(rows):
    """rows: (doc_id, text). Components by comparing every pair of sets."""
    sets = {}
    for i, t in rows:
        low = re.sub("[A-Z]", lambda m: m[0].lower(), t or "")
        w = re.findall("[^\x20\x09-\x0d]+", low)
        k = min(5, len(w))
        sets[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if k else set()
    comp = {i: i for i in sets}

    def find(x):
        while comp[x] != x:
            x = comp[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            s, t = sets[a], sets[b]
            if s and t and 100 * len(s & t) >= 75 * len(s | t):
                x, y = sorted((find(a), find(b)))
                comp[y] = x
    return {(i, len(sets[i]), find(i), find(i) == i) for i in ids}


def test_against_every_pair(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    assert {tuple(r) for r in near_duplicates(docs).collect()} == brute(rows)


def test_chains_and_groups(spark):
    base = [f"w{i}" for i in range(60)]
    rows = [(1000 - k, " ".join(base[k:] + [f"x{j}" for j in range(k)])) for k in range(0, 30, 3)]
    rows += [(k, " ".join([f"c{k}"] + [f"v{i}" for i in range(40)])) for k in range(1, 40)]
    docs = spark.createDataFrame([(a, b, "z", 1) for a, b in rows], SCHEMA)
    assert {tuple(r) for r in near_duplicates(docs).collect()} == brute(rows)


def test_edges(spark):
    rows = [(1, None), (2, ""), (3, " \t\n"), (4, "a b"), (5, "A  b"), (6, "a b c"), (7, "a b c d e f"), (8, "a b c d e f"), (9, "é É"), (10, "É É")]
    got = near_duplicates(spark.createDataFrame([(a, b, None, None) for a, b in rows] + [(8, "a b c d e f", "", 0), (None, "a b", "", 0)], SCHEMA)).collect()
    assert {tuple(r) for r in got if r.doc_id is not None} == brute(rows)
    assert sum(r.doc_id == 8 for r in got) == 2
    assert [(r.component_id, r.kept) for r in got if r.doc_id is None] == [(None, None)]
    assert near_duplicates(spark.createDataFrame([], SCHEMA)).collect() == []


def test_merge_in_place(spark):
    """A passage shared by all with own ends, and sets too large to be held whole."""
    passage = [f"p{i}" for i in range(70)]
    rows = [(k, " ".join(passage + [f"o{k}x{j}" for j in range(10 + k % 25)])) for k in range(1, 90)]
    long = [f"q{i}" for i in range(900)]
    rows += [(200 + k, " ".join(long[: 900 - 40 * k] + [f"e{k}x{j}" for j in range(40 * k)])) for k in range(8)]
    assert {tuple(r) for r in near_duplicates(spark.createDataFrame([(a, b, "z", 1) for a, b in rows], SCHEMA)).collect()} == brute(rows)


def test_links_between_components():
    rng = np.random.default_rng(3)
    sets = [np.sort(rng.choice(np.arange(60, dtype=np.uint64), rng.integers(30, 55), replace=False)) for _ in range(40)]
    every = np.arange(40)
    want = np.array([[len(np.intersect1d(a, b)) for b in sets] for a in sets])
    assert (common_counts(sets, every, every, width=7) == want).all()
    comp = every % 20
    size = np.array([len(s) for s in sets])
    found = linking(every, comp, size, sets, every[:25], every[25:], 75)
    links = {(x, y) for x in range(25) for y in range(25, 40) if 100 * want[x, y] >= 75 * (size[x] + size[y] - want[x, y])}

    def groups(pairs):
        top = list(range(20))
        for x, y in pairs:
            p, q = top[comp[x]], top[comp[y]]
            top = [q if t == p else t for t in top]
        return [top.index(t) for t in top]

    assert links and groups(links) == groups([(a, b) for a, b, _ in found]) and len(found) < 20


def test_lists_of_the_same_members_are_merged_once(spark, monkeypatch):
    """Texts alike by over half agree on several coordinates, in lists that tell nothing new."""
    seen = []
    merge = near_dedup.merge_lists
    monkeypatch.setattr(near_dedup, "merge_lists", lambda members, share: seen.append(members.select("key", "id").collect()) or merge(members, share))
    rows = [(10 * g + k, " ".join([f"g{g}x{i}" for i in range(50)] + [f"g{g}k{k}x{i}" for i in range(10 + 3 * k)])) for g in range(20) for k in range(3)]
    assert {tuple(r) for r in near_duplicates(spark.createDataFrame([(a, b, "z", 1) for a, b in rows], SCHEMA)).collect()} == brute(rows)
    lists = {}
    for key, i in seen[0]:
        lists.setdefault(key, set()).add(i)
    assert lists and len({frozenset(x) for x in lists.values()}) == len(lists)
