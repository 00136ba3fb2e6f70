import json
import zlib

import numpy as np
from deltainfer import _tokenizer_assets as P
from tokenizers import Tokenizer

from deltainfer.llm import packing, tokens

SCHEMA = "doc_id long, text string, ids string, slot int"


def reference_ids(text):
    full = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    return full.encode(text or "", add_special_tokens=False).ids + [1]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_permutation_is_one():
    for n in (1, 2, 3, 7, 64, 1000, 4097):
        for key in (1, 2):
            assert sorted(tokens.feistel(np.arange(n), n, key)) == list(range(n))
    assert list(tokens.feistel(np.arange(1000), 1000, 1)) != list(tokens.feistel(np.arange(1000), 1000, 2))


def test_round_trip(spark, tiny, tmp_path):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    got = tokens.op2_token_shards(spark, tiny).collect()
    assert sorted(r.slot for r in got) == list(range(len(got)))
    by = {}
    for r in got:
        by.setdefault(r.doc_id, {})[r.seq_no] = r
        assert r.byte_offset == (r.slot % tokens.RECORDS) * (4 + 2 * tokens.LENGTH) and r.shard == r.slot // tokens.RECORDS
    for d in docs.collect():
        ids = reference_ids(d.text)
        assert len(by[d.doc_id]) == -(-len(ids) // tokens.LENGTH)
        for s, r in by[d.doc_id].items():
            part = ids[s * tokens.LENGTH : (s + 1) * tokens.LENGTH]
            assert r.n_tokens == len(part) and r.ids_crc32 == crc(part)


def test_shards_resume_and_export(spark, tmp_path):
    rows = [(1, None, "", 0), (2, "", "", 0), (3, "word " * 100, "", 0), (3, "word " * 100, "", 0), (4, "a<|endoftext|>b", "", 0), (None, "z", "", 0)]
    shards = tokens.write_shards(spark.createDataFrame(rows, SCHEMA), length=16, records=4)
    every = sorted(tuple(r) for r in shards.read().collect())
    assert [r[0] for r in every] == list(range(shards.total))
    assert sorted(tuple(r) for r in shards.read(6).collect()) == every[6:]
    assert shards.export(str(tmp_path)) == -(-shards.total // 4)
    for slot, doc, seq, shard, at, n, c in every:
        with open(f"{tmp_path}/shard-{shard:09d}.bin", "rb") as f:
            f.seek(at)
            raw = f.read(shards.stride)
        ids = np.frombuffer(raw[4 : 4 + 2 * n], "<u2")
        assert int.from_bytes(raw[:4], "little") == n and crc(ids) == c
    assert 50256 in reference_ids("a<|endoftext|>b")
    assert tokens.write_shards(spark.createDataFrame([], SCHEMA)).read().collect() == []


def check_pieces(rows, got, window=2048):
    pieces, seqs = {}, {}
    for r in got:
        pieces.setdefault(r.doc_id, []).append(r)
        seqs.setdefault(r.sequence_id, []).append(r)
    for d, t in rows:
        ids, at = reference_ids(t), 0
        for r in sorted(pieces[d], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids) and r.ids_crc32 == crc(ids[at : at + r.length])
            at += r.length
        assert at == len(ids)
    for s in seqs.values():
        at = 0
        for r in sorted(s, key=lambda r: r.offset):
            assert r.offset == at and r.length > 0
            at += r.length
        assert at <= window
    return sum(r.length for r in got), len(seqs)


def test_packing(spark, tiny):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{tiny}/documents.parquet").collect()]
    total, n = check_pieces(rows, packing.op6_retrieval_packing(spark, tiny).collect())
    assert n <= total // 2048 + 4  # at most one window a shard is not full


def test_packing_prefers_neighbours_and_edges(spark):
    topics = [["apple pear plum"], ["engine wheel brake"]]
    rows = [(i, " ".join(topics[i % 2] * 12)) for i in range(40)] + [(100, None), (101, ""), (102, "long " * 900)]
    df = spark.createDataFrame([(a, b, "", 0) for a, b in rows], SCHEMA).coalesce(1)
    got = packing.pack(df, window=128).collect()
    check_pieces(rows, got, 128)
    mixed = 0
    seqs = {}
    for r in got:
        seqs.setdefault(r.sequence_id, set()).add(r.doc_id % 2 if r.doc_id < 100 else None)
    mixed = sum(len(s - {None}) > 1 for s in seqs.values())
    assert mixed <= 3
    assert packing.pack(df.limit(0)).collect() == []


def test_ids_are_the_tokenizers(spark, small):
    tok = tokens.tokenizer()
    full = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    texts = [r.text for r in spark.read.parquet(f"{small}/documents.parquet").limit(150).collect()] + ["  a\n\n b\t", "it's 12,5 \u00b2x\u2028 \x1c \x85 é\u0301 日本 🙂", "_a__b_", "'s 'LL"]
    for t in texts:
        assert list(tok.ids(t)[:-1]) == full.encode(t, add_special_tokens=False).ids
    assert json


def windows(docs, window):
    df = np.bincount(np.concatenate([np.unique(d) for d in docs]), minlength=1 << 16)
    idf = np.log(1 + (len(docs) - df + 0.5) / (df + 0.5)).astype(np.float32)
    seqs = {}
    for d, _, _, number, _ in packing.pack_shard([np.array(d, "<u2") for d in docs], idf, np.mean([len(d) for d in docs]), window):
        seqs.setdefault(number, []).append(d)
    return seqs


def test_packing_takes_all_neighbours():
    """Short documents of two topics: a window holds one, but where a topic ends."""
    rng = np.random.default_rng(1)
    docs = [[*rng.choice(np.arange(100, 130) + 1000 * (i % 2), 19), 1] for i in range(300)]
    assert sum(len({d % 2 for d in ds}) > 1 for ds in windows(docs, 500).values()) <= 1


def test_packing_queries_all_ids():
    """A document that shares only the seed's least telling id comes before one that shares none."""
    rare, strangers = list(range(100, 140)), [[500 + i, 600 + i, 1] for i in range(5)]
    fans = [[a, a + 2000, 1] for a in rare]
    common = [[50, 3000 + i, 1] for i in range(60)]
    docs = [[*rare, 50, 1], *strangers, *fans, *common]
    first = windows(docs, 42 + 3 * 100)[0]
    assert not set(range(1, 6)) & set(first) and len(set(first)) == 101
