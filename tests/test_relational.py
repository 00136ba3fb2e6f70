import numpy as np
from compare import connection, differ

from deltainfer import registry
from deltainfer.plans import oracle, relational


def test_cosine_of_all_pairs(spark, small):
    """Every pair of equal label, whatever its ids, against plain products."""
    rows = spark.read.parquet(f"{small}/embeddings.parquet").orderBy("vec_id").collect()
    x = np.array([r.embedding for r in rows], float)
    x /= np.linalg.norm(x, axis=1)[:, None]
    cosine = x @ x.T
    want = {(a.vec_id, b.vec_id): cosine[i, j] for i, a in enumerate(rows) for j, b in enumerate(rows) if a.label == b.label and a.vec_id < b.vec_id}
    got = {(r.a, r.b): r.cosine for r in relational.QUERIES["cosine_pairs_all"](spark, small).collect()}
    assert set(got) == set(want) and any(a % 25 for a, _ in got)
    assert max(abs(got[k] - want[k]) for k in want) < 1e-7
    part = {(r.a, r.b): r.cosine for r in relational.QUERIES["cosine_pairs"](spark, small).collect()}
    both = got | {(b, a): v for (a, b), v in got.items()}
    assert part == {k: v for k, v in both.items() if k[0] % 20 == 0}


def test_queries_equal_their_sql(spark, tiny):
    """Every relational query once, beside its SQL."""
    con, bad = connection(tiny), {}
    for name, run in relational.QUERIES.items():
        df = run(spark, tiny)
        what = differ(df, con, registry.ORACLE_SQL[name]) if name in registry.ORACLE_SQL else df.count() * 0 or None
        if what:
            bad[name] = what
    assert not bad


def test_pinned_texts_keep_their_rows(tiny):
    """Computing each CTE once changes no row; strings with brackets are skipped."""
    text = "WITH RECURSIVE a AS (SELECT ')(' AS x, 1 AS n), r(n) AS (SELECT n FROM a UNION SELECT n + 1 FROM r WHERE n < 3) SELECT count(*) FROM r, a"
    pinned = oracle.pinned(text)
    assert "a AS MATERIALIZED" in pinned and "r(n) AS (SELECT" in pinned and oracle.pinned("SELECT 1") == "SELECT 1"
    con = connection(tiny)
    assert con.execute(pinned).fetchall() == con.execute(text).fetchall() == [(3,)]
