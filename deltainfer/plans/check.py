"""Checks: equality of states, the extremes fixture, and label propagation."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.functions.vectors import extreme
from deltainfer.operators import monotone
from deltainfer.plans.full import State
from deltainfer.sources.scratch import cut

# A stored aggregate and the three neighbours it is the maximum of.
OLD = [14.0, 16.0, 12.0, 3.0]
B, C, D = [13.0, 13.0, 3.0, 2.0], [11.0, 16.0, 12.0, 3.0], [14.0, 16.0, 8.0, 1.0]
# case, deleted, added, maximum of what remains with the addition
CASES = [
    (1, D, [12.0, 20.0, 1.0, 1.0], [13.0, 20.0, 12.0, 3.0]),
    (2, D, [15.0, 17.0, 0.0, 0.0], [15.0, 17.0, 12.0, 3.0]),
    (3, D, None, [13.0, 16.0, 12.0, 3.0]),
    (4, B, None, OLD),
    (5, None, [1.0, 1.0, 1.0, 1.0], OLD),
    (6, None, [20.0, 0.0, 0.0, 0.0], [20.0, 16.0, 12.0, 3.0]),
]


def extremes(spark: SparkSession, fn: str = "max") -> DataFrame:
    """(case_id, condition, ch, val): each case classified and incremented; for
    min every value is mirrored."""
    turn = lambda v: v if v is None or fn == "max" else [-x for x in v]
    rows = [(i, turn(OLD), turn(d), turn(a), turn(t)) for i, d, a, t in CASES]
    df = spark.createDataFrame(rows, "case_id int, old array<double>, del array<double>, add array<double>, again array<double>")
    cond = monotone.classify("old", "del", "add", fn)
    new = monotone.update("old", "add", "condition", "again", fn)
    return df.withColumn("condition", cond).select("case_id", "condition", F.posexplode(new).alias("ch", "val"))


def _values(rows: list[tuple]) -> str:
    return ", ".join(f"({', '.join(map(str, r))})" for r in rows)


_LEFT = {1: [B, C, CASES[0][2]], 2: [B, C, CASES[1][2]], 3: [B, C], 4: [C, D], 5: [B, C, D, CASES[4][2]], 6: [B, C, D, CASES[5][2]]}
EXTREMES_SQL = f"""WITH rest(case_id, ch, val) AS (VALUES {_values([(i, c, v[c]) for i, vs in _LEFT.items() for v in vs for c in range(4)])}),
del(case_id, ch, val) AS (VALUES {_values([(i, c, d[c]) for i, d, _, _ in CASES if d for c in range(4)])}),
add(case_id, ch, val) AS (VALUES {_values([(i, c, a[c]) for i, _, a, _ in CASES if a for c in range(4)])}),
old(ch, val) AS (VALUES {_values([(c, OLD[c]) for c in range(4)])}),
cond AS (SELECT d.case_id, bool_or(d.val = o.val) AS hit, bool_and(d.val <> o.val OR coalesce(a.val >= o.val, false)) AS safe
 FROM del d JOIN old o USING (ch) LEFT JOIN add a ON a.case_id = d.case_id AND a.ch = d.ch GROUP BY 1)
SELECT CAST(r.case_id AS INTEGER) AS case_id, CASE WHEN c.hit IS NULL OR NOT c.hit THEN 'no_reset' WHEN c.safe THEN 'covered' ELSE 'exposed' END AS condition,
 CAST(r.ch AS INTEGER) AS ch, CAST(max(r.val) AS DOUBLE) AS val FROM rest r LEFT JOIN cond c ON c.case_id = r.case_id GROUP BY r.case_id, r.ch, c.hit, c.safe"""


def equal_state(a: State, b: State) -> int:
    """How many rows of messages, aggregates and outputs differ, both ways."""
    bad = 0
    for l in a.layers:
        x, y = (s.layers[l].select("v", "m", "a", "deg") for s in (a, b))
        bad += x.exceptAll(y).count() + y.exceptAll(x).count()
    return bad + a.out.exceptAll(b.out).count() + b.out.exceptAll(a.out).count()


def min_propagation(edges: DataFrame, rounds: int, labels: DataFrame | None = None) -> DataFrame:
    """(v, label): the smallest label within *rounds* steps: the min aggregate
    with the own message is a relaxation with weights of zero. Only vertices
    whose label fell hand it on."""
    if labels is None:
        labels = edges.select(F.col("src").alias("v")).distinct().select("v", F.col("v").alias("label"))
    cur, _ = cut(labels, "labels")
    moved = cur
    for _ in range(rounds):
        offers = edges.join(moved.withColumnRenamed("v", "src"), "src").groupBy(F.col("dst").alias("v")).agg(F.min("label").alias("offer"))
        nxt = cur.join(offers, "v", "left").select("v", F.least("label", "offer").alias("label"), (F.col("offer") < F.col("label")).alias("fell"))
        nxt, _ = cut(nxt, "labels")
        moved, cur = nxt.where("fell").select("v", "label"), nxt.select("v", "label")
        if not moved.limit(1).count():
            break
    return cur


def blind(old, come, fn: str = "max"):
    """The increment that ignores conditions; must differ where exposed."""
    return extreme(old, come, fn)
