"""Changing graphs: lifetimes, snapshots, differences and simulated changes.

A change set holds canonical edges with an operation, INS or DEL. Requests are
unordered and may repeat or contradict each other; ``normalize_delta`` reduces
them to the net set against a snapshot before anything else sees them.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

PRIME = 1_000_003


def edge_rank(seed: int, src: str = "src", dst: str = "dst") -> Column:
    """A pseudo-random order of edges by integer arithmetic alone."""
    return ((F.col(src) % PRIME) * 31337 + (F.col(dst) % PRIME) * 7919 + F.lit(seed * 104729)) % PRIME


def assign_lifetimes(edges: DataFrame, seed: int = 1, start: str = "2020-01-01", horizon_days: int = 1000, mean_days: int = 800) -> DataFrame:
    """Every edge gets a creation time inside the horizon, unless it has one, and
    a deletion time; an edge that outlives the horizon has none."""
    day = lambda n: F.expr(f"timestamp'{start}'") + F.make_dt_interval(n.cast("int"))
    born = edge_rank(seed) % horizon_days
    lived = 1 + edge_rank(seed + 1) % (2 * mean_days)
    have = F.col("created_at") if "created_at" in edges.columns else F.lit(None).cast("timestamp")
    created = F.coalesce(have, day(born))
    dies = created + F.make_dt_interval(lived.cast("int"))
    end = day(F.lit(horizon_days))
    return edges.select("src", "dst", created.alias("created_at"), F.when(dies <= end, dies).alias("deleted_at"))


def alive(at: str) -> Column:
    t = F.expr(f"timestamp'{at}'")
    return (F.col("created_at") <= t) & (F.col("deleted_at").isNull() | (F.col("deleted_at") > t))


def snapshot(history: DataFrame, at: str, latest_n: int | None = None) -> DataFrame:
    """Edges alive at a time; the *latest_n* youngest of them if asked. The cut
    is an order of its own, so ties resolve the same everywhere."""
    now = history.where(alive(at))
    if latest_n is not None:
        now = now.orderBy(F.desc("created_at"), "src", "dst").limit(latest_n)
    return now.select("src", "dst")


def diff(old: DataFrame, new: DataFrame) -> DataFrame:
    gone = old.join(new, ["src", "dst"], "left_anti").withColumn("op", F.lit("DEL"))
    come = new.join(old, ["src", "dst"], "left_anti").withColumn("op", F.lit("INS"))
    return gone.select("src", "dst", "op").unionByName(come.select("src", "dst", "op"))


def delta_between(history: DataFrame, start: str, end: str) -> DataFrame:
    """The net change of (start, end], in one pass over the history."""
    before, after = alive(start), alive(end)
    op = F.when(before & ~after, "DEL").when(~before & after, "INS")
    return history.select("src", "dst", op.alias("op")).where("op is not null")


def random_delta(edges: DataFrame, size: int, seed: int = 1, insert_frac: float = 0.5) -> DataFrame:
    """A change of *size* canonical edges. Deleted are the first by one rank;
    inserted are new pairs of ends that are neighbours in another rank."""
    n_ins = int(size * insert_frac)
    e = edges.select("src", "dst")
    gone = e.orderBy(edge_rank(seed), "src", "dst").limit(size - n_ins).withColumn("op", F.lit("DEL"))
    # size is a parameter of the experiment, so this window runs over a few rows
    some = e.orderBy(edge_rank(seed + 77), "src", "dst").limit(4 * size + 8)
    order = Window.orderBy(edge_rank(seed + 77), "src", "dst")
    pairs = some.select("src", F.lead("dst").over(order).alias("dst"), F.row_number().over(order).alias("rn")).where("dst is not null and src < dst")
    pairs = pairs.groupBy("src", "dst").agg(F.min("rn").alias("rn"))
    come = pairs.join(e, ["src", "dst"], "left_anti").orderBy("rn").limit(n_ins).select("src", "dst").withColumn("op", F.lit("INS"))
    return gone.unionByName(come)


def scenarios(edges: DataFrame, plan: dict[int, int]) -> DataFrame:
    """(scenario_id, size, src, dst, op): *plan* maps a size to how many seeds."""
    out, k = None, 0
    for size, count in plan.items():
        for seed in range(count):
            one = random_delta(edges, size, 1000 + seed).select(F.lit(k).alias("scenario_id"), F.lit(size).alias("size"), "src", "dst", "op")
            out, k = one if out is None else out.unionByName(one), k + 1
    return out


def normalize_delta(requests: DataFrame, edges: DataFrame, directed: bool = False) -> DataFrame:
    """The net change: last request per edge wins (by ts, request_id if given,
    else a deletion and an insertion of one edge cancel out), self-loops go, as
    do insertions of present and deletions of absent edges."""
    r = requests
    if not directed:
        r = r.withColumns({"src": F.least("src", "dst"), "dst": F.greatest("src", "dst")})
    r = r.where("src <> dst and op in ('INS', 'DEL')")
    order = [c for c in ("ts", "request_id") if c in r.columns]
    if order:
        net = r.groupBy("src", "dst").agg(F.max_by("op", F.struct(*order)).alias("op"))
    else:
        net = r.groupBy("src", "dst").agg(F.min("op").alias("op"), F.max("op").alias("other")).where("op = other").drop("other")
    here = edges.select("src", "dst")
    ins = net.where("op = 'INS'").join(here, ["src", "dst"], "left_anti")
    gone = net.where("op = 'DEL'").join(here, ["src", "dst"], "left_semi")
    return ins.unionByName(gone).select("src", "dst", "op")


def apply_delta(edges: DataFrame, delta: DataFrame) -> DataFrame:
    """Edges after a net change."""
    kept = edges.select("src", "dst").join(delta.where("op = 'DEL'").select("src", "dst"), ["src", "dst"], "left_anti")
    return kept.unionByName(delta.where("op = 'INS'").select("src", "dst"))
