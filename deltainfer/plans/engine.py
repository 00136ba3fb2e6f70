"""Incremental inference: layer by layer, only what a change reaches.

Each layer reads the events of changed edges and of changed messages, reduces
them per target, evolves the stored aggregates, recomputes exposed targets from
their neighbourhoods, and hands the vertices whose next message changes to the
next layer. Base state is never touched: what changed is a small overlay.

Stored degrees bound the events of a frontier before they are made. While that
bound is small, what a step yields becomes a local relation and the steps of a
layer are a few short jobs: events, stored rows, exposed targets if there are any,
and the new rows. Beyond it, each step is cut into the shared folder and joined by
shuffle; the plan is the same.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from deltainfer.functions.vectors import scale
from deltainfer.operators import accumulative, events, monotone
from deltainfer.operators.aggregate import degree_factor, finished
from deltainfer.operators.transform import first_message, next_message
from deltainfer.plans.full import State
from deltainfer.plans.models import MONOTONIC
from deltainfer.sources.dynamics import apply_delta
from deltainfer.sources.graphs import both_ways, degrees, edges_at
from deltainfer.sources.scratch import Held, cut, fits, hold, hold_few, remove

FEW = 100_000  # changed edges that the driver may read
PRUNE = ("off", "condition", "value", "message")
TRACE = "layer int, v bigint, condition string, changed boolean, carried boolean, n_events bigint, vec_reads bigint"


@dataclass
class Result:
    """Changed rows: layers[l] (v, m, s, deg, a) and out (v, h), with the trace."""

    state: State
    layers: dict[int, DataFrame]
    out: DataFrame
    trace: DataFrame
    edges: DataFrame  # the new canonical edges
    removed: DataFrame | None = None
    paths: list[str] = field(default_factory=list)
    net: DataFrame | None = None  # the net change of the edges

    def output(self) -> DataFrame:
        """(v, h) of every vertex after the change."""
        base = self.state.out
        if self.removed is not None:
            base = base.join(self.removed, "v", "left_anti")
        return overlay(base, self.out, "h")

    def drop(self) -> None:
        for p in self.paths:
            remove(self.out.sparkSession, p)


def overlay(base: DataFrame, changed: DataFrame, col: str) -> DataFrame:
    """Base rows with changed ones over them, new vertices included."""
    new = changed.select("v", F.col(col).alias("_new"), F.lit(True).alias("_hit"))
    both = base.select("v", col).join(new, "v", "full_outer")
    return both.select("v", F.when(F.col("_hit"), F.col("_new")).otherwise(F.col(col)).alias(col))


def apply(
    state: State,
    delta: DataFrame,
    *,
    prune: str = "value",
    incremental: bool = True,
    check: bool = True,
    skip_changed: str = "edge",
    carry: bool = True,
    updated: DataFrame | None = None,
    inserted: DataFrame | None = None,
    removed: DataFrame | None = None,
    drop_zero: bool = False,
    layer_delta: dict[int, DataFrame] | None = None,
    layer_edges: dict[int, DataFrame] | None = None,
) -> Result:
    """Apply the net change *delta* (canonical src, dst, op).

    prune: ``off`` hands every target on, ``condition`` prunes only unchanged
    targets without a reset, ``value`` all unchanged aggregates, ``message`` also
    unchanged next messages. ``incremental=False`` recomputes every target.
    *updated* (v, x) changes features, *inserted* (v, x) adds vertices, *removed*
    (v) takes vertices out, whose edges *delta* must delete. ``check=False``,
    ``skip_changed="vertex"`` and ``carry=False`` are wrong on purpose: negative
    controls. ``drop_zero`` lets accumulative targets rest whose events cancel out.
    Hooks of the model see the frontier of each layer and bring vertices a payload,
    which stands for their own message. *layer_delta*, *layer_edges* serve sampled
    structures, which differ by layer (directed edges of the old structure, and their
    change)."""
    if prune not in PRUNE:
        raise ValueError(prune)
    model, graph = state.model.validate(), state.graph
    mono, spark = model.fn in MONOTONIC, state.out.sparkSession
    paths: list[str] = []

    def held(df: DataFrame, name: str, most: int | None, vectors: int = 0, width: int = 0) -> Held:
        h = hold(df, name, most, events.row_bytes(vectors, width))
        if h.path:
            paths.append(h.path)
        return h

    two_way = lambda e: e if graph.directed else both_ways(e)
    change = hold_few(delta.select("src", "dst", "op"), "net", FEW, 64)
    net, n_net = change.df, change.rows
    new_edges = apply_delta(graph.edges, net)
    changes = layer_delta or dict.fromkeys(state.layers, two_way(net))
    # a change of the samples may be larger than the change of the graph
    n_change = None if layer_delta else n_net if graph.directed else 2 * n_net
    ends = net.select(F.explode(F.array("src", "dst")).alias("v"))
    for d in layer_delta.values() if layer_delta else ():
        ends = ends.union(d.select("src"))
    n_ends = None if layer_delta else 2 * n_net
    if n_ends is None or not fits(n_ends, 64):
        h = held(ends.distinct(), "ends", None)
        ends, n_ends = h.df, h.rows
    stored, named = None, None
    if state.at and change.table is not None and not layer_delta:
        named = sorted({v for c in ("src", "dst") for v in change.table[c].to_pylist()})
    for l, base in state.layers.items():
        one = near(base if named is None else state.at(l, named), ends, n_ends).selectExpr(f"{l} AS layer", "v", "m")
        stored = one if stored is None else stored.unionByName(one)
    kept = held(stored, "stored", model.k * n_ends, 1, max(s.width for s in model.layers))
    stored, unknown = kept.df, None
    if change.table is not None and kept.table is not None:
        # ends without a stored row are blank until something reaches them
        known = set(kept.table["v"].to_pylist())
        blank = {v for c in ("src", "dst") for v in change.table[c].to_pylist()} - known
        unknown = spark.createDataFrame([(v,) for v in blank], "v bigint") if blank else None
    weighted = model.fn == "wsum"
    if weighted:
        # a degree change alters the weight of a vertex's message in every layer
        net_deg = changes[1].groupBy(F.col("src").alias("v")).agg(F.sum(F.when(F.col("op") == "INS", 1).otherwise(-1)).alias("dd"))
        old_deg = degrees(graph.both(), "src") if graph.directed else state.layers[1].select("v", F.col("deg").alias("n"))
        had = near(old_deg, ends, n_ends)
        shifted = net_deg.where("dd <> 0").join(had, "v", "left").select("v", F.coalesce("n", F.lit(0)).alias("n_old"), (F.coalesce("n", F.lit(0)) + F.col("dd")).alias("n_new"), F.lit(True).alias("all"))
        h = held(shifted, "shifted", n_ends)
        shifted, n_shifted = h.df.drop("all"), h.rows
        shifted_reach = h.sums("all", "n_old")[1]

    # the frontier of layer 1: changed features and new vertices
    frontier = spark.createDataFrame([], "v bigint, m_old array<double>, m_new array<double>, reach bigint")
    n_front, reach = 0, 0  # rows, and a bound of their out-edges where one is known
    if updated is not None:
        new = first_message(model, updated).withColumnRenamed("m", "m_new")
        old = state.layers[1].select("v", F.col("m").alias("m_old"), F.col("deg").alias("reach"))
        frontier = frontier.unionByName(new.join(old, "v").select("v", "m_old", "m_new", "reach").where("not (m_old <=> m_new)"))
    if inserted is not None:
        fresh = first_message(model, inserted).select("v", F.lit(None).cast("array<double>").alias("m_old"), F.col("m").alias("m_new"), F.lit(0).cast("bigint").alias("reach"))
        frontier = frontier.unionByName(fresh)
    if updated is not None or inserted is not None:
        h = held(frontier, "frontier", None)
        frontier, n_front, reach = h.df, h.rows, None
    has_self = [s.self_weight for s in model.layers]
    layers: dict[int, DataFrame] = {}
    traces: list[DataFrame] = []

    for l in range(1, model.k + 1):
        width, base, d = model.layers[l - 1].width, state.layers[l], changes[l]
        each = events.row_bytes(2, width)
        adj, one_way = (layer_edges[l], True) if layer_edges else (graph.edges, graph.directed)
        at_layer = stored.where(f"layer = {l}").select("v", "m")
        front, n_from, msgs = frontier, n_front, at_layer.selectExpr("v", "m AS m_old", "m AS m_new")
        now = "CASE WHEN hit THEN m_new ELSE m END AS m_new"
        if n_front:
            hit = events.maybe_broadcast(frontier.selectExpr("v", "m_new", "true AS hit"), n_front, each)
            msgs = at_layer.join(hit, "v", "left").selectExpr("v", "m AS m_old", now)
            if inserted is not None:
                msgs = msgs.unionByName(frontier.where("m_old is null").select("v", "m_old", "m_new"))
        if weighted:
            hit = frontier.selectExpr("v", "m_new", "true AS hit")
            moved = shifted.join(at_layer, "v").join(hit, "v", "left").selectExpr("v", "m AS m_old", now, "greatest(n_old, n_new) AS reach")
            front, n_from = frontier.join(shifted, "v", "left_anti").unionByName(moved), n_front + n_shifted
            at = near(old_deg, front.select("v").union(ends), n_from + n_ends)
            front, msgs = (_weighted(x, shifted, at) for x in (front, msgs))
        ev, most = events.from_edges(d, msgs, mono), n_change
        if n_from:
            out_edges = edges_at(adj, one_way, events.maybe_broadcast(front.select("v", "m_old", "m_new"), n_from, each), "src")
            if skip_changed == "vertex":
                out_edges = out_edges.join(ends.withColumnRenamed("v", "src"), "src", "left_anti")
            ev = ev.unionByName(events.from_vertices(out_edges, d, mono))
            bound = None if reach is None or most is None or one_way else most + reach + n_front
            most = bound if bound is None or not weighted else bound + shifted_reach
        if n_front:
            ev = ev.unionByName(events.no_events(frontier, mono))
        grouped = events.group(ev, model.fn, width)
        if fits(most, events.row_bytes(8, width)):
            # the events are few by their bound: they go to the stored rows, in one job
            n_touch, whole = most, _stored(base)
            if state.at:
                # a stored state is read in the buckets of the targets alone
                h = held(grouped, f"targets{l}", most, 2, width)
                grouped, whole = h.df, _stored(state.at(l, h.table["v"].to_pylist()))
            if unknown is not None or inserted is not None:
                blank = frontier.where("m_old is null").select("v")
                blank = (blank if unknown is None else blank.union(unknown)).distinct()
                whole = whole.unionByName(blank, allowMissingColumns=True)
            rows = whole.join(F.broadcast(grouped), "v")
        else:
            h = held(grouped, f"targets{l}", None)
            grouped, n_touch = h.df, h.rows
            rows = grouped.join(_stored(near(base, grouped.select("v"), n_touch)), "v", "left")
        if n_front:
            side = frontier.selectExpr("v", "m_new", "true AS own", "m_old IS NULL AS fresh")
            rows = rows.join(events.maybe_broadcast(side, n_front, each), "v", "left")
        else:
            rows = rows.selectExpr("*", "CAST(NULL AS ARRAY<DOUBLE>) AS m_new", "false AS own", "false AS fresh")
        if removed is not None:
            rows = rows.join(removed, "v", "left_anti")
        event = "n_events > 0"
        if mono:
            cond = monotone.classify_sql("a_old", "del", "add", model.fn) if incremental else f"'{monotone.EXPOSED}'"
            rows = rows.selectExpr("*", "CAST(coalesce(deg_old, 0) + ddeg AS BIGINT) AS deg", f"CASE WHEN {event} THEN {cond} END AS condition")
            rows = rows.selectExpr("*", f"coalesce(condition = '{monotone.EXPOSED}', false) AS exposed")
            h = held(rows, f"rows{l}", n_touch, 8, width)
            rows, n_touch = h.df, h.rows
            n_exposed, gather = h.sums("exposed", "deg")
            if n_exposed:
                ids = rows.where("exposed").select("v")
                in_edges = edges_at(adj, one_way, events.maybe_broadcast(ids, n_exposed), "dst")
                in_edges = events.drop_changed_edges(in_edges, d).select("src", "dst")
                in_edges = in_edges.unionByName(d.where("op = 'INS'").join(ids.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst"))
                again = monotone.recompute(in_edges, base, frontier if n_front else None, model.fn, width, gather)
                rows = rows.join(events.maybe_broadcast(again, n_exposed, each), "v", "left")
            else:
                rows = rows.selectExpr("*", "CAST(NULL AS ARRAY<DOUBLE>) AS again", "0 AS reads")
            a_new = monotone.update_sql("a_old", "add", f"coalesce(condition, '{monotone.NO_RESET}')", "again", model.fn, check)
            rows = rows.selectExpr("*", f"{a_new} AS a").selectExpr("*", "a AS s")
        else:
            s_new, deg_new = accumulative.update(F.col("s_old"), F.col("deg_old"), F.col("vec"), F.col("ddeg"))
            rows = rows.withColumns({"s": s_new, "deg": deg_new.cast("bigint")})
            rows = rows.withColumn("a", finished(model.fn, F.col("s"), F.col("deg"))).selectExpr("*", f"CASE WHEN {event} THEN 'update' END AS condition", "0 AS reads")
        changed = f"({event} AND NOT (a <=> a_old))"
        goes = changed
        if not mono:
            goes = f"{event} AND NOT (forall(vec, p -> p = 0) AND ddeg = 0)" if drop_zero else event
        elif prune == "off":
            goes = event
        elif prune == "condition":
            goes = f"{changed} OR ({event} AND condition <> '{monotone.NO_RESET}')"
        # own messages that changed: carried on where the layer reads them, or where the vertex is new
        rows = rows.selectExpr(
            "v", "CASE WHEN own THEN m_new ELSE m_base END AS m_now", "a AS a_new", "s", "CAST(coalesce(deg, 0) AS BIGINT) AS deg", "condition",
            f"{changed} AS changed", f"{goes} AS goes", "coalesce(own, false) AS own", "coalesce(fresh, false) AS fresh", "n_events",
            "CAST(coalesce(reads, 0) AS BIGINT) AS reads", "a_old", "m_base", "deg_old",
        )
        reads_own = "m_now"
        if model.hooks:
            # the own part is the user's: it is what user events bring, or what it was
            rows = rows.selectExpr("*", "CAST(NULL AS ARRAY<DOUBLE>) AS _user")
            for hook in model.hooks:
                user = hook.apply(hook.reduce(hook.emit(frontier, l)), state, l).selectExpr("v", "payload AS _new").dropDuplicates(["v"])
                rows = rows.join(user, "v", "left").withColumns({"_user": F.coalesce("_new", "_user"), "goes": F.expr("goes OR _new IS NOT NULL")}).drop("_new")
            reads_own = "coalesce(_user, CASE WHEN fresh THEN m_now END, m_base)"
        keeps = "true" if has_self[l - 1] and carry and not model.hooks else "fresh"
        keep = ["v", "m_now", "a_new", "s", "deg", "condition", "changed", "goes", "own", "fresh", "n_events", "reads", "a_old", "m_base", "deg_old", "carried"]
        rows = rows.selectExpr("*", "a_new AS a", f"{reads_own} AS m", f"own AND {keeps} AS carried")
        on = next_message(model, l, rows, keep, "z_new")
        if l < model.k:
            # the message before is what the same step made of the stored row
            on = next_message(model, l, on.selectExpr("*", "a_old AS a", "m_base AS m"), [*keep, "z_new"], "z_old")
            was = "CASE WHEN deg_old IS NOT NULL THEN z_old END"
            same = f"({was} <=> z_new)" if prune == "message" else "false"
            on = on.selectExpr("*", f"{was} AS z_was", "greatest(deg, deg_old) AS reach", f"(goes OR carried) AND NOT {same} AS moves")
        h = held(on.drop("a_old", "m_base", "z_old").withColumnsRenamed({"a_new": "a", "m_now": "m"}), f"layer{l}", n_touch, 6, width)
        got = h.df
        layers[l] = got.select("v", "m", "s", "deg", "a")
        traces.append(
            got.where("n_events > 0 or own").selectExpr(
                f"{l} AS layer", "v", "condition", "changed", "carried AND NOT changed AS carried", "n_events", "n_events + CAST(n_events > 0 AS BIGINT) + reads AS vec_reads"
            )
        )
        if l < model.k:
            frontier = got.where("moves").selectExpr("v", "z_was AS m_old", "z_new AS m_new", "reach")
            n_front, reach = h.sums("moves", "reach")
        else:
            out = got.where("goes or carried").selectExpr("v", "z_new AS h")
    trace = traces[0]
    for t in traces[1:]:
        trace = trace.unionByName(t)
    return Result(state, layers, out, trace, new_edges, removed, paths, net)


def near(base: DataFrame, ids: DataFrame, rows: int | None) -> DataFrame:
    """The stored rows of some vertices; the ids go to the rows while they are few."""
    return base.join(events.maybe_broadcast(ids, rows), "v", "left_semi")


def _stored(base: DataFrame) -> DataFrame:
    return base.selectExpr("v", "m AS m_base", "s AS s_old", "deg AS deg_old", "a AS a_old")


def refresh(state: State, delta: DataFrame) -> tuple[str, DataFrame]:
    """(strategy, (v, h) of all vertices): incremental, affected-area or full,
    whichever the cost rule expects to read least."""
    from deltainfer.plans import full, khop, measure

    n, e, size = state.out.count(), state.graph.edges.count(), delta.count()
    how = measure.choose(size, 2 * e / max(n, 1), n, 2 * e, state.model.k)
    if how == "incremental":
        return how, apply(state, delta).output()
    new = state.graph.with_edges(apply_delta(state.graph.edges, delta))
    if how == "full":
        return how, full.infer(new, state.model)
    return how, overlay(state.out, khop.infer(state.graph, delta, state.model), "h")


def _weighted(messages: DataFrame, shifted: DataFrame, old_deg: DataFrame) -> DataFrame:
    """Messages times the factor of their degree, before and after the change."""
    m = messages.join(shifted, "v", "left").join(old_deg, "v", "left")
    before, after = F.coalesce("n_old", "n", F.lit(0)), F.coalesce("n_new", "n", F.lit(0))
    rest = [c for c in messages.columns if c == "reach"]
    return m.select("v", scale(F.col("m_old"), degree_factor(before)).alias("m_old"), scale(F.col("m_new"), degree_factor(after)).alias("m_new"), *rest)


def advance(result: Result) -> State:
    """The state after the change: changed rows over the base, written anew."""
    state, paths = result.state, []
    layers = {}
    for l, base in state.layers.items():
        new = result.layers[l]
        kept = base.join(new.select("v"), "v", "left_anti")
        if result.removed is not None:
            kept = kept.join(result.removed, "v", "left_anti")
        layers[l], p = cut(kept.unionByName(new), f"layer{l}")
        paths.append(p)
    out, p = cut(result.output(), "out")
    edges, q = cut(result.edges, "edges")
    vertices = out.select("v")
    graph = state.graph.with_edges(edges)
    return State(state.model, type(graph)(vertices, edges, graph.directed), layers, out, [*paths, p, q])
