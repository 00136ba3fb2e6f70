"""DuckDB SQL of the experiments: recomputation from scratch on the new
snapshot, in long form (v, ch, val), without events, conditions or state."""

from __future__ import annotations

import re

from deltainfer.plans.models import ModelSpec
from deltainfer.sources.graphs import KIND, KINDS

RANK = "((src % 1000003) * 31337 + (dst % 1000003) * 7919 + {s} * 104729) % 1000003"


def vid(kind: str, key: str) -> str:
    return f"(CAST({KINDS[kind] * KIND} AS BIGINT) + CAST({key} AS BIGINT))"


def text_key(c: str) -> str:
    return f"(CAST('0x' || substr(md5({c}), 1, 9) AS BIGINT) % 999999999989)"


def _pair(a: str, b: str, source: str) -> str:
    return f"SELECT DISTINCT least({a}, {b}) AS src, greatest({a}, {b}) AS dst FROM {source}"


EDGES = {
    "order_part": _pair(vid("order", "l_orderkey"), vid("part", "l_partkey"), "lineitem"),
    "customer_part": _pair(vid("customer", "o_custkey"), vid("part", "l_partkey"), "lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "supplier_part": _pair(vid("supplier", "l_suppkey"), vid("part", "l_partkey"), "lineitem"),
    "copurchase": _pair(vid("part", "a.l_partkey"), vid("part", "b.l_partkey"), "lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey"),
    "user_key": _pair(
        vid("user", "user_id"), vid("key", "CAST(props AS JSON)->>'$.k'"), "(SELECT * FROM events WHERE (CAST(props AS JSON)->>'$.k') IS NOT NULL AND event_type <> 'error')"
    ),
    "page_link": _pair(
        vid("page", "page_id"), vid("target", text_key("href")), "(SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)"
    ),
    "dialog_chain": "SELECT {a} AS src, {b} AS dst FROM (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM (SELECT DISTINCT conv_id, turn FROM conversations)) WHERE nxt = turn + 1".format(
        a=vid("turn", "conv_id * 1000 + turn"), b=vid("turn", "conv_id * 1000 + turn + 1")
    ),
    "doc_line": _pair(
        vid("document", "doc_id"), vid("line", "k"),
        f"(SELECT doc_id, k FROM (SELECT DISTINCT doc_id, {text_key('line')} AS k FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE line <> '') "
        f"QUALIFY count(*) OVER (PARTITION BY k) > 1)",
    ),
    "geo_tree": _pair(vid("customer", "c_custkey"), vid("nation", "c_nationkey"), "customer")
    + " UNION ALL " + _pair(vid("nation", "n_nationkey"), vid("region", "n_regionkey"), "nation"),
    "vec_knn": (
        f"SELECT {vid('vector', 'src')} AS src, {vid('vector', 'dst')} AS dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id "
        "QUALIFY row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) DESC, b.vec_id) <= 10)"
    ),
}


def delta(size: int, seed: int = 1, source: str = "e0", prefix: str = "d") -> str:
    """CTEs ending in *prefix*: (src, dst, op), as dynamics.random_delta."""
    n_ins = int(size * 0.5)
    r1, r2 = RANK.format(s=seed), RANK.format(s=seed + 77)
    return f"""{prefix}_gone AS (SELECT src, dst FROM {source} ORDER BY {r1}, src, dst LIMIT {size - n_ins}),
{prefix}_some AS (SELECT src, dst FROM {source} ORDER BY {r2}, src, dst LIMIT {4 * size + 8}),
{prefix}_next AS (SELECT src, lead(dst) OVER (ORDER BY {r2}, src, dst) AS to_dst, row_number() OVER (ORDER BY {r2}, src, dst) AS rn FROM {prefix}_some),
{prefix}_pairs AS (SELECT src, to_dst AS dst, min(rn) AS rn FROM {prefix}_next WHERE to_dst IS NOT NULL AND src < to_dst GROUP BY ALL),
{prefix}_come AS (SELECT src, dst FROM {prefix}_pairs p WHERE NOT EXISTS (SELECT 1 FROM {source} x WHERE x.src = p.src AND x.dst = p.dst) ORDER BY rn LIMIT {n_ins}),
{prefix} AS (SELECT src, dst, 'DEL' AS op FROM {prefix}_gone UNION ALL SELECT src, dst, 'INS' FROM {prefix}_come)"""


def changed(source: str = "e0", prefix: str = "d", out: str = "e1") -> str:
    return f"{out} AS (SELECT src, dst FROM {source} x WHERE NOT EXISTS (SELECT 1 FROM {prefix}_gone g WHERE g.src = x.src AND g.dst = x.dst) UNION ALL SELECT src, dst FROM {prefix}_come)"


def directed(source: str, out: str) -> str:
    return f"{out} AS (SELECT src, dst FROM {source} UNION ALL SELECT dst, src FROM {source})"


def ends(source: str, out: str) -> str:
    return f"{out} AS (SELECT src AS v FROM {source} UNION SELECT dst FROM {source})"


def features(vertices: str, width: int, out: str) -> str:
    return f"{out} AS (SELECT v, CAST(c.ch AS INTEGER) AS ch, ((v * 7919 + c.ch * 104729) % 33 - 16) / 16.0::DOUBLE AS val FROM {vertices}, range({width}) c(ch))"


def _floor(x: str) -> str:
    return f"floor(({x}) * 256) / 256"


def _linear(src: str, l: int, which: int, rows: int, cols: int) -> str:
    w = f"(SELECT CAST(i.i AS INTEGER) AS i, CAST(j.j AS INTEGER) AS j, ((i.i * 7 + j.j * 13 + {l * 5 + which * 3}) % 17 - 8) / 16.0::DOUBLE AS w FROM range({rows}) i(i), range({cols}) j(j))"
    return f"SELECT x.v, w.j AS ch, sum(x.val * w.w) AS val FROM {src} x JOIN {w} w ON x.ch = w.i GROUP BY 1, 2"


def _factor(n: str) -> str:
    return f"(floor(256.0::DOUBLE / sqrt(greatest(CAST({n} AS DOUBLE), 1.0))) / 256)"


def inference(model: ModelSpec, vertices: str, edges: str, x: str, p: str, layer_edges: dict[int, str] | None = None, stats: str | None = None) -> str:
    """CTEs {p}m1, {p}a1, … ending in {p}out (v, ch, val); *edges* directed. A
    normalised layer takes its statistics from the inference *stats*, its own if None."""
    spec = model.layers[0]
    parts = [f"{p}m1 AS (" + (f"SELECT v, ch, {_floor('val')} AS val FROM ({_linear(x, 1, 0, model.features, spec.width)})" if spec.order == "transform_first" else f"SELECT * FROM {x}") + ")"]
    if model.fn == "wsum":
        parts.append(f"{p}deg AS (SELECT src AS v, count(*) AS n FROM {edges} GROUP BY 1)")
    for l in range(1, model.k + 1):
        spec, e = model.layers[l - 1], (layer_edges or {}).get(l, edges)
        value = {"max": "max(m.val)", "min": "min(m.val)", "sum": "sum(m.val)", "mean": _floor("sum(m.val) / count(*)"), "wsum": f"sum(m.val * {_factor('coalesce(g.n, 1)')})"}[model.fn]
        extra = f" LEFT JOIN {p}deg g ON g.v = m.v" if model.fn == "wsum" else ""
        raw = f"SELECT e.dst AS v, m.ch, {value} AS val FROM {e} e JOIN {p}m{l} m ON m.v = e.src{extra} GROUP BY 1, 2"
        if model.fn == "wsum":
            raw = f"SELECT r.v, r.ch, {_floor('r.val * ' + _factor('g.n'))} AS val FROM ({raw}) r JOIN {p}deg g ON g.v = r.v"
        parts.append(f"{p}a{l} AS ({raw})")
        parts.append(f"{p}f{l} AS (SELECT m.v, m.ch, coalesce(a.val, 0) AS val, m.val AS own FROM {p}m{l} m LEFT JOIN {p}a{l} a ON a.v = m.v AND a.ch = m.ch)")
        if spec.kind == "gcn":
            h = f"SELECT v, ch, greatest(val, 0) AS val FROM {p}f{l}"
        elif spec.kind == "light":
            h = f"SELECT v, ch, val FROM {p}f{l}"
        elif spec.kind == "sage":
            own = f"(SELECT v, ch, own AS val FROM {p}f{l})"
            h = f"SELECT v, ch, greatest({_floor('sum(val)')}, 0) AS val FROM ({_linear(p + f'f{l}', l, 0, spec.width, spec.out)} UNION ALL {_linear(own, l, 1, spec.width, spec.out)}) GROUP BY 1, 2"
        else:
            mixed = f"(SELECT v, ch, {_floor(f'own * {1 + spec.eps} + val')} AS val FROM {p}f{l})"
            inner = f"(SELECT v, ch, greatest({_floor('val')}, 0) AS val FROM ({_linear(mixed, l, 0, spec.width, spec.out)}))"
            h = f"SELECT v, ch, greatest({_floor('val')}, 0) AS val FROM ({_linear(inner, l, 1, spec.out, spec.out)})"
        if spec.norm:
            parts.append(f"{p}g{l} AS ({h})")
            if stats is None:
                parts.append(f"{p}st{l} AS (SELECT ch, floor(avg(val) * 256) / 256 AS mu, floor(65536.0::DOUBLE / sqrt(avg(val * val) - avg(val) * avg(val) + 1e-5)) / 65536 AS inv FROM {p}g{l} GROUP BY 1)")
            h = f"SELECT g.v, g.ch, {_floor('(g.val - t.mu) * t.inv')} AS val FROM {p}g{l} g JOIN {stats or p}st{l} t ON t.ch = g.ch"
        parts.append(f"{p}h{l} AS ({h})")
        if l < model.k:
            nxt = model.layers[l]
            body = f"SELECT v, ch, {_floor('val')} AS val FROM ({_linear(f'{p}h{l}', l + 1, 0, spec.out, nxt.width)})" if nxt.order == "transform_first" else f"SELECT * FROM {p}h{l}"
            parts.append(f"{p}m{l + 1} AS ({body})")
    parts.append(f"{p}out AS (SELECT v, ch, val + 0.0 AS val FROM {p}h{model.k})")
    return ",\n".join(parts)


def start(graph: str, size: int, seed: int = 1) -> str:
    """CTEs e0, d, e1 (canonical), b0, b1 (directed), vs (vertices)."""
    return ",\n".join([f"e0 AS ({EDGES[graph]})", delta(size, seed), changed(), directed("e0", "b0"), directed("e1", "b1"), ends("e0", "vs")])


def recompute(graph: str, size: int, model: ModelSpec, seed: int = 1, new: bool = True) -> str:
    """CTEs of the inference on the new (or old) snapshot, ending in nout."""
    return ",\n".join([start(graph, size, seed), features("vs", model.features, "x"), inference(model, "vs", "b1" if new else "b0", "x", "n")])


def both(graph: str, size: int, model: ModelSpec, seed: int = 1) -> str:
    """CTEs of both inferences: old in o…, new in n…"""
    return ",\n".join([recompute(graph, size, model, seed), inference(model, "vs", "b0", "x", "o")])


def area(k: int, loose: bool = False) -> str:
    """CTE area (v, hop): first hop at which a vertex is reached. Needs d, e0."""
    union = "u AS (SELECT src, dst FROM b0 UNION SELECT src, dst FROM b1)"
    seeds = "SELECT src AS v FROM d UNION SELECT dst FROM d"
    first = 0 if loose else 1
    return f"""{union},
reach AS (SELECT v, {first} AS hop FROM ({seeds}) UNION SELECT u.dst, r.hop + 1 FROM reach r JOIN u ON u.src = r.v WHERE r.hop < {k}),
area AS (SELECT v, min(hop) AS hop FROM reach GROUP BY 1)"""


def conditions(model: ModelSpec) -> str:
    """CTE cond (layer, v, condition, changed, n_events, reads) by the definitions,
    on messages recomputed for both snapshots; needs both()."""
    pick, better = ("max", ">=") if model.fn == "max" else ("min", "<=")
    parts = []
    for l in range(1, model.k + 1):
        parts.append(f"""ch{l} AS (SELECT o.v FROM om{l} o JOIN nm{l} n ON o.v = n.v AND o.ch = n.ch GROUP BY 1 HAVING bool_or(o.val <> n.val)),
dd{l} AS (SELECT src, dst, op FROM d UNION ALL SELECT dst, src, op FROM d),
ev{l} AS (SELECT src, dst, op = 'DEL' AS del, op = 'INS' AS ins FROM dd{l}
 UNION ALL SELECT b.src, b.dst, true, true FROM b0 b JOIN ch{l} c ON c.v = b.src WHERE NOT EXISTS (SELECT 1 FROM dd{l} x WHERE x.op = 'DEL' AND x.src = b.src AND x.dst = b.dst)),
ct{l} AS (SELECT dst AS v, count(*) AS n_events FROM ev{l} GROUP BY 1),
gd{l} AS (SELECT e.dst AS v, m.ch, {pick}(m.val) AS val FROM ev{l} e JOIN om{l} m ON m.v = e.src WHERE e.del GROUP BY 1, 2),
ga{l} AS (SELECT e.dst AS v, m.ch, {pick}(m.val) AS val FROM ev{l} e JOIN nm{l} m ON m.v = e.src WHERE e.ins GROUP BY 1, 2),
rs{l} AS (SELECT a.v, bool_or(a.val = g.val) AS hit, bool_and(a.val <> g.val OR coalesce(x.val {better} a.val, false)) AS safe
 FROM oa{l} a JOIN gd{l} g ON g.v = a.v AND g.ch = a.ch LEFT JOIN ga{l} x ON x.v = a.v AND x.ch = a.ch GROUP BY 1),
df{l} AS (SELECT v FROM (SELECT v, ch, val FROM oa{l} EXCEPT SELECT v, ch, val FROM na{l}) UNION SELECT v FROM (SELECT v, ch, val FROM na{l} EXCEPT SELECT v, ch, val FROM oa{l})),
in{l} AS (SELECT dst AS v, count(*) AS n FROM b1 GROUP BY 1),
cond{l} AS (SELECT {l} AS layer, t.v, CASE WHEN r.v IS NULL OR NOT r.hit THEN 'no_reset' WHEN r.safe THEN 'covered' ELSE 'exposed' END AS condition,
 f.v IS NOT NULL AS changed, t.n_events, coalesce(i.n, 0) AS in_deg FROM ct{l} t LEFT JOIN rs{l} r ON r.v = t.v LEFT JOIN df{l} f ON f.v = t.v LEFT JOIN in{l} i ON i.v = t.v)""")
    union = " UNION ALL ".join(f"SELECT * FROM cond{l}" for l in range(1, model.k + 1))
    return ",\n".join([*parts, f"cond AS ({union})"])


def query(ctes: str, body: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}{ctes}\n{body}"


def _closing(sql: str, at: int) -> int:
    """Position after the bracket that closes the one at *at*; strings are skipped."""
    depth = 0
    while True:
        c = sql[at]
        if c == "'":
            at = sql.index("'", at + 1)
        depth += (c == "(") - (c == ")")
        at += 1
        if not depth:
            return at


def pinned(sql: str) -> str:
    """*sql* with each of its leading CTEs computed once, whatever engine reads it:
    one that puts a CTE in place wherever it is named would recompute layers."""
    head = re.match(r"\s*WITH\s+(RECURSIVE\s+)?", sql)
    if not head:
        return sql
    out, at = [head[0]], head.end()
    while True:
        name = re.compile(r"\s*(\w+)\s*(\([^()]*\))?\s+AS\s+\(").match(sql, at)
        end = _closing(sql, name.end() - 1)
        body = sql[name.end() - 1 : end]
        own = head[1] and re.search(rf"\b{name[1]}\b", body)
        out.append(f"{name[1]}{name[2] or ''} AS {'' if own else 'MATERIALIZED '}{body}")
        more = re.compile(r"\s*,").match(sql, end)
        if not more:
            return "".join([out[0], ",\n".join(out[1:]), sql[end:]])
        at = more.end()
