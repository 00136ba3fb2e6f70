"""Secret scanning with DataFrame functions only.

Base rules find assignments of passwords and tokens, access keys and long
hexadecimal runs. Beyond them, every other run of ``RUN`` key characters or more is
judged by two first-order Markov models over characters: one of random strings,
trained on the values the base rules found, and one of ordinary identifiers,
trained on all runs of six characters and more outside base spans, digits included.
Transitions to and from separators speak for neither. Copies of a run count once,
and in the ordinary model a transition that a single run has counts as unseen, so a
secret that no rule knows does not teach the model that it is ordinary; the random
model expects any key character to a degree, as other secrets have other alphabets.
A run is a secret when the
log-likelihood ratio of its transitions, added up, exceeds the logarithm of how many
times more ordinary runs than secrets there are, and ``MARGIN`` beyond: short runs
must be far more random than long ones. The mean must exceed ``RATIO`` as well, so
that length alone proves nothing.

Positions come from splitting a text by the rule's pattern: the lengths of the
gaps and of the matches, added up, are the starts and ends in code points.

Edge cases: a null text is empty and has no spans; shorter runs are not judged;
overlapping base spans of different kinds all stay; of a run that reaches into a
base span the parts outside are judged on their own; a repeated row repeats its
result; without any training run of one class no span is added.
"""

from __future__ import annotations

import json
import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.llm.common import table

ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{16,}"
RUN = 12
RUNS = r"[A-Za-z0-9+/_=-]{%d,}" % RUN
ORDINARY = r"[A-Za-z0-9+/_=-]{6,}"  # what the ordinary model learns from: words, numbers and dates too
RATIO = 0.5
MARGIN = 7.0  # about a thousand to one
_SIDE = 96  # printable ASCII, from the space on
_KEY = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_=-"  # what a run holds
_EVEN = [(chr(32 + b) in _KEY) / len(_KEY) for b in range(_SIDE)]
_SPAN = "array<struct<start:int,kind:int,end:int>>"
KINDS = ["assign", "access", "hex", "model"]


def _spans(text: Column, pattern: str, kind: int, ok) -> Column:
    """Spans of all leftmost non-overlapping matches that pass *ok*."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    # states: (end of the last match, spans)
    zero = F.struct(F.lit(0).alias("at"), F.array().cast(_SPAN).alias("out"))

    def step(acc, pair):
        start = acc["at"] + F.length(pair["gap"])
        end = start + F.length(pair["m"])
        one = F.array(F.struct(start.cast("int").alias("start"), F.lit(kind).alias("kind"), end.cast("int").alias("end")))
        return F.struct(end.cast("int").alias("at"), F.when(ok(pair["m"]), F.concat(acc["out"], one)).otherwise(acc["out"]).alias("out"))

    pairs = F.zip_with(found, F.slice(gaps, F.lit(1), F.size(found)), lambda m, g: F.struct(m.alias("m"), g.alias("gap")))
    none = F.array().cast(_SPAN)
    return F.when(text.rlike(pattern), F.aggregate(pairs, zero, step, lambda acc: acc["out"])).otherwise(none)


def _value(match: Column) -> Column:
    return F.regexp_extract(match, ASSIGN, 2)


def base_spans(text: Column) -> Column:
    """Base spans, ordered by start, then kind."""
    return F.array_sort(
        F.concat(
            _spans(text, ASSIGN, 0, lambda m: F.length(_value(m)) >= 12),
            _spans(text, ACCESS, 1, lambda m: F.length(m) >= 18),
            _spans(text, HEX, 2, lambda m: F.lit(True)),
        )
    )


def _pairs(run: Column) -> Column:
    """Transition numbers of a run: code of a character times the side plus the next."""
    code = lambda i: F.ascii(F.substring(run, i, F.lit(1))) - 32
    return F.transform(F.sequence(F.lit(1), F.length(run) - 1), lambda i: code(i) * _SIDE + code(i + 1))


def transition_counts(runs: DataFrame) -> DataFrame:
    """(random, pair, n) from (run, random): transitions counted over all runs, and
    the runs themselves under pair -1."""
    each = F.array_append(_pairs(F.col("run")), F.lit(-1))
    return runs.select("random", F.explode(each).alias("pair")).groupBy("random", "pair").agg(F.count("*").alias("n"))


def log_ratio(counts: list[tuple[bool, int, int]], smooth: float = 0.5) -> tuple[list[float], float] | None:
    """Log-likelihood ratio, random over ordinary, of every transition, and the
    logarithm of how many times more ordinary runs there are."""
    models, runs = [], {r: k for r, p, k in counts if p < 0}
    for random in (True, False):
        n = [0.0] * (_SIDE * _SIDE)
        for r, p, k in counts:
            if r == random and p >= 0:
                n[p] += k if random else k - 1
        if random not in runs:
            return None
        # the next character falls back on how often it occurs at all
        seen = [sum(n[a * _SIDE + b] for a in range(_SIDE)) for b in range(_SIDE)]
        total = sum(seen) + smooth * _SIDE
        back = [(x + smooth) / total for x in seen]
        if random:
            back = [(x + y) / 2 for x, y in zip(back, _EVEN)]
        models.append(
            [
                math.log((n[a * _SIDE + b] + 8 * back[b]) / (sum(n[a * _SIDE : (a + 1) * _SIDE]) + 8))
                for a in range(_SIDE)
                for b in range(_SIDE)
            ]
        )
    mark = [chr(32 + b) in "+/_=-" for b in range(_SIDE)]  # these part words, numbers and keys alike
    ratio = [0.0 if mark[i // _SIDE] or mark[i % _SIDE] else round(x - y, 4) for i, (x, y) in enumerate(zip(*models))]
    return ratio, math.log(max(1.0, runs[False] / runs[True]))


def _rewritten(text: Column, spans: Column, put) -> Column:
    """*text* with each of the spans, in order, replaced by *put* (span, start): of
    one that overlaps its predecessor, the part beyond it."""
    zero = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))

    def step(acc, s):
        before = F.substring(text, acc["at"] + 1, F.greatest(s["start"] - acc["at"], F.lit(0)))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.concat(acc["out"], before, put(s, acc["at"])).alias("out"))

    whole = F.aggregate(spans, zero, step, lambda acc: F.concat(acc["out"], F.substring(text, acc["at"] + 1, F.length(text))))
    return F.when(F.size(spans) > 0, whole).otherwise(text)


def clear(text: Column, base: Column) -> Column:
    """*text* with blanks in place of its base spans."""
    return _rewritten(text, base, lambda s, at: F.repeat(F.lit(" "), F.greatest(s["end"] - F.greatest(s["start"], at), F.lit(0))))


def train(marked: DataFrame) -> tuple[list[float], float] | None:
    """Both models from *marked* (t, base): the distinct runs of all documents."""
    span_text = F.transform(F.filter("base", lambda s: s["kind"] != 0), lambda s: F.substring(F.col("t"), s["start"] + 1, s["end"] - s["start"]))
    values = F.transform(F.filter("base", lambda s: s["kind"] == 0), lambda s: _value(F.substring(F.col("t"), s["start"] + 1, s["end"] - s["start"])))
    kinds = F.concat(
        F.transform(F.when(F.size("base") > 0, F.concat(span_text, values)).otherwise(F.array().cast("array<string>")), lambda r: F.struct(r.alias("run"), F.lit(True).alias("random"))),
        F.transform(F.regexp_extract_all(clear(F.col("t"), F.col("base")), F.lit(ORDINARY), F.lit(0)), lambda r: F.struct(r.alias("run"), F.lit(False).alias("random"))),
    )
    runs = marked.select(F.explode(kinds).alias("r")).select("r.run", "r.random").distinct()
    got = transition_counts(runs).collect()  # at most 2 * 96 * 96 rows
    return log_ratio([(r["random"], r["pair"], r["n"]) for r in got])


def _added(text: Column, base: Column, model: tuple[list[float], float], least: float) -> Column:
    """Spans of long runs, clear of base spans, that the models call random."""
    ratio, odds = model
    scores = F.from_json(F.lit(json.dumps(ratio)), "array<double>")

    def random(run):
        total = F.aggregate(_pairs(run), F.lit(0.0), lambda acc, p: acc + F.element_at(scores, p + 1))
        return (total > odds + MARGIN) & (total / (F.length(run) - 1) > least)

    return _spans(clear(text, base), RUNS, 3, random)


def scan(docs: DataFrame, ratio_above: float = RATIO) -> DataFrame:
    """doc_id, t (the text, null as empty), base and spans: arrays of
    (start, kind, end) with kind an index into KINDS."""
    t = F.coalesce(F.col("text").cast("string"), F.lit(""))
    return _scanned(docs.select("doc_id", t.alias("t")), ratio_above)


def _scanned(rows: DataFrame, ratio_above: float) -> DataFrame:
    """*rows* with a column t, and base and spans."""
    found = rows.withColumn("base", base_spans(F.col("t")))
    model = train(found)
    if model is None:
        return found.withColumn("spans", F.col("base"))
    return found.withColumn("spans", F.array_sort(F.concat("base", _added(F.col("t"), F.col("base"), model, ratio_above))))


def _joined(spans: Column) -> Column:
    name = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(name, s["kind"] + 1), s["start"], s["end"])), ",")


def mask(docs: DataFrame) -> DataFrame:
    """*docs* with every secret span of ``text`` replaced by a placeholder of its kind."""
    hit = _scanned(docs.select(F.struct("*").alias("row"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("t")), RATIO)
    name = F.array(*[F.lit(f"[{k}]") for k in KINDS])
    put = lambda s, at: F.when(s["start"] >= at, F.element_at(name, s["kind"] + 1)).otherwise("")
    masked = F.when(F.size("spans") > 0, _rewritten(F.col("t"), F.col("spans"), put)).otherwise(F.col("row.text"))
    return hit.select(*[masked.alias(c) if c == "text" else F.col("row")[c].alias(c) for c in docs.columns])


def op9_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    hit = scan(table(spark, sf_dir, "documents"))
    n = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long")
    return hit.select(
        "doc_id", n(0).alias("n_assign"), n(1).alias("n_access"), n(2).alias("n_hex"),
        F.sha2(_joined(F.col("base")).cast("binary"), 256).alias("base_sha256"), _joined(F.col("spans")).alias("spans"),
    )
