"""URL filtering with DataFrame functions only: rules first, then the ratio of
two character language models.

A rule names a host and the start of a path and allows or blocks that host with
its subdomains; the longest matching rule wins. URLs that the rules allow train
the model of accepted URLs, those they block the model of rejected ones. Both
are variable-order Markov models: the probability of a character after its last
``ORDER`` characters, smoothed by the estimate with one character less, down to
the uniform one. An unruled URL is judged by its mean log-likelihood ratio per
character against a threshold that separates the ruled URLs best; for that each of
two halves of the ruled URLs is scored by models of the other half.

Edge cases: a null URL, or one without ``://``, has empty host and path, matches
no rule and, having no character to score, is allowed; a repeated row repeats
its verdict; with no accepted or no rejected URL to learn from, unruled URLs are
allowed; rules of equal length go to the first listed; any other columns are
ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from deltainfer.llm.common import materialize, table

ORDER = 3
STRENGTH = 2.0
ALPHABET = 64
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path


# Fixed rules of the filter.
RULES = (
    Rule("allow", "com", "/"),
    Rule("block", "example.com", "/en/"),
    Rule("allow", "www.example.com", "/en/"),
    Rule("block", "net", "/es/"),
    Rule("block", "net", "/fr/"),
)


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def with_rule(pages: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Adds rule and ruled (the rule's verdict); null where none fits."""
    host, path = F.col("host"), F.col("path")
    rule = ruled = F.lit(None).cast("string")
    # what is set last wins: the longest, of equal ones the first listed
    for r in sorted(reversed(rules), key=lambda r: len(r.text)):
        fits = ((host == r.host) | host.endswith("." + r.host)) & path.startswith(r.path)
        rule = F.when(fits, F.lit(r.text)).otherwise(rule)
        ruled = F.when(fits, F.lit(r.verdict)).otherwise(ruled)
    return pages.withColumn("rule", rule).withColumn("ruled", ruled)


def _letters(url: Column) -> Column:
    """What the models read: lower case, digits as one character, the scheme left out."""
    return F.regexp_replace(F.translate(F.regexp_replace(url, r"(?s)^.*?://", ""), UPPER + "123456789", LOWER + "0" * 9), "0+", "0")


def grams(rows: DataFrame, order: int) -> DataFrame:
    """One row per character: its up-to-*order* predecessors and itself."""
    padded = F.concat(F.lit("^" * order), F.col("s"), F.lit("$"))
    at = F.explode(F.sequence(F.lit(1), F.length("s") + 1))
    return rows.where("s <> ''").withColumn("i", at).withColumn("gram", F.substring(padded, F.col("i"), F.lit(order + 1))).drop("i", "s")


def model(counted: DataFrame, order: int, strength: float, asked: DataFrame) -> DataFrame:
    """(gram, llr) for the distinct grams *asked*, from *counted*
    (gram, n_a, n_r) at full order. One estimate per order, lowest first."""
    out = asked
    for cls in ("a", "r"):
        out = out.withColumn(f"p_{cls}", F.lit(1.0 / ALPHABET))
    for k in range(order + 1):
        tail = F.substring("gram", order + 1 - k, k + 1)
        n = counted.groupBy(tail.alias("tail")).agg(F.sum("n_a").alias("n_a"), F.sum("n_r").alias("n_r"))
        ctx = F.substring("tail", 1, k)
        w = Window.partitionBy("ctx")
        total = n.groupBy(ctx.alias("ctx")).agg(F.sum("n_a").alias("c_a"), F.sum("n_r").alias("c_r"))
        out = out.withColumn("tail", tail).withColumn("ctx", F.substring("gram", order + 1 - k, k))
        out = out.join(n, "tail", "left").join(total, "ctx", "left")
        for cls in ("a", "r"):
            have, all_ = F.coalesce(f"n_{cls}", F.lit(0)), F.coalesce(f"c_{cls}", F.lit(0))
            out = out.withColumn(f"p_{cls}", (have + strength * F.col(f"p_{cls}")) / (all_ + strength))
        out = out.select("gram", "p_a", "p_r")
    return out.select("gram", F.log(F.col("p_a") / F.col("p_r")).alias("llr"))


def _bin(score: Column) -> Column:
    return F.floor(score * 100).cast("long")


def _threshold(scored: DataFrame) -> int | None:
    """The bin of scores above which ruled URLs are best told apart (balanced error):
    where no ruled URL lies around the best one, the middle of the gap."""
    bins = scored.where("ruled is not null and score is not null").groupBy(_bin(F.col("score")).alias("b")).agg(
        F.sum((F.col("ruled") == "allow").cast("long")).alias("a"), F.sum((F.col("ruled") == "block").cast("long")).alias("r")
    )
    w = Window.orderBy("b").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    whole = Window.orderBy(F.lit(0)).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    # the number of bins follows from the smoothing, not from the number of URLs
    after = F.lead("b", 1).over(Window.orderBy("b"))
    cut = bins.select("b", F.floor((F.col("b") + F.coalesce(after - 1, "b")) / 2).alias("middle"), (F.sum("r").over(w) / F.sum("r").over(whole) - F.sum("a").over(w) / F.sum("a").over(whole)).alias("gain"))
    best = cut.where("gain is not null").orderBy(F.desc("gain"), "b").first()
    return best["middle"] if best else None


def _scored(texts: DataFrame, ratios: DataFrame, order: int) -> DataFrame:
    """*texts* (s, ruled) with their mean ratio per character."""
    named = texts.withColumn("id", F.xxhash64("s"))
    each = grams(named.select("s", "id", F.length("s").alias("n")), order)
    score = each.join(ratios, "gram").groupBy("id").agg((F.sum("llr") / (F.first("n") + 1)).alias("score"))
    return named.join(score, "id").select("s", "ruled", "score")


def judge(pages: DataFrame, rules: tuple[Rule, ...] = RULES, order: int = ORDER, strength: float = STRENGTH) -> DataFrame:
    """page_id, host, path, rule, verdict, score of every row of *pages*."""
    url = F.col("url").cast("string")
    base = with_rule(pages.select(F.col("page_id"), host_of(url).alias("host"), path_of(url).alias("path"), F.coalesce(_letters(url), F.lit("")).alias("s")), rules)
    base = base.withColumn("s", F.when((F.col("host") == "") & (F.col("path") == ""), "").otherwise(F.col("s")))
    # equal strings get equal scores: each is scored once
    texts, _ = materialize(
        base.where("s <> ''").groupBy("s").agg(
            F.sum((F.col("ruled") == "allow").cast("long")).alias("n_a"), F.sum((F.col("ruled") == "block").cast("long")).alias("n_r"),
            F.min("ruled").alias("ruled"),
        ).na.fill(0, ["n_a", "n_r"]),
        "urls",
    )
    half = F.pmod(F.xxhash64(F.lit("half"), "s"), F.lit(2)).cast("int")
    seen = grams(texts.select("s", "n_a", "n_r", half.alias("half")), order)
    sums = [F.sum(F.when(F.col("half") == f, F.col(n)).otherwise(0)).alias(f"{n}{f}") for f in (0, 1) for n in ("n_a", "n_r")]
    counted, _ = materialize(seen.groupBy("gram").agg(F.sum("n_a").alias("n_a"), F.sum("n_r").alias("n_r"), *sums), "grams")
    ready = counted.agg(F.sum("n_a").alias("a"), F.sum("n_r").alias("r")).first()
    if not ready["a"] or not ready["r"]:
        verdict = F.coalesce("ruled", F.lit("allow"))
        return base.select("page_id", "host", "path", "rule", verdict.alias("verdict"), F.lit(None).cast("double").alias("score"))
    own = None
    for f in (0, 1):
        other = counted.select("gram", F.col(f"n_a{1 - f}").alias("n_a"), F.col(f"n_r{1 - f}").alias("n_r"))
        asked = counted.where(f"n_a{f} + n_r{f} > 0").select("gram")
        one = _scored(texts.where(half == f).where("ruled is not null"), model(other, order, strength, asked), order)
        own = one if own is None else own.unionByName(one)
    least = _threshold(own)
    ratios, _ = materialize(model(counted.select("gram", "n_a", "n_r"), order, strength, counted.select("gram")), "ratios")
    known, _ = materialize(_scored(texts, ratios, order), "scores")
    blocked = F.lit(False) if least is None else F.coalesce(_bin(F.col("score")) <= least, F.lit(False))
    verdict = F.when(F.col("ruled").isNotNull(), F.col("ruled")).when(blocked, "block").otherwise("allow")
    return base.join(known.select("s", "score"), "s", "left").select("page_id", "host", "path", "rule", verdict.alias("verdict"), "score")


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"))
