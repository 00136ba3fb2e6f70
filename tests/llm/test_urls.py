from deltainfer.llm import urls as U


def plain(url):
    """host, path, rule by reading the contract word for word."""
    if url is None or "://" not in url:
        return "", "", None, None
    rest = url.split("://", 1)[1]
    n = min([rest.index(c) for c in "/?#" if c in rest] or [len(rest)])
    host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:n])
    rest = rest[n:]
    path = rest[: min([rest.index(c) for c in "?#" if c in rest] or [len(rest)])]
    fits = [r for r in U.RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    best = max(fits, key=lambda r: len(r.text), default=None)
    return host, path, best and best.text, best and best.verdict


def test_rules_on_whole_table(spark, small):
    pages = {r.page_id: r.url for r in spark.read.parquet(f"{small}/pages.parquet").collect()}
    got = U.op4_url_filter(spark, small).collect()
    assert len(got) == len(pages)
    for r in got:
        host, path, rule, verdict = plain(pages[r.page_id])
        assert (r.host, r.path, r.rule) == (host, path, rule)
        assert r.verdict == verdict or verdict is None and r.verdict in ("allow", "block")
    assert {r.verdict for r in got if r.rule is None} == {"allow", "block"}


def test_edges(spark):
    url = [None, "", "no scheme", "http://", "HTTP://WWW.Example.COM/en/x?a#b", "a://example.com/en/", "a://xexample.com/en/", "a://b.net/es/q",
           "a://net/fr/", "a://net/fr", "a://c.com", "a://c.com/", "a://d.org?x=a://c.com/", "x\ny://h.com/\np", "a://É.com/z", "a://d.org" + "/y" * 4000]
    rows = [(i, u, "h", "s") for i, u in enumerate(url)] + [(0, None, "h", "s")]
    got = U.judge(spark.createDataFrame(rows, "page_id long, url string, host string, s string")).collect()
    assert len(got) == len(rows)
    for r in got:
        host, path, rule, verdict = plain(url[r.page_id])
        assert (r.host, r.path, r.rule) == (host, path, rule), url[r.page_id]
        assert verdict is None or r.verdict == verdict
    only = spark.createDataFrame([(1, "a://c.org/x")], "page_id long, url string")
    assert [r.verdict for r in U.judge(only).collect()] == ["allow"]
    assert U.judge(only.limit(0)).collect() == []


def test_smoothed_model_against_counting(spark):
    """The model's ratios equal those of a direct recursion on the counts."""
    import math
    from collections import Counter

    rows = [("shop/aab", 3, 0), ("shop/abb", 1, 0), ("spam/zz", 0, 2), ("spam/za", 0, 1)]
    texts = spark.createDataFrame(rows, "s string, n_a long, n_r long")
    g = U.grams(texts, 2)
    counted = g.groupBy("gram").sum("n_a", "n_r").toDF("gram", "n_a", "n_r")
    got = {r.gram: r.llr for r in U.model(counted, 2, 2.0, counted.select("gram")).collect()}
    n = [Counter(), Counter()]
    for s, *w in rows:
        p = "^^" + s + "$"
        for i in range(2, len(p)):
            for c in (0, 1):
                for k in range(3):
                    n[c][p[i - k : i + 1]] += w[c]

    def prob(c, gram):
        if not gram:
            return 1 / U.ALPHABET
        total = sum(v for x, v in n[c].items() if len(x) == len(gram) and x[:-1] == gram[:-1])
        return (n[c][gram] + 2.0 * prob(c, gram[1:])) / (total + 2.0)

    assert got
    for x, v in got.items():
        assert abs(v - math.log(prob(0, x) / prob(1, x))) < 1e-9


def test_verdicts_against_brute_force(spark):
    """Every verdict of unruled URLs by the definition: models counted in plain code, the
    threshold on scores out of fold."""
    import math
    import random
    from collections import Counter

    rng = random.Random(4)
    good = [f"a://c{i}.com/" + "".join(rng.choice("abcd") for _ in range(9)) for i in range(40)]
    bad = [f"a://b{i}.net/es/" + "".join(rng.choice("vwxyz") for _ in range(9)) for i in range(40)]
    open_ = [f"a://u{i}.org/" + "".join(rng.choice(s) for _ in range(9)) for i, s in enumerate(["abcd", "vwxyz", "abvw"] * 6)]
    rows = list(enumerate(good + bad + open_))
    df = spark.createDataFrame(rows, "page_id long, url string")
    got = {r.page_id: r for r in U.judge(df).collect()}
    from pyspark.sql import functions as F

    half = F.pmod(F.xxhash64(F.lit("half"), U._letters(F.col("url"))), F.lit(2))
    info = {r.page_id: (r.s, r.h) for r in df.select("page_id", U._letters(F.col("url")).alias("s"), half.alias("h")).collect()}

    def counts(ids):
        n = Counter()
        for s in {info[i][0] for i in ids}:
            p = "^" * U.ORDER + s + "$"
            for i in range(U.ORDER, len(p)):
                for k in range(U.ORDER + 1):
                    n[p[i - k : i + 1]] += 1
        total = Counter()
        for g, c in n.items():
            total[len(g), g[:-1]] += c
        return n, total

    def prob(m, gram):
        if not gram:
            return 1 / U.ALPHABET
        return (m[0][gram] + U.STRENGTH * prob(m, gram[1:])) / (m[1][len(gram), gram[:-1]] + U.STRENGTH)

    def score(s, a, r):
        p = "^" * U.ORDER + s + "$"
        return sum(math.log(prob(a, p[i - U.ORDER : i + 1]) / prob(r, p[i - U.ORDER : i + 1])) for i in range(U.ORDER, len(p))) / (len(s) + 1)

    allowed, blocked, free = range(40), range(40, 80), range(80, len(rows))
    own = {}
    for f in (0, 1):
        a, r = (counts([i for i in ids if info[i][1] != f]) for ids in (allowed, blocked))
        own |= {i: math.floor(100 * score(info[i][0], a, r)) for i in range(80) if info[i][1] == f}
    gain = lambda b: sum(own[i] <= b for i in blocked) / 40 - sum(own[i] <= b for i in allowed) / 40
    best = min(set(own.values()), key=lambda b: (-round(gain(b), 9), b))
    least = (best + min([b for b in own.values() if b > best], default=best + 1) - 1) // 2
    a, r = counts(allowed), counts(blocked)
    for i in free:
        want = score(info[i][0], a, r)
        assert abs(got[i].score - want) < 1e-9
        assert got[i].verdict == ("block" if math.floor(100 * want) <= least else "allow"), i
    assert {got[i].verdict for i in free} == {"allow", "block"}


def test_equal_rules_go_to_the_first(spark):
    rules = (U.Rule("block", "a.com", "/xy"), U.Rule("allow", "com", "/xyz.."), U.Rule("allow", "a.com", "/xy"))
    pages = spark.createDataFrame([("a.com", "/xyz")], "host string, path string")
    assert [(r.rule, r.ruled) for r in U.with_rule(pages, rules).collect()] == [("a.com/xy", "block")]
