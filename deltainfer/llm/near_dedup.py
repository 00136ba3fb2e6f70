"""Near-duplicate detection by an inverted join over signature coordinates.

A document's set holds its distinct shingles of five words. A signature has
``COORDINATES`` coordinates, each a hash of ``ROWS`` independent min-wise values
of the set, so two sets of similarity s agree on a coordinate with s**ROWS.
Each class of equal sets is posted once under its (coordinate, value) pairs. A
pair counts when its coordinates collide at least ``MATCHES`` times, which a
prefix of ``COORDINATES - MATCHES + 1`` coordinates must show once, so only that
prefix is posted; at similarity 0.75 a pair misses that with a chance below one
in a million. Lists of one entry are skipped, and so are pairs whose sizes alone
rule a link out.

Groups are never expanded into all pairs. Each class is first compared with the
smallest member it collides with most; what that links is contracted. Only the
lists that still hold several components are merged with themselves, in place: a
unit of work holds two chunks of a list with the members' shingles, counts the
common ones by a product of small matrices, and hands on no more pairs than join
its components into a forest. So a passage that thousands of documents share
costs comparisons but no rows. Sets of over ``SKETCH`` shingles are there with
their smallest ones, which estimate the similarity; what may be a link is then
confirmed on the full sets.

Edge cases: a null or empty text, or one of white space only, has an empty set
and is linked with nothing; fewer than five words form one shingle; a repeated
row repeats its result; rows with a null doc_id take no part and come back with
a null component; only ``doc_id`` and ``text`` are read, so other columns may
have any name.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from deltainfer.llm.common import chunks, materialize, remove, slices

SHINGLE = 5
COORDINATES = 32
ROWS = 3
MATCHES = 2
SKETCH = 512  # shingles of a set that a merge holds; larger sets are estimated
SPREAD = 5.0  # standard deviations that an estimate may fall short
CHUNK = 512
FEW = 2_000_000  # ids that may be broadcast
_M = np.uint64(0x9E3779B97F4A7C15)


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(29))
    return h * np.uint64(0x94D049BB133111EB)


def _keys(n: int, seed: int) -> np.ndarray:
    return np.random.default_rng(seed).integers(1, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


class Words(dict):
    """Word to 64-bit hash; forgets everything when it has grown to *limit*."""

    limit = 150_000

    def __missing__(self, w: bytes) -> int:
        if len(self) >= self.limit:
            self.clear()
        h = self[w] = xxhash.xxh3_64_intdigest(w)
        return h


def shingle_sets(texts: list[str | None], words: Words, size: int = SHINGLE) -> list[np.ndarray]:
    """Sorted distinct 64-bit shingle hashes of each text."""
    mult = _keys(size, 5)
    out = []
    for t in texts:
        tokens = (t or "").encode("utf-8", "surrogatepass").lower().split()
        w = np.fromiter(map(words.__getitem__, tokens), np.uint64, len(tokens))
        k = min(size, len(w))
        if not k:
            out.append(w)
            continue
        n = len(w) - k + 1
        h = np.full(n, np.uint64(k), np.uint64)
        for j in range(k):
            h += w[j : j + n] * mult[j]
        out.append(np.unique(_mix(h)))
    return out


def signatures(sets: list[np.ndarray], coordinates: int = COORDINATES, rows: int = ROWS) -> np.ndarray:
    """The coordinates (len(sets), coordinates); *sets* must not hold an empty one."""
    flat = np.concatenate(sets)
    starts = np.concatenate(([0], np.cumsum([len(s) for s in sets])[:-1]))
    mult = _keys(coordinates * rows, 11)
    sig = np.empty((len(sets), coordinates), np.uint64)
    buf = np.empty_like(flat)
    for c in range(coordinates):
        acc = np.full(len(sets), np.uint64(c), np.uint64)
        for r in range(rows):
            np.multiply(flat, mult[c * rows + r], out=buf)
            acc = _mix(acc * _M + np.minimum.reduceat(buf, starts))
        sig[:, c] = acc
    return sig


def fingerprints(docs: DataFrame, coordinates: int = COORDINATES, rows: int = ROWS) -> DataFrame:
    """doc_id, n_shingles, digest of the set and coordinates (null if empty)."""
    schema = "doc_id long, n_shingles long, digest binary, sig array<long>"

    def run(batches):
        words = Words()
        kind = pa.list_(pa.int64())
        for b in slices(batches):
            ids, texts = b.column(0), b.column(1).to_pylist()
            for lo, hi in chunks(texts, 1 << 19):
                sets = shingle_sets(texts[lo:hi], words)
                full = [i for i, s in enumerate(sets) if len(s)]
                digest, sig = ([None] * len(sets) for _ in range(2))
                if full:
                    m = signatures([sets[i] for i in full], coordinates, rows)
                    for k, i in enumerate(full):
                        digest[i], sig[i] = xxhash.xxh3_128_digest(sets[i].tobytes()), m[k].view(np.int64)
                yield pa.RecordBatch.from_arrays(
                    [ids[lo:hi], pa.array([len(s) for s in sets], pa.int64()), pa.array(digest, pa.binary()), pa.array(sig, kind)],
                    ["doc_id", "n_shingles", "digest", "sig"],
                )

    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")).mapInArrow(run, schema)


def shingles(texts: DataFrame) -> DataFrame:
    """(id, size, full) from (id, text): the set's hashes in ascending order."""

    def run(batches):
        words = Words()
        for b in slices(batches, 200):
            held = b.column(1).to_pylist()
            for lo, hi in chunks(held, 1 << 19):
                sets = shingle_sets(held[lo:hi], words)
                cols = [b.column(0)[lo:hi], pa.array([len(s) for s in sets], pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())]
                yield pa.RecordBatch.from_arrays(cols, ["id", "size", "full"])

    return texts.select("id", "text").mapInArrow(run, "id long, size long, full binary")


def mixed_lists(named: DataFrame) -> DataFrame:
    """(key, n): the lists of *named* (key, id, comp) that hold several components and
    their lengths. Of lists of the same members, which alike documents have by several
    coordinates, one is enough."""
    marks = [F.bit_xor(F.xxhash64("id")).alias("x"), F.bit_xor(F.xxhash64("id", F.lit(1))).alias("y")]
    lists = named.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count("*").alias("n"), *marks)
    return lists.where("hi > lo").groupBy("n", "x", "y").agg(F.min("key").alias("key")).select("key", "n")


def common_counts(low: list[np.ndarray], left: np.ndarray, right: np.ndarray, width: int = 4096) -> np.ndarray:
    """How many values of low[i] and low[j] are equal, for i of *left*, j of *right*."""
    owner = np.repeat(np.arange(len(low)), [len(x) for x in low])
    _, which, count = np.unique(np.concatenate(low), return_inverse=True, return_counts=True)
    col = np.cumsum(count > 1) - 1
    on = count[which] > 1
    owner, col = owner[on], col[which[on]]
    order = np.argsort(col, kind="stable")
    owner, col = owner[order], col[order]
    out = np.zeros((len(left), len(right)), np.float32)
    for lo in range(0, int(col[-1]) + 1 if len(col) else 0, width):
        a, b = np.searchsorted(col, (lo, lo + width))
        x = np.zeros((len(low), min(width, int(col[-1]) + 1 - lo)), np.float32)
        x[owner[a:b], col[a:b] - lo] = 1
        out += x[left] @ x[right].T
    return out.astype(np.int64)


def linking(ids: np.ndarray, comp: np.ndarray, size: np.ndarray, low: list[np.ndarray], left: np.ndarray, right: np.ndarray, share: int) -> list[tuple[int, int, bool]]:
    """(a, b, sure), a > b: pairs of *left* and *right* that link different
    components. Of sure links, whose sets are there as a whole, as many as join the
    components into a forest; of the others all that may be links and that the sure
    ones leave apart."""
    common = common_counts(low, left, right)
    own, other = size[left][:, None], size[right][None, :]
    whole = (own <= SKETCH) & (other <= SKETCH)
    apart = comp[left][:, None] != comp[right][None, :]
    near = apart & (100 * np.minimum(own, other) >= share * np.maximum(own, other))
    sure = near & whole & (100 * common >= share * (own + other - common))
    top = {}

    def find(x):
        while top.get(x, x) != x:
            top[x] = x = top.get(top[x], top[x])
        return x

    out = []
    for i, j in np.argwhere(sure):
        x, y = left[i], right[j]
        p, q = find(comp[x]), find(comp[y])
        if p != q:
            top[p] = q
            out.append((max(ids[x], ids[y]), min(ids[x], ids[y]), True))
    s = share / 100
    least = s - SPREAD * (s * (1 - s) / SKETCH) ** 0.5
    for i, j in np.argwhere(near & ~whole & (common >= least * SKETCH)):
        x, y = left[i], right[j]
        if find(comp[x]) == find(comp[y]):
            continue
        # both sketches hold everything up to the smaller of their ends
        end = min(low[k][-1] for k in (x, y) if size[k] > SKETCH)
        seen = np.searchsorted(low[x], end, "right") + np.searchsorted(low[y], end, "right") - common[i, j]
        if common[i, j] >= least * seen:
            out.append((max(ids[x], ids[y]), min(ids[x], ids[y]), False))
    return out


def merge_lists(members: DataFrame, share: int, chunk: int = CHUNK) -> DataFrame:
    """(a, b, sure): what links different components of one list. *members*: (key,
    n, id, comp, size, low), n the list's length. A long list is cut into chunks by
    hash; a unit holds two of them."""
    parts = F.ceil(F.col("n") / chunk).cast("int")
    own = F.pmod(F.xxhash64("id"), parts).cast("int")
    units = members.select("key", own.alias("own"), F.explode(F.sequence(F.lit(0), parts - 1)).alias("o"), "id", "comp", "size", "low")
    units = units.select("key", F.least("own", "o").alias("i"), F.greatest("own", "o").alias("j"), "own", "id", "comp", "size", "low")
    dealt = units.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")

    def compare(rows):
        own, ids, comp, size = (np.array([r[k] for r in rows]) for k in (3, 4, 5, 6))
        low = [np.frombuffer(r[7], np.uint64) for r in rows]
        left = np.flatnonzero(own == rows[0][1])
        right = np.flatnonzero(own == rows[0][2])
        if not len(left) or not len(right) or len(set(comp)) < 2:
            return []
        return linking(ids, comp, size, low, left, right, share)

    def run(batches):
        at, rows = None, []

        def done():
            found = compare(rows) if len(rows) > 1 else ()
            if found:
                a, b, sure = zip(*found)
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(sure, pa.bool_())], ["a", "b", "sure"])

        for b in slices(batches):
            for r in zip(*(c.to_pylist() for c in b.columns)):
                if r[:3] != at:
                    yield from done()
                    at, rows = r[:3], []
                rows.append(r)
        yield from done()

    return dealt.mapInArrow(run, "a long, b long, sure boolean").distinct()


def confirmed(pairs: DataFrame, sets: DataFrame, share: int) -> DataFrame:
    """The (a, b) whose full sets have 100 * common >= share * union."""
    side = lambda n: sets.select(F.col("id").alias(n), F.col("full").alias(f"set_{n}"))
    both = pairs.select("a", "b").join(side("a"), "a").join(side("b"), "b").select("a", "b", "set_a", "set_b")

    def run(batches):
        for b in slices(batches):
            keep = []
            for p, q in zip(b.column(2), b.column(3)):
                x, y = (np.frombuffer(v.as_buffer(), np.uint64) for v in (p, q))
                common = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(100 * common >= share * (len(x) + len(y) - common))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], ["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(run, "a long, b long")


def components(edges: DataFrame, a: str = "a", b: str = "b", rounds: int = 40) -> DataFrame:
    """(id, comp): the smallest id reachable over *edges*, for ids that have one.

    Alternating star contraction with ordinary aggregations and joins; each
    round is cut in the shared folder. Neighbour lists are never collected."""
    cur, path = materialize(
        edges.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).where("u <> v").distinct(), "edges"
    )
    for _ in range(rounds):
        # stars around smallest ids: no vertex is above one and below another, or above two
        ends = cur.select(F.explode(F.array(F.struct(F.col("u").alias("x"), F.lit(1).alias("up"), F.lit(0).alias("down")), F.struct(F.col("v").alias("x"), F.lit(0).alias("up"), F.lit(1).alias("down")))).alias("e"))
        seen = ends.groupBy("e.x").agg(F.sum("e.up").alias("up"), F.max("e.down").alias("down"))
        if not seen.where("up > 1 or up = 1 and down = 1").limit(1).count():
            break
        both = cur.select("u", "v").unionByName(cur.select(F.col("v").alias("u"), F.col("u").alias("v")))
        # a table of its own, so that a hub's rows meet it in as many tasks as they fill
        low, low_path = materialize(both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m")), "low")
        large = both.join(low, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small_low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = (
            large.join(small_low, "u")
            .select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e"))
            .select("e.u", "e.v")
            .where("u <> v")
            .distinct()
        )
        new, new_path = materialize(small, "edges")
        for p in (path, low_path):
            remove(cur.sparkSession, p)
        cur, path = new, new_path
    else:
        raise RuntimeError("components did not settle")
    return cur.groupBy("u").agg(F.min("v").alias("v")).select(F.col("u").alias("id"), F.col("v").alias("comp"))


def near_duplicates(docs: DataFrame, share: int = 75, coordinates: int = COORDINATES, rows: int = ROWS, matches: int = MATCHES) -> DataFrame:
    """Per row of *docs*: doc_id, n_shingles, component_id (smallest doc_id
    reachable over links, itself included) and kept (doc_id = component_id)."""
    spark = docs.sparkSession
    marks, _ = materialize(fingerprints(docs, coordinates, rows), "marks")
    classes, _ = materialize(
        marks.where("digest is not null and doc_id is not null").groupBy("digest").agg(F.min("doc_id").alias("id"), F.first("sig").alias("sig"), F.first("n_shingles").alias("size")),
        "classes",
    )
    prefix = coordinates - matches + 1
    posts = classes.select("id", "size", F.posexplode(F.slice("sig", 1, prefix)).alias("c", "v")).select(F.xxhash64("c", "v").alias("key"), "id", "size")
    # tables of their own, so that a long list's rows meet its entry in as many tasks as they fill
    lists, lists_path = materialize(
        posts.groupBy("key").agg(F.min(F.struct("id", "size")).alias("p"), F.max("id").alias("top")).where("top > p.id").select("key", F.col("p.id").alias("pivot"), F.col("p.size").alias("pivot_size")), "lists"
    )
    posts, posts_path = materialize(posts.join(lists, "key"), "posts")
    ends, ends_path = materialize(posts.select("id").distinct(), "ends")
    few = ends.limit(FEW + 1).count() <= FEW
    whole = docs.select(F.col("doc_id").cast("long").alias("id"), F.col("text").cast("string").alias("text")).join(F.broadcast(ends) if few else ends, "id", "left_semi")
    if marks.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").limit(1).count():
        whole = whole.dropDuplicates(["id", "text"])  # repeated rows
    sets, sets_path = materialize(shingles(whole), "sets")
    near = 100 * F.least("size", "pivot_size") >= share * F.greatest("size", "pivot_size")
    pairs = posts.where((F.col("id") != F.col("pivot")) & near).groupBy(F.col("id").alias("a"), F.col("pivot").alias("b")).agg(F.count("*").alias("n"))
    best = pairs.groupBy("a").agg(F.max_by("b", F.struct("n", -F.col("b"))).alias("b"))
    links, _ = materialize(confirmed(best, sets, share), "links")
    comps, _ = materialize(components(links), "comps")
    named, named_path = materialize(posts.select("key", "id").join(comps, "id", "left").select("key", "id", F.coalesce("comp", "id").alias("comp")), "named")
    mixed, mixed_path = materialize(mixed_lists(named), "mixed")
    sketches = sets.select("id", "size", F.substring("full", 1, 8 * SKETCH).alias("low"))
    members = named.join(mixed, "key").join(sketches, "id").select("key", "n", "id", "comp", "size", "low")
    more, more_path = materialize(merge_lists(members, share), "more")
    last, _ = materialize(more.where("sure").select("a", "b").unionByName(confirmed(more.where("not sure"), sets, share)), "links")
    if last.limit(1).count():
        comps, _ = materialize(components(comps.select(F.col("id").alias("a"), F.col("comp").alias("b")).unionByName(last)), "comps")
    for p in (lists_path, posts_path, ends_path, sets_path, named_path, mixed_path, more_path):
        remove(spark, p)
    ids = classes.join(comps, "id", "left").select("digest", F.coalesce("comp", "id").alias("component"))
    return (
        marks.select("doc_id", "n_shingles", "digest")
        .join(ids, "digest", "left")
        .select(
            "doc_id",
            "n_shingles",
            F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "doc_id")).alias("component_id"),
            (F.col("doc_id") == F.coalesce("component", "doc_id")).alias("kept"),
        )
    )


def op5_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from deltainfer.llm.common import table

    return near_duplicates(table(spark, sf_dir, "documents"))
