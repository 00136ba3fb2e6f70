"""Surrogates for personal data: keyed replacements of the same type and format.

Detected are e-mail addresses, phone numbers (7 to 15 digits after a plus or in
brackets, 9 to 15 otherwise, grouped or in one run), IP addresses of both
versions, payment card numbers, account numbers (IBAN), national numbers of the
form 000-00-0000, and names after a title or an introduction or from a known
first name on. Numbers are enciphered inside their own
format by a keyed permutation of digit strings, so two numbers of a format never
share a surrogate; punctuation, country codes, check digits and validity of
octets stay. Addresses and names get keyed pronounceable words of the same
script and case; a title or a known first name fixes the gender of the new first
name. A name's words are replaced one by one and everywhere in the document, so
a later mention by surname alone still agrees with the full name.

Names and addresses are settled over the corpus in one table of entities, which
holds digests of originals and no original: a name has one gender in all
documents, the one that a title or a list of first names gives it anywhere; where
two originals share a surrogate, or a surrogate is the original of another entity,
the entities are ranked and all but the first carry their rank as a further,
hyphenated word part, which no unranked surrogate has. Documents in which that
changes something are replaced again, with what was settled beside the row. A
surrogate number may be a number that occurs elsewhere, as any of its format may.

Edge cases: null texts stay null and empty ones empty; a repeated row gets the
same text again, a null doc_id stays null; the same entity gets the same surrogate
in every document under one key; overlapping candidates go to the kind listed
first, then the earlier; a name to which titles give both genders is female.
"""

from __future__ import annotations

import hashlib
import hmac
import ipaddress
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from deltainfer.llm.common import materialize, remove, slices, table

KEY = b"surrogates-1"
KINDS = ["email", "iban", "card", "ip", "ssn", "phone", "name"]
FEW = 1_000_000  # rows that may be broadcast
_NUMBERS = re.compile(
    r"(?P<email>[\w.+-]+@\w[\w-]*(?:\.[\w-]*\w)+)"
    r"|(?P<iban>\b[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b)"
    r"|(?P<ip>(?<![\w.])(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?:\.(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])){3}(?![\w]|\.[0-9]))"
    r"|(?P<card>(?<![\w+])[0-9](?:[ -]?[0-9]){12,18}(?!\w))"
    r"|(?P<ssn>(?<![\w-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![\w-]))"
    r"|(?P<phone>(?<![\w+])\+?\(?[0-9](?:(?:[ ./-]|\)[ ./-]?| ?\(|\) ?\(| [/-] )?[0-9])*(?!\w))"
)
_IP6 = re.compile(r"(?<![\w:.])[0-9A-Fa-f]{0,4}(?::[0-9A-Fa-f]{0,4}){2,8}(?:(?:\.[0-9]{1,3}){3})?(?![\w:])")
_CODE = re.compile(r"\+[0-9]{1,3}[ .-]|\+(?:[17]|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]|[0-9]{3})")
# Titles with their gender, introductions, and first names.
TITLES = {
    "Mr": "m", "Mrs": "f", "Ms": "f", "Miss": "f", "Herr": "m", "Frau": "f", "Monsieur": "m", "Madame": "f",
    "Mademoiselle": "f", "Señor": "m", "Señora": "f", "Señorita": "f", "Dr": "", "Prof": "",
}
INTRODUCTIONS = ["my name is", "My name is", "je m'appelle", "Je m'appelle", "ich heiße", "Ich heiße", "me llamo", "Me llamo"]
FIRST = {
    "latin": {
        "m": ["James", "Peter", "Thomas", "Daniel", "Martin", "Lucas", "Hugo", "Pierre", "Carlos", "Miguel", "Stefan", "Jonas", "Paul", "David", "Anton", "Felix"],
        "f": ["Mary", "Anna", "Laura", "Julia", "Sophie", "Marie", "Claire", "Elena", "Carmen", "Lucia", "Petra", "Sabine", "Emma", "Sarah", "Nina", "Clara"],
    },
    "cyrillic": {"m": ["Иван", "Пётр", "Антон", "Виктор", "Павел", "Роман", "Степан", "Максим"], "f": ["Анна", "Мария", "Елена", "Ольга", "Ирина", "Вера", "Нина", "Дарья"]},
    "greek": {"m": ["Νίκος", "Γιώργος", "Πέτρος", "Αντώνης", "Στέφανος", "Παύλος"], "f": ["Μαρία", "Ελένη", "Άννα", "Σοφία", "Ειρήνη", "Κατερίνα"]},
}
GENDER = {n: g for lists in FIRST.values() for g, names in lists.items() for n in names}
_WORD = r"[^\W\d_a-zà-öø-ÿа-яёα-ωά-ώ][^\W\d_]+(?:-[^\W\d_]+)?"
_NAMES = re.compile(
    rf"(?:\b(?P<title>{'|'.join(TITLES)})\.? |\b(?:{'|'.join(map(re.escape, INTRODUCTIONS))}) )(?P<name>{_WORD}(?: {_WORD}){{0,2}})"
    rf"|(?<![\w-])(?P<known>(?:{'|'.join(GENDER)})(?: {_WORD}){{1,2}})"
)
_HINTS = [f"{t} " for t in TITLES] + [f"{t}. " for t in TITLES] + INTRODUCTIONS + [f"{n} " for n in GENDER]
_SOUNDS = {
    "latin": ("bdfgklmnprstvz", "aeiou"),
    "cyrillic": ("бвгдзклмнпрст", "аеиоу"),
    "greek": ("βγδζκλμνπρστ", "αειο"),
}


class Keyed:
    """Keyed words and digit permutations. *settled*: (gender, rank) by digest."""

    def __init__(self, key: bytes, settled: dict[bytes, tuple[str, int]] | None = None):
        self.key, self.settled = key, settled or {}

    def digest(self, kind: str, original: str) -> bytes:
        return hmac.new(self.key, f"{kind}:{original}".encode("utf-8", "surrogatepass"), hashlib.sha256).digest()[:16]

    def number(self, *parts: object) -> int:
        return int.from_bytes(hmac.new(self.key, "|".join(map(str, parts)).encode("utf-8", "surrogatepass"), hashlib.sha256).digest()[:16], "big")

    def digits(self, kind: str, s: str) -> str:
        """A permutation of the digit strings of that length (unbalanced Feistel)."""
        if len(s) < 2:
            return str((int(s) + self.number(kind, 1) % 9 + 1) % 10) if s else s
        cut = len(s) // 2
        a, b = s[:cut], s[cut:]
        for r in range(8):
            n = (int(a) + self.number(kind, len(s), r, b)) % 10 ** len(a)
            a, b = b, str(n).zfill(len(a))
        return a + b

    def word(self, n: int, script: str, syllables: int) -> str:
        hard, soft = _SOUNDS[script]
        out = ""
        for _ in range(syllables):
            n, i = divmod(n, len(hard))
            n, j = divmod(n, len(soft))
            out += hard[i] + soft[j]
        return out

    def ranked(self, rank: int, script: str) -> str:
        """What a rank adds to a word: nothing, or a hyphen and syllables that count."""
        hard, soft = _SOUNDS[script]
        out = ""
        while rank:
            rank, i = divmod(rank - 1, len(hard) * len(soft))
            out += hard[i // len(soft)] + soft[i % len(soft)]
        return out and f"-{out}"


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = int(c) * (1 + i % 2)
        total += d - 9 * (d > 9)
    return total % 10 == 0


def _fill(shape: str, digits: str) -> str:
    it = iter(digits)
    return "".join(next(it) if c in "0123456789" else c for c in shape)


def _cased(word: str, like: str) -> str:
    return word.upper() if like.isupper() and len(like) > 1 else word.capitalize() if like[:1].isupper() else word


def _script(word: str) -> str:
    c = next((ord(x) for x in word if x.isalpha()), 0)
    return "cyrillic" if 0x400 <= c < 0x530 else "greek" if 0x370 <= c < 0x400 else "latin"


def surrogate(k: Keyed, kind: str, original: str, gender: str = "") -> str:
    only = re.sub("[^0-9]", "", original)
    if kind == "ip" and ":" in original:
        n = int(ipaddress.IPv6Address(original))
        a, b = n >> 64, n & (1 << 64) - 1
        for r in range(6):
            a, b = b, a ^ (k.number("ip6", r, b) & (1 << 64) - 1)
        return ":".join(f"{(a << 64 | b) >> i & 0xFFFF:04x}" for i in range(112, -1, -16))
    if kind == "ip":
        n = 0
        for part in original.split("."):
            n = n << 8 | int(part)
        a, b = n >> 16, n & 0xFFFF
        for r in range(6):
            a, b = b, a ^ (k.number("ip", r, b) & 0xFFFF)
        return ".".join(str(x) for x in (a >> 8, a & 255, b >> 8, b & 255))
    if kind == "card":
        if luhn(only):
            head = k.digits("card", only[:-1])
            return _fill(original, head + next(c for c in "0123456789" if luhn(head + c)))
        out = k.digits("plain-card", only)
        while luhn(out):
            out = k.digits("plain-card", out)
        return _fill(original, out)
    if kind in ("ssn", "phone"):
        lead = _CODE.match(original)
        keep = lead[0] if lead else ""
        rest = original[len(keep) :]
        return keep + _fill(rest, k.digits(f"{kind}{keep}", re.sub("[^0-9]", "", rest)))
    if kind == "iban":
        plain = original.replace(" ", "")
        body = _fill(plain[4:], k.digits("iban" + plain[:2], re.sub("[^0-9]", "", plain[4:])))
        value = int("".join(str(int(c, 36)) for c in body + plain[:2] + "00"))
        new = iter(f"{plain[:2]}{98 - value % 97:02d}{body}")
        return "".join(" " if c == " " else next(new) for c in original)
    gender, rank = k.settled.get(k.digest(kind, original.lower()), (gender, 0))
    n = k.number(kind, original.lower(), 0)
    if kind == "email":
        local = original.split("@")[0]
        labels = original.split("@")[1].split(".")
        tail = "".join(c for c in local if c.isdigit())
        word = k.word(n, "latin", 6) + k.ranked(rank, "latin")
        number = str(n % 10 ** len(tail)).zfill(len(tail)) if tail else ""
        sep = "." if "." in local else ""
        host = ".".join([k.word(k.number("host", ".".join(labels[:-1]).lower(), i), "latin", 3) for i in range(len(labels) - 1)] + [labels[-1]])
        return f"{word}{sep}{number}@{host}"
    # one word of a name
    script = _script(original)
    if gender:
        names = FIRST[script][gender]
        word = names[n % len(names)] + k.word(n // 16, script, 3)
    else:
        word = k.word(n, script, 4)
    return _cased(word + k.ranked(rank, script), original)


def _phones(value: str) -> Iterator[tuple[int, int]]:
    """(start, end) of the phone numbers in a run of digit groups: the whole run
    or, beyond 15 digits, as many of its blank-separated parts as a number holds."""
    parts, digits = [], 0
    for m in re.finditer("[^ ]+", value):
        n = sum(c.isdigit() for c in m[0])
        if parts and digits + n > 15:
            yield from _phone(value, parts)
            parts, digits = [], 0
        parts.append(m)
        digits += n
    yield from _phone(value, parts)


def _phone(value: str, parts: list[re.Match]) -> Iterator[tuple[int, int]]:
    start, end = parts[0].start(), parts[-1].end()
    groups = re.findall("[0-9]+", value[start:end])
    n = sum(map(len, groups))
    marked = value[start] in "+("
    decimal = re.fullmatch(r"[0-9]+\.[0-9]+", value[start:end])
    # counting (1 2 3 4 ...) and decimal fractions are no numbers to call
    if 7 <= n <= 15 and (marked or n >= 9 and n >= 2 * len(groups) - 1 and not (decimal and max(map(len, groups)) > 4)):
        yield start, end


def _addresses(text: str) -> Iterator[tuple[int, int, str]]:
    """(start, end, address in full) of the IPv6 addresses."""
    for m in _IP6.finditer(text):
        if not (any(c.isdigit() for c in m[0]) or len(re.findall("[^:]+", m[0])) > 2):
            continue  # no more than a double colon between words
        try:
            yield m.start(), m.end(), ipaddress.IPv6Address(m[0]).exploded
        except ValueError:
            continue


def replace(text: str, k: Keyed, seen: set) -> tuple[str, list[str]]:
    """The text with surrogates, and the kinds found. Adds to *seen* the (kind,
    digest, surrogate, its own digest, gender) of the names and addresses replaced."""

    def note(kind: str, original: str, new: str, gender: str) -> None:
        seen.add((kind, k.digest(kind, original.lower()), new.lower(), k.digest(kind, new.lower()), gender))

    spans: list[tuple[int, int, str, str]] = []
    if ":" in text:
        for s, e, value in _addresses(text):
            spans.append((s, e, "ip", surrogate(k, "ip", value)))
    if re.search("[0-9]{2}|@", text):
        for m in _NUMBERS.finditer(text):
            kind, value = m.lastgroup, m[0]
            for s, e in _phones(value) if kind == "phone" else [(0, len(value))]:
                part = value[s:e]
                spans.append((m.start() + s, m.start() + e, kind, surrogate(k, kind, part)))
                if kind == "email":
                    note(kind, part, spans[-1][3], "")
    if any(h in text for h in _HINTS):
        words: dict[str, str] = {}  # and the gender that speaks for itself or follows from a title
        for m in _NAMES.finditer(text):
            parts = re.split("[ ]", m["name"] or m["known"])
            title = TITLES.get(m["title"] or "", "")
            for i, w in enumerate(parts):
                first = i == 0 and len(parts) > 1
                gender = GENDER.get(w) or (title if first else "")
                if not words.get(w):
                    words[w] = gender
        taken = sorted((s, e) for s, e, _, _ in spans)
        for w, gender in words.items():
            new = surrogate(k, "name", w, gender)
            note("name", w, new, gender)
            for m in re.finditer(rf"(?<!\w){re.escape(w)}(?!\w)", text):
                if not any(s < m.end() and m.start() < e for s, e in taken):
                    spans.append((m.start(), m.end(), "name", new))
    out, at = [], 0
    kinds = []
    for s, e, kind, new in sorted(spans):
        if s < at:
            continue
        out += [text[at:s], new]
        kinds.append(kind)
        at = e
    return "".join(out) + text[at:], kinds


FOUND = "array<struct<kind:string,digest:binary,surrogate:string,own:binary,gender:string>>"


def replaced(docs: DataFrame, key: bytes) -> DataFrame:
    """row, doc_id, text with surrogates, kinds, found, and the original text where
    something was found, from (row, doc_id, text)."""
    schema = f"row long, doc_id long, text string, kinds array<string>, found {FOUND}, original string"
    entity = pa.list_(pa.struct([("kind", pa.string()), ("digest", pa.binary()), ("surrogate", pa.string()), ("own", pa.binary()), ("gender", pa.string())]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        k = Keyed(key)
        names = ["kind", "digest", "surrogate", "own", "gender"]
        for b in slices(batches):
            texts, kinds, found, original = [], [], [], []
            for t in b.column(2).to_pylist():
                seen: set = set()
                new, ks = replace(t, k, seen) if t else (t, [])
                texts.append(new)
                kinds.append(ks)
                found.append([dict(zip(names, x)) for x in sorted(seen)])
                original.append(t if seen else None)
            cols = [b.column(0), b.column(1), pa.array(texts, pa.string()), pa.array(kinds, pa.list_(pa.string())), pa.array(found, entity), pa.array(original, pa.string())]
            yield pa.RecordBatch.from_arrays(cols, ["row", "doc_id", "text", "kinds", "found", "original"])

    return docs.mapInArrow(run, schema)


def settle(found: DataFrame) -> DataFrame:
    """(kind, digest, gender, rank) of each entity over all documents. *found*: rows
    of (kind, digest, surrogate, own, gender), one for each entity and gender."""
    best = F.min(F.struct((F.col("gender") == "").alias("none"), "gender", "surrogate", "own"))
    each = found.groupBy("kind", "digest").agg(best.alias("b")).select("kind", "digest", "b.gender", "b.surrogate", "b.own")
    real = each.select("kind", F.col("digest").alias("own"), F.lit(1).alias("taken"))
    order = Window.partitionBy("kind", "surrogate").orderBy("digest")
    rank = F.row_number().over(order) - 1 + F.max(F.coalesce("taken", F.lit(0))).over(Window.partitionBy("kind", "surrogate"))
    return each.join(real, ["kind", "own"], "left").select("kind", "digest", "gender", rank.cast("int").alias("rank"))


def again(rows: DataFrame, key: bytes) -> DataFrame:
    """(row, text, kinds) from (row, original, settled): replaced with what was settled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            texts, kinds = [], []
            for t, settled in zip(b.column(1).to_pylist(), b.column(2).to_pylist()):
                new, ks = replace(t, Keyed(key, {e["digest"]: (e["gender"], e["rank"]) for e in settled}), set())
                texts.append(new)
                kinds.append(ks)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(texts, pa.string()), pa.array(kinds, pa.list_(pa.string()))], ["row", "text", "kinds"])

    return rows.select("row", "original", "settled").mapInArrow(run, "row long, text string, kinds array<string>")


def pseudonymise(docs: DataFrame, key: bytes = KEY) -> DataFrame:
    """doc_id, text with surrogates, kinds (one entry per replaced span)."""
    spark = docs.sparkSession
    rows = docs.select(F.monotonically_increasing_id().alias("row"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    done, _ = materialize(replaced(rows, key), "surrogates")
    each = done.select("row", F.explode("found").alias("f")).select("row", "f.*")
    final, _ = materialize(settle(each.drop("row").distinct()), "entities")
    local = each.select("row", "kind", "digest", F.col("gender").alias("there"))
    other = local.join(final, ["kind", "digest"]).where("rank > 0 or there <> gender")
    changed, path = materialize(other.groupBy("row").agg(F.collect_list(F.struct("digest", "gender", "rank")).alias("settled")), "changed")  # the entities of one text
    n = changed.limit(FEW + 1).count()
    if not n:
        remove(spark, path)
        return done.select("doc_id", "text", "kinds")
    ids = changed.select("row")
    fixed, _ = materialize(again(done.where("original is not null").select("row", "original").join(changed, "row"), key), "again")
    whole = done.join(F.broadcast(ids) if n <= FEW else ids, "row", "left_anti")
    new = done.select("row", "doc_id").join(fixed, "row")
    return whole.select("doc_id", "text", "kinds").unionByName(new.select("doc_id", "text", "kinds"))


def op8_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    done = pseudonymise(table(spark, sf_dir, "documents"))
    n = lambda k: F.size(F.filter("kinds", lambda x: x == k)).cast("long").alias(f"n_{k}")
    return done.select("doc_id", "text", F.size("kinds").cast("long").alias("n_entities"), *[n(k) for k in KINDS])
