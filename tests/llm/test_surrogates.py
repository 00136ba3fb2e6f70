import itertools
import re

from deltainfer.llm import surrogates as S

SCHEMA = "doc_id long, text string, kinds string, found int"
K = S.Keyed(b"k")


def test_digits_are_permuted():
    for n in (2, 3, 4):
        every = ["".join(x) for x in itertools.product("0123456789", repeat=n)]
        assert sorted(K.digits("x", s) for s in every) == every


def test_formats_stay():
    for kind, value in (("phone", "+1 (771) 555-1655"), ("ssn", "123-45-6789"), ("card", "4111 1111 1111 1111"), ("card", "9807915762804490"), ("iban", "DE89 3704 0044 0532 0130 00")):
        new = S.surrogate(K, kind, value)
        assert new != value and re.sub("[0-9]", "0", new) == re.sub("[0-9]", "0", value)
        if kind == "card":
            assert S.luhn(re.sub(" ", "", new)) == S.luhn(re.sub(" ", "", value))
        if kind == "iban":
            plain = new.replace(" ", "")
            assert int("".join(str(int(c, 36)) for c in plain[4:] + plain[:4])) % 97 == 1
    ip = S.surrogate(K, "ip", "97.51.17.173")
    assert all(0 <= int(x) <= 255 for x in ip.split("."))


def test_corpus(spark, small):
    rows = {r.doc_id: r.text for r in spark.read.parquet(f"{small}/documents.parquet").collect()}
    got = S.op8_pii_surrogates(spark, small).collect()
    assert len(got) == len(rows)
    found = 0
    for r in got:
        for m in re.finditer(r"[\w.]+@mail[0-9]+\.example\.com|\+1 \([0-9]{3}\) 555-[0-9]{4}|\b[0-9]{16}\b", rows[r.doc_id]):
            found += 1
            assert m[0] not in r.text, m[0]
        if not r.n_entities:
            assert r.text == rows[r.doc_id]
    assert found > 20 and sum(r.n_email for r in got) and sum(r.n_ip for r in got)


def test_names_agree_and_differ(spark):
    text = "Mrs. Anna Keller met Mr Thomas Brandt. Later Ms Keller wrote to Herr Brandt; Keller won. My name is Ирина Смирнова."
    rows = [(1, text, "", 0), (2, "Frau Keller called +1 (771) 555-1655.", "", 0), (2, "Frau Keller called +1 (771) 555-1655.", "", 0), (3, None, "", 0), (4, "", None, None), (5, "No names, 12 things.", "", 0)]
    got = [(r.doc_id, r.text) for r in S.pseudonymise(spark.createDataFrame(rows, SCHEMA)).collect()]
    by = dict(got)
    m = re.match(r"Mrs\. (\w+) (\w+) met Mr (\w+) (\w+)\. Later Ms (\w+) wrote to Herr (\w+); (\w+) won\. My name is (\w+) (\w+)\.", by[1])
    first, keller, man, brandt, keller2, brandt2, keller3, irina, smirnova = m.groups()
    assert keller == keller2 == keller3 and brandt == brandt2 and len({first, keller, man, brandt, irina, smirnova}) == 6
    assert any(first.startswith(n) for n in S.FIRST["latin"]["f"]) and any(man.startswith(n) for n in S.FIRST["latin"]["m"])
    assert re.fullmatch("[А-Яа-я]+", irina) and f"Frau {keller} called +1 (" in by[2] and "771" not in by[2]
    assert by[3] is None and by[4] == "" and by[5] == rows[5][1] and sum(i == 2 for i, _ in got) == 2
    assert S.pseudonymise(spark.createDataFrame([], SCHEMA)).collect() == []


def test_collisions_are_told_apart(spark, monkeypatch):
    monkeypatch.setattr(S, "_SOUNDS", {"latin": ("b", "ae"), "cyrillic": ("б", "а"), "greek": ("β", "α")})
    k = S.Keyed(S.KEY)
    names = ["Keller", "Brandt", "Moser", "Lang", "Wolf", "Huber", "Kern", "Vogel", "Roth", "Beck", "Frank", "Sauer", "Adler"]
    plain = {n: S.surrogate(k, "name", n) for n in names}
    names.append(plain["Keller"])  # a real name that is another's surrogate
    plain[names[-1]] = S.surrogate(k, "name", names[-1])
    assert len(set(plain.values())) < len(names) - 1
    rows = [("name", k.digest("name", n.lower()), plain[n].lower(), k.digest("name", plain[n].lower()), "") for n in names]
    got = S.settle(spark.createDataFrame(rows, "kind string, digest binary, surrogate string, own binary, gender string")).collect()
    k.settled = {bytes(r.digest): (r.gender, r["rank"]) for r in got}
    final = {n: S.surrogate(k, "name", n) for n in names}
    assert len(got) == len(names) == len(set(final.values())) and not set(final.values()) & set(names)
    assert [S.Keyed(b"x").ranked(n, "latin") for n in range(4)] == ["", "-ba", "-be", "-baba"]


def test_one_entity_one_surrogate(spark):
    """With and without a title, in other scripts, for addresses, in rows without an id."""
    rows = [(1, "Mr Kim Lee came.", "", 0), (2, "my name is Kim Lee.", "", 0), (None, "Kim, I mean: my name is Kim Lee.", "", 0), (4, "Mr Иван Петров, Frau Ирина Петров", "", 0), (5, "Mrs Ζωή Παππά", "", 0), (6, "to a.b7@x.org, A.B7@x.org", "", 0)]
    by = {r.doc_id: r.text for r in S.pseudonymise(spark.createDataFrame(rows, SCHEMA)).collect()}
    kim, lee = re.fullmatch(r"Mr (\S+) (\S+) came\.", by[1]).groups()
    assert by[2] == f"my name is {kim} {lee}." and by[None] == f"{kim}, I mean: my name is {kim} {lee}."
    assert any(kim.startswith(n) for n in S.FIRST["latin"]["m"])
    ivan, petrov, irina, petrova = re.fullmatch(r"Mr (\S+) (\S+), Frau (\S+) (\S+)", by[4]).groups()
    assert petrov == petrova and all(re.fullmatch("[А-Яа-яё]+", w) for w in (ivan, petrov, irina))
    assert any(ivan.startswith(n) for n in S.FIRST["cyrillic"]["m"]) and any(irina.startswith(n) for n in S.FIRST["cyrillic"]["f"])
    assert any(by[5].split()[1].startswith(n) for n in S.FIRST["greek"]["f"]) and S._script(by[5].split()[2]) == "greek"
    a, b = re.fullmatch(r"to (\S+), (\S+)", by[6]).groups()
    assert a == b and a.endswith(".org") and "x.org" not in by[6]


def test_wider_kinds():
    phones = ["+14155551234", "4155551234", "(415) 5551234", "+49 30 1234567", "+33 1 23 45 67 89", "+49 (0)30 1234567", "030/12345678", "+1 (771) 555-1655", "415-555-1234"]
    for p in phones:
        new, kinds = S.replace(f"Call {p}, or not.", K, set())
        assert kinds == ["phone"] and p not in new, p
        assert re.sub("[0-9]", "0", new) == re.sub("[0-9]", "0", f"Call {p}, or not.")
    assert S.surrogate(K, "phone", "+14155551234").startswith("+1") and S.surrogate(K, "phone", "+33 1 23 45 67 89").startswith("+33 ")
    assert S.replace("4155551234 4155559999", K, set())[1] == ["phone", "phone"]
    for plain in ("on 2024-03-15.", "1 2 3 4 5 6 7 8 9 10", "pi is 3.14159265358", "at 10:30:45 std::sort a::b", "only 12345678 of them", "ratio 3:4:5"):
        assert S.replace(plain, K, set()) == (plain, []), plain
    seen = set()
    new, kinds = S.replace("From 2001:db8::1 and 2001:0DB8:0:0:0:0:0:1, to fe80::a:b and ::ffff:1.2.3.4.", K, seen)
    assert kinds == ["ip"] * 4 and not re.search("db8|DB8|fe80::|1.2.3.4", new) and len(set(re.findall("[0-9a-f:]{39}", new))) == 3
    new, kinds = S.replace("Anna Keller wrote. Keller won, Anna lost.", K, set())
    assert kinds == ["name"] * 4 and "Keller" not in new and any(new.startswith(n) for n in S.FIRST["latin"]["f"])
    assert S.replace("Anna wrote; Lang won.", K, set())[1] == []
    assert S.replace("1" * 5000 + "x " + "12 " * 5000 + "x", K, set())  # in linear time
