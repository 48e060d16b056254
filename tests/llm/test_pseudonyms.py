import datetime
import hashlib
import re

import pytest

from corpuslab.llm import pseudonyms as ps

SF = "/root/testdata/sf0.001"
KEY = "a key"


def mask(value, tweak, turn, key=KEY):
    return int(hashlib.sha256(f"{key}|{tweak}|{turn}|{value}".encode()).hexdigest()[:13], 16)


def feistel(left, right, sizes, tweak):
    halves = [left, right]
    for turn in range(ps.ROUNDS):
        own = turn % 2
        halves[own] = (halves[own] + mask(halves[1 - own], tweak, turn)) % sizes[own]
    return halves


def digits(d, tweak):
    h = len(d) // 2
    a, b = feistel(int(d[:h]), int(d[h:]), (10**h, 10 ** (len(d) - h)), tweak)
    return f"{a:0{h}d}{b:0{len(d) - h}d}"


def luhn(d):
    return sum(x if i % 2 == 0 else x * 2 - 9 * (x > 4) for i, x in enumerate(map(int, reversed(d)))) % 10


def over(new, old):
    it = iter(new)
    return "".join(next(it) if c.isdigit() else c for c in old)


def brute(m):
    if "@" in m:
        return f"user-{hashlib.sha256(f'{KEY}|email|{m.lower()}'.encode()).hexdigest()[:12]}@{m.split('@')[-1]}"
    for form in ("%Y-%m-%d", "%d/%m/%Y"):
        if re.fullmatch(r"\d{4}-\d\d-\d\d" if form[1] == "Y" else r"\d\d/\d\d/\d{4}", m):
            try:
                n = (datetime.datetime.strptime(m, form).date() - datetime.date(1900, 1, 1)).days
            except ValueError:
                return m
            a, b = feistel(n // 229, n % 229, ps.DATE_PARTS, "date")
            return (datetime.date(1900, 1, 1) + datetime.timedelta(a * 229 + b)).strftime(form)
    if re.fullmatch(r"\d{1,3}(\.\d{1,3}){3}", m):
        p = list(map(int, m.split(".")))
        if max(p) > 255:
            return m
        a, b = feistel(p[0] * 256 + p[1], p[2] * 256 + p[3], (65536, 65536), "ipv4")
        return f"{a // 256}.{a % 256}.{b // 256}.{b % 256}"
    if m[0] == "+":
        return m[:2] + over(digits(re.sub(r"\D", "", m[2:]), "phone"), m[2:])
    if re.fullmatch(r"[\d -]{13,19}", m):
        d = re.sub(r"\D", "", m)
        if luhn(d):
            return m
        body = digits(d[:-1], "card")
        return over(body + str(-luhn(body + "0") % 10), m)
    return (hashlib.sha256(f"{KEY}|secret|{m.lower()}".encode()).hexdigest() * -(-len(m) // 64))[: len(m)]


def python_pattern():
    import regex

    return regex.compile(ps.ANY)


def expected(text):
    found = [0]

    def put(m):
        new = brute(m[0])
        found[0] += new != m[0]
        return new

    return (python_pattern().sub(put, text), found[0]) if text is not None else (None, 0)


def test_whole_table_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    got = {r.doc_id: (r.text, r.n_replaced) for r in ps.pseudonymise(docs, KEY).collect()}
    assert got == {r.doc_id: expected(r.text) for r in docs.collect()} and sum(n for _, n in got.values()) > 20


ODD = [None, "", "no data", "card 4539578763621486, 4539 5787 6362 1486 and 4539-5787-6362-1486; not 4539578763621487", "+1 (017) 555-7713!", "at 10.0.0.255 not 10.0.0.256 or 1.2.3.4.5", "on 1999-12-31, 31/12/1999, not 2023-02-30", "a.b@c.example.com A.B@c.example.com", "token = \"" + "ab12" * 10 + "\"", "x " * 60000 + "2001-05-06"]


def test_formats_links_and_return(spark):
    docs = spark.createDataFrame([(i, t, 1, "t") for i, t in enumerate(ODD)] + [(None, ODD[3], 1, "t")], "doc_id long, text string, n int, p string")
    rows = ps.pseudonymise(docs, KEY).collect()
    assert {(r.doc_id, r.text, r.n_replaced) for r in rows} == {(i, *expected(t)) for i, t in enumerate(ODD)} | {(None, *expected(ODD[3]))}
    by = {r.doc_id: r.text for r in rows}
    first, second, third, bad = re.findall(r"\d{4}[ -]?\d{4}[ -]?\d{4}[ -]?\d{4}", by[3])
    assert re.sub(r"\D", "", second) == re.sub(r"\D", "", third) == first and luhn(first) == 0 and bad == "4539578763621487"
    back = ps.pseudonymise(ps.pseudonymise(docs.where("doc_id < 7"), KEY), KEY, undo=True)
    assert {r.doc_id: r.text for r in back.collect()} == {i: ODD[i] for i in range(7)}
    other = ps.pseudonymise(docs.where("doc_id = 4"), "another").first().text
    assert other != by[4] and re.fullmatch(r"\+1 \(\d{3}\) \d{3}-\d{4}!", other)
    assert ps.pseudonymise(docs.limit(0), KEY).count() == 0


@pytest.mark.parametrize("width", [2, 3])
def test_networks_permute(spark, width):
    rows = spark.range(10**width).selectExpr(f"lpad(string(id), {width}, '0') AS d").select(ps.permuted_digits(ps.F.col("d"), "k", "t").alias("d"))
    assert rows.distinct().count() == 10**width


OTHER_FORMS = [
    ("+14155550123", r"\+1\d{10}"), ("415-555-0123", r"\d{3}-\d{3}-\d{4}"), ("(415) 555-0123", r"\(\d{3}\) \d{3}-\d{4}"), ("+44 20 7946 0958", r"\+44 \d\d \d{4} \d{4}"),
    ("415.555.0123", r"\d{3}\.\d{3}\.\d{4}"), ("1-415-555-0123", r"1-\d{3}-\d{3}-\d{4}"), ("1 (415) 555-0123", r"1 \(\d{3}\) \d{3}-\d{4}"), ("+353-1-679-6600", r"\+353-\d-\d{3}-\d{4}"),
    ("+33 1 23 45 67 89", r"\+33 \d \d\d \d\d \d\d \d\d"), ("01 23 45 67 89", r"01 \d\d \d\d \d\d \d\d"), ("020 7946 0958", r"02\d \d{4} \d{4}"), ("(020) 7946 0958", r"\(\d{3}\) \d{4} \d{4}"),
    ("3782-822463-10005", r"\d{4}-\d{6}-\d{5}"), ("3782 822463 10005", r"\d{4} \d{6} \d{5}"), ("12/25/2021", r"(0\d|1[0-2])/(1[3-9]|[23]\d)/(19|20)\d\d"), ("02/29/2020", r"02/29/\d{4}"),
    ("25.12.2021", r"[0-3]\d\.[01]\d\.\d{4}"), ("12.25.2021", r"(0\d|1[0-2])\.(1[3-9]|[23]\d)\.\d{4}"), ("25-12-2021", r"[0-3]\d-[01]\d-\d{4}"),
]
LEFT = ["02/30/2021", "02/29/2021", "25.25.2021", "3782-822463-10004", "1.2.3", "2021-2022", "call 12345", "version 10.12.2021.3", "415-555-01234", "x415-555-0123"]


def test_forms_that_the_tables_do_not_hold(spark):
    texts = [f"see {m}, then {m}." for m, _ in OTHER_FORMS] + LEFT
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    done = ps.pseudonymise(docs, KEY)
    by = {r.doc_id: r for r in done.collect()}
    for i, (m, form) in enumerate(OTHER_FORMS):
        first, second = re.fullmatch(r"see (.*), then (.*)\.", by[i].text).groups()
        assert first == second != m and re.fullmatch(form, first) and by[i].n_replaced == 2, (m, by[i])
    assert [by[i].text for i in range(len(OTHER_FORMS), len(texts))] == LEFT
    assert [luhn(re.sub(r"\D", "", by[i].text.split(",")[0])) for i, (m, _) in enumerate(OTHER_FORMS) if m.startswith("3782")] == [0, 0]
    assert [r.text for r in ps.pseudonymise(done, KEY, undo=True).orderBy("doc_id").collect()] == texts


def test_long_words_and_chains(spark):
    """Neither recursion nor a search that starts over at each character; control characters stay."""
    n = 1_000_000
    texts = ["x" * n, "a." * n, "a@" + "b." * 100_000 + "com", "1," * 100_000 + "1", "f" * n + "g", "f" * n, "9" * n, "1-" * 100_000, "+1" * 100_000, "a@" * 100_000, "(1" * 100_000]
    marks = "\x01\x02 a.b@c.org \x01\x03\x01 2001-05-06 \x01"
    docs = spark.createDataFrame(list(enumerate([*texts, marks, "x" * n + "@c.org"])), "doc_id long, text string").repartition(8)
    got = {r.doc_id: r for r in ps.pseudonymise(docs, KEY).collect()}
    for i, t in enumerate(texts):
        assert got[i].n_replaced == (i in (5, 6)) and (i in (5, 6) or got[i].text == t)
    assert len(got[5].text) == n and (got[len(texts)].text, got[len(texts)].n_replaced) == expected(marks) and got[len(texts)].n_replaced == 2
    assert got[len(texts) + 1].n_replaced == 1
