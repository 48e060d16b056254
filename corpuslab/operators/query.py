"""Token-pattern queries: parsed, rewritten, planned and run; hits as concordances.

A pattern is a sequence of tests within a sentence::

    lemma=be tag=DET? (tag=ADJ|NOUN)*:hyper []{0,2} word="of"

Each test is attribute=value (alternatives by |) or [] for any token, with an optional quantifier
(?, *, +, {m,n}) and an optional capture name. Hits are leftmost-longest and don't overlap; with overlapping,
each place at which the pattern fits is one, as a self-join over places would find them. Repeats without
an upper bound are bounded by MAX_REPEAT.

All plans run on sentence rows (``annotate.annotated_sentences``), compiled once and read by columns; no
token is shuffled. Sentences that lack the values of a required test are left out first. Plan A turns
a sentence into one string, a token being <word TAB lemma TAB tag NEWLINE>, and runs one regular
expression once. Plan C, for patterns of fixed length, tests each place of the arrays. Plan B takes the
sentences that the postings of the rarest fixed test name, by the lexicon, and goes on as C.
All give the same hits.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

MAX_REPEAT = 8
ATTRIBUTES = ("word", "lemma", "tag")
BROADCAST_SENTENCES = 1_000_000  # that postings name: beyond, the join shuffles
_TEST = re.compile(r'(?:(\w+)=("[^"]*"|[^\s(){}?*+:]+)|(\[\]))')
_QUANTIFIER = re.compile(r"\?|\*|\+|\{(\d+),(\d+)\}")


@dataclass(frozen=True)
class Test:
    """One place: which attribute has one of which values; any token if none. low to high times."""

    attribute: str | None
    values: tuple[str, ...]
    low: int = 1
    high: int = 1
    capture: str | None = None


def parse(pattern: str) -> tuple[Test, ...]:
    out, at = [], 0
    text = pattern.strip()
    while at < len(text):
        if text[at].isspace():
            at += 1
            continue
        grouped = text[at] == "("
        m = _TEST.match(text, at + grouped)
        if not m:
            raise ValueError(f"no token test at {text[at:]!r}")
        at = m.end()
        if grouped:
            if text[at : at + 1] != ")":
                raise ValueError(f"a parenthesis is open at {text[at:]!r}")
            at += 1
        attribute, values = (None, ()) if m[3] else (m[1], tuple(m[2].strip('"').split("|")))
        if attribute and attribute not in ATTRIBUTES:
            raise ValueError(f"no attribute {attribute!r}")
        low = high = 1
        if q := _QUANTIFIER.match(text, at):
            low, high = {"?": (0, 1), "*": (0, MAX_REPEAT), "+": (1, MAX_REPEAT)}.get(q[0]) or (int(q[1]), int(q[2]))
            at = q.end()
        capture = None
        if c := re.compile(r":(\w+)").match(text, at):
            capture, at = c[1], c.end()
        out.append(Test(attribute, values, low, high, capture))
    return tuple(out)


def rewrite(tests: tuple[Test, ...]) -> tuple[Test, ...]:
    """Leaves out what can't match, and joins runs of any-token tests."""
    out: list[Test] = []
    for t in tests:
        if t.high == 0:
            continue
        if out and t.attribute is None and out[-1].attribute is None and t.capture == out[-1].capture is None:
            out[-1] = Test(None, (), out[-1].low + t.low, out[-1].high + t.high)
        else:
            out.append(t)
    return tuple(out)


def anchors(tests: tuple[Test, ...]) -> list[tuple[int, Test]]:
    """Tests that every hit must meet at a fixed place, with that place."""
    found, place = [], 0
    for t in tests:
        if t.attribute in ("word", "lemma") and t.low == t.high == 1:
            found.append((place, t))
        if t.low != t.high:
            break
        place += t.low
    return found


def rarest(tests: tuple[Test, ...], lexicon: DataFrame) -> tuple[Test | None, int]:
    """Of the tests at fixed places, of attributes that the lexicon has, the one that occurs least, and how
    often. lexicon: (attr, value, freq)."""
    known = {r.attr for r in lexicon.select("attr").distinct().collect()}
    places = [t for _, t in anchors(tests) if t.attribute in known]
    if not places:
        return None, 0
    wanted = {(t.attribute, v) for t in places for v in t.values}
    rows = lexicon.where(F.col("value").isin(sorted({v for _, v in wanted}))).groupBy("attr", "value").agg(F.sum("freq").alias("freq")).collect()
    freq = {(r.attr, r.value): r.freq for r in rows}
    times = [sum(freq.get((t.attribute, v), 0) for v in t.values) for t in places]
    return places[times.index(min(times))], min(times)


def plan(tests: tuple[Test, ...], lexicon: DataFrame | None = None, rare: int = 10_000) -> str:
    """C for fixed patterns with nothing rare; B with a rare anchor; else A."""
    fixed = all(t.low == t.high for t in tests)
    if fixed and lexicon is not None:
        test, times = rarest(tests, lexicon)
        if test and times <= rare:
            return "B"
    return "C" if fixed and len(tests) <= 6 else "A"


def _test_regex(t: Test) -> str:
    alternatives = "(?:" + "|".join(re.escape(v).replace("\\-", "-") for v in t.values) + ")"
    field = r"[^\t\n]*+"
    one = {None: rf"{field}\t{field}\t{field}\n", "word": rf"{alternatives}\t{field}\t{field}\n", "lemma": rf"{field}\t{alternatives}\t{field}\n", "tag": rf"{field}\t{field}\t{alternatives}\n"}[t.attribute]
    many = one if (t.low, t.high) == (1, 1) else f"(?:{one}){{{t.low},{t.high}}}"
    return f"({many})" if t.capture else many


def to_regex(tests: tuple[Test, ...]) -> str:
    return r"(?<=\n|^)" + "".join(map(_test_regex, tests))


def _required(rows: DataFrame, tests: tuple[Test, ...]) -> DataFrame:
    """Sentences that have a value of each test that every hit must meet."""
    for t in tests:
        if t.attribute and t.low:
            rows = rows.where(F.arrays_overlap(f"{t.attribute}s", F.array(*map(F.lit, t.values))))
    return rows


def _finished(rows: DataFrame, keep: tuple[str, ...], width: int | None, captures: tuple[str, ...] = ()) -> DataFrame:
    """rows: sentences with at and length of a hit each. (doc_id, sent_id, …keep, pos, length, hit, …captures), with width
    also left and right, the tokens of the sentence within that of the hit."""
    at, n = F.col("at"), F.col("length")
    part = lambda start, size: F.array_join(F.slice("words", start + 1, size), " ")
    sides = [] if width is None else [part(F.greatest(at - width, F.lit(0)), F.least(at, F.lit(width))).alias("left"), part(at + n, F.lit(width)).alias("right")]
    return rows.select("doc_id", "sent_id", *keep, (F.col("first_pos") + at).cast("int").alias("pos"), n.cast("int").alias("length"), part(at, n).alias("hit"), *captures, *sides)


def _lines(text: Column) -> Column:
    return F.length(text) - F.length(F.replace(text, F.lit("\n"), F.lit("")))


def _words(part: Column) -> Column:
    return F.array_join(F.transform(F.filter(F.split(part, "\n"), lambda x: x != ""), lambda x: F.split(x, "\t")[0]), " ")


def run_regex(rows: DataFrame, tests: tuple[Test, ...], keep: tuple[str, ...] = (), width: int | None = None, overlapping: bool = False) -> DataFrame:
    """Plan A: (doc_id, sent_id, pos, length, hit) and a column a capture."""
    regex = to_regex(tests)
    line = F.transform(F.arrays_zip("words", "lemmas", "tags"), lambda x: F.concat(x["words"], F.lit("\t"), x["lemmas"], F.lit("\t"), x["tags"], F.lit("\n")))
    # tokens hold no control characters, so these mark the hits; of hits that may overlap only the beginnings
    found, mark = (f"(?={regex})", "\x01") if overlapping else (regex, "\x01$0\x02")
    marked = _required(rows, tests).withColumn("_m", F.split(F.regexp_replace(F.array_join(line, ""), found, mark), "\x01")).where(F.size("_m") > 1)
    hits = marked.select("*", F.posexplode(F.slice("_m", 2, F.size("_m") - 1)).alias("_k", "_h"))
    before = F.replace(F.array_join(F.slice("_m", 1, F.col("_k") + 1), ""), F.lit("\x02"), F.lit(""))
    own = F.substring_index("_h", "\x02", 1)
    if overlapping:  # a part between beginnings has a token at least, so the hit ends within so many parts
        own = F.regexp_extract(F.array_join(F.slice("_m", F.col("_k") + 2, max(1, sum(t.high for t in tests))), ""), regex, 0)
    captures = [t.capture for t in tests if t.capture]
    hits = hits.withColumns({"at": _lines(before), "length": _lines(own), **{name: _words(F.regexp_extract(own, regex, i + 1)) for i, name in enumerate(captures)}})
    return _finished(hits, keep, width, tuple(captures))


def _meets(t: Test, at: Column) -> Column:
    return F.lit(True) if t.attribute is None else F.get(f"{t.attribute}s", at).isin(*t.values)


def run_places(rows: DataFrame, tests: tuple[Test, ...], keep: tuple[str, ...] = (), width: int | None = None, overlapping: bool = False) -> DataFrame:
    """Plan C: (doc_id, sent_id, pos, length, hit)."""
    places = [t for t in tests for _ in range(t.low)]
    n = len(places)

    def holds(i: Column) -> Column:
        ok = F.lit(True)
        for k, t in sorted(enumerate(places), key=lambda p: p[1].attribute in (None, "tag")):  # words and lemmas tell most
            ok = ok & _meets(t, i + k)
        return ok

    found = F.filter(F.sequence(F.lit(0), F.size("words") - n), holds)
    # of hits that overlap, the leftmost of each chain stays, then the next that doesn't overlap it
    apart = F.aggregate("_p", F.array().cast("array<int>"), lambda a, p: F.when((F.size(a) == 0) | (p >= F.element_at(a, -1) + n), F.concat(a, F.array(p))).otherwise(a))
    hits = _required(rows, tests).where(F.size("words") >= n).withColumn("_p", found).where(F.size("_p") > 0)
    hits = hits.withColumn("at", F.explode("_p" if overlapping else F.when(F.size("_p") > 1, apart).otherwise(F.col("_p")))).withColumn("length", F.lit(n))
    return _finished(hits, keep, width)


def run_postings(rows: DataFrame, tests: tuple[Test, ...], index: DataFrame, lexicon: DataFrame, keep: tuple[str, ...] = (), width: int | None = None, overlapping: bool = False) -> DataFrame:
    """Plan B: only sentences that the postings of the rarest fixed test name. index: (attr, value, chunk,
    n, hits) of ``corpus.index``."""
    test, times = rarest(tests, lexicon)
    if test is None:
        return run_places(rows, tests, keep, width, overlapping)
    hits = index.where((F.col("attr") == test.attribute) & F.col("value").isin(*test.values)).select(F.explode("hits").alias("h"))
    named = hits.select("h.doc_id", "h.sent_id").distinct()
    named = F.broadcast(named) if times <= BROADCAST_SENTENCES else named
    return run_places(rows.join(named, ["doc_id", "sent_id"], "left_semi"), tests, keep, width, overlapping)


def run(rows: DataFrame, pattern: str, how: str | None = None, lexicon: DataFrame | None = None, index: DataFrame | None = None, keep: tuple[str, ...] = (), width: int | None = None, overlapping: bool = False) -> DataFrame:
    """rows: annotated sentences. Without how the plan is chosen by the pattern and the lexicon."""
    tests = rewrite(parse(pattern))
    how = how or ("A" if any(t.capture for t in tests) else plan(tests, lexicon if index is not None else None))
    if how == "B":
        return run_postings(rows, tests, index, lexicon, keep, width, overlapping)
    return {"A": run_regex, "C": run_places}[how](rows, tests, keep, width, overlapping)


def kwic(rows: DataFrame, pattern: str, width: int = 5, how: str | None = None, overlapping: bool = False) -> DataFrame:
    """(doc_id, sent_id, pos, left, hit, right): tokens of the sentence within width of each hit, out of
    the hit's own row."""
    return run(rows, pattern, how, width=width, overlapping=overlapping).drop("length")
