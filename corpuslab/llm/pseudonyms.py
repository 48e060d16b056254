"""Format-preserving pseudonyms of personal data, in DataFrame functions only.

Numbers and dates that are valid in their format are permuted within it by a keyed Feistel
network, so equal values stay equal across documents and different ones different:

* payment cards (13 to 19 digits, plain, in fours or 4-6-5 and 4-6-4, right by Luhn): all digits but
  the last are permuted, the last is computed; separators stay;
* telephone numbers with + and a country code (8 to 15 digits), of ten digits in three groups or with
  an area code in brackets, or in groups from a trunk 0 on: all digits but the country code or trunk
  prefix (0 and the digit after it; 1); separators stay;
* IPv4 addresses: the 32 bits;
* dates YYYY-MM-DD, and of two, two and four digits with / . or - between, from 1900 to 2099: the day
  number, so that they stay dates. DD MM YYYY is read first; what is a date as MM DD YYYY only
  stays such a one, so that it can be told apart.

A network cuts a value in two parts and adds a keyed hash of one to the other, modulo the size of
that part, in ROUNDS alternating rounds; whoever has the key can undo it. E-mail addresses and
secrets of 32 hexadecimal digits or more have no numeric format; their local part and digits are
replaced by a keyed hash of the same kind. Numbers that fail their check stay as they are.

Each text is searched once, and matches are marked in place by control characters that the text is
made free of before; texts without a match are passed on as they are. Repeats of groups have a bound (a
domain has 127 labels at most) and repeats of characters are possessive and begin where a run does, so
that no text, however long its words, makes the search recurse deeply or start over. Defined cases: null
stays null; an empty text stays empty; rows that repeat are treated alike; a null id is kept.

The key is given by the caller. It is part of the query's plan: plans and event logs of a production
run are as secret as the key.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ROUNDS = 8
_LOCAL = r"[\p{L}\p{N}._%+-]"
EMAIL = rf"(?:(?<!{_LOCAL})|\G){_LOCAL}++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++){{0,126}}\.[A-Za-z]{{2,}}"
ISO_DATE = r"(?<![\p{N}-])(?:19|20)\d{2}-\d{2}-\d{2}(?![\p{N}-])"
DAY_DATE = r"(?<![\p{N}/])\d{2}/\d{2}/(?:19|20)\d{2}(?![\p{N}/])"
OTHER_DATE = r"(?<![\p{N}.])\d{2}\.\d{2}\.(?:19|20)\d{2}(?!\.?\p{N})|(?<![\p{N}-])\d{2}-\d{2}-(?:19|20)\d{2}(?![\p{N}-])"
IPV4 = r"(?<![\p{N}.])(?:\d{1,3}\.){3}\d{1,3}(?!\.?\p{N})"
PHONE = r"\+\d \(\d{3}\) \d{3}-\d{4}(?!\p{N})"
COUNTRY_PHONE = r"(?<![\p{L}\p{N}+])\+[1-9](?:[ .()/-]{0,2}\d){7,14}(?!\p{N})"
NATIONAL_PHONE = r"(?<![\p{L}\p{N}.+/(-])(?:1[ .-])?(?:\(\d{3}\) ?|\d{3}[ .-])\d{3}[ .-]\d{4}(?!\p{L}|[.-]?\p{N})"
BRACKET_PHONE = r"(?<![\p{N}+])\(\d{2,5}\)[ .-]?\d{3,4}[ .-]?\d{3,4}(?!\p{L}|[.-]?\p{N})"
TRUNK_PHONE = r"(?<![\p{L}\p{N}.+/(-])(?=\d(?:[ .-]?\d){8,11}(?![ .-]?\p{N}))0[1-9]\d{0,3}(?:[ .-]\d{2,8}){1,4}(?!\p{L}|[.-]?\p{N})"
COUNTRY_CODE = r"^\+(?:1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]|\d{3}|\d{1,2})"
SECRET = r"(?<![\p{L}\p{N}])[0-9A-Fa-f]{32,}+(?![\p{L}\p{N}])"
CARD = r"(?<![\p{L}\p{N}])(?:\d{4}[ -]\d{4}[ -]\d{4}[ -]\d{4}|\d{4}[ -]\d{6}[ -]\d{4,5}|\d{13,19})(?![\p{L}\p{N}])"
NUMBERS = "|".join((ISO_DATE, DAY_DATE, OTHER_DATE, IPV4, PHONE, COUNTRY_PHONE, CARD, NATIONAL_PHONE, BRACKET_PHONE, TRUNK_PHONE))
ANY = f"{EMAIL}|(?=[+(\\d])(?:{NUMBERS})|{SECRET}"  # most places are left at their first character
FIRST_DAY = "1900-01-01"
DATE_PARTS = (319, 229)  # their product is the number of days from 1900 to 2099
#: Months and days of any year that are dates with the month first only: 221 a year.
MONTH_FIRST = [(m, d) for m, n in enumerate((31, 28, 31, 30, 31, 30, 31, 31, 30, 31, 30, 31), 1) for d in range(13, n + 1)]


def _mask(value: Column, key: str, tweak: str, turn: int) -> Column:
    """A keyed hash below 2^52."""
    return F.conv(F.substring(F.sha2(F.concat(F.lit(f"{key}|{tweak}|{turn}|"), value.cast("string")), 256), 1, 13), 16, 10).cast("long")


def _held(value: Column, make):
    """make(value), with value computed once: columns have no names of their own within a lambda."""
    return F.transform(F.array(value), make)[0]


def _rounds(state: Column, sizes: tuple[Column, Column], key: str, tweak: str, undo: bool = False) -> Column:
    """Permutes struct(l, r), l and r below sizes. Each round is computed once, named by a lambda."""
    for turn in reversed(range(ROUNDS)) if undo else range(ROUNDS):
        state = _held(state, _one_round(turn, sizes, key, tweak, undo))
    return state


def _one_round(turn: int, sizes: tuple[Column, Column], key: str, tweak: str, undo: bool):
    def step(x: Column) -> Column:
        own, other = (x["l"], x["r"]) if turn % 2 == 0 else (x["r"], x["l"])
        size = sizes[turn % 2]
        mask = F.pmod(_mask(other, key, tweak, turn), size)
        new = F.pmod(own - mask if undo else own + mask, size)
        return F.struct(new.alias("l"), x["r"].alias("r")) if turn % 2 == 0 else F.struct(x["l"].alias("l"), new.alias("r"))

    return step


def _digits(text: Column) -> Column:
    return F.regexp_replace(text, r"\D", "")


def _power(n: Column) -> Column:
    return F.concat(F.lit("1"), F.repeat(F.lit("0"), n)).cast("long")


def permuted_digits(digits: Column, key: str, tweak: str, undo: bool = False) -> Column:
    """A string of 2 to 30 digits as another of its length."""
    half = F.floor(F.length(digits) / 2).cast("int")
    rest = F.length(digits) - half
    state = F.struct(F.substr(digits, F.lit(1), half).cast("long").alias("l"), F.substr(digits, half + 1, rest).cast("long").alias("r"))
    done = _rounds(state, (_power(half), _power(rest)), key, tweak, undo)
    return _held(done, lambda x: F.concat(F.lpad(x["l"].cast("string"), half, "0"), F.lpad(x["r"].cast("string"), rest, "0")))


def luhn_sum(digits: Column) -> Column:
    """digits: the check digit last."""
    parts = F.transform(F.regexp_extract_all(F.reverse(digits), F.lit(r"\d"), 0), lambda d, i: F.when(i % 2 == 0, d.cast("int")).when(d.cast("int") < 5, d.cast("int") * 2).otherwise(d.cast("int") * 2 - 9))
    return F.aggregate(parts, F.lit(0), lambda a, x: a + x)


def _laid_over(digits: Column, pattern: Column) -> Column:
    """digits in the places that pattern has digits in; both of one number of digits."""
    chars = F.transform(F.regexp_extract_all(pattern, F.lit(r"[\s\S]"), 0), lambda c: c)
    place = lambda i: F.length(_digits(F.substr(pattern, F.lit(1), i + 1)))
    return F.array_join(F.transform(chars, lambda c, i: F.when(c.rlike(r"\d"), F.substr(digits, place(i), F.lit(1))).otherwise(c)), "")


def _card(m: Column, key: str, undo: bool) -> Column:
    digits = _digits(m)
    body = permuted_digits(F.substr(digits, F.lit(1), F.length(digits) - 1), key, "card", undo)
    whole = _held(body, lambda b: F.concat(b, F.pmod(10 - luhn_sum(F.concat(b, F.lit("0"))), F.lit(10)).cast("string")))
    return F.when(luhn_sum(digits) % 10 == 0, _held(whole, lambda w: _laid_over(w, m))).otherwise(m)


def _phone(m: Column, kept: Column, key: str, undo: bool) -> Column:
    """kept: how many characters at the front stay."""
    tail = F.substr(m, kept + 1, F.length(m) - kept)
    return F.concat(F.substr(m, F.lit(1), kept), _held(permuted_digits(_digits(tail), key, "phone", undo), lambda d: _laid_over(d, tail)))


def _kept_of_phone(m: Column) -> Column:
    return (
        F.when(m.rlike(f"^{PHONE}$"), 2)
        .when(m.startswith("+"), F.length(F.regexp_extract(m, COUNTRY_CODE, 0)))
        .when(m.rlike(r"^1[ .-][(\d]"), 1)
        .when(m.rlike(r"^(?:\(|\d{3}[ .-]\d{3}[ .-]\d{4}$)"), 0)
        .otherwise(2)
    )


def _ipv4(m: Column, key: str, undo: bool) -> Column:
    parts = F.transform(F.split(m, r"\."), lambda x: x.cast("long"))
    state = F.struct((parts[0] * 256 + parts[1]).alias("l"), (parts[2] * 256 + parts[3]).alias("r"))
    done = _rounds(state, (F.lit(65536), F.lit(65536)), key, "ipv4", undo)
    low, high = (lambda v: F.pmod(v, F.lit(256))), (lambda v: F.floor(v / 256))
    text = _held(done, lambda x: F.concat_ws(".", high(x["l"]), low(x["l"]), high(x["r"]), low(x["r"])))
    return F.when(F.forall(parts, lambda p: p < 256), text).otherwise(m)


def _date(m: Column, form: str, key: str, undo: bool) -> Column:
    day = F.datediff(F.try_to_timestamp(m, F.lit(form)).cast("date"), F.lit(FIRST_DAY).cast("date"))
    state = F.struct(F.floor(day / DATE_PARTS[1]).cast("long").alias("l"), F.pmod(day, F.lit(DATE_PARTS[1])).cast("long").alias("r"))
    done = _rounds(state, (F.lit(DATE_PARTS[0]), F.lit(DATE_PARTS[1])), key, "date", undo)
    text = _held(done, lambda x: F.date_format(F.date_add(F.lit(FIRST_DAY).cast("date"), (x["l"] * DATE_PARTS[1] + x["r"]).cast("int")), form))
    return F.when(day.isNotNull(), text).otherwise(m)


def _day_or_month_first(m: Column, key: str, undo: bool) -> Column:
    """Two, two and four digits, a separator between them."""
    dot = F.substr(m, F.lit(3), F.lit(1))
    slash = F.translate(m, ".-", "//")
    year = F.substr(m, F.lit(7), F.lit(4)).cast("long")
    slots = F.split(F.lit(" ".join(f"{a:02d}/{b:02d}" for a, b in MONTH_FIRST)), " ")
    at = F.array_position(slots, F.substr(slash, F.lit(1), F.lit(5))) - 1
    common = _rounds(F.struct((year - 1900).alias("l"), at.cast("long").alias("r")), (F.lit(200), F.lit(len(MONTH_FIRST))), key, "month-first", undo)
    leap = F.floor((year - 1904) / 4).cast("long")  # of 49
    leaps = _rounds(F.struct(F.floor(leap / 7).cast("long").alias("l"), F.pmod(leap, F.lit(7)).alias("r")), (F.lit(7), F.lit(7)), key, "leap-day", undo)
    new = (
        F.when(F.try_to_timestamp(slash, F.lit("dd/MM/yyyy")).isNotNull(), _date(slash, "dd/MM/yyyy", key, undo))
        .when(at >= 0, _held(common, lambda x: F.concat_ws("/", F.get(slots, x["r"].cast("int")), x["l"] + 1900)))
        .when(slash.startswith("02/29/") & (year % 4 == 0) & (year > 1900), _held(leaps, lambda x: F.concat(F.lit("02/29/"), 1904 + 4 * (7 * x["l"] + x["r"]))))
        .otherwise(slash)
    )
    return _held(new, lambda t: F.replace(t, F.lit("/"), dot))


def _keyed(text: Column, key: str, tweak: str) -> Column:
    return F.sha2(F.concat(F.lit(f"{key}|{tweak}|"), text), 256)


def pseudonym(m: Column, key: str, undo: bool = False) -> Column:
    """The pseudonym of one match of ANY; the match itself where it isn't valid. undo gives numbers
    and dates back."""
    hashed = lambda c: m if undo else c
    email = F.concat(F.lit("user-"), F.substring(_keyed(F.lower(m), key, "email"), 1, 12), F.lit("@"), F.substring_index(m, "@", -1))
    secret = F.substr(F.repeat(_keyed(F.lower(m), key, "secret"), F.ceil(F.length(m) / 64).cast("int")), F.lit(1), F.length(m))
    return (
        F.when(F.contains(m, F.lit("@")), hashed(email))
        .when(m.rlike(r"^\d{4}-\d{2}-\d{2}$"), _date(m, "yyyy-MM-dd", key, undo))
        .when(m.rlike(r"^\d{2}([/.-])\d{2}\1\d{4}$"), _day_or_month_first(m, key, undo))
        .when(m.rlike(r"^\d{1,3}(?:\.\d{1,3}){3}$"), _ipv4(m, key, undo))
        .when(m.rlike(f"^(?:{CARD})$"), _card(m, key, undo))
        .when(m.rlike(r"^[+(]|^\d+[ .-]"), _held(_kept_of_phone(m), lambda n: _phone(m, n, key, undo)))
        .otherwise(hashed(secret))
    )


ESCAPE, ESCAPED, EDGE = "\x01", "\x01\x02", "\x01\x03"  # no match holds a control character


def pseudonymised_text(text: Column, key: str, undo: bool = False) -> Column:
    """struct(text, n): the text with pseudonyms, and how many values changed."""
    plain = F.when(F.contains(text, F.lit(ESCAPE)), F.replace(text, F.lit(ESCAPE), F.lit(ESCAPED))).otherwise(text)
    parts = F.split(F.regexp_replace(plain, ANY, f"{EDGE}$0{EDGE}"), EDGE, -1)  # every second one is a match
    changed = lambda p: F.transform(p, lambda x, i: F.when(i % 2 == 1, pseudonym(x, key, undo)).otherwise(x))
    both = lambda p: _held(F.struct(p.alias("old"), changed(p).alias("new")), done)

    def done(x: Column) -> Column:
        whole = F.array_join(x["new"], "")
        n = F.size(F.filter(F.arrays_zip(x["old"], x["new"]), lambda p: p["old"] != p["new"]))
        return F.struct(F.replace(whole, F.lit(ESCAPED), F.lit(ESCAPE)).alias("text"), n.cast("long").alias("n"))

    return _held(parts, lambda p: F.when(F.size(p) > 1, both(p)).otherwise(F.struct(text.alias("text"), F.lit(0).cast("long").alias("n"))))


def pseudonymise(docs: DataFrame, key: str, id_col: str = "doc_id", text_col: str = "text", undo: bool = False) -> DataFrame:
    """One row per input row: doc_id, text, n_replaced."""
    return docs.select(F.col(id_col).alias("doc_id"), pseudonymised_text(F.col(text_col), key, undo).alias("p")).select("doc_id", F.col("p.text").alias("text"), F.col("p.n").alias("n_replaced"))
