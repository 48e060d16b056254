"""Language of lines, and the shares of bytes that languages have of a document."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpuslab.functions.text import split_lines
from corpuslab.storage import stage

#: Closed-class words by language.
FUNCTION_WORDS = {
    "de": "der die das und den dem des ein eine mit von im für auf ist nicht sich zu auch es als er sie".split(),
    "en": "the of and to in is that it for on with as was at by be this are from or an he his which".split(),
    "es": "el la los las de del y en un una que por para con su se es al lo como más no".split(),
    "fr": "le la les de des du et en un une que qui dans pour par sur avec est au ce pas elle".split(),
}
LANGUAGES = tuple(sorted(FUNCTION_WORDS))
LABELS = (*LANGUAGES, "short", "unknown")
MIN_P = (3, 5)  # 0.6
MAX_SHORT = 10


def clean_line(line: Column, mode: str = "space") -> Column:
    """The copy that is only used to find the language. Modes: space, delete, off."""
    return F.get(clean_lines(F.array(line), mode), F.lit(0))


def clean_lines(lines: Column, mode: str = "space") -> Column:
    """clean_line() of each entry, in two steps: within a lambda Spark makes what is used thrice three times."""
    if mode == "off":
        return lines
    bare = F.transform(lines, lambda x: F.trim(F.regexp_replace(F.regexp_replace(x, r"[\p{S}\p{P}]+", " " if mode == "space" else ""), " {2,}", " ")))
    return F.transform(bare, lambda t: F.when(t.rlike(r"\p{Lu}") & ~t.rlike(r"\p{Ll}"), F.lower(t)).otherwise(t))


def _is_one_of(words: list[str]):
    # a lambda's arguments are those of the SQL lambda, so what varies is bound here
    return lambda w: w.isin(words)


def hit_counts(clean: Column) -> Column:
    """struct(de, en, es, fr): words of the line that are function words of each."""
    return _count_hits(_function_words(clean))


def _function_words(clean: Column) -> Column:
    return F.filter(F.split(clean, " "), _is_one_of(sorted({w for words in FUNCTION_WORDS.values() for w in words})))


def _count_hits(words: Column) -> Column:
    return F.struct(*[F.size(F.filter(words, _is_one_of(FUNCTION_WORDS[k]))).alias(k) for k in LANGUAGES])


def decide(clean: Column, hits: Column, min_p: tuple[int, int] = MIN_P, max_short: int = MAX_SHORT) -> Column:
    """struct(label, hits_top, hits_all). Short lines first, then those without enough confidence; ties alphabetically."""
    return _decide(F.length(clean), hits, min_p, max_short)


def _decide(length: Column, hits: Column, min_p: tuple[int, int] = MIN_P, max_short: int = MAX_SHORT) -> Column:
    top = F.greatest(*[hits[k] for k in LANGUAGES])
    every = sum((hits[k] for k in LANGUAGES[1:]), hits[LANGUAGES[0]])
    best = F.coalesce(*[F.when(hits[k] == top, F.lit(k)) for k in LANGUAGES])
    label = F.when(length <= max_short, "short").when((every == 0) | (min_p[1] * top < min_p[0] * every), "unknown").otherwise(best)
    return F.struct(label.alias("label"), top.alias("hits_top"), every.alias("hits_all"))


def measured_lines(text: Column, brk: str = "control", mode: str = "space") -> Column:
    """array<struct(bytes, length, hits)>, a line an entry, without leaving the row: what every rule decides by."""
    raw = split_lines(text, brk)
    found = F.transform(clean_lines(raw, mode), lambda x: F.struct(F.length(x).alias("length"), _function_words(x).alias("words")))
    return F.zip_with(raw, found, lambda x, y: F.struct(F.octet_length(x).cast("long").alias("bytes"), y["length"].alias("length"), _count_hits(y["words"]).alias("hits")))


def labelled(measured: Column, min_p: tuple[int, int] = MIN_P, max_short: int = MAX_SHORT) -> Column:
    """array<struct(d: (label, hits_top, hits_all), bytes)> of measured_lines()."""
    return F.transform(measured, lambda x: F.struct(_decide(x["length"], x["hits"], min_p, max_short).alias("d"), x["bytes"].alias("bytes")))


def labelled_lines(text: Column, brk: str = "control", mode: str = "space", min_p: tuple[int, int] = MIN_P, max_short: int = MAX_SHORT) -> Column:
    """array<struct(d: (label, hits_top, hits_all), bytes)>, a line an entry, without leaving the row."""
    return labelled(measured_lines(text, brk, mode), min_p, max_short)


def line_table(docs: DataFrame, **rules) -> DataFrame:
    """(doc_id, line_no, label, hits_top, hits_all, bytes), a row a line."""
    lines = docs.select("doc_id", F.posexplode(labelled_lines(F.col("text"), **rules)).alias("line_no", "x"))
    return lines.select("doc_id", "line_no", "x.d.label", "x.d.hits_top", "x.d.hits_all", "x.bytes")


def _has_label(label: str):
    return lambda x: x["d"]["label"] == label


def _is_enough(policy: str, n: Column, min_share: float):
    if policy == "adaptive":
        return lambda k, v: v * (n + 1) >= F.col("total_bytes")
    return lambda k, v: v >= min_share * F.col("total_bytes")


def doc_mix(docs: DataFrame, policy: str = "adaptive", min_share: float = 0.05, rounds: str = "once", renorm: bool = False, keep: tuple[str, ...] = (), **rules) -> DataFrame:
    """A row a document: total_bytes, label_bytes map, kept (the dictionary: bytes of labels that
    aren't dropped), shares (2 decimals), n_labels, class, class_kind. No shuffle."""
    return mix_of_lines(docs.select("doc_id", *keep, labelled_lines(F.col("text"), **rules).alias("_lines")), policy, min_share, rounds, renorm, keep)


def mix_of_lines(docs: DataFrame, policy: str = "adaptive", min_share: float = 0.05, rounds: str = "once", renorm: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """doc_mix() of labelled lines: (doc_id, _lines, …keep)."""
    total = {k: F.aggregate(F.filter("_lines", _has_label(k)), F.lit(0).cast("long"), lambda a, x: a + x["bytes"]) for k in LABELS}
    docs = docs.select("doc_id", *keep, F.map_from_arrays(F.array(*map(F.lit, LABELS)), F.array(*total.values())).alias("_all"))
    docs = docs.withColumn("label_bytes", F.map_filter("_all", lambda k, v: v > 0)).withColumn("total_bytes", F.aggregate(F.map_values("label_bytes"), F.lit(0).cast("long"), lambda a, x: a + x)).drop("_all")
    kept = F.col("label_bytes")
    for _ in range(1 if rounds == "once" else 5):
        kept = F.map_filter(kept, _is_enough(policy, F.size(kept), min_share))
    docs = docs.withColumn("kept", kept)
    base = F.aggregate(F.map_values("kept"), F.lit(0).cast("long"), lambda a, x: a + x) if renorm else F.col("total_bytes")
    keys = F.array_sort(F.map_keys("kept"))
    return docs.select(
        "doc_id", *keep, "total_bytes", "label_bytes", "kept",
        F.transform_values("kept", lambda k, v: F.round(v / base, 2).cast("decimal(3,2)")).alias("shares"),
        F.size("kept").alias("n_labels"),
        F.when(F.size("kept") == 0, "none").otherwise(F.array_join(keys, "+")).alias("class"),
        F.when(F.size("kept") == 0, "none").when(F.size("kept") > 1, "combo").when(keys[0].isin("short", "unknown"), keys[0]).otherwise("mono").alias("class_kind"),
    )


def ablations(docs: DataFrame, variants: dict[str, dict]) -> DataFrame:
    """(variant, doc_id, class_kind) of doc_mix() by each set of rules. Texts are read once, and measured once
    for each way of breaking and cleaning lines, whatever then decides by the measures."""
    ways = sorted({(r.get("brk", "control"), r.get("mode", "space")) for r in variants.values()})
    docs = docs.select("doc_id", *[measured_lines(F.col("text"), *way).alias(f"_m{i}") for i, way in enumerate(ways)])
    decided = []
    for name, rules in variants.items():
        way = F.col(f"_m{ways.index((rules.get('brk', 'control'), rules.get('mode', 'space')))}")
        decided.append(labelled(way, **{k: v for k, v in rules.items() if k in ("min_p", "max_short")}))
    docs = docs.select("doc_id", F.posexplode(F.array(*decided)).alias("_v", "_lines"))
    folds: dict[tuple, list[int]] = {}
    for i, rules in enumerate(variants.values()):
        folds.setdefault(tuple(sorted((k, v) for k, v in rules.items() if k in ("policy", "min_share", "rounds", "renorm"))), []).append(i)
    total = {k: F.aggregate(F.filter("_lines", _has_label(k)), F.lit(0).cast("long"), lambda a, x: a + x["bytes"]) for k in LABELS}
    out, names = None, F.array(*map(F.lit, variants))
    docs = docs.select("doc_id", "_v", F.array(*[F.struct(F.struct(F.lit(k).alias("label")).alias("d"), v.alias("bytes")) for k, v in total.items()]).alias("_lines"))
    docs = stage(docs, "variants")  # a short row a document and variant; folded by its policy
    for options, own in folds.items():
        part = mix_of_lines(docs.where(F.col("_v").isin(own)), **dict(options), keep=("_v",)).select(F.get(names, F.col("_v")).alias("variant"), "doc_id", "class_kind")
        out = part if out is None else out.unionByName(part)
    return out


def doc_bytes_exploded(docs: DataFrame, **rules) -> DataFrame:
    """(doc_id, label, bytes) by a shuffle: for documents too large to be folded in their row."""
    return line_table(docs, **rules).groupBy("doc_id", "label").agg(F.sum("bytes").alias("bytes")).where("bytes > 0")


# -- trained backends ---------------------------------------------------------------------------


def _piece(word: Column, n: int):
    return lambda i: F.substring(word, i, F.lit(n))


def _weigh(table: Column):
    return lambda total, bucket: total + F.get(table, bucket)


def _grams(word: Column, sizes=(1, 2, 3)) -> Column:
    """Character n-grams of a word between marks; never over a whole line, where substring is slow."""
    w = F.concat(F.lit("_"), word, F.lit("_"))
    return F.flatten(F.array(*[F.when(F.length(w) >= n, F.transform(F.sequence(F.lit(1), F.length(w) - n + 1), _piece(w, n))).otherwise(F.array().cast("array<string>")) for n in sizes]))


def _clean_rows(docs: DataFrame) -> DataFrame:
    """(doc_id, lang, line_no, bytes, clean, short), a row a line; lang is the declared one."""
    raw = split_lines(F.col("text"))
    both = F.zip_with(raw, clean_lines(raw), lambda x, y: F.struct(F.octet_length(x).cast("long").alias("bytes"), F.lower(y).alias("clean")))
    lines = docs.select("doc_id", "lang", F.posexplode(both).alias("line_no", "x"))
    return lines.select("doc_id", "lang", "line_no", "x.bytes", "x.clean", (F.length("x.clean") <= MAX_SHORT).alias("short"))


def line_grams(docs: DataFrame, sizes=(1, 2, 3)) -> DataFrame:
    """(doc_id, lang, line_no, bytes, clean, grams, short), a row a line; lang is the declared one."""
    return _clean_rows(docs).withColumn("grams", F.flatten(F.transform(F.split("clean", " "), lambda w: _grams(w, sizes))))


def fit_profile(docs: DataFrame, k: int = 4000, smoothing: float = 0.5, sizes=(1, 2, 3)) -> DataFrame:
    """(gram, lang, weight): the k commonest n-grams of all languages, integer log-weights in thousandths,
    of all of docs; k x languages rows at most. n-grams lie within words, so words are counted first."""
    words = _clean_rows(docs).where("NOT short").select("lang", F.explode(F.split("clean", " ")).alias("word")).groupBy("lang", "word").agg(F.count(F.lit(1)).alias("n"))
    grams = words.select("lang", "n", F.explode(_grams(F.col("word"), sizes)).alias("gram"))
    counts = stage(grams.groupBy("gram", "lang").agg(F.sum("n").alias("n")), "gramcounts")
    top = counts.groupBy("gram").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "gram").limit(k).select("gram")
    full = F.broadcast(top).crossJoin(F.broadcast(docs.sparkSession.createDataFrame([(x,) for x in LANGUAGES], "lang string")))
    counted = full.join(counts, ["gram", "lang"], "left").fillna(0, ["n"])
    totals = counted.groupBy("lang").agg((F.sum("n") + smoothing * k).alias("total"))
    return stage(counted.join(F.broadcast(totals), "lang").select("gram", "lang", F.round(1000 * F.log((F.col("n") + smoothing) / F.col("total"))).cast("long").alias("weight")), "profile")


COMMON_WORDS = 1 << 18  # whose scores are broadcast; n-grams of all others are looked up where they stand


def _common_words(lines: DataFrame) -> DataFrame:
    words = lines.select(F.explode(F.split("clean", " ")).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("n"))
    return words.orderBy(F.desc("n"), "word").limit(COMMON_WORDS).select("word")


def _best() -> Column:
    top = F.greatest(*map(F.col, LANGUAGES))
    return F.coalesce(*[F.when(F.col(x) == top, F.lit(x)) for x in LANGUAGES])


def label_by_join(docs: DataFrame, profile: DataFrame, sizes=(1, 2, 3)) -> DataFrame:
    """Backend with an exact table: (doc_id, line_no, label, bytes); integer scores, ties alphabetically.
    Words that are common are joined with their scores, the n-grams of the others with the profile."""
    lines = _clean_rows(docs)
    wide = F.broadcast(profile.groupBy("gram").pivot("lang", list(LANGUAGES)).agg(F.first("weight")))
    common = _common_words(lines.where("NOT short")).select("word", F.explode(_grams(F.col("word"), sizes)).alias("gram"))
    common = common.join(wide, "gram").groupBy("word").agg(*[F.sum(x).alias(f"w_{x}") for x in LANGUAGES])
    words = lines.select("doc_id", "line_no", "bytes", "short", F.explode(F.when(F.col("short"), F.array(F.lit(None).cast("string"))).otherwise(F.split("clean", " "))).alias("word")).join(F.broadcast(common), "word", "left")
    other = F.when(F.col("word").isNotNull() & F.col(f"w_{LANGUAGES[0]}").isNull(), _grams(F.col("word"), sizes)).otherwise(F.array(F.lit(None).cast("string")))
    parts = words.select("doc_id", "line_no", "bytes", "short", *[f"w_{x}" for x in LANGUAGES], F.explode(other).alias("gram")).join(wide, "gram", "left")
    scored = parts.groupBy("doc_id", "line_no").agg(*[F.sum(F.coalesce(f"w_{x}", x)).alias(x) for x in LANGUAGES], F.max("bytes").alias("bytes"), F.max("short").alias("short"))
    return scored.select("doc_id", "line_no", F.when(F.col("short"), "short").otherwise(F.coalesce(_best(), F.lit("unknown"))).alias("label"), "bytes")


CHARS = 1 << 20  # that label_by_table scores at a time
KNOWN_WORDS = 1 << 18  # that a worker keeps the scores of, before it starts anew


def label_by_table(docs: DataFrame, profile: DataFrame, sizes=(1, 2, 3)) -> DataFrame:
    """The same as label_by_join without a join or shuffle: n-grams are numbers made of their characters,
    looked up in sorted arrays of the profile, which is of bounded size. In Arrow batches of lines; a worker looks up
    the n-grams of a word once, and keeps its scores for a bounded number of words."""
    rows = profile.collect()  # k x languages
    grams = sorted({r.gram for r in rows})
    place = {g: i for i, g in enumerate(grams)}
    weights = np.zeros((len(grams), len(LANGUAGES)), np.int64)
    for r in rows:
        weights[place[r.gram], LANGUAGES.index(r.lang)] = r.weight
    tables = {}
    for n in sizes:
        own = [g for g in grams if len(g) == n]
        codes = np.array([_code(g) for g in own], np.uint64)
        order = np.argsort(codes)
        tables[n] = codes[order], weights[[place[own[i]] for i in order]].reshape(-1, len(LANGUAGES))
    lines = _clean_rows(docs).select("doc_id", "line_no", "bytes", "clean")

    def score(words: list[str]) -> np.ndarray:
        """Of each word the sums of weights by language, and how many n-grams were met."""
        out = np.zeros((len(words), len(LANGUAGES) + 1), np.int64)
        marked = [f"_{w}_\0" for w in words]
        starts = np.cumsum([0, *map(len, marked)])
        chars = np.frombuffer("".join(marked).encode("utf-32-le"), "<u4").astype(np.uint64)
        for a in range(0, len(chars), CHARS):
            part = chars[a : a + CHARS + max(sizes) - 1]
            word = np.searchsorted(starts, np.arange(a, min(a + CHARS, len(chars))), side="right") - 1
            for n, (codes, own) in tables.items():
                here = min(len(word), len(part) - n + 1)
                if not len(codes) or here <= 0:
                    continue
                code = part[:here]
                for k in range(1, n):
                    code = (code << np.uint64(21)) | part[k : here + k]
                at = np.searchsorted(codes, code).clip(max=len(codes) - 1)
                hit = np.flatnonzero(codes[at] == code)
                out[:, -1] += np.bincount(word[hit], minlength=len(words))
                for k in range(len(LANGUAGES)):
                    out[:, k] += np.bincount(word[hit], own[at[hit], k], len(words)).astype(np.int64)
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = np.array([*LANGUAGES, "unknown", "short"])
        ids, known = _Ids(), np.zeros((0, len(LANGUAGES) + 1), np.int64)
        for batch in batches:
            texts = batch.column(3).to_pylist()
            sums = [known[:0]]
            for part in _parts(texts, CHARS):
                if len(ids) > KNOWN_WORDS:
                    ids, known = _Ids(), known[:0]
                words = " ".join(part).split(" ")
                at = np.fromiter(map(ids.__getitem__, words), np.int64, len(words))
                if len(ids) > len(known):
                    known = np.concatenate([known, score(list(islice(ids, len(known), None)))])
                ends = np.cumsum([t.count(" ") + 1 for t in part])
                sums.append(np.add.reduceat(known[at], np.concatenate([[0], ends[:-1]])))
            sums = np.concatenate(sums)
            short = np.array([len(t) <= MAX_SHORT for t in texts], bool)
            label = np.where(short, len(LANGUAGES) + 1, np.where(sums[:, -1] > 0, sums[:, :-1].argmax(1) if len(texts) else 0, len(LANGUAGES)))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(names[label], pa.string()), batch.column(2)], ["doc_id", "line_no", "label", "bytes"])

    return lines.mapInArrow(run, "doc_id long, line_no int, label string, bytes long")


class _Ids(dict):
    """Numbers words as they come."""

    def __missing__(self, word: str) -> int:
        self[word] = n = len(self)
        return n


def _parts(texts: list[str], chars: int) -> Iterator[list[str]]:
    """texts in runs of about so many characters."""
    at = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= chars:
            yield texts[at : i + 1]
            at, size = i + 1, 0
    if at < len(texts):
        yield texts[at:]


def _code(gram: str) -> int:
    out = 0
    for c in gram:
        out = out << 21 | ord(c)
    return out


def hashed_weights(profile: DataFrame, bits: int = 16) -> list[list[int]]:
    """Weights by bucket and language; the profile is of bounded size and so is the table."""
    rows = profile.select(F.pmod(F.xxhash64("gram"), F.lit(1 << bits)).cast("int").alias("b"), "lang", "weight").groupBy("b", "lang").agg(F.max("weight").alias("w")).collect()
    low = {x: min((r.w for r in rows if r.lang == x), default=0) for x in LANGUAGES}
    out = {x: [0] * (1 << bits) for x in LANGUAGES}
    seen = {r.b for r in rows}
    for x in LANGUAGES:
        for b in seen:
            out[x][b] = low[x]
    for r in rows:
        out[r.lang][r.b] = r.w
    return [out[x] for x in LANGUAGES]


def label_hashed(docs: DataFrame, profile: DataFrame, bits: int = 16, min_p: float = 0.6, temper: float = 1.0, sizes=(1, 2, 3)) -> DataFrame:
    """Backend with hashed features, native: each n-gram's bucket looks its weights up in an array literal, for
    common words once; softmax over mean scores times temper and the number of n-grams."""
    weights = dict(zip(LANGUAGES, hashed_weights(profile, bits)))
    buckets = lambda: F.transform(_grams(F.col("word"), sizes), lambda g: F.pmod(F.xxhash64(g), F.lit(1 << bits)).cast("int"))
    summed = lambda x: F.aggregate("_b", F.lit(0).cast("long"), _weigh(F.split(F.lit(",".join(map(str, weights[x]))), ",").cast("array<long>")))
    lines = _clean_rows(docs)
    common = _common_words(lines).withColumn("_b", buckets()).select("word", *[summed(x).alias(f"w_{x}") for x in LANGUAGES])
    words = lines.select("doc_id", "lang", "line_no", "bytes", "short", F.explode(F.split("clean", " ")).alias("word")).join(F.broadcast(common), "word", "left")
    words = words.withColumn("_b", F.when(F.col(f"w_{LANGUAGES[0]}").isNull(), buckets()))
    lines = words.groupBy("doc_id", "lang", "line_no").agg(*[F.sum(F.coalesce(f"w_{x}", summed(x))).alias(x) for x in LANGUAGES], F.max("bytes").alias("bytes"), F.max("short").alias("short"))
    top = F.greatest(*map(F.col, LANGUAGES))
    p = 1 / sum((F.exp((F.col(x) - top) * temper / 1000) for x in LANGUAGES[1:]), F.exp((F.col(LANGUAGES[0]) - top) * temper / 1000))
    return lines.select("doc_id", "lang", "line_no", F.when(F.col("short"), "short").when((top == 0) | (p < min_p), "unknown").otherwise(_best()).alias("label"), p.alias("p"), "bytes")


def rank_order_label(text: str, profiles: dict) -> str:
    """The slow earlier method: ranks of n-grams compared in Python, a row at a time."""
    counts: dict[str, int] = {}
    for w in (text or "").lower().split():
        w = f"_{w}_"
        for n in (1, 2, 3):
            for i in range(len(w) - n + 1):
                counts[w[i : i + n]] = counts.get(w[i : i + n], 0) + 1
    ranked = sorted(counts, key=lambda g: (-counts[g], g))[:300]
    away = {lang: sum(abs(i - order[g]) if g in (order := profiles[lang]) else 300 for i, g in enumerate(ranked)) for lang in sorted(profiles)}
    return min(away, key=lambda x: (away[x], x)) if ranked else "unknown"


def whole_document_label(docs: DataFrame, **rules) -> DataFrame:
    """One label a document, lines not told apart: the ablation of line granularity."""
    clean = clean_line(F.regexp_replace("text", r"[\x00-\x1F\x7F]", " "))
    return docs.select("doc_id", "lang", clean.alias("c")).select("doc_id", "lang", decide(F.col("c"), hit_counts(F.col("c")), **rules)["label"].alias("label"))


def confusion(mix: DataFrame) -> DataFrame:
    """Declared language against class: (lang, class, docs). mix: doc_mix(keep=("lang",))."""
    return mix.groupBy("lang", "class").agg(F.count(F.lit(1)).alias("docs"))


