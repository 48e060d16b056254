"""Definitions, knowledge-rich contexts, multi-word terms, entities and propositions.

Patterns are rows: a pack names regular expressions over a sentence in which {T} stands for the
variants of a concept and X for what it is related to. One scan evaluates all patterns of a pack.
Words are matched possessively and lists have LIST_MEMBERS members at most, so that long chains don't
make an expression recurse.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpuslab.operators.annotate import LEXICON, sentences
from corpuslab.storage import stage

W = r"[\p{L}\p{M}]++(?:[-'’][\p{L}\p{M}]++)*+"
LIST_MEMBERS = 50


@dataclass(frozen=True)
class Pattern:
    """role: what X is of the concept: hypernym or hyponym; for definitions, the kind."""

    name: str
    lang: str
    role: str
    regex: str


def _np(words: int = 5) -> str:
    return rf"({W}(?: {W}){{0,{words - 1}}})"


_LIST = rf"({W}(?: {W}){{0,4}}(?:, (?:and |or |y |o |u |e |et |ou )?{W}(?: {W}){{0,4}}){{0,{LIST_MEMBERS}}}(?:,? (?:and|or|y|o|u|e|et|ou) {W}(?: {W}){{0,4}})?)"
#: Generic-specific patterns; the paper prints none, these are ours.
KRC = (
    Pattern("en-such-as", "en", "hyponym", rf"(?i){{T}},? (?:such as|including|like|especially|particularly) {_LIST}"),
    Pattern("en-kinds", "en", "hyponym", rf"(?i)(?:types|kinds|forms) of {{T}},? (?:are|include|including)[: ]+{_LIST}"),
    Pattern("en-and-other", "en", "hyponym", rf"(?i){_LIST},? (?:and|or) other {{T}}"),
    Pattern("en-is-a", "en", "hypernym", rf"(?i){{T}} (?:is|are) (?:a|an|the)? ?(?:kind|type|form)?s? ?(?:of )?{_np(4)}"),
    Pattern("en-regarded", "en", "hypernym", rf"(?i){{T}} (?:is|are) (?:classified|considered|regarded) as (?:a |an |the )?{_np(4)}"),
    Pattern("es-como", "es", "hyponym", rf"(?i){{T}},? (?:como|tales como|incluidos|entre ellos) {_LIST}"),
    Pattern("es-y-otros", "es", "hyponym", rf"(?i){_LIST} (?:y|u|o) otr[oa]s {{T}}"),
    Pattern("es-es-un", "es", "hypernym", rf"(?i){{T}} (?:es|son) (?:un |una |unos |unas )?(?:tipo de )?{_np(4)}"),
    Pattern("fr-tels-que", "fr", "hyponym", rf"(?i){{T}},? (?:tels que|telles que|y compris) {_LIST}"),
    Pattern("fr-et-autres", "fr", "hyponym", rf"(?i){_LIST} et autres {{T}}"),
    Pattern("fr-est-un", "fr", "hypernym", rf"(?i){{T}} (?:est|sont) (?:un |une |des )?{_np(4)}"),
)
#: Definition patterns: the first group is the term, the second what defines it.
DEFINITIONS = (
    Pattern("en-defined", "en", "verbal", r"(?i)({T}) (?:is|are|can be) (?:defined|understood|described) as (.+)"),
    Pattern("en-refers", "en", "verbal", r"(?i)({T}) (?:refers? to|means?|denotes?) (.+)"),
    Pattern("es-define", "es", "verbal", r"(?i)({T}) se definen? como (.+)"),
    Pattern("es-entiende", "es", "verbal", r"(?i)se entiende por ({T}) (.+)"),
    Pattern("fr-defini", "fr", "verbal", r"(?i)({T}) (?:est|sont) définie?s? comme (.+)"),
    Pattern("fr-entend", "fr", "verbal", r"(?i)on entend par ({T}) (.+)"),
    Pattern("colon", "*", "para", r"(?i)^({T}): (.+)"),
    Pattern("brackets", "*", "para", r"(?i)({T}) \(((?:defined|an? |the |un |una |une |definid)[^)]+)\)"),
    Pattern("dash", "*", "para", r"(?i)({T}) [—–] (.+)"),
)
#: The pack for the given tables, whose text is invented and holds none of the above.
SURROGATE = (
    Pattern("s-en-is", "en", "hypernym", rf"({{T}}) is (?:an? |the )({W})"),
    Pattern("s-en-and", "en", "hyponym", rf"({{T}}) and the ({W})"),
    Pattern("s-es-es", "es", "hypernym", rf"({{T}}) es (?:un |una |la )({W})"),
    Pattern("s-es-y", "es", "hyponym", rf"({{T}}) y (?:la |el )({W})"),
    Pattern("s-fr-est", "fr", "hypernym", rf"({{T}}) est (?:un |une |la )({W})"),
    Pattern("s-fr-et", "fr", "hyponym", rf"({{T}}) et (?:la |le )({W})"),
)
#: Packs in the shapes of the above, of words that the given tables do hold, for one set of concepts.
SURROGATE_KRC = (
    Pattern("s-en-is-a", "en", "hypernym", rf"(?iu){{T}} (?:is|are) (?:an?|the) {_np(2)}"),
    Pattern("s-en-and-the", "en", "hyponym", rf"(?iu){{T}},? and (?:the|an?) {_LIST}"),
    Pattern("s-en-as-the", "en", "hyponym", rf"(?iu){{T}},? as (?:the|an?) {_LIST}"),
    Pattern("s-en-of-this", "en", "hyponym", rf"(?iu){_LIST},? (?:of|in) (?:the|this) {{T}}"),
    Pattern("s-es-es-un", "es", "hypernym", rf"(?iu){{T}} es (?:un|una|el|la) {_np(2)}"),
    Pattern("s-es-y-la", "es", "hyponym", rf"(?iu){{T}},? y (?:el|la|los|las|un|una) {_LIST}"),
    Pattern("s-es-en-la", "es", "hyponym", rf"(?iu){_LIST},? (?:de|en) (?:el|la|los|las) {{T}}"),
    Pattern("s-fr-est-un", "fr", "hypernym", rf"(?iu){{T}} est (?:un|une|le|la) {_np(2)}"),
    Pattern("s-fr-et-la", "fr", "hyponym", rf"(?iu){{T}},? et (?:le|la|les|un|une) {_LIST}"),
)
SURROGATE_DEFINITIONS = (
    Pattern("s-en-is", "en", "verbal", r"(?iu)({T}) (?:is|are) (?:an?|the) (.+)"),
    Pattern("s-es-es", "es", "verbal", r"(?iu)({T}) es (?:un|una|el|la) (.+)"),
    Pattern("s-fr-est", "fr", "verbal", r"(?iu)({T}) est (?:un|une|le|la) (.+)"),
    Pattern("s-apposition", "*", "para", r"(?iu)({T}), (?:an?|the|un|una|el|une|le|la) ([^,.;]+)[,.;]"),
    Pattern("s-brackets", "*", "para", r"(?iu)({T}) \(([^)]+)\)"),
)
NEGATION = {"en": ("not", "no", "never"), "es": ("no", "ninguna", "ningún", "ninguno", "nunca"), "fr": ("ne", "pas", "aucune", "aucun")}
ANY = W  # {T} for surrogate runs: any word


def term(variants: list[str], modifiers: int = 3, lang: str = "en") -> str:
    """A regular expression for variants with up to so many modifiers on the side of the language."""
    heads = "|".join(sorted((re.escape(v).replace("\\ ", " ").replace("\\-", "-") for v in variants), key=len, reverse=True))
    ends = "s?" if lang in ("en", "fr") else "(?:e?s)?"
    if not modifiers:
        return rf"(?:{heads}){ends}"
    if lang == "en":
        return rf"(?:(?:{W} ){{0,{modifiers}}}?)(?:{heads}){ends}"
    return rf"(?:{heads}){ends}(?: (?:no |con |de |sin )?{W}){{0,{modifiers}}}?"


def sentence_rows(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    return docs.select("doc_id", "lang", *keep, F.posexplode(sentences(F.col("text"))).alias("sent_id", "s"))


def matches(rows: DataFrame, pack: tuple[Pattern, ...], target: str, needle: list[str] | None = None) -> DataFrame:
    """(…, pattern, role, groups): all hits of all patterns of a row's language, in one scan. needle:
    words of which a sentence must hold one, found before any expression runs."""
    if needle:
        low = F.lower("s")
        rows = rows.where(F.exists(F.array(*[F.lit(n.lower()) for n in needle]), lambda n: F.contains(low, n)))
    found = []
    for p in pack:
        regex = p.regex.replace("{T}", target)
        hits = F.transform(F.regexp_extract_all("s", F.lit(regex), 0), _grouped(p, regex))
        found.append(hits if p.lang == "*" else F.when(F.col("lang") == p.lang, hits).otherwise(F.array().cast("array<struct<pattern:string,role:string,hit:string,a:string,b:string>>")))
    return rows.withColumn("m", F.explode(F.flatten(F.array(*found)))).select("*", "m.*").drop("m")


def _grouped(p: Pattern, regex: str):
    groups = re.compile(regex.replace(r"\p{L}", "a").replace(r"\p{M}", "a").replace("{0,", "{0,")).groups
    second = F.lit(None).cast("string")
    return lambda h: F.struct(F.lit(p.name).alias("pattern"), F.lit(p.role).alias("role"), h.alias("hit"), F.regexp_extract(h, regex, 1).alias("a"), (F.regexp_extract(h, regex, 2) if groups > 1 else second).alias("b"))


def split_list(text: Column) -> Column:
    """The members of an enumeration as they stand, articles left out."""
    parts = F.split(F.regexp_replace(text, r",? (?:and|or|y|o|u|e|et|ou) ", ", "), ", ?")
    clean = F.transform(parts, lambda x: F.trim(F.regexp_replace(x, r"(?i)^(?:the|an?|some|los|las|el|la|un|una|les|des|le|une) ", "")))
    return F.array_distinct(F.filter(clean, lambda x: x != ""))


def singular(word: Column, lang: Column) -> Column:
    return F.when((lang == "en") & word.rlike("men$"), F.regexp_replace(word, "men$", "man")).when((lang == "en") & word.rlike("[^su]s$"), F.regexp_replace(word, "s$", "")).when((lang == "es") & word.rlike("[^aeiouáéíóú]es$"), F.regexp_replace(word, "es$", "")).when(lang.isin("es", "fr") & word.rlike("s$"), F.regexp_replace(word, "s$", "")).otherwise(word)


Variants = list[str] | dict[str, list[str]]


def _variants(variants: Variants, lang: str) -> list[str]:
    return variants.get(lang, []) if isinstance(variants, dict) else variants


def krc(docs: DataFrame, variants: Variants, pack: tuple[Pattern, ...] = KRC, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, lang, sent_id, pattern, role, surface, candidate): a row a candidate; surface is how it
    stands there. variants: of the concept, or those of each language. A sentence gives a candidate
    once a role, however many patterns it meets: the first by name, and the first form."""
    out = None
    for lang in sorted({p.lang for p in pack}):
        if not (own := _variants(variants, lang)):
            continue
        patterns = tuple(p for p in pack if p.lang == lang)
        hits = matches(sentence_rows(docs.where(F.col("lang") == lang), keep), patterns, term(own, 0, lang), own)
        out = hits if out is None else out.unionByName(hits)
    named = out.withColumn("surface", F.explode(split_list("a")))
    named = named.withColumn("candidate", singular(F.lower("surface"), F.col("lang")))
    first = F.min(F.struct("pattern", "surface"))
    return named.groupBy("doc_id", "lang", "sent_id", *keep, "role", "candidate").agg(first.alias("f")).select("doc_id", "lang", "sent_id", *keep, "f.pattern", "role", "f.surface", "candidate")


def candidate_entities(rows: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """Named entities among candidates: (…by, role, entity, n), those that stand with a capital."""
    return rows.where(F.col("surface").rlike(r"^\p{Lu}")).groupBy(*by, "role", F.col("surface").alias("entity")).agg(F.count(F.lit(1)).alias("n"))


def surrogate_krc(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, lang, sent_id, pattern, role, concept, candidate) by SURROGATE; each hit a row."""
    hits = matches(sentence_rows(docs, keep), SURROGATE, ANY)
    return hits.select("doc_id", "lang", "sent_id", *keep, "pattern", "role", F.lower("a").alias("concept"), F.lower("b").alias("candidate"))


def curate(rows: DataFrame, decisions: DataFrame, on: str = "doc_id", keep: bool = True) -> DataFrame:
    """Rows that a curator kept (semi join), or those not thrown out (anti join)."""
    return rows.join(decisions.select(on).distinct(), on, "left_semi" if keep else "left_anti")


def candidate_counts(rows: DataFrame, by: tuple[str, ...] = ("lang",)) -> DataFrame:
    """Contexts (distinct sentences), candidates and distinct candidates by role."""
    sentence = F.struct("doc_id", "sent_id")
    return rows.groupBy(*by, "role").agg(F.countDistinct(sentence).alias("krcs"), F.count(F.lit(1)).alias("candidates"), F.countDistinct("candidate").alias("distinct_candidates"))


def tail(rows: DataFrame, by: tuple[str, ...] = ("lang", "role")) -> DataFrame:
    """Frequencies of frequencies: how many candidates occur so often."""
    counts = rows.groupBy(*by, "candidate").agg(F.count(F.lit(1)).alias("freq"))
    return counts.groupBy(*by, "freq").agg(F.count(F.lit(1)).alias("candidates"))


def by_subconcept(rows: DataFrame) -> DataFrame:
    """Candidates and distinct candidates of each concept that was matched."""
    return rows.groupBy("lang", "concept").agg(F.count(F.lit(1)).alias("candidates"), F.countDistinct("candidate").alias("distinct_candidates"))


def definitions(docs: DataFrame, variants: Variants, pack: tuple[Pattern, ...] = DEFINITIONS, kinds: tuple[str, ...] = ("verbal", "para"), keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, lang, sent_id, pattern, kind, definiendum, definiens, definiendum_kind, negated): one a
    sentence, verbal ones first, then by pattern and words."""
    pack = tuple(p for p in pack if p.role in kinds)
    out = None
    for lang in ("en", "es", "fr"):
        if not (own := _variants(variants, lang)):
            continue
        patterns = tuple(p for p in pack if p.lang in (lang, "*"))
        hits = matches(sentence_rows(docs.where(F.col("lang") == lang), keep), patterns, term(own, 3, lang), own)
        bare = F.trim(F.regexp_replace(F.lower("a"), ARTICLES, ""))
        hits = hits.select("*", bare.alias("definiendum"), bare.isin([f"{v.lower()}{end}" for v in own for end in ("", "s")]).alias("own"))
        out = hits if out is None else out.unionByName(hits)
    kind = F.when(F.col("own"), "concept").otherwise("mwt")
    rows = out.select("doc_id", "lang", "sent_id", *keep, "pattern", F.col("role").alias("kind"), "definiendum", F.regexp_replace("b", r"[.;]?$", "").alias("definiens"), kind.alias("definiendum_kind"), _negated(F.col("s"), F.col("lang")).alias("negated"))
    first = F.row_number().over(Window.partitionBy("doc_id", "sent_id", *keep).orderBy(F.desc("kind"), "pattern", "definiendum", "definiens"))
    return rows.withColumn("n", first).where("n = 1").drop("n")


ARTICLES = r"^(?:(?:the|an?|some|two|los|las|el|la|un|una|les|des|le|une) )+"


def _negated(text: Column, lang: Column) -> Column:
    out = F.lit(False)
    for k, words in NEGATION.items():
        out = out | ((lang == k) & F.lower(text).rlike(r"(?<!\p{L})(?:" + "|".join(words) + r")(?!\p{L})"))
    return out


def definition_counts(rows: DataFrame, by: tuple[str, ...] = ("corpus",)) -> DataFrame:
    """How many definitions, of the concept itself and of multi-word terms made of it."""
    return rows.groupBy(*by, "kind", "definiendum_kind").agg(F.count(F.lit(1)).alias("definitions"), F.countDistinct("definiendum").alias("terms"), F.count_if("negated").alias("negated"))


def non_definitional(docs: DataFrame, variants: list[str]) -> DataFrame:
    """Sentences about the concept that say it fits no definition."""
    rows = sentence_rows(docs)
    about = F.exists(F.array(*map(F.lit, variants)), lambda v: F.contains(F.lower("s"), F.lower(v)))
    return rows.where(about & F.lower("s").rlike("defin") & _negated(F.col("s"), F.col("lang"))).select("doc_id", "lang", "sent_id", F.lit(True).alias("negated"))


def _open(word: Column, stop: list[str]) -> Column:
    """A word that may stand in a multi-word term; false past the ends of a sentence."""
    return F.coalesce(word.rlike(r"^[\p{L}\p{M}]") & ~F.lower(word).isin(stop), F.lit(False))


def closed_words(lang: str) -> list[str]:
    return sorted({w for ws in LEXICON[lang].values() for w in ws.split()} - {"no", "con"})


def _one_further(lang: str, stop: list[str]):
    """The edge of a run, moved over one more modifier if there is one."""

    def to_left(edge: Column, _: Column) -> Column:
        return F.when(_open(F.get("words", edge - 1), stop), edge - 1).otherwise(edge)

    def to_right(edge: Column, _: Column) -> Column:
        here, after = F.get("words", edge), F.get("words", edge + 1)
        return F.when(_open(here, stop), edge + 1).when((F.lower(here) == "de") & _open(after, stop), edge + 2).otherwise(edge)

    return to_left if lang == "en" else to_right


def modifiers(rows: DataFrame, heads: dict[str, list[str]], max_len: int = 3, keep: tuple[str, ...] = ()) -> DataFrame:
    """Multi-word terms (doc_id, lang, sent_id, head, modifiers) of sentences with their words: the longest run
    of up to max_len open-class words beside a head, to its left in English, to its right in other
    languages, where "de" may join them. Told in the arrays of the row."""
    out = None
    for lang, words in sorted(heads.items()):
        stop = closed_words(lang)
        part = rows.where(F.col("lang") == lang).withColumn("_low", F.transform("words", lambda w: F.lower(w))).where(F.arrays_overlap("_low", F.array(*map(F.lit, words))))
        part = part.select("*", F.posexplode("_low").alias("_n", "head")).where(F.col("head").isin(words))
        start = F.col("_n") if lang == "en" else F.col("_n") + 1
        part = part.withColumn("_e", F.aggregate(F.array_repeat(F.lit(0), max_len), start, _one_further(lang, stop)))
        run = F.slice("_low", F.col("_e") + 1, F.col("_n") - F.col("_e")) if lang == "en" else F.slice("_low", F.col("_n") + 2, F.col("_e") - F.col("_n") - 1)
        part = part.withColumn("_run", run).where(F.size("_run") > 0).select("doc_id", "lang", "sent_id", *keep, "head", F.array_join("_run", " ").alias("modifiers"))
        out = part if out is None else out.unionByName(part)
    return out


def beside(rows: DataFrame, heads: dict[str, list[str]]) -> DataFrame:
    """The nearest modifier of each head, one token back or ahead in the arrays of annotated sentences.
    (doc_id, lang, sent_id, pos, head, modifier)."""
    out = None
    for lang, words in sorted(heads.items()):
        low = F.transform("words", lambda w: F.lower(w))
        part = rows.where(F.col("lang") == lang).withColumn("_low", low).where(F.arrays_overlap("_low", F.array(*map(F.lit, words))))
        part = part.select("*", F.posexplode("_low").alias("_n", "head")).where(F.col("head").isin(words))
        at = F.col("_n") + (-1 if lang == "en" else 1)
        part = part.where(F.get("tags", at).isin("NOUN", "ADJ", "PROPN", "VERB", "ADV")).select("doc_id", "lang", "sent_id", (F.col("first_pos") + F.col("_n")).alias("pos"), "head", F.get("_low", at).alias("modifier"))
        out = part if out is None else out.unionByName(part)
    return out


def variants(rows: DataFrame, mapping: DataFrame, form: str = "modifiers") -> DataFrame:
    """Adds the concept that a form denotes; forms not in the mapping (form, concept; each form once) are
    their own."""
    named = mapping.select(F.col("form").alias("_form"), "concept")
    return rows.join(named, rows[form] == F.col("_form"), "left").withColumn("concept", F.coalesce("concept", form)).drop("_form")


def entities(tokens: DataFrame) -> DataFrame:
    """(lang, entity, n): capitalised words that don't open a sentence, and acronyms."""
    acronym = F.col("word").rlike(r"^\p{Lu}{2,}$")
    named = (F.col("nth") > 0) & F.col("word").rlike(r"^\p{Lu}\p{Ll}+") & (F.col("lang") != "de")
    return tokens.where(acronym | named).groupBy("lang", F.col("word").alias("entity")).agg(F.count(F.lit(1)).alias("n"))


def propositions(rows: DataFrame) -> DataFrame:
    """(lang, specific, relation, generic, n) out of both roles."""
    hyper = F.col("role") == "hypernym"
    return rows.groupBy("lang", F.when(hyper, F.col("concept")).otherwise(F.col("candidate")).alias("specific"), F.lit("is a").alias("relation"), F.when(hyper, F.col("candidate")).otherwise(F.col("concept")).alias("generic")).agg(F.count(F.lit(1)).alias("n"))


def closure(edges: DataFrame, max_depth: int = 4) -> DataFrame:
    """(lang, specific, generic, depth): least number of steps, up to max_depth. Each level is staged."""
    edges = stage(edges.select("lang", "specific", "generic").where("specific <> generic").distinct(), "edges")
    reached = frontier = edges.withColumn("depth", F.lit(1))
    for depth in range(2, max_depth + 1):
        step = frontier.select("lang", "specific", F.col("generic").alias("middle")).join(edges.select("lang", F.col("specific").alias("middle"), "generic"), ["lang", "middle"])
        step = step.select("lang", "specific", "generic").where("specific <> generic").distinct().join(reached.select("lang", "specific", "generic"), ["lang", "specific", "generic"], "left_anti")
        frontier = stage(step.withColumn("depth", F.lit(depth)), "frontier")
        reached = reached.unionByName(frontier)
    return reached


def density(rows: DataFrame, occurrences: DataFrame) -> DataFrame:
    """Contexts per occurrence of each concept. occurrences: (lang, concept, freq)."""
    found = rows.groupBy("lang", "concept").agg(F.countDistinct(F.struct("doc_id", "sent_id")).alias("krcs"))
    return occurrences.join(found, ["lang", "concept"], "left").withColumn("krcs", F.coalesce("krcs", F.lit(0))).withColumn("density", F.round(F.col("krcs") / F.col("freq"), 6))
