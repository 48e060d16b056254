"""Tokens, sentences, lemmas and tags, by rules that are rows; an HMM and slow baselines beside them.

Expressions repeat groups only possessively, and look only so far ahead for addresses, so that no text,
however long its words and chains, makes them recurse or start over at each character.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpuslab.functions.text import CONTROL

_URL = r"[A-Za-z][A-Za-z0-9+.-]{0,31}://[^\x00-\x20\x7F]++"
_MAIL = r"[\p{L}\p{N}._%+-]{1,64}@[\p{L}\p{N}.-]{1,255}\.\p{L}{2,}"
_NUMBER = r"\p{N}++(?:[.,]\p{N}++)*+%?"
_ELISION = r"(?:[CcDdJjLlMmNnSsTt]|[Qq]u)['’]"
_WORD = r"[\p{L}\p{M}]++(?:[-'’][\p{L}\p{M}]++)*+"
_MARK = r"[^\x00-\x20\x7F]"
TOKEN = "|".join((_URL, _MAIL, _NUMBER, _WORD, _MARK))
#: One pipeline a language: how it cuts tokens.
PIPELINES = {"de": TOKEN, "en": TOKEN, "es": TOKEN, "fr": "|".join((_URL, _MAIL, _NUMBER, _ELISION, _WORD, _MARK))}
#: Tokens that are two words. English possessives, negations and shortened verbs; Spanish
#: contractions, and pronouns written onto infinitives and gerunds.
PARTED = {"en": r"^(.+)(['’][sS]|[nN]['’][tT]|['’](?:[dDmM]|[lL][lL]|[rR][eE]|[vV][eE]))$", "es": r"^(.{2,}[aeiáéí]r|.+[aáeéy]ndo)((?:me|te|se|nos|os)?l[aeo]s?|me|te|se|nos|os)$"}
CONTRACTED = r"^([Dd]e|DE|[Aa])[lL]$"
SENTENCE_END = r"([.!?]) (\p{Lu})"
IS_WORD = r"[\p{L}\p{N}]"

#: Closed classes.
LEXICON = {
    "de": {"DET": "der die das den dem des ein eine", "ADP": "mit von im für auf zu", "CCONJ": "und", "PRON": "es er sie sich", "AUX": "ist", "ADV": "nicht auch", "SCONJ": "als"},
    "en": {"PART": "'s ’s n't n’t", "DET": "the a an this his", "ADP": "of in on at by for with from to as", "CCONJ": "and or", "PRON": "it he which", "AUX": "is are was be", "SCONJ": "that"},
    "es": {"DET": "el la los las un una su", "ADP": "de del en por para con a al", "CCONJ": "y", "PRON": "se lo", "AUX": "es", "ADV": "más no", "SCONJ": "que como"},
    "fr": {"DET": "le la les des un une ce du au", "ADP": "de en dans pour par sur avec", "CCONJ": "et", "PRON": "elle qui", "AUX": "est", "ADV": "pas", "SCONJ": "que"},
}
#: Endings of open classes, the first that fits.
ENDINGS = {
    "de": (("lich", "ADJ"), ("ig", "ADJ"), ("ung", "NOUN"), ("heit", "NOUN"), ("keit", "NOUN")),
    "en": (("ly", "ADV"), ("ing", "VERB"), ("ed", "VERB"), ("tion", "NOUN"), ("able", "ADJ"), ("ble", "ADJ")),
    "es": (("mente", "ADV"), ("ción", "NOUN"), ("ado", "VERB"), ("ido", "VERB"), ("ar", "VERB")),
    "fr": (("ment", "ADV"), ("tion", "NOUN"), ("er", "VERB"), ("eux", "ADJ"), ("ique", "ADJ")),
}
#: Lemmas of words, and endings taken off or replaced, the first that fits.
FORMS = {"en": {"be": "is are was", "a": "an"}, "de": {"sein": "ist"}, "es": {"ser": "es"}, "fr": {"être": "est"}}
STRIPPED = {
    "de": (("ungen", "ung"), ("heiten", "heit")),
    "en": (("ies", "y"), ("ss", "ss"), ("us", "us"), ("is", "is"), ("s", "")),
    "es": (("ciones", "ción"), ("ces", "z"), ("es", ""), ("s", "")),
    "fr": (("eaux", "eau"), ("aux", "al"), ("s", "")),
}


def _case(pairs: list[tuple[Column, Column]], other: Column) -> Column:
    out = None
    for test, value in pairs:
        out = F.when(test, value) if out is None else out.when(test, value)
    return out.otherwise(other) if out is not None else other


def sentences(text: Column) -> Column:
    """Lines cut at an end mark, a space and an upper-case letter; empty ones left out."""
    return F.filter(F.split(F.regexp_replace(text, SENTENCE_END, "$1\n$2"), CONTROL), lambda s: F.trim(s) != "")


def plain(regex: str) -> str:
    """The same for an engine that keeps no way back and so needs neither possessive repeats nor bounds."""
    for mark, new in (("++", "+"), ("*+", "*"), ("{0,31}", "*"), ("{1,64}", "+"), ("{1,255}", "+")):
        regex = regex.replace(mark, new)
    return regex


def _parted(words: Column, regex: str, contracted: str | None = None) -> Column:
    def cut(w: Column) -> Column:
        two = F.when(w.rlike(regex), F.array(F.regexp_extract(w, regex, 1), F.regexp_extract(w, regex, 2)))
        if contracted:
            two = two.when(w.rlike(contracted), F.array(F.regexp_extract(w, contracted, 1), F.lit("el")))
        return two.otherwise(F.array(w))

    return F.flatten(F.transform(words, cut))


def words_of(text: Column, lang: Column) -> Column:
    """All tokens of a text in order."""
    found = F.regexp_extract_all(text, F.lit(TOKEN), 0)
    apostrophe = F.contains(text, F.lit("'")) | F.contains(text, F.lit("’"))
    return (
        F.when(lang == "fr", F.regexp_extract_all(text, F.lit(PIPELINES["fr"]), 0))
        .when((lang == "en") & apostrophe, _parted(found, PARTED["en"]))
        .when(lang == "es", _parted(found, PARTED["es"], CONTRACTED))
        .otherwise(found)
    )


def sentence_words(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, lang, sent_id, first_pos, words): a row a sentence with its tokens, made in the row;
    first_pos is the place of its first token in the document."""
    cut = F.transform(sentences(F.col("text")), lambda s, i: F.struct(i.alias("sent_id"), words_of(s, F.col("lang")).alias("words")))
    rows = docs.select("doc_id", "lang", *keep, F.filter(cut, lambda x: F.size(x["words"]) > 0).alias("_c"))
    rows = rows.select("*", F.flatten(F.transform("_c", lambda x: F.transform(x["words"], lambda w, n: n))).alias("_n"))
    firsts = F.filter(F.transform("_n", lambda n, i: F.when(n == 0, i)), lambda i: i.isNotNull())
    rows = rows.select("doc_id", "lang", *keep, "_c", firsts.alias("_f"))
    rows = rows.select("doc_id", "lang", *keep, F.explode(F.transform("_c", lambda x, k: F.struct(x["sent_id"].alias("sent_id"), F.get("_f", k).alias("first_pos"), x["words"].alias("words")))).alias("s"))
    return rows.select("doc_id", "lang", *keep, "s.sent_id", "s.first_pos", "s.words")


def tokens(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, lang, pos, sent_id, nth, word): pos in the document, nth in the sentence, both from 0."""
    return token_rows(sentence_words(docs, keep), keep, ("word",))


def _closed(lang: str) -> list[str]:
    return [w for words in LEXICON[lang].values() for w in words.split()]


def _by_language(lang: Column, make, other: Column) -> Column:
    """make(k) for rows of language k: each row meets the rules of its own language only."""
    return _case([(lang == k, make(k)) for k in sorted(LEXICON)], other)


def lemma(word: Column, lang: Column, low: Column | None = None) -> Column:
    """low: the word in lower case, where that is at hand."""
    low = F.lower(word) if low is None else low

    def rules(k: str) -> Column:
        forms = _case([(low.isin(words.split()), F.lit(form)) for form, words in FORMS.get(k, {}).items()], low)
        ends = [(low.endswith(end) & (F.length(low) > len(end) + 2), F.concat(F.substr(low, F.lit(1), F.length(low) - len(end)), F.lit(new))) for end, new in STRIPPED[k]]
        return _case([(low.isin(sorted({*_closed(k), *(w for ws in FORMS.get(k, {}).values() for w in ws.split())})), forms), *ends], low)

    return _by_language(lang, rules, low)


def tag(word: Column, lang: Column, nth: Column, low: Column | None = None) -> Column:
    low = F.lower(word) if low is None else low

    def rules(k: str) -> Column:
        closed = _case([(low.isin(words.split()), F.lit(t)) for t, words in LEXICON[k].items()], F.lit("NOUN"))
        named = [((nth > 0) & word.rlike(r"^\p{Lu}"), F.lit("PROPN"))] if k != "de" else []
        return _case([(low.isin(_closed(k)), closed), *named, *[(low.endswith(end), F.lit(t)) for end, t in ENDINGS[k]]], F.lit("NOUN"))

    named = F.when(lang.isNotNull() & (nth > 0) & word.rlike(r"^\p{Lu}"), "PROPN").otherwise("NOUN")
    return F.when(word.rlike(r"^\p{N}"), "NUM").when(~word.rlike(IS_WORD), "PUNCT").otherwise(_by_language(lang, rules, named))


def annotated_sentences(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """sentence_words() with lemmas and tags beside the words: no token leaves its row."""
    rows = sentence_words(docs, keep).withColumn("_low", F.transform("words", lambda w: F.lower(w)))
    rows = rows.withColumn("lemmas", F.transform(F.arrays_zip("words", "_low"), lambda x: lemma(x["words"], F.col("lang"), x["_low"])))
    return rows.withColumn("tags", F.transform(F.arrays_zip("words", "_low"), lambda x, n: tag(x["words"], F.col("lang"), n, x["_low"]))).drop("_low")


def token_rows(rows: DataFrame, keep: tuple[str, ...] = (), attributes: tuple[str, ...] = ("word", "lemma", "tag")) -> DataFrame:
    """Sentences a token a row: (doc_id, lang, pos, sent_id, nth, …attributes)."""
    zipped = F.arrays_zip(*[F.col(f"{a}s") for a in attributes])
    rows = rows.select("doc_id", "lang", *keep, "first_pos", "sent_id", F.posexplode(zipped).alias("nth", "t"))
    return rows.select("doc_id", "lang", *keep, (F.col("first_pos") + F.col("nth")).alias("pos"), "sent_id", "nth", *[F.col("t")[f"{a}s"].alias(a) for a in attributes])


def annotated(docs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    return token_rows(annotated_sentences(docs, keep), keep)


# -- a trained tagger and a slow baseline -----------------------------------------------------------

TAGS = ("ADJ", "ADP", "ADV", "AUX", "CCONJ", "DET", "NOUN", "NUM", "PART", "PRON", "PROPN", "PUNCT", "SCONJ", "VERB")


def fit_hmm(rows: DataFrame, words: int = 20_000) -> dict:
    """Transition and emission log-counts from the rule tags of annotated_sentences(), all of them; steps
    are counted within their rows. Of emissions the commonest are kept, so that the model has a
    bounded size; other words get what a word never met gets."""
    counts = rows.select(F.explode(F.arrays_zip("tags", F.transform("words", lambda w: F.lower(w)).alias("w"))).alias("x")).groupBy(F.col("x.tags").alias("tag"), F.col("x.w").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    top = counts.orderBy(F.desc("n"), "tag", "w").limit(words).collect()
    steps = rows.where(F.size("tags") > 1).select(F.explode(F.arrays_zip(F.slice("tags", 1, F.size("tags") - 1).alias("before"), F.slice("tags", 2, F.size("tags") - 1).alias("tag"))).alias("x")).groupBy("x.before", "x.tag").agg(F.count(F.lit(1)).alias("n")).collect()
    move = np.ones((len(TAGS), len(TAGS)))
    for r in steps:
        move[TAGS.index(r.before), TAGS.index(r["tag"])] += r.n
    totals = np.ones(len(TAGS))
    emit: dict[str, np.ndarray] = {}
    for r in top:
        emit.setdefault(r.w, np.full(len(TAGS), 0.01))[TAGS.index(r["tag"])] += r.n
        totals[TAGS.index(r["tag"])] += r.n
    return {"move": np.log(move / move.sum(1, keepdims=True)), "emit": {w: np.log(v / totals) for w, v in emit.items()}, "other": np.log(1 / totals)}


def viterbi(words: list[str], model: dict) -> list[str]:
    score, back = None, []
    for w in words:
        e = model["emit"].get(w.lower(), model["other"])
        if score is None:
            score = e
        else:
            step = score[:, None] + model["move"]
            back.append(step.argmax(0))
            score = step.max(0) + e
    best = [int(score.argmax())] if score is not None else []
    for b in reversed(back):
        best.append(int(b[best[-1]]))
    return [TAGS[k] for k in reversed(best)]


def tag_by_hmm(rows: DataFrame, model: dict) -> DataFrame:
    """rows: annotated sentences. (doc_id, sent_id, words, rules, tags), in Arrow batches; rules are the
    tags that rows had."""
    shared = rows.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield batch.assign(tags=[viterbi(list(w), shared.value) for w in batch["words"]])

    return rows.select("doc_id", "sent_id", "words", F.col("tags").alias("rules")).mapInPandas(run, "doc_id long, sent_id int, words array<string>, rules array<string>, tags array<string>")


def tag_row_by_row(rows: DataFrame, model: dict) -> DataFrame:
    """The same tags by a plain Python function on each row: the slow baseline."""
    from pyspark.sql.types import ArrayType, StringType

    slow = F.udf(lambda words: viterbi(words, model), ArrayType(StringType()))
    return rows.select("doc_id", "sent_id", "words", F.col("tags").alias("rules")).withColumn("tags", slow("words"))


def commonest_tags(rows: DataFrame) -> DataFrame:
    """(lang, low, own_tag): the tag that each word has most often, ties by name: a tagger that looks at
    nothing around the word."""
    counts = rows.select("lang", F.explode(F.arrays_zip("words", "tags")).alias("t")).groupBy("lang", F.lower("t.words").alias("low"), F.col("t.tags").alias("tag")).agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("lang", "low").agg(F.min(F.struct((-F.col("n")).alias("n"), "tag"))["tag"].alias("own_tag"))


def agreement(rows: DataFrame, model: dict) -> DataFrame:
    """(tagger, tokens, agreed, share): tokens on which other taggers agree with the rules."""
    both = tag_by_hmm(rows, model).select(F.lit("trained").alias("tagger"), F.explode(F.arrays_zip("rules", "tags")).alias("t")).select("tagger", (F.col("t.rules") == F.col("t.tags")).alias("same"))
    tokens = rows.select("lang", F.explode(F.arrays_zip("words", "tags")).alias("t")).select("lang", F.lower("t.words").alias("low"), F.col("t.tags").alias("tag"))
    counted = tokens.groupBy("lang", "low", "tag").agg(F.count(F.lit(1)).alias("n"))
    alone = counted.join(commonest_tags(rows), ["lang", "low"]).select(F.lit("commonest").alias("tagger"), "n", (F.col("tag") == F.col("own_tag")).alias("same"))
    total = both.withColumn("n", F.lit(1).cast("long")).unionByName(alone).groupBy("tagger").agg(F.sum("n").alias("tokens"), F.sum(F.when(F.col("same"), F.col("n")).otherwise(0)).alias("agreed"))
    return total.withColumn("share", F.round(F.col("agreed") / F.col("tokens"), 4))
