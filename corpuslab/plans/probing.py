"""Workloads on concepts (w24 - w41) with their SQL. The given text is invented, so the packs and
heads are surrogates of words that do occur; the real packs are tested on sentences of our own."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpuslab.functions import text
from corpuslab.operators import annotate, compare, knowledge, query
from corpuslab.plans import shared
from corpuslab.plans.compiled import tokens_sql, words_sql
from corpuslab.plans.database import HTML_TEXT
from corpuslab.plans.oracle_parts import quoted
from corpuslab.storage import read_table, stage

CONCEPTS = [("c1", "th"), ("c1", "thth"), ("c2", "er"), ("c2", "erer"), ("c3", "hehely"), ("c4", "re"), ("c5", "tion"), ("c6", "rewh"), ("c7", "the"), ("c8", "and")]
HEADS = {"en": ["er", "th", "re"], "es": ["ción", "ar"], "fr": ["ai", "ou"]}
#: Variants of the concept whose definitions and contexts are looked for, by language.
CONCEPT = {"en": ["er", "th", "re", "on", "an", "st"], "es": ["ción", "ar", "es", "co"], "fr": ["ai", "ou", "tion", "re"]}
#: Forms of modifiers that stand for one concept.
VARIANTS = [("en", "er", "m1"), ("en", "th", "m1"), ("en", "re", "m2"), ("es", "ar", "m2"), ("es", "ción", "m1"), ("fr", "ai", "m3")]
TRANSLATED = [("en", "th", "k1"), ("es", "ción", "k1"), ("en", "er", "k2"), ("es", "ar", "k2"), ("en", "re", "k3"), ("es", "la", "k3")]
EDGES = (100, 500, 1000)


def _docs(spark, sf):
    return read_table(spark, sf, "documents")


def _corpus_tokens(spark, sf):
    return annotate.token_rows(shared.compiled(spark, sf), ("corpus",), ("word",))


def _words(spark, sf):
    return annotate.token_rows(shared.documents(spark, sf), (), ("word",))


def _concepts(spark):
    return spark.createDataFrame(CONCEPTS, "concept string, variant string")


def _org(spark, sf):
    """(doc_id, org_type): the organisation type of each order's customer."""
    orders, customer = read_table(spark, sf, "orders").select("o_orderkey", "o_custkey"), read_table(spark, sf, "customer").select("c_custkey", "c_mktsegment")
    return orders.join(customer, orders.o_custkey == customer.c_custkey).select(F.col("o_orderkey").alias("doc_id"), F.col("c_mktsegment").alias("org_type"))


def _with_org(spark, sf):
    return _docs(spark, sf).join(_org(spark, sf), "doc_id", "left").withColumn("org_type", F.coalesce("org_type", F.lit("(none)")))


def _krc(spark, sf):
    return knowledge.surrogate_krc(_with_org(spark, sf), ("org_type",))


def w24_concept_freq(spark, sf):
    return compare.concept_hits(_corpus_tokens(spark, sf), _concepts(spark))


def w24b_per_million(spark, sf):
    tokens = _corpus_tokens(spark, sf)
    return compare.per_million(compare.concept_hits(tokens, _concepts(spark)), tokens.groupBy("corpus").agg(F.count(F.lit(1)).alias("tokens")))


def w24c_phrases(spark, sf):
    return compare.phrase_hits(shared.corpora(spark, sf), {"p1": ["of the", "in the"], "p2": ["de la"], "p3": ["is a", "is an"]})


def w25_freq_bands(spark, sf):
    return compare.bands(w24_concept_freq(spark, sf), EDGES)


def w26_definitions(spark, sf):
    """Definitions of the concept and of multi-word terms made of it, in all corpora."""
    return knowledge.definitions(shared.corpora(spark, sf), CONCEPT, knowledge.SURROGATE_DEFINITIONS, keep=("corpus",))


def w26b_definition_counts(spark, sf):
    return knowledge.definition_counts(w26_definitions(spark, sf))


def _contexts(spark, sf):
    return shared.once(spark, sf, "contexts", lambda: knowledge.krc(shared.corpora(spark, sf), CONCEPT, knowledge.SURROGATE_KRC, ("corpus",)))


def w27_krc(spark, sf):
    return _contexts(spark, sf)


def w28_candidates(spark, sf):
    """Contexts and candidates of each corpus, the older one among them."""
    return knowledge.candidate_counts(_contexts(spark, sf), ("corpus",))


def w28d_any_concept(spark, sf):
    return knowledge.candidate_counts(knowledge.surrogate_krc(_docs(spark, sf)))


def w28b_tail(spark, sf):
    return knowledge.tail(knowledge.surrogate_krc(_docs(spark, sf)))


def w28c_subconcepts(spark, sf):
    return knowledge.by_subconcept(knowledge.surrogate_krc(_docs(spark, sf)))


def w29_mwt_left(spark, sf):
    return knowledge.beside(shared.documents(spark, sf), {"en": HEADS["en"]}).groupBy("head", "modifier").agg(F.count(F.lit(1)).alias("n"))


def w30_mwt_right(spark, sf):
    return knowledge.beside(shared.documents(spark, sf), {k: HEADS[k] for k in ("es", "fr")}).groupBy("lang", "head", "modifier").agg(F.count(F.lit(1)).alias("n"))


def w30b_mwt_runs(spark, sf):
    return _mwt(spark, sf).groupBy("lang", "head", "modifiers").agg(F.count(F.lit(1)).alias("n"))


def _mwt(spark, sf):
    return knowledge.modifiers(shared.documents(spark, sf), HEADS)


def w30c_mwt_variants(spark, sf):
    """Multi-word terms by the concept that their modifiers denote; others are concepts of their own."""
    mapping = spark.createDataFrame(VARIANTS, "lang string, form string, concept string")
    out = None
    for lang in sorted(HEADS):
        part = knowledge.variants(_mwt(spark, sf).where(F.col("lang") == lang), mapping.where(F.col("lang") == lang))
        out = part if out is None else out.unionByName(part)
    return out.groupBy("lang", "head", "concept").agg(F.count(F.lit(1)).alias("n"))


def w31_by_org_type(spark, sf):
    return compare.by_type(_krc(spark, sf))


def w32_leader(spark, sf):
    return compare.leaders(compare.by_type(_krc(spark, sf)))


def w33_contrast_en_es(spark, sf):
    """Hyponym candidates of the concept in two languages."""
    found = _contexts(spark, sf).where("corpus IN ('en', 'es') AND role = 'hyponym'")
    counts = found.groupBy("lang", F.col("candidate").alias("item")).agg(F.count(F.lit(1)).alias("n"))
    return compare.contrast(counts, spark.createDataFrame(TRANSLATED, "lang string, item string, concept string"), "en", "es")


def w33b_contrast_mwt(spark, sf):
    """Modifiers of multi-word terms in two languages."""
    counts = _mwt(spark, sf).where("lang IN ('en', 'es')").groupBy("lang", F.col("modifiers").alias("item")).agg(F.count(F.lit(1)).alias("n"))
    return compare.contrast(counts, spark.createDataFrame(TRANSLATED, "lang string, item string, concept string"), "en", "es")


def w34_entities(spark, sf):
    return knowledge.entities(_words(spark, sf))


def w34b_candidate_entities(spark, sf):
    return knowledge.candidate_entities(_contexts(spark, sf), ("corpus",))


def w35_curated(spark, sf):
    good = read_table(spark, sf, "labels").where("quality = 1")
    return knowledge.candidate_counts(knowledge.curate(knowledge.surrogate_krc(_docs(spark, sf)), good))


def w36_keyness(spark, sf):
    """English documents against conversations."""
    talk = read_table(spark, sf, "conversations").select(F.col("conv_id").alias("doc_id"), F.lit("en").alias("lang"), "text")
    counts = lambda rows: stage(annotate.tokens(rows).groupBy(F.lower("word").alias("value")).agg(F.count(F.lit(1)).alias("freq")), "freqs")
    return _keyness(counts(_docs(spark, sf).where("lang = 'en'")), counts(talk))


def _keyness(focus, reference):
    size = lambda f: f.agg(F.coalesce(F.sum("freq"), F.lit(0))).first()[0]
    return compare.keyness(focus, reference, size(focus), size(reference))


def w36b_keyness_html(spark, sf):
    """An earlier corpus of English HTML pages alone, against the older corpus."""
    pages = read_table(spark, sf, "pages").select(F.col("page_id").alias("doc_id"), F.regexp_extract("html", r'<html lang="([a-z]+)"', 1).alias("lang"), text.html_to_text(F.col("html")).alias("text")).where("lang = 'en'")
    counts = lambda rows: stage(rows.groupBy(F.lower("word").alias("value")).agg(F.count(F.lit(1)).alias("freq")), "freqs")
    return _keyness(counts(annotate.tokens(pages)), counts(_corpus_tokens(spark, sf).where("corpus = 'legacy'")))


def _yearly(spark, sf):
    dates = read_table(spark, sf, "orders").select(F.col("o_orderkey").alias("doc_id"), F.year("o_orderdate").alias("year"))
    tokens = _words(spark, sf).where("lang = 'en'").join(dates, "doc_id")
    totals = tokens.groupBy("year").agg(F.count(F.lit(1)).alias("tokens"))
    return compare.concept_hits(tokens, _concepts(spark), ("year",)).join(totals, "year").withColumn("fpm", F.round(1e6 * F.col("freq") / F.col("tokens"), 4)).select("concept", "year", "fpm")


def w37_trend(spark, sf):
    return compare.trend(_yearly(spark, sf))


def w37b_robust_trend(spark, sf):
    return compare.robust_trend(_yearly(spark, sf))


def w38_density(spark, sf):
    docs = _docs(spark, sf)
    seen = _words(spark, sf).groupBy("lang", F.lower("word").alias("concept")).agg(F.count(F.lit(1)).alias("freq"))
    return knowledge.density(knowledge.surrogate_krc(docs), seen)


def w38b_sufficiency(spark, sf):
    tokens = _words(spark, sf).join(_org(spark, sf), "doc_id", "left").withColumn("org_type", F.coalesce("org_type", F.lit("(none)")))
    return compare.sufficiency(compare.concept_hits(tokens, _concepts(spark), ("lang", "org_type")), 30)


def w40_viz_feed(spark, sf):
    return compare.feed(_krc(spark, sf))


def w40b_viz_json(spark, sf):
    return compare.nested_feed(_krc(spark, sf))


def w41_propositions(spark, sf):
    return knowledge.propositions(knowledge.surrogate_krc(_docs(spark, sf)))


def w41b_closure(spark, sf):
    return knowledge.closure(knowledge.propositions(knowledge.surrogate_krc(_docs(spark, sf))), 3)


PATTERN = "lemma=be tag=DET tag=NOUN"


def w44_pattern_a(spark, sf):
    return query.run(shared.documents(spark, sf), PATTERN, "A", overlapping=True)


def w44_pattern_b(spark, sf):
    return query.run(shared.documents(spark, sf), PATTERN, "B", shared.lexicon(spark, sf), shared.index(spark, sf), overlapping=True)


def w44_pattern_c(spark, sf):
    return query.run(shared.documents(spark, sf), PATTERN, "C", overlapping=True)


def w44d_planned(spark, sf):
    """The plan is the planner's choice, by the lexicon."""
    return query.run(shared.documents(spark, sf), PATTERN, None, shared.lexicon(spark, sf), shared.index(spark, sf), overlapping=True)


def w45_kwic(spark, sf):
    return query.kwic(shared.documents(spark, sf), PATTERN, 3, overlapping=True)


QUERIES = {k: v for k, v in globals().items() if k[0] == "w" and k[1:3].isdigit()}

_CONCEPTS = "concepts(concept, variant) AS (VALUES " + ", ".join(f"('{c}', '{v}')" for c, v in CONCEPTS) + ")"
_CORPORA = "corpora AS (SELECT lang AS corpus, doc_id, lang, text FROM documents UNION ALL SELECT 'legacy', item_id + 1000000000, 'en', text FROM benchmark)"
_HITS = f"{_CORPORA}, {tokens_sql('corpora', ', corpus')}, {_CONCEPTS}, freqs AS (SELECT corpus, concept, count(*) AS freq FROM flat JOIN concepts ON lower(word) = variant GROUP BY ALL)"


def _krc_sql() -> str:
    """krc: (doc_id, lang, sent_id, pattern, role, concept, candidate, org_type)."""
    parts = []
    for p in knowledge.SURROGATE:
        regex = _sql_regex(p.regex.replace("{T}", knowledge.ANY))
        parts.append(f"SELECT doc_id, lang, sent_id, '{p.name}' AS pattern, '{p.role}' AS role, unnest(regexp_extract_all(s, '{regex}')) AS hit, '{regex}' AS re FROM sent WHERE lang = '{p.lang}'")
    pick = lambda g: "CASE pattern " + " ".join(f"WHEN '{p.name}' THEN regexp_extract(hit, '{_sql_regex(p.regex.replace('{T}', knowledge.ANY))}', {g})" for p in knowledge.SURROGATE) + " END"
    return f"""{tokens_sql()},
        org AS (SELECT o_orderkey AS doc_id, c_mktsegment AS org_type FROM orders JOIN customer ON o_custkey = c_custkey),
        raw_hits AS ({" UNION ALL ".join(parts)}),
        krc AS (SELECT doc_id, lang, sent_id::INTEGER AS sent_id, pattern, role, lower({pick(1)}) AS concept, lower({pick(2)}) AS candidate, coalesce(org_type, '(none)') AS org_type FROM raw_hits LEFT JOIN org USING (doc_id))"""


_COUNTS = "count(DISTINCT doc_id || ':' || sent_id) AS krcs, count(*) AS candidates, count(DISTINCT candidate) AS distinct_candidates"
_BESIDE = """SELECT {cols}, lower(other) AS modifier, count(*) AS n FROM (
        SELECT lang, lower(word) AS head, lag(word) OVER o AS before, lag(tag) OVER o AS tag_before, lead(word) OVER o AS after, lead(tag) OVER o AS tag_after FROM tokens WINDOW o AS (PARTITION BY doc_id, sent_id ORDER BY pos)),
        LATERAL (SELECT CASE WHEN lang = 'en' THEN before ELSE after END AS other, CASE WHEN lang = 'en' THEN tag_before ELSE tag_after END AS t)
    WHERE ({heads}) AND t IN ('NOUN', 'ADJ', 'PROPN', 'VERB', 'ADV') GROUP BY ALL"""
_FIXED = """three AS (SELECT doc_id, sent_id, pos, word, lemma, lead(word) OVER o AS w1, lead(tag) OVER o AS t1, lead(word, 2) OVER o AS w2, lead(tag, 2) OVER o AS t2 FROM tokens WINDOW o AS (PARTITION BY doc_id, sent_id ORDER BY pos)),
        hits AS (SELECT doc_id, sent_id, pos, 3 AS length, word || ' ' || w1 || ' ' || w2 AS hit FROM three WHERE lemma = 'be' AND t1 = 'DET' AND t2 = 'NOUN')"""

_SENTENCES = r"""
        raw_cut AS (SELECT corpus, doc_id, lang, list_filter(regexp_split_to_array(regexp_replace(text, '([.!?]) (\p{Lu})', '\1' || chr(10) || '\2', 'g'), '[\x00-\x1F\x7F]'), lambda s: trim(s) <> '') AS sents FROM raw_corpora),
        raw_sent AS (SELECT corpus, doc_id, lang, (unnest(generate_series(1, len(sents))) - 1)::INTEGER AS sent_id, unnest(sents) AS s FROM raw_cut)"""
_RAW = "raw_corpora AS (SELECT lang AS corpus, doc_id, lang, text FROM documents UNION ALL SELECT 'legacy', item_id, 'en', text FROM benchmark)"


def _sql_regex(regex: str) -> str:
    return annotate.plain(regex).replace("(?iu)", "(?i)").replace(f"{{0,{knowledge.LIST_MEMBERS}}}", "*").replace("'", "''")


def _pack_sql(pack, modifiers: int) -> str:
    """raw_hits: (corpus, doc_id, lang, sent_id, s, pattern, role, a, b), all hits of a pack."""
    parts = []
    for p in pack:
        for lang in (("en", "es", "fr") if p.lang == "*" else (p.lang,)):
            regex = _sql_regex(p.regex.replace("{T}", knowledge.term(CONCEPT[lang], modifiers, lang)))
            b = f"regexp_extract(hit, '{regex}', 2)" if modifiers else "NULL"
            hits = f"SELECT *, unnest(regexp_extract_all(s, '{regex}')) AS hit FROM raw_sent WHERE lang = '{lang}'"
            parts.append(f"SELECT corpus, doc_id, lang, sent_id, s, '{p.name}' AS pattern, '{p.role}' AS role, regexp_extract(hit, '{regex}', 1) AS a, {b} AS b FROM ({hits})")
    return f"{_RAW}, {_SENTENCES}, raw_hits AS ({' UNION ALL '.join(parts)})"


def _definitions_sql() -> str:
    own = " OR ".join(f"(lang = '{k}' AND definiendum IN ({quoted([*v, *(x + 's' for x in v)])}))" for k, v in CONCEPT.items())
    no = " OR ".join(f"(lang = '{k}' AND regexp_matches(lower(s), '(^|[^\\p{{L}}])(?:{'|'.join(v)})([^\\p{{L}}]|$)'))" for k, v in knowledge.NEGATION.items())
    return rf"""{_pack_sql(knowledge.SURROGATE_DEFINITIONS, 3)},
        bare AS (SELECT *, trim(regexp_replace(lower(a), '{knowledge.ARTICLES}', '')) AS definiendum, regexp_replace(b, '[.;]?$', '') AS definiens FROM raw_hits),
        placed AS (SELECT *, row_number() OVER (PARTITION BY corpus, doc_id, sent_id ORDER BY role DESC, pattern, definiendum, definiens) AS place FROM bare),
        definitions AS (SELECT doc_id, lang, sent_id, corpus, pattern, role AS kind, definiendum, definiens, CASE WHEN {own} THEN 'concept' ELSE 'mwt' END AS definiendum_kind, {no} AS negated FROM placed WHERE place = 1)"""


def _contexts_sql() -> str:
    return rf"""{_pack_sql(knowledge.SURROGATE_KRC, 0)},
        members AS (SELECT DISTINCT ON (corpus, doc_id, sent_id, pattern, role, a, surface) * FROM (SELECT *, trim(regexp_replace(unnest(string_split_regex(regexp_replace(a, ',? (?:and|or|y|o|u|e|et|ou) ', ', ', 'g'), ', ?')), '(?i)^(?:the|an?|some|los|las|el|la|un|una|les|des|le|une) ', '')) AS surface FROM raw_hits) WHERE surface <> ''),
        singles AS (SELECT *, lower(surface) AS w FROM members),
        forms AS (SELECT * EXCLUDE (w), CASE WHEN lang = 'en' AND regexp_matches(w, 'men$') THEN regexp_replace(w, 'men$', 'man') WHEN lang = 'en' AND regexp_matches(w, '[^su]s$') THEN regexp_replace(w, 's$', '')
            WHEN lang = 'es' AND regexp_matches(w, '[^aeiouáéíóú]es$') THEN regexp_replace(w, 'es$', '') WHEN lang IN ('es', 'fr') AND regexp_matches(w, 's$') THEN regexp_replace(w, 's$', '') ELSE w END AS candidate FROM singles),
        ranked AS (SELECT *, row_number() OVER (PARTITION BY corpus, doc_id, sent_id, role, candidate ORDER BY pattern, surface) AS place FROM forms),
        contexts AS (SELECT doc_id, lang, sent_id, corpus, pattern, role, surface, candidate FROM ranked WHERE place = 1)"""


def _mwt_sql() -> str:
    """mwt: (lang, head, modifiers)."""
    parts = []
    for lang, heads in HEADS.items():
        is_open = lambda x, k=lang: f"coalesce(regexp_matches({x}, '^[\\p{{L}}\\p{{M}}]') AND lower({x}) NOT IN ({quoted(knowledge.closed_words(k))}), false)"
        rows = f"SELECT lang, w, i, lower(w[i]) AS head, {'i' if lang == 'en' else 'i + 1'} AS e FROM (SELECT lang, w, unnest(generate_series(1, len(w))) AS i FROM wordlists WHERE lang = '{lang}') WHERE lower(w[i]) IN ({quoted(heads)})"
        step = f"CASE WHEN e > 1 AND {is_open('w[e - 1]')} THEN e - 1 ELSE e END" if lang == "en" else f"CASE WHEN {is_open('w[e]')} THEN e + 1 WHEN lower(w[e]) = 'de' AND {is_open('w[e + 1]')} THEN e + 2 ELSE e END"
        for _ in range(3):
            rows = f"SELECT * EXCLUDE (e), {step} AS e FROM ({rows})"
        run = "w[e : i - 1]" if lang == "en" else "w[i + 1 : e - 1]"
        keep = "e < i" if lang == "en" else "e > i + 1"
        parts.append(f"SELECT lang, head, lower(array_to_string({run}, ' ')) AS modifiers FROM ({rows}) WHERE {keep}")
    return f"{tokens_sql()}, mwt AS ({' UNION ALL '.join(parts)})"


def _contrast_sql(counts: str) -> str:
    return f"""WITH {counts}, m(lang, item, concept) AS (VALUES {", ".join(f"('{a}', '{b}', '{c}')" for a, b, c in TRANSLATED)}),
        c AS (SELECT n.lang, coalesce(m.concept, n.lang || ':' || n.item) AS concept, sum(n)::BIGINT AS n FROM n LEFT JOIN m USING (lang, item) GROUP BY ALL),
        r AS (SELECT lang, concept, n, round(n::DOUBLE / sum(n) OVER (PARTITION BY lang), 8) AS share, rank() OVER (PARTITION BY lang ORDER BY n DESC) AS rank FROM c),
        a AS (SELECT * FROM r WHERE lang = 'en'), b AS (SELECT * FROM r WHERE lang = 'es')
        SELECT coalesce(a.concept, b.concept) AS concept, CASE WHEN a.n IS NULL THEN 'only_es' WHEN b.n IS NULL THEN 'only_en' ELSE 'shared' END AS found, a.n AS n_en, b.n AS n_es, a.share AS share_en, b.share AS share_es,
            (a.rank - b.rank)::INTEGER AS rank_gap FROM a FULL JOIN b ON a.concept = b.concept"""


def _keyness_sql(sides: str) -> str:
    return f"""WITH both_ AS ({sides}), {tokens_sql('both_', ', side')},
        c AS (SELECT lower(word) AS value, count(*) FILTER (side = 'f') AS f, count(*) FILTER (side = 'r') AS r FROM flat GROUP BY ALL),
        n AS (SELECT sum(f)::DOUBLE AS nf, sum(r)::DOUBLE AS nr FROM c)
        SELECT value, f, r, round((f * 1e6::DOUBLE / nf + 1) / (r * 1e6::DOUBLE / nr + 1), 4) AS simple,
            round(2 * (CASE WHEN f > 0 THEN f * ln(f / ((f + r) * nf / (nf + nr))) ELSE 0 END + CASE WHEN r > 0 THEN r * ln(r / ((f + r) * nr / (nf + nr))) ELSE 0 END), 4) AS loglik FROM c, n"""


def _phrases_sql(concepts: dict[str, list[str]]) -> str:
    """Each character that is no letter is doubled, so that neighbours have a border each."""
    text = r"chr(1) || regexp_replace(text, '[^\p{L}\p{M}]', '\0\0', 'g') || chr(1)"
    parts = []
    for name, phrases in concepts.items():
        body = "|".join(p.replace(" ", r"[ \n-]{2}") for p in phrases)
        parts.append(rf"SELECT corpus, '{name}' AS concept, sum(len(regexp_extract_all({text}, '(?i)[^\p{{L}}\p{{M}}](?:{body})[^\p{{L}}\p{{M}}]')))::BIGINT AS freq FROM raw_corpora GROUP BY corpus")
    return f"WITH {_RAW} {' UNION ALL '.join(parts)}"


_YEARLY = f"""en_docs AS (SELECT * FROM documents WHERE lang = 'en'), {tokens_sql('en_docs')}, {_CONCEPTS}, y AS (SELECT year(o_orderdate) AS year, word FROM flat JOIN orders ON o_orderkey = doc_id),
        n AS (SELECT year, count(*) AS tokens FROM y GROUP BY year), h AS (SELECT concept, year, count(*) AS freq FROM y JOIN concepts ON lower(word) = variant GROUP BY ALL),
        f AS (SELECT concept, year, round(1e6::DOUBLE * freq / tokens, 4) AS fpm FROM h JOIN n USING (year))"""

ORACLE_SQL = {
    "w24_concept_freq": f"WITH {_HITS} SELECT corpus, concept, freq FROM freqs",
    "w24b_per_million": f"WITH {_HITS}, n AS (SELECT corpus, count(*) AS tokens FROM flat GROUP BY corpus) SELECT corpus, concept, freq, tokens, round(1e6::DOUBLE * freq / tokens, 4) AS fpm FROM freqs JOIN n USING (corpus)",
    "w25_freq_bands": f"WITH {_HITS} SELECT corpus, count(*) FILTER (freq < 100) AS under_low, count(*) FILTER (freq < 500) AS under_middle, count(*) FILTER (freq > 1000) AS over_high, count(*) AS concepts FROM freqs GROUP BY corpus",
    "w24c_phrases": _phrases_sql({"p1": ["of the", "in the"], "p2": ["de la"], "p3": ["is a", "is an"]}),
    "w26_definitions": f"WITH {_definitions_sql()} SELECT * FROM definitions",
    "w26b_definition_counts": f"WITH {_definitions_sql()} SELECT corpus, kind, definiendum_kind, count(*) AS definitions, count(DISTINCT definiendum) AS terms, count(*) FILTER (negated) AS negated FROM definitions GROUP BY ALL",
    "w27_krc": f"WITH {_contexts_sql()} SELECT doc_id, lang, sent_id, corpus, pattern, role, surface, candidate FROM contexts",
    "w28_candidates": f"WITH {_contexts_sql()} SELECT corpus, role, {_COUNTS} FROM contexts GROUP BY corpus, role",
    "w28d_any_concept": f"WITH {_krc_sql()} SELECT lang, role, {_COUNTS} FROM krc GROUP BY lang, role",
    "w28b_tail": f"WITH {_krc_sql()}, c AS (SELECT lang, role, candidate, count(*) AS freq FROM krc GROUP BY ALL) SELECT lang, role, freq, count(*) AS candidates FROM c GROUP BY ALL",
    "w28c_subconcepts": f"WITH {_krc_sql()} SELECT lang, concept, count(*) AS candidates, count(DISTINCT candidate) AS distinct_candidates FROM krc GROUP BY lang, concept",
    "w29_mwt_left": f"WITH {tokens_sql()} " + _BESIDE.format(cols="head", heads=f"lang = 'en' AND head IN ({quoted(HEADS['en'])})"),
    "w30_mwt_right": f"WITH {tokens_sql()} " + _BESIDE.format(cols="lang, head", heads=" OR ".join(f"lang = '{k}' AND head IN ({quoted(HEADS[k])})" for k in ("es", "fr"))),
    "w30b_mwt_runs": f"WITH {_mwt_sql()} SELECT lang, head, modifiers, count(*) AS n FROM mwt GROUP BY ALL",
    "w30c_mwt_variants": f"WITH {_mwt_sql()}, m(lang, form, concept) AS (VALUES {', '.join(f"('{a}', '{b}', '{c}')" for a, b, c in VARIANTS)}) SELECT mwt.lang, head, coalesce(concept, modifiers) AS concept, count(*) AS n FROM mwt LEFT JOIN m ON mwt.lang = m.lang AND modifiers = form GROUP BY ALL",
    "w31_by_org_type": f"WITH {_krc_sql()} SELECT lang, role, candidate, org_type, count(*) AS n FROM krc GROUP BY ALL",
    "w32_leader": f"""WITH {_krc_sql()}, c AS (SELECT lang, role, candidate, org_type, count(*) AS n FROM krc GROUP BY ALL),
        b AS (SELECT *, row_number() OVER (PARTITION BY lang, role, org_type ORDER BY n DESC, candidate) AS k FROM c),
        a AS (SELECT lang, role, candidate AS overall, row_number() OVER (PARTITION BY lang, role ORDER BY sum(n) DESC, candidate) AS k FROM c GROUP BY lang, role, candidate)
        SELECT b.lang, b.role, b.candidate, b.org_type, b.n, a.overall, b.candidate <> a.overall AS exception FROM b JOIN a ON b.lang = a.lang AND b.role = a.role AND a.k = 1 WHERE b.k = 1""",
    "w33_contrast_en_es": _contrast_sql(f"{_contexts_sql()}, n AS (SELECT lang, candidate AS item, count(*) AS n FROM contexts WHERE corpus IN ('en', 'es') AND role = 'hyponym' GROUP BY ALL)"),
    "w33b_contrast_mwt": _contrast_sql(f"{_mwt_sql()}, n AS (SELECT lang, modifiers AS item, count(*) AS n FROM mwt WHERE lang IN ('en', 'es') GROUP BY ALL)"),
    "w34b_candidate_entities": f"WITH {_contexts_sql()} SELECT corpus, role, surface AS entity, count(*) AS n FROM contexts WHERE regexp_matches(surface, '^\\p{{Lu}}') GROUP BY ALL",
    "w34_entities": f"WITH {tokens_sql()} SELECT lang, word AS entity, count(*) AS n FROM tokens WHERE regexp_matches(word, '^\\p{{Lu}}{{2,}}$') OR (nth > 0 AND lang <> 'de' AND regexp_matches(word, '^\\p{{Lu}}\\p{{Ll}}+')) GROUP BY ALL",
    "w35_curated": f"WITH {_krc_sql()} SELECT lang, role, {_COUNTS} FROM krc WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) GROUP BY lang, role",
    "w36_keyness": _keyness_sql("SELECT 'f' AS side, doc_id, lang, text FROM documents WHERE lang = 'en' UNION ALL SELECT 'r', row_number() OVER () + 1000000000, 'en', text FROM conversations"),
    "w36b_keyness_html": _keyness_sql(f"""SELECT 'f' AS side, page_id AS doc_id, 'en' AS lang, {HTML_TEXT} AS text FROM pages WHERE regexp_extract(html, '<html lang="([a-z]+)"', 1) = 'en' UNION ALL SELECT 'r', item_id + 1000000000, 'en', text FROM benchmark"""),
    "w37_trend": f"WITH {_YEARLY} SELECT concept, count(*) AS years, round(regr_slope(fpm, year), 6) AS slope FROM f GROUP BY concept",
    "w37b_robust_trend": f"""WITH {_YEARLY}, p AS (SELECT a.concept, (b.fpm - a.fpm) / (b.year - a.year) AS slope FROM f a LEFT JOIN f b ON a.concept = b.concept AND a.year < b.year)
        SELECT concept, round(quantile_cont(slope, 0.5), 6) AS slope FROM p GROUP BY concept""",
    "w40b_viz_json": f"WITH {_krc_sql()}, c AS (SELECT role, org_type, candidate AS name, count(*) AS value FROM krc GROUP BY ALL) SELECT role, org_type, to_json(list(struct_pack(name := name, value := value) ORDER BY name))::VARCHAR AS children FROM c GROUP BY role, org_type",
    "w38_density": f"""WITH {_krc_sql()}, o AS (SELECT lang, lower(word) AS concept, count(*) AS freq FROM flat GROUP BY ALL),
        k AS (SELECT lang, concept, count(DISTINCT doc_id || ':' || sent_id) AS krcs FROM krc GROUP BY ALL)
        SELECT lang, concept, freq, coalesce(krcs, 0) AS krcs, round(coalesce(krcs, 0)::DOUBLE / freq, 6) AS density FROM o LEFT JOIN k USING (lang, concept)""",
    "w38b_sufficiency": f"""WITH {tokens_sql()}, {_CONCEPTS}, org AS (SELECT o_orderkey AS doc_id, c_mktsegment AS org_type FROM orders JOIN customer ON o_custkey = c_custkey)
        SELECT lang, coalesce(org_type, '(none)') AS org_type, concept, count(*) AS freq FROM flat LEFT JOIN org USING (doc_id) JOIN concepts ON lower(word) = variant GROUP BY ALL HAVING count(*) >= 30""",
    "w40_viz_feed": f"WITH {_krc_sql()} SELECT role, org_type, candidate, count(*) AS n, grouping_id(role, org_type, candidate) AS level FROM krc GROUP BY GROUPING SETS ((role), (role, org_type), (role, org_type, candidate))",
    "w41_propositions": f"WITH {_krc_sql()} SELECT lang, CASE WHEN role = 'hypernym' THEN concept ELSE candidate END AS specific, 'is a' AS relation, CASE WHEN role = 'hypernym' THEN candidate ELSE concept END AS generic, count(*) AS n FROM krc GROUP BY ALL",
    "w41b_closure": f"""WITH RECURSIVE {_krc_sql()}, e AS (SELECT DISTINCT lang, CASE WHEN role = 'hypernym' THEN concept ELSE candidate END AS specific, CASE WHEN role = 'hypernym' THEN candidate ELSE concept END AS generic FROM krc WHERE concept <> candidate),
        walk AS (SELECT lang, specific, generic, 1 AS depth FROM e UNION SELECT w.lang, w.specific, e.generic, w.depth + 1 FROM walk w JOIN e ON w.lang = e.lang AND w.generic = e.specific WHERE w.depth < 3)
        SELECT lang, specific, generic, min(depth) AS depth FROM walk WHERE specific <> generic GROUP BY ALL""",
    **{k: f"WITH {tokens_sql()}, {_FIXED} SELECT * FROM hits" for k in ("w44_pattern_a", "w44_pattern_b", "w44_pattern_c", "w44d_planned")},
    "w45_kwic": f"""WITH {tokens_sql()}, {_FIXED}
        SELECT h.doc_id, h.sent_id, h.pos, h.hit, coalesce(string_agg(word, ' ' ORDER BY t.pos) FILTER (t.pos < h.pos), '') AS "left", coalesce(string_agg(word, ' ' ORDER BY t.pos) FILTER (t.pos >= h.pos + 3), '') AS "right"
        FROM hits h JOIN tokens t ON h.doc_id = t.doc_id AND h.sent_id = t.sent_id AND t.pos BETWEEN h.pos - 3 AND h.pos + 5 GROUP BY ALL""",
}
