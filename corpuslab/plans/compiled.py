"""Workloads on metadata, annotation and compiled corpora (w13 - w23) with their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpuslab.functions import lid
from corpuslab.operators import annotate, corpus, ingest, markup, meta, select, texttypes
from corpuslab.plans import shared
from corpuslab.plans.database import HTML_TEXT
from corpuslab.plans.oracle_parts import by_language_sql, mix_sql, quoted
from corpuslab.storage import read_table, stage


def doc_meta(spark, sf):
    tables = {t: read_table(spark, sf, t) for t in ("orders", "customer", "lineitem", "supplier", "part", "nation", "region")}
    return meta.enrich(read_table(spark, sf, "documents"), tables)


def corpus_meta(spark, sf):
    """Metadata and token counts of selected documents, under the language they were selected for."""
    return shared.once(spark, sf, "corpus_meta", lambda: _corpus_meta(spark, sf))


def _corpus_meta(spark, sf):
    docs = read_table(spark, sf, "documents")
    chosen = select.selected(stage(lid.doc_mix(docs), "docmix")).select("doc_id", F.col("lang").alias("corpus"))
    files = docs.select(F.col("doc_id").alias("report_id"), F.lit(0).alias("file_id"), F.lit("pdf").alias("kind"), "lang", "text")
    counted = corpus.doc_sizes(files).select(F.col("report_id").alias("doc_id"), "tokens")
    return doc_meta(spark, sf).drop("lang").join(chosen.withColumnRenamed("corpus", "lang"), "doc_id").join(counted, "doc_id")


def w13_enrich(spark, sf):
    lists = {c: F.array_join(c, "|").alias(c) for c in meta.MULTI if c != "region_combo"}
    m = doc_meta(spark, sf)
    return m.select(*[lists.get(c, F.col(c)) for c in m.columns])


def w14_doc_xml(spark, sf):
    return markup.doc_xml(read_table(spark, sf, "documents"))


def w13b_window(spark, sf):
    """Documents by language within a window of publication; the comparison reaches the scan of orders."""
    dated = ingest.in_window(read_table(spark, sf, "orders").select(F.col("o_orderkey").alias("doc_id"), F.col("o_orderdate").alias("pub_date")), "1996-01-01", "1999-06-30")
    return read_table(spark, sf, "documents").select("doc_id", "lang").join(dated, "doc_id").groupBy("lang").agg(F.count(F.lit(1)).alias("docs"), F.min(F.col("pub_date").cast("date")).alias("first"), F.max(F.col("pub_date").cast("date")).alias("last"))


def _annotated(spark, sf):
    return annotate.token_rows(shared.documents(spark, sf))


def w15_vertical(spark, sf):
    return markup.vertical(_annotated(spark, sf))


def w16_tokens(spark, sf):
    return annotate.token_rows(shared.documents(spark, sf), (), ("word",)).select("doc_id", "pos", "sent_id", "nth", "word")


def w17_lemmas(spark, sf):
    return shared.documents(spark, sf).select("lang", F.explode("lemmas").alias("lemma")).groupBy("lang", "lemma").agg(F.count(F.lit(1)).alias("n"))


def w18_tags(spark, sf):
    forms = annotate.token_rows(shared.documents(spark, sf), (), ("lemma", "tag")).groupBy("lang", "tag", "lemma").agg(F.count(F.lit(1)).alias("n"))
    return forms.groupBy("lang", "tag").agg(F.sum("n").alias("n"), F.count("lemma").alias("lemmas"))


def w18b_hmm_tags(spark, sf):
    rows = shared.documents(spark, sf)
    tagged = annotate.tag_by_hmm(rows, annotate.fit_hmm(rows)).select(F.explode("tags").alias("tag"))
    return tagged.groupBy("tag").agg(F.count(F.lit(1)).alias("n"))


def w18c_tagger_agreement(spark, sf):
    """How far the trained tagger and one that gives each word its commonest tag agree with the rules."""
    rows = shared.documents(spark, sf)
    return annotate.agreement(rows, annotate.fit_hmm(rows))


def w19_corpus_sizes(spark, sf):
    files = ingest.with_file_id(read_table(spark, sf, "pages"), read_table(spark, sf, "documents"))
    return corpus.sizes(corpus.doc_sizes(files))


def w19b_distinct_types(spark, sf):
    return corpus.distinct_types(annotate.token_rows(shared.documents(spark, sf), (), ("word",)))


def w19c_approximate_types(spark, sf):
    """Merged sketches of two halves of the corpus."""
    tokens = annotate.token_rows(shared.documents(spark, sf), (), ("word",))
    halves = [corpus.type_sketches(tokens.where(F.col("doc_id") % 2 == k)) for k in (0, 1)]
    return corpus.merged_types(halves[0].unionByName(halves[1]))


def w19d_lexicon(spark, sf):
    return shared.lexicon(spark, sf).select("lang", "value", "freq", "docs")


def w19e_index(spark, sf):
    return shared.index(spark, sf).groupBy("value").agg(F.sum("n").alias("hits"), F.countDistinct("chunk").alias("chunks"))


def w19f_subcorpora(spark, sf):
    """Sizes of the HTML and the PDF part of each language."""
    files = ingest.with_file_id(read_table(spark, sf, "pages"), read_table(spark, sf, "documents"))
    sized = corpus.doc_sizes(files)
    parts = [corpus.subcorpus(sized, F.col("kind") == k) for k in ("html", "pdf")]
    return parts[0].unionByName(parts[1]).groupBy("kind", "lang").agg(F.count(F.lit(1)).alias("docs"), F.sum("word_tokens").alias("word_tokens"), F.sum("tokens").alias("tokens"))


def w20_top_text_types(spark, sf):
    return texttypes.top(corpus_meta(spark, sf), ("countries", "org_type", "themes"))


def w21_geo_coverage(spark, sf):
    return texttypes.weights(corpus_meta(spark, sf), "countries")


def w22_source_share(spark, sf):
    return texttypes.weights(corpus_meta(spark, sf), "org_type")


def w23_combo_types(spark, sf):
    return texttypes.weights(corpus_meta(spark, sf), "region_combo")


def w23b_timeline(spark, sf):
    return texttypes.timeline(corpus_meta(spark, sf))


QUERIES = {k: v for k, v in globals().items() if k[0] == "w" and k[1:3].isdigit()}


def meta_sql() -> str:
    tidy = lambda c: f"coalesce(nullif(trim(regexp_replace({c}, '[\\x00-\\x20]+', ' ', 'g')), ''), '(none)')"
    lists = lambda c, e: f"coalesce(string_agg(DISTINCT {e}, '|' ORDER BY {e}), '(none)') AS {c}"
    many = {"countries": "n_name", "themes": "p_type", "disaster_types": "p_brand", "partners": "s_name", "subjects": "p_name", "delivery_flags": "l_returnflag", "source_regions": "r_name"}
    return f"""
        places AS (SELECT n_nationkey, n_name, r_name FROM nation LEFT JOIN region ON n_regionkey = r_regionkey),
        ld AS (SELECT l_orderkey, n_name, r_name, p_type, p_brand, s_name, p_name, l_returnflag FROM lineitem LEFT JOIN supplier ON l_suppkey = s_suppkey LEFT JOIN places ON s_nationkey = n_nationkey LEFT JOIN part ON l_partkey = p_partkey),
        gl AS (SELECT l_orderkey, {", ".join(lists(c, e) for c, e in many.items())} FROM ld GROUP BY l_orderkey),
        rc AS (SELECT l_orderkey, r_name, count(*) AS n FROM ld WHERE r_name IS NOT NULL GROUP BY ALL),
        gr AS (SELECT l_orderkey, string_agg(CASE WHEN n > 1 THEN n || ' ' ELSE '' END || r_name, ' + ' ORDER BY r_name) AS region_combo FROM rc GROUP BY l_orderkey),
        meta AS (SELECT doc_id, lang, {tidy("string_split(text, chr(10))[1]")} AS title, o_orderdate::DATE AS pub_date, year(o_orderdate)::INTEGER AS year, {tidy("strftime(o_orderdate, '%Y-%m')")} AS month, {tidy("source")} AS source_org, {tidy("c_name")} AS org_name, {tidy("cp.r_name")} AS region,
            {tidy("c_mktsegment")} AS org_type, {tidy("o_orderpriority")} AS format, {tidy("o_orderstatus")} AS status, {tidy("cp.n_name")} AS country,
            {", ".join(f"coalesce({c}, '(none)') AS {c}" for c in many)}, coalesce(region_combo, '(none)') AS region_combo
            FROM documents LEFT JOIN orders ON doc_id = o_orderkey LEFT JOIN customer ON o_custkey = c_custkey LEFT JOIN places cp ON c_nationkey = cp.n_nationkey
            LEFT JOIN gl ON gl.l_orderkey = doc_id LEFT JOIN gr ON gr.l_orderkey = doc_id)"""


def words_sql(text: str, lang: str) -> str:
    q = lambda regex: annotate.plain(regex).replace("'", "''")
    found = lambda k: f"regexp_extract_all({text}, '{q(annotate.PIPELINES[k])}')"
    two = lambda k: f"WHEN regexp_matches(w, '{q(annotate.PARTED[k])}') THEN [regexp_extract(w, '{q(annotate.PARTED[k])}', 1), regexp_extract(w, '{q(annotate.PARTED[k])}', 2)]"
    el = f"WHEN regexp_matches(w, '{annotate.CONTRACTED}') THEN [regexp_extract(w, '{annotate.CONTRACTED}', 1), 'el']"
    return f"""CASE {lang} WHEN 'fr' THEN {found("fr")} WHEN 'en' THEN flatten(list_transform({found("en")}, lambda w: CASE {two("en")} ELSE [w] END))
        WHEN 'es' THEN flatten(list_transform({found("es")}, lambda w: CASE {two("es")} {el} ELSE [w] END)) ELSE {found("de")} END"""


def tokens_sql(table: str = "documents", extra: str = "") -> str:
    """tokens: (doc_id, lang, sent_id, nth, pos, word, lemma, tag)."""
    low, lemma, tag = "lower(word)", [], []
    for k in sorted(annotate.LEXICON):
        for form, words in annotate.FORMS.get(k, {}).items():
            lemma.append(f"WHEN lang = '{k}' AND {low} IN ({quoted(words.split())}) THEN '{form}'")
        lemma.append(f"WHEN lang = '{k}' AND {low} IN ({quoted([w for ws in annotate.LEXICON[k].values() for w in ws.split()])}) THEN {low}")
        lemma += [f"WHEN lang = '{k}' AND ends_with({low}, '{e}') AND length({low}) > {len(e) + 2} THEN left({low}, length({low}) - {len(e)}) || '{n}'" for e, n in annotate.STRIPPED[k]]
    tag += [f"WHEN regexp_matches(word, '^\\p{{N}}') THEN 'NUM' WHEN NOT regexp_matches(word, '{annotate.IS_WORD}') THEN 'PUNCT'"]
    tag += [f"WHEN lang = '{k}' AND {low} IN ({quoted(words.split())}) THEN '{t}'" for k in sorted(annotate.LEXICON) for t, words in annotate.LEXICON[k].items()]
    tag.append("WHEN nth > 0 AND lang <> 'de' AND regexp_matches(word, '^\\p{Lu}') THEN 'PROPN'")
    tag += [f"WHEN lang = '{k}' AND ends_with({low}, '{e}') THEN '{t}'" for k in sorted(annotate.ENDINGS) for e, t in annotate.ENDINGS[k]]
    return rf"""
        cut AS (SELECT doc_id, lang{extra}, list_filter(regexp_split_to_array(regexp_replace(text, '([.!?]) (\p{{Lu}})', '\1' || chr(10) || '\2', 'g'), '[\x00-\x1F\x7F]'), lambda s: trim(s) <> '') AS sents FROM {table}),
        sent AS (SELECT doc_id, lang{extra}, unnest(generate_series(1, len(sents))) - 1 AS sent_id, unnest(sents) AS s FROM cut),
        wordlists AS (SELECT doc_id, lang{extra}, sent_id, s, {words_sql("s", "lang")} AS w FROM sent),
        flat AS (SELECT doc_id, lang{extra}, sent_id, unnest(generate_series(1, len(w))) - 1 AS nth, unnest(w) AS word FROM wordlists),
        tokens AS (SELECT doc_id, lang{extra}, sent_id::INTEGER AS sent_id, nth::INTEGER AS nth, (row_number() OVER (PARTITION BY doc_id ORDER BY sent_id, nth) - 1)::INTEGER AS pos, word,
            CASE {" ".join(lemma)} ELSE {low} END AS lemma, CASE {" ".join(tag)} ELSE 'NOUN' END AS tag FROM flat)"""


def corpus_meta_sql() -> str:
    return f"""{mix_sql()} {by_language_sql()}, {meta_sql()},
        counted AS (SELECT doc_id, len({words_sql("coalesce(text, '')", "lang")}) AS tokens FROM documents),
        cm AS (SELECT b.lang, c.tokens, m.* EXCLUDE (lang) FROM by_language b JOIN meta m USING (doc_id) JOIN counted c USING (doc_id) WHERE 100 * b.part >= 80 * b.total_bytes),
        whole AS (SELECT lang, sum(tokens) AS whole FROM cm GROUP BY lang)"""


def _weights(attr: str, many: bool) -> str:
    value = f"unnest(string_split({attr}, '|'))" if many else attr
    return f"(SELECT lang, value, sum(tokens)::BIGINT AS weight FROM (SELECT lang, tokens, {value} AS value FROM cm) GROUP BY lang, value)"


_XML = "replace(replace(replace(coalesce({0}::VARCHAR, ''), '&', '&amp;'), '<', '&lt;'), '>', '&gt;')"
_ATTR = "replace(" + _XML + ", '\"', '&quot;')"
_FILES = f"""f AS (SELECT 'html' AS kind, regexp_extract(html, '<html lang="([a-z]+)"', 1) AS lang, {HTML_TEXT} AS text FROM pages UNION ALL SELECT 'pdf', lang, text FROM documents),
        t AS (SELECT kind, lang, {words_sql("coalesce(text, '')", "coalesce(lang, '')")} AS w FROM f),
        s AS (SELECT lang, count(*) AS docs, sum(len(list_filter(w, lambda x: regexp_matches(x, '[\\p{{L}}\\p{{N}}]'))))::BIGINT AS word_tokens, sum(len(w))::BIGINT AS tokens, sum(CASE WHEN kind = 'pdf' THEN len(w) ELSE 0 END)::BIGINT AS pdf FROM t GROUP BY lang)"""
_SHARE = "round(100 * weight::DOUBLE / whole, 4) AS share"

ORACLE_SQL = {
    "w13_enrich": f"WITH {meta_sql()} SELECT * FROM meta",
    "w14_doc_xml": f"""SELECT doc_id, '<doc doc_id="' || {_ATTR.format("doc_id")} || '" lang="' || {_ATTR.format("lang")} || '" source="' || {_ATTR.format("source")} || '">' || chr(10) || {_XML.format("text")} || chr(10) || '</doc>' AS xml FROM documents""",
    "w15_vertical": f"""WITH {tokens_sql()} SELECT doc_id, string_agg(CASE WHEN nth = 0 THEN CASE WHEN pos > 0 THEN '</s>' || chr(10) ELSE '' END || '<s>' || chr(10) ELSE '' END || word || chr(9) || lemma || chr(9) || tag, chr(10) ORDER BY pos) || chr(10) || '</s>' AS vertical FROM tokens GROUP BY doc_id""",
    "w16_tokens": f"WITH {tokens_sql()} SELECT doc_id, pos, sent_id, nth, word FROM tokens",
    "w17_lemmas": f"WITH {tokens_sql()} SELECT lang, lemma, count(*) AS n FROM tokens GROUP BY lang, lemma",
    "w18_tags": f"WITH {tokens_sql()} SELECT lang, tag, count(*) AS n, count(DISTINCT lemma) AS lemmas FROM tokens GROUP BY lang, tag",
    "w19_corpus_sizes": f"""WITH {_FILES}, b AS (SELECT *, CASE WHEN tokens > 0 THEN 100 * pdf::DOUBLE / tokens END AS share FROM s)
        SELECT lang, docs, word_tokens, tokens, round(share, 4) AS pdf_share, round(100 * pdf::DOUBLE / tokens, 4) AS weighted_pdf_share FROM b
        UNION ALL SELECT 'Total', sum(docs)::BIGINT, sum(word_tokens)::BIGINT, sum(tokens)::BIGINT, round(avg(share), 4), round(100 * sum(pdf)::DOUBLE / sum(tokens), 4) FROM b""",
    "w19b_distinct_types": f"WITH {tokens_sql()} SELECT lang, count(DISTINCT lower(word)) AS types FROM tokens WHERE regexp_matches(word, '[\\p{{L}}\\p{{N}}]') GROUP BY lang",
    "w19d_lexicon": f"WITH {tokens_sql()} SELECT lang, lemma AS value, count(*) AS freq, count(DISTINCT doc_id) AS docs FROM tokens GROUP BY lang, lemma",
    "w19e_index": f"WITH {tokens_sql()} SELECT lemma AS value, count(*) AS hits, count(DISTINCT doc_id // {corpus.CHUNK_DOCS}) AS chunks FROM tokens GROUP BY lemma",
    "w13b_window": "SELECT lang, count(*) AS docs, min(o_orderdate::DATE) AS first, max(o_orderdate::DATE) AS last FROM documents JOIN orders ON doc_id = o_orderkey WHERE o_orderdate >= DATE '1996-01-01' AND o_orderdate < DATE '1999-07-01' GROUP BY lang",
    "w19f_subcorpora": f"""WITH {_FILES} SELECT kind, lang, count(*) AS docs, sum(len(list_filter(w, lambda x: regexp_matches(x, '[\\p{{L}}\\p{{N}}]'))))::BIGINT AS word_tokens, sum(len(w))::BIGINT AS tokens FROM t GROUP BY kind, lang""",
    "w20_top_text_types": f"""WITH {corpus_meta_sql()}, u AS (SELECT 'countries' AS attribute, * FROM {_weights("countries", True)} UNION ALL SELECT 'org_type', * FROM {_weights("org_type", False)} UNION ALL SELECT 'themes', * FROM {_weights("themes", True)}),
        r AS (SELECT *, row_number() OVER (PARTITION BY lang, attribute ORDER BY weight DESC, value)::INTEGER AS place FROM u) SELECT lang, attribute, place, value, weight FROM r WHERE place <= 5""",
    "w21_geo_coverage": f"WITH {corpus_meta_sql()} SELECT lang, value, weight, {_SHARE} FROM {_weights('countries', True)} JOIN whole USING (lang)",
    "w22_source_share": f"WITH {corpus_meta_sql()} SELECT lang, value, weight, {_SHARE} FROM {_weights('org_type', False)} JOIN whole USING (lang)",
    "w23_combo_types": f"WITH {corpus_meta_sql()} SELECT lang, value, weight, {_SHARE} FROM {_weights('region_combo', False)} JOIN whole USING (lang)",
    "w23b_timeline": f"WITH {corpus_meta_sql()} SELECT lang, year, count(*) AS docs, sum(tokens)::BIGINT AS tokens, grouping_id(lang, year) AS level FROM cm GROUP BY CUBE (lang, year)",
}
