"""Workloads on language, composition and selection (w01 - w12, w43) with their SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpuslab.functions import lid, text
from corpuslab.operators import compose, ingest, select
from corpuslab.plans.oracle_parts import NORMAL, by_language_sql, lines_sql, mix_sql
from corpuslab.storage import read_table, stage


def _mix(spark, sf, **options):
    """Normalised first. Staged: everything behind it reads this small table, never the text again."""
    return stage(lid.doc_mix(text.normalise(read_table(spark, sf, "documents")), **options), "docmix")


def w01_census(spark, sf):
    return ingest.census(ingest.with_file_id(read_table(spark, sf, "pages"), read_table(spark, sf, "documents")))


def w01b_extractors(spark, sf):
    return text.compare_extractors(read_table(spark, sf, "pages"))


def w01c_extracted_text(spark, sf):
    return read_table(spark, sf, "pages").select("page_id", text.html_to_text(F.col("html")).alias("text"))


def w01d_one_word_lines(spark, sf):
    """Table cells on lines of their own, as bad extraction leaves them, are flagged; prose is not."""
    docs = read_table(spark, sf, "documents")
    return docs.select("doc_id", text.one_word_lines(F.col("text")).alias("as_is"), text.one_word_lines(F.replace("text", F.lit(" "), F.lit("\n"))).alias("split_up"))


def w01e_normalised(spark, sf):
    return text.normalise(read_table(spark, sf, "documents").select("doc_id", "text"))


def w02_line_labels(spark, sf):
    return lid.line_table(text.normalise(read_table(spark, sf, "documents")))


def w03_doc_dictionary(spark, sf):
    mix = _mix(spark, sf)
    return mix.select("doc_id", "class", F.explode("kept").alias("label", "bytes"), "shares").select("doc_id", "class", "label", "bytes", F.col("shares")[F.col("label")].cast("double").alias("share"))


def w03b_renormalised(spark, sf):
    """Shares of what is kept instead of all bytes."""
    return _mix(spark, sf, renorm=True).select("doc_id", F.explode("shares").alias("label", "share")).select("doc_id", "label", F.col("share").cast("double").alias("share"))


def w04_language_table(spark, sf):
    return compose.language_table(_mix(spark, sf))


def w04b_monolingual(spark, sf):
    return compose.monolingual_share(_mix(spark, sf))


def w05_residuals(spark, sf):
    return compose.residual(_mix(spark, sf))


def w06_samples20(spark, sf):
    kinds = _mix(spark, sf).where("class_kind <> 'mono'").select("doc_id", "class_kind", "class")
    return compose.sample(kinds, "class_kind")


def w07_pairs(spark, sf):
    return compose.combinations(_mix(spark, sf))


def w08_bands(spark, sf):
    return compose.bands(_mix(spark, sf), (100, 500, 1000))


def w08b_suspect_pairs(spark, sf):
    return compose.suspect_pairs(_mix(spark, sf), 0.35).select("doc_id", "class", "total_bytes")


def w08c_parallel(spark, sf):
    return compose.parallel_candidates(_mix(spark, sf), 0.3).select("doc_id", "total_bytes")


def w09_select80(spark, sf):
    return select.selected(_mix(spark, sf)).select("doc_id", "lang", "part", "total_bytes")


def w10_sweep(spark, sf):
    return select.sweep(_mix(spark, sf))


def w11_loss(spark, sf):
    mix = _mix(spark, sf)
    parts = [select.loss(mix, base=b).withColumn("base", F.lit(b)) for b in ("any", "dominant", "mono")]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def w11b_coverage(spark, sf):
    return select.coverage(_mix(spark, sf))


def w12_noise(spark, sf):
    return select.noise(_mix(spark, sf))


def w12b_overstrict(spark, sf):
    return select.overstrict(_mix(spark, sf))


def w12c_borderline(spark, sf):
    return select.borderline(_mix(spark, sf), within=5)


def w42_lid_hashed(spark, sf):
    docs = read_table(spark, sf, "documents")
    labels = lid.label_hashed(docs, lid.fit_profile(docs))
    return labels.groupBy("lang", "label").agg(F.count(F.lit(1)).alias("lines"), F.sum("bytes").alias("bytes"))


def w42b_lid_profile_join(spark, sf):
    docs = read_table(spark, sf, "documents")
    labels = lid.label_by_join(docs, lid.fit_profile(docs))
    return labels.groupBy("label").agg(F.count(F.lit(1)).alias("lines"), F.sum("bytes").alias("bytes"))


def w42c_lid_profile_table(spark, sf):
    docs = read_table(spark, sf, "documents")
    labels = lid.label_by_table(docs, lid.fit_profile(docs))
    return labels.groupBy("label").agg(F.count(F.lit(1)).alias("lines"), F.sum("bytes").alias("bytes"))


def w43_lid_confusion(spark, sf):
    return lid.confusion(_mix(spark, sf, keep=("lang",)))


def w43b_whole_document(spark, sf):
    return lid.whole_document_label(read_table(spark, sf, "documents")).groupBy("lang", "label").agg(F.count(F.lit(1)).alias("docs"))


ABLATIONS = {"cleaning off": {"mode": "off"}, "deleting": {"mode": "delete"}, "no short rule": {"max_short": -1}, "no unknown rule": {"min_p": (0, 1)}, "floor": {"policy": "floor"}, "to a fixpoint": {"rounds": "fixpoint"}, "newlines": {"brk": "newline"}}


def w43c_ablations(spark, sf):
    """Classes with cleaning, the short rule, the unknown rule or the adaptive floor changed."""
    mixes = lid.ablations(text.normalise(read_table(spark, sf, "documents")), ABLATIONS)
    return mixes.groupBy("class_kind", "variant").agg(F.count(F.lit(1)).alias("docs")).select("class_kind", "docs", "variant")


QUERIES = {k: v for k, v in globals().items() if k[0] == "w" and k[1:3].isdigit()}

_HTML = r"""
        regexp_replace(regexp_replace(regexp_replace(html, '(?is)<!--.*?-->|<script\b.*?</script>|<style\b.*?</style>|<head\b.*?</head>|<nav\b.*?</nav>', ' ', 'g'),
            '(?i)<(?:br|/?(?:p|div|li|ul|ol|h[1-6]|tr|table|article|section|footer|header))\b[^>]*>', chr(10), 'g'), '<[^>]*>', '', 'g')"""
_ENTITIES = "replace(replace(replace(replace(replace(replace(replace(replace({}, '&lt;', '<'), '&gt;', '>'), '&quot;', '\"'), '&#39;', ''''), '&nbsp;', ' '), '&copy;', '©'), '&middot;', '·'), '&amp;', '&')"
HTML_TEXT = rf"regexp_replace(regexp_replace(regexp_replace({_ENTITIES.format(_HTML)}, '[ \t]+', ' ', 'g'), ' ?\n[ \n]*', chr(10), 'g'), '^[ \n]+|[ \n]+$', '', 'g')"
_GRID = "(VALUES " + ", ".join(f"({t})" for t in select.GRID) + ") g(percent)"
_LOSS = """SELECT lang, '{0}' AS base, count(*) AS base_files, count(*) FILTER (ok) AS kept_files, sum(total_bytes)::BIGINT AS base_bytes, coalesce(sum(total_bytes) FILTER (ok), 0)::BIGINT AS kept_bytes,
    round(100 - 100 * (count(*) FILTER (ok))::DOUBLE / count(*), 4) AS files_lost, round(100 - 100 * coalesce(sum(total_bytes) FILTER (ok), 0)::DOUBLE / sum(total_bytes), 4) AS bytes_lost
    FROM (SELECT *, 100 * part >= 80 * total_bytes AS ok FROM by_language WHERE {1}) GROUP BY lang"""



def _profile_sql(k: int = 4000, sizes: tuple[int, ...] = (1, 2, 3)) -> str:
    grams = " UNION ALL ".join(f"SELECT doc_id, lang, line_no, unnest(list_transform(range(1, length(w) - {n} + 2), lambda i: substr(w, i, {n}))) AS gram FROM words WHERE length(w) >= {n}" for n in sizes)
    langs = ", ".join(f"('{x}')" for x in lid.LANGUAGES)
    sums = ", ".join(f"sum(weight) FILTER (lang = '{x}') AS s_{x}" for x in lid.LANGUAGES)
    top = f"greatest({', '.join(f's_{x}' for x in lid.LANGUAGES)})"
    best = " ".join(f"WHEN s_{x} = {top} THEN '{x}'" for x in lid.LANGUAGES)
    return rf"""WITH {lines_sql(text="text")},
        lines AS (SELECT c.doc_id, d.lang, c.line_no, c.bytes, lower(c.clean) AS clean, length(c.clean) <= 10 AS short FROM clean_lines c JOIN (SELECT doc_id, lang FROM documents) d USING (doc_id)),
        words AS (SELECT doc_id, lang, line_no, '_' || unnest(string_split(clean, ' ')) || '_' AS w FROM lines WHERE NOT short),
        grams AS ({grams}),
        counts AS (SELECT gram, lang, count(*) AS n FROM grams GROUP BY ALL),
        top AS (SELECT gram FROM counts GROUP BY gram ORDER BY sum(n) DESC, gram LIMIT {k}),
        counted AS (SELECT gram, x.lang, coalesce(n, 0) AS n FROM top CROSS JOIN (VALUES {langs}) x(lang) LEFT JOIN counts USING (gram, lang)),
        totals AS (SELECT lang, sum(n) + 0.5::DOUBLE * {k} AS total FROM counted GROUP BY lang),
        profile AS (SELECT gram, lang, round(1000 * ln((n + 0.5::DOUBLE) / total))::BIGINT AS weight FROM counted JOIN totals USING (lang)),
        scored AS (SELECT doc_id, line_no, {sums} FROM (SELECT doc_id, line_no, gram FROM grams) JOIN profile USING (gram) GROUP BY ALL),
        labelled AS (SELECT CASE WHEN short THEN 'short' WHEN s_{lid.LANGUAGES[0]} IS NULL THEN 'unknown' {best} END AS label, bytes FROM lines LEFT JOIN scored USING (doc_id, line_no))
        SELECT label, count(*) AS lines, sum(bytes)::BIGINT AS bytes FROM labelled GROUP BY label"""


ORACLE_SQL = {
    "w01_census": rf"""
        WITH f AS (SELECT 'html' AS kind, {HTML_TEXT} AS text FROM pages UNION ALL SELECT 'pdf', text FROM documents)
        SELECT kind, count(*) AS files, count(*) FILTER (text IS NULL OR regexp_replace(text, '[\x00-\x20\x7F]+', '', 'g') = '') AS excluded, sum(strlen(coalesce(text, '')))::BIGINT AS bytes FROM f GROUP BY kind""",
    "w01c_extracted_text": f"SELECT page_id, {HTML_TEXT} AS text FROM pages",
    "w01d_one_word_lines": r"""
        WITH l AS (SELECT doc_id, list_filter(list_transform(regexp_split_to_array(text, '[\x00-\x1F\x7F]'), lambda x: trim(x)), lambda x: x <> '') AS a,
            list_filter(list_transform(regexp_split_to_array(replace(text, ' ', chr(10)), '[\x00-\x1F\x7F]'), lambda x: trim(x)), lambda x: x <> '') AS b FROM documents)
        SELECT doc_id, len(a) >= 4 AND 2 * len(list_filter(a, lambda x: NOT contains(x, ' '))) >= len(a) AS as_is, len(b) >= 4 AND 2 * len(list_filter(b, lambda x: NOT contains(x, ' '))) >= len(b) AS split_up FROM l""",
    "w01e_normalised": f"SELECT doc_id, {NORMAL} AS text FROM documents",
    "w03b_renormalised": f"WITH {mix_sql()} SELECT doc_id, label, round(bytes::DOUBLE / sum(bytes) OVER (PARTITION BY doc_id), 2) AS share FROM kept_labels",
    "w02_line_labels": f"WITH {mix_sql()} SELECT doc_id, line_no, label, hits_top, hits_all, bytes FROM line_labels",
    "w03_doc_dictionary": f"WITH {mix_sql()} SELECT doc_id, class, label, bytes, round(bytes::DOUBLE / total, 2) AS share FROM kept_labels JOIN classes USING (doc_id)",
    "w04_language_table": f"""
        WITH {mix_sql()}, c AS (SELECT class AS language, count(*) AS files FROM mix WHERE class_kind = 'mono' GROUP BY class),
        r AS (SELECT *, row_number() OVER (ORDER BY files DESC, language) AS n FROM c),
        t AS (SELECT language, files FROM r WHERE n <= 4 UNION ALL SELECT 'Other', (SELECT count(*) FROM mix) - (SELECT coalesce(sum(files), 0) FROM r WHERE n <= 4) UNION ALL SELECT 'Total', count(*) FROM mix)
        SELECT language, files::BIGINT AS files, round(100 * files::DOUBLE / (SELECT count(*) FROM mix), 2) AS percent FROM t WHERE files > 0""",
    "w04b_monolingual": f"WITH {mix_sql()} SELECT count(*) FILTER (class_kind = 'mono') AS monolingual, count(*) AS files, round((count(*) FILTER (class_kind = 'mono'))::DOUBLE / count(*), 6) AS share FROM mix",
    "w05_residuals": f"WITH {mix_sql()} SELECT count(*) FILTER (total_bytes > 0 AND 2 * b_unknown >= total_bytes) AS half_unknown, count(*) FILTER (total_bytes > 0 AND 2 * b_short >= total_bytes) AS half_short, count(*) FILTER (total_bytes = 0) AS no_bytes FROM mix",
    "w06_samples20": f"""
        WITH {mix_sql()}, r AS (SELECT doc_id, class_kind, class, row_number() OVER (PARTITION BY class_kind ORDER BY md5('s' || doc_id), doc_id)::INTEGER AS nth FROM mix WHERE class_kind <> 'mono')
        SELECT * FROM r WHERE nth <= 20""",
    "w07_pairs": f"WITH {mix_sql()} SELECT class, count(*) AS files FROM mix WHERE n_labels >= 2 GROUP BY class",
    "w08_bands": f"WITH {mix_sql()}, c AS (SELECT class AS language, count(*) AS files FROM mix WHERE class_kind = 'mono' GROUP BY class) SELECT language, files, (files >= 100)::INTEGER + (files >= 500)::INTEGER + (files >= 1000)::INTEGER AS band FROM c",
    "w08b_suspect_pairs": f"""
        WITH {mix_sql()}, k AS (SELECT doc_id, min(bytes) AS low, count(*) FILTER (label IN ('short', 'unknown')) AS special, count(*) AS n FROM kept_labels GROUP BY doc_id)
        SELECT doc_id, class, total_bytes FROM mix JOIN k USING (doc_id) WHERE n = 2 AND special = 0 AND low <= 0.35 * total_bytes""",
    "w08c_parallel": f"WITH {mix_sql()} {by_language_sql()} SELECT doc_id, any_value(total_bytes) AS total_bytes FROM by_language WHERE part >= 0.3 * total_bytes GROUP BY doc_id HAVING count(*) = 2",
    "w09_select80": f"WITH {mix_sql()} {by_language_sql()} SELECT doc_id, lang, part, total_bytes FROM by_language WHERE 100 * part >= 80 * total_bytes",
    "w10_sweep": f"WITH {mix_sql()} {by_language_sql()} SELECT percent, lang, count(*) AS files, sum(total_bytes)::BIGINT AS kept_bytes FROM by_language, {_GRID} WHERE 100 * part >= percent * total_bytes GROUP BY percent, lang",
    "w11_loss": f"WITH {mix_sql()} {by_language_sql()} {_LOSS.format('any', 'true')} UNION ALL {_LOSS.format('dominant', 'dominant')} UNION ALL {_LOSS.format('mono', 'mono')}",
    "w11b_coverage": f"""
        WITH {mix_sql()} {by_language_sql()}
        SELECT count(*) FILTER (100 * part >= 80 * total_bytes) AS kept, count(*) AS available, round((count(*) FILTER (100 * part >= 80 * total_bytes))::DOUBLE / count(*), 6) AS coverage FROM by_language WHERE dominant AND lang IN ('en', 'es', 'fr')""",
    "w12_noise": f"""
        WITH {mix_sql()} {by_language_sql()}
        SELECT percent, lang, sum(total_bytes)::BIGINT AS kept_bytes, sum(total_bytes - part)::BIGINT AS other_bytes, count(*) FILTER (n_labels >= 2) AS mixed_files, round(sum(total_bytes - part)::DOUBLE / sum(total_bytes), 6) AS noise
        FROM by_language, (VALUES (40), (60), (80), (95)) g(percent) WHERE 100 * part >= percent * total_bytes GROUP BY percent, lang""",
    "w12b_overstrict": f"WITH {mix_sql()} {by_language_sql()} SELECT lang, count(*) AS files, sum(total_bytes)::BIGINT AS bytes FROM by_language WHERE dominant AND 100 * part < 95 * total_bytes AND 2 * soft >= total_bytes - part GROUP BY lang",
    "w12c_borderline": f"""
        WITH {mix_sql()} {by_language_sql()}
        SELECT doc_id, lang, part, total_bytes, round((100 * part - 80 * total_bytes)::DOUBLE / total_bytes, 6) AS over FROM by_language
        WHERE 100 * part - 80 * total_bytes BETWEEN 0 AND 5 * total_bytes ORDER BY over, doc_id LIMIT 20""",
    "w42b_lid_profile_join": _profile_sql(),
    "w42c_lid_profile_table": _profile_sql(),
    "w43b_whole_document": rf"""WITH flat_docs AS (SELECT doc_id, lang, regexp_replace(text, '[\x00-\x1F\x7F]', ' ', 'g') AS text FROM documents), {lines_sql("flat_docs", text="text")}
        SELECT lang, label, count(*) AS docs FROM line_labels JOIN (SELECT doc_id, lang FROM documents) USING (doc_id) GROUP BY lang, label""",
    "w43c_ablations": " UNION ALL ".join(f"(WITH {mix_sql(**(rules if rules.get('rounds') != 'fixpoint' else {'rounds': 5}))} SELECT class_kind, count(*) AS docs, '{name}' AS variant FROM mix GROUP BY class_kind)" for name, rules in ABLATIONS.items()),
    "w43_lid_confusion": f"WITH {mix_sql()} SELECT lang, class, count(*) AS docs FROM mix JOIN (SELECT doc_id, lang FROM documents) USING (doc_id) GROUP BY lang, class",
}
