"""Parts of the SQL that DuckDB runs against the workloads."""

from __future__ import annotations

from corpuslab.functions.lid import FUNCTION_WORDS, LABELS, LANGUAGES


def quoted(words) -> str:
    return ", ".join("'" + w.replace("'", "''") + "'" for w in words)


#: What text.normalise() does.
NORMAL = r"nfc_normalize(regexp_replace(replace(regexp_replace(text, '\r\n?', chr(10), 'g'), chr(160), ' '), '[\x{200B}\x{200C}\x{200D}\x{2060}\x{FEFF}]', '', 'g'))"


def lines_sql(table: str = "documents", key: str = "doc_id", mode: str = "space", min_p: tuple[int, int] = (3, 5), max_short: int = 10, brk: str = "control", text: str = NORMAL) -> str:
    """WITH parts raw_lines, line_labels: (doc_id, line_no, label, hits_top, hits_all, bytes)."""
    hits = ", ".join(f"len(list_filter(string_split(clean, ' '), lambda w: w IN ({quoted(FUNCTION_WORDS[k])}))) AS h_{k}" for k in LANGUAGES)
    best = " ".join(f"WHEN h_{k} = hits_top THEN '{k}'" for k in LANGUAGES)
    breaks = r"[\x00-\x1F\x7F]" if brk == "control" else r"\r\n|\r|\n"
    bare = "raw" if mode == "off" else rf"trim(regexp_replace(regexp_replace(raw, '[\p{{S}}\p{{P}}]', '{' ' if mode == 'space' else ''}', 'g'), ' +', ' ', 'g'))"
    clean = "bare" if mode == "off" else r"CASE WHEN regexp_matches(bare, '\p{Lu}') AND NOT regexp_matches(bare, '\p{Ll}') THEN lower(bare) ELSE bare END"
    return rf"""
        split_text AS (SELECT {key} AS doc_id, regexp_split_to_array({text}, '{breaks}') AS parts FROM {table}),
        raw_lines AS (SELECT doc_id, unnest(generate_series(1, len(parts))) - 1 AS line_no, unnest(parts) AS raw FROM split_text),
        bare_lines AS (SELECT *, {bare} AS bare FROM raw_lines),
        clean_lines AS (SELECT doc_id, line_no, strlen(raw)::BIGINT AS bytes, {clean} AS clean FROM bare_lines),
        hit_lines AS (SELECT doc_id, line_no, bytes, clean, {hits} FROM clean_lines),
        top_lines AS (SELECT *, greatest({", ".join(f"h_{k}" for k in LANGUAGES)})::INTEGER AS hits_top, ({" + ".join(f"h_{k}" for k in LANGUAGES)})::INTEGER AS hits_all FROM hit_lines),
        line_labels AS (SELECT doc_id, line_no::INTEGER AS line_no, hits_top, hits_all, bytes,
            CASE WHEN length(clean) <= {max_short} THEN 'short' WHEN hits_all = 0 OR {min_p[1]} * hits_top < {min_p[0]} * hits_all THEN 'unknown' {best} END AS label FROM top_lines)"""


def mix_sql(table: str = "documents", policy: str = "adaptive", rounds: int = 1, **rules) -> str:
    """Adds label_bytes, kept_labels (long) and mix: (doc_id, total_bytes, n_labels, class, class_kind, b_<label>)."""
    sums = ", ".join(f"coalesce(sum(bytes) FILTER (label = '{k}'), 0)::BIGINT AS b_{k}" for k in LABELS)
    enough = "bytes * (n + 1) >= total" if policy == "adaptive" else "bytes >= 0.05::DOUBLE * total"
    kept = "SELECT doc_id, label, bytes, total FROM label_totals"
    for _ in range(rounds):
        kept = f"SELECT doc_id, label, bytes, total FROM (SELECT *, count(*) OVER (PARTITION BY doc_id) AS n FROM ({kept})) WHERE {enough}"
    return (
        lines_sql(table, **rules)
        + rf""",
        label_bytes AS (SELECT doc_id, label, sum(bytes)::BIGINT AS bytes FROM line_labels GROUP BY ALL HAVING sum(bytes) > 0),
        doc_bytes AS (SELECT doc_id, {sums}, sum(bytes)::BIGINT AS total_bytes FROM line_labels GROUP BY doc_id),
        label_totals AS (SELECT doc_id, label, bytes, sum(bytes) OVER (PARTITION BY doc_id) AS total FROM label_bytes),
        kept_labels AS ({kept}),
        classes AS (SELECT doc_id, string_agg(label, '+' ORDER BY label) AS class, count(*) AS n_labels FROM kept_labels GROUP BY doc_id),
        mix AS (SELECT d.*, coalesce(c.n_labels, 0)::INTEGER AS n_labels, coalesce(c.class, 'none') AS class,
            CASE WHEN c.n_labels IS NULL THEN 'none' WHEN c.n_labels > 1 THEN 'combo' WHEN c.class IN ('short', 'unknown') THEN c.class ELSE 'mono' END AS class_kind
            FROM doc_bytes d LEFT JOIN classes c USING (doc_id))"""
    )


def by_language_sql() -> str:
    most = ", ".join(f"b_{k}" for k in LABELS)
    parts = " UNION ALL ".join(f"SELECT doc_id, '{k}' AS lang, b_{k} AS part, total_bytes, b_{k} = greatest({most}) AS dominant, class = '{k}' AS mono, n_labels, b_unknown + b_short AS soft FROM mix WHERE b_{k} > 0" for k in LANGUAGES)
    return f", by_language AS ({parts})"
