"""Queries of the surrounding operators: SQL over views, range and salted joins, sketches, pivots."""

from __future__ import annotations

from pyspark.sql import functions as F

from corpuslab import sql
from corpuslab.operators import annotate, joins
from corpuslab.plans.compiled import meta_sql
from corpuslab.plans.oracle_parts import by_language_sql, mix_sql
from corpuslab.storage import read_table


def x01_sql_selection(spark, sf):
    sql.register(spark, sf)
    return spark.sql("SELECT doc_id, total_bytes FROM docmix WHERE share_passes(label_bytes[:lang], total_bytes, :percent)", args={"lang": "fr", "percent": 80})


def x02_sql_lateral_tokens(spark, sf):
    sql.register(spark, sf)
    return spark.sql("SELECT item_id, count(*) AS tokens FROM benchmark, LATERAL tokenise(text) GROUP BY item_id")


def x03_range_join(spark, sf):
    """Orders in reporting periods of 45 days that overlap by 15."""
    days = read_table(spark, sf, "orders").select("o_orderkey", F.datediff(F.col("o_orderdate").cast("date"), F.lit("1995-01-01").cast("date")).alias("day"))
    periods = spark.range(60).select(F.col("id").alias("period"), (F.col("id") * 30).alias("from_day"), (F.col("id") * 30 + 45).alias("to_day"))
    return joins.range_join(days, periods, "day", "from_day", "to_day", 30).groupBy("period").agg(F.count(F.lit(1)).alias("orders"))


def x04_salted_join(spark, sf):
    docs, orders = read_table(spark, sf, "documents").select("doc_id", "source"), read_table(spark, sf, "documents").groupBy("source").agg(F.count(F.lit(1)).alias("of_source"))
    return joins.salted_join(docs, orders, "source", 8)


def x05_pivot(spark, sf):
    return read_table(spark, sf, "documents").groupBy("source").pivot("lang", ["de", "en", "es", "fr"]).agg(F.count(F.lit(1))).fillna(0)


def x06_quantiles(spark, sf):
    return read_table(spark, sf, "documents").groupBy("lang").agg(F.percentile(F.length("text"), 0.5).alias("median"), F.max(F.length("text")).alias("longest"), F.min_by("doc_id", F.struct(F.length("text"), "doc_id")).alias("shortest_id"))


def x07_set_operations(spark, sf):
    unlabelled = read_table(spark, sf, "documents").select("doc_id").exceptAll(read_table(spark, sf, "labels").select("doc_id"))
    return unlabelled.intersect(read_table(spark, sf, "orders").select(F.col("o_orderkey").alias("doc_id")))


def x08_rank_functions(spark, sf):
    from pyspark.sql import Window

    w = Window.partitionBy("lang").orderBy(F.desc(F.length("text")), "doc_id")
    return read_table(spark, sf, "documents").select("doc_id", "lang", F.dense_rank().over(w).alias("place"), F.ntile(4).over(w).alias("quarter"))


def x09_json(spark, sf):
    events = read_table(spark, sf, "events").select("event_type", F.from_json("props", "k long").alias("p"), F.variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))
    return events.groupBy("event_type").agg(F.sum("p.k").alias("by_schema"), F.sum("k").alias("by_variant"))


def x10_multi_valued(spark, sf):
    sql.register(spark, sf)
    return spark.sql("SELECT country_of, count(*) AS docs FROM doc_meta LATERAL VIEW explode(countries) c AS country_of WHERE lang = 'en' GROUP BY country_of")


QUERIES = {k: v for k, v in globals().items() if k[0] == "x" and k[1:3].isdigit()}

ORACLE_SQL = {
    "x01_sql_selection": f"WITH {mix_sql()} {by_language_sql()} SELECT doc_id, total_bytes FROM by_language WHERE lang = 'fr' AND 100 * part >= 80 * total_bytes",
    "x02_sql_lateral_tokens": f"SELECT item_id, len(regexp_extract_all(text, '{annotate.plain(annotate.TOKEN)}')) AS tokens FROM benchmark WHERE len(regexp_extract_all(text, '{annotate.plain(annotate.TOKEN)}')) > 0".replace("['’]", "[''’]").replace("[-'’]", "[-''’]"),
    "x03_range_join": "WITH d AS (SELECT o_orderkey, date_diff('day', DATE '1995-01-01', o_orderdate::DATE) AS day FROM orders), p AS (SELECT range AS period FROM range(60)) SELECT period, count(*) AS orders FROM d JOIN p ON day >= period * 30 AND day < period * 30 + 45 GROUP BY period",
    "x04_salted_join": "SELECT source, doc_id, count(*) OVER (PARTITION BY source) AS of_source FROM documents",
    "x05_pivot": "SELECT source, " + ", ".join(f"count(*) FILTER (lang = '{k}') AS {k}" for k in ("de", "en", "es", "fr")) + " FROM documents GROUP BY source",
    "x06_quantiles": "SELECT lang, quantile_cont(length(text), 0.5) AS median, max(length(text)) AS longest, arg_min(doc_id, length(text) * 1000000000 + doc_id) AS shortest_id FROM documents GROUP BY lang",
    "x07_set_operations": "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels WHERE doc_id IS NOT NULL) AND doc_id IN (SELECT o_orderkey FROM orders)",
    "x08_rank_functions": "WITH r AS (SELECT doc_id, lang, dense_rank() OVER w AS place, ntile(4) OVER w AS quarter FROM documents WINDOW w AS (PARTITION BY lang ORDER BY length(text) DESC, doc_id)) SELECT doc_id, lang, place::INTEGER AS place, quarter::INTEGER AS quarter FROM r",
    "x09_json": "SELECT event_type, sum(json_extract(props, '$.k')::BIGINT)::BIGINT AS by_schema, sum(json_extract(props, '$.k')::BIGINT)::BIGINT AS by_variant FROM events GROUP BY event_type",
    "x10_multi_valued": f"WITH {meta_sql()}, u AS (SELECT unnest(string_split(countries, '|')) AS country_of FROM meta WHERE lang = 'en') SELECT country_of, count(*) AS docs FROM u GROUP BY country_of",
}
