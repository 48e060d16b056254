"""What the physical plans must and must not hold."""

import json
import re

from pyspark.sql import functions as F

from corpuslab import plans, sql
from corpuslab.functions import lid
from corpuslab.operators import annotate, compose, corpus, ingest, joins, query, select
from corpuslab.sources.reportfeed import ReportFeed

SF = "/root/testdata/sf0.001"


def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def test_the_dictionary_is_made_in_the_row(spark):
    plan = sql.explained(lid.doc_mix(docs(spark)))
    assert sql.exchanges(lid.doc_mix(docs(spark))) == 0 and "Generate" not in plan and "Python" not in plan
    assert "ReadSchema: struct<doc_id:bigint,text:string>" in plan


def test_tables_over_dictionaries_take_one_small_exchange(spark):
    mix = lid.doc_mix(docs(spark))
    assert sql.exchanges(select.sweep(mix)) == 1 and sql.exchanges(select.loss(mix)) == 1 and sql.exchanges(compose.bands(mix, (1, 2))) == 1


def test_tokens_are_counted_without_leaving_the_row(spark):
    files = ingest.with_file_id(spark.read.parquet(f"{SF}/pages.parquet"), docs(spark))
    assert sql.exchanges(corpus.doc_sizes(files)) == 0 and "Generate" not in sql.explained(corpus.doc_sizes(files))


def test_filters_reach_the_scan(spark):
    orders = spark.read.parquet(f"{SF}/orders.parquet").withColumn("pub_date", F.col("o_orderdate"))
    plan = sql.explained(ingest.in_window(orders, "1996-01-01", "1996-12-31").select("o_orderkey"))
    assert re.search(r"PushedFilters: \[.*GreaterThanOrEqual\(o_orderdate", plan) and "o_custkey" not in plan.split("ReadSchema")[1].split("\n")[0]


def test_no_pattern_plan_is_a_cartesian_product(spark):
    rows = annotate.annotated_sentences(docs(spark))
    lexicon, index = corpus.lexicon(rows), corpus.index(rows)
    for how in "ABC":
        plan = query.run(rows, "lemma=be tag=DET tag=NOUN", how, lexicon, index)
        assert "Cartesian" not in sql.explained(plan)
        if how != "B":  # no token leaves its row
            assert sql.exchanges(plan) == 0
    assert sql.exchanges(query.kwic(rows, "lemma=be tag=DET tag=NOUN", 3)) == 0


def test_range_and_salted_joins(spark):
    points = spark.range(100).select(F.col("id").alias("p"))
    spans = spark.createDataFrame([(1, 0, 10), (2, 5, 25), (3, 7, 7), (4, 98, 200)], "s int, a long, b long")
    got = {(r.p, r.s) for r in joins.range_join(points, spans, "p", "a", "b", 8).collect()}
    assert got == {(p, s) for p in range(100) for s, a, b in ((1, 0, 10), (2, 5, 25), (4, 98, 200)) if a <= p < b}
    large = spark.range(50).select((F.col("id") % 2).alias("k"), "id")
    small = spark.createDataFrame([(0, "x"), (1, "y")], "k long, v string")
    assert joins.salted_join(large, small, "k", 4).count() == 50


def test_samples_are_the_same_each_time(spark):
    rows = docs(spark).select("doc_id", "lang")
    once, again = (sorted(map(tuple, compose.sample(rows.repartition(n), "lang", 5).collect())) for n in (1, 7))
    assert once == again and len(once) == 20


def test_broken_records_are_kept_apart(spark, tmp_path):
    (tmp_path / "r.json").write_text(json.dumps({"report_id": 1, "title": "t", "countries": ["A", "B"]}) + "\n{broken\n")
    rows = ingest.read_reports(spark, str(tmp_path / "r.json")).collect()
    assert {(r.report_id, r._corrupt) for r in rows} == {(1, None), (None, "{broken")}
    assert ReportFeed.name() == "reportfeed"


def test_bucketed_tables_join_without_a_shuffle(spark):
    for name in ("left_side", "right_side"):
        spark.sql(f"DROP TABLE IF EXISTS {name}")
        docs(spark).select("doc_id", F.length("text").alias(name + "_n")).write.bucketBy(4, "doc_id").sortBy("doc_id").saveAsTable(name)
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        assert sql.exchanges(spark.table("left_side").join(spark.table("right_side"), "doc_id")) == 0
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")


def test_postings_of_a_frequent_word_have_a_bound(spark, tmp_path):
    texts = spark.range(1000).select(F.col("id").alias("doc_id"), F.lit("en").alias("lang"), F.lit("the, the, the").alias("text"))
    rows = corpus.index(annotate.annotated_sentences(texts))
    got = rows.groupBy("value", "chunk").agg(F.max(F.size("hits")).alias("most"), F.sum(F.size("hits")).alias("hits"), F.sum("n").alias("n")).collect()
    assert {(r.value, r.hits, r.n) for r in got} == {("the", 3000, 3000), (",", 2000, 2000)} and all(r.most <= 3 * corpus.ROW_DOCS for r in got)


def test_counting_postings_reads_no_hits(spark):
    assert "hits:array" not in sql.explained(plans.QUERIES["w19e_index"](spark, SF))
