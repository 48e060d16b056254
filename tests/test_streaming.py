import json

from pyspark.sql import functions as F

from corpuslab.functions import lid
from corpuslab.operators import compose
from corpuslab.plans import streams
from corpuslab.sources.reportfeed import ReportFeed
from corpuslab.streaming import refresh


def test_revisions_replace_what_they_revise(spark):
    counts = refresh.Counts(spark, lambda d: d.select("doc_id", F.col("lang").alias("label"), F.octet_length("text").cast("long").alias("bytes")))
    batch = lambda *rows: spark.createDataFrame(rows, "doc_id long, lang string, text string")
    counts.apply(batch((1, "en", "aaaa"), (2, "en", "bb")), 0)
    first = dict(counts.versions)
    counts.apply(batch((1, "fr", "ccc")), 1)
    counts.apply(batch((1, "fr", "ccc")), 1)
    assert sorted(counts.versions.values()) == [0, 1] and first.keys() == counts.versions.keys()  # the other bucket stays
    counts.apply(spark.createDataFrame([], "doc_id long, lang string, text string"), 2)
    assert {r.label: (r.files, r.bytes) for r in counts.table().collect()} == {"en": (1, 2), "fr": (1, 3)}


def test_as_of(spark):
    facts = spark.createDataFrame([(1, "2024-01-05", "f"), (1, "2023-12-01", "g"), (2, "2024-01-05", "h")], "doc_id long, ts string, name string").withColumn("ts", F.to_timestamp("ts"))
    revisions = spark.createDataFrame([(1, "2024-01-01", "r1"), (1, "2024-01-09", "r2")], "doc_id long, rev_ts string, version string").withColumn("rev_ts", F.to_timestamp("rev_ts"))
    assert {r.name: r.version for r in refresh.as_of(facts, revisions).collect()} == {"f": "r1", "g": None, "h": None}


def test_paged_reports_in_batch_and_stream(spark, tmp_path):
    for page in range(3):
        rows = [{"id": page * 10 + k, "title": f"t{k}", "lang": "en", "body": "the of and", "countries": ["A"]} for k in range(4)]
        (tmp_path / f"page{page}.json").write_text(json.dumps({"data": rows}))
    spark.dataSource.register(ReportFeed)
    assert spark.read.format("reportfeed").option("path", str(tmp_path)).load().count() == 12
    stream = spark.readStream.format("reportfeed").option("path", str(tmp_path)).load()
    assert refresh.drained(stream.select("report_id", "countries")).count() == 12


def test_streamed_and_batch_dictionaries_agree(spark):
    sf = "/root/testdata/sf0.001"
    batch = lid.doc_mix(spark.read.parquet(f"{sf}/documents.parquet")).select("doc_id", "class", "total_bytes")
    stream = refresh.drained(lid.doc_mix(refresh.file_stream(spark, sf, "documents", refresh.DOCS)).select("doc_id", "class", "total_bytes"))
    assert sorted(map(tuple, batch.collect())) == sorted(map(tuple, stream.collect()))


def test_a_table_of_many_files_is_a_stream(spark, tmp_path):
    docs, sf = spark.read.parquet("/root/testdata/sf0.001/documents.parquet"), str(tmp_path)
    docs.repartition(3).write.parquet(f"{sf}/documents.parquet")
    docs.limit(5).write.parquet(f"{sf}/other/documents.parquet")
    assert refresh.file_stream(spark, sf, "documents", refresh.DOCS).isStreaming
    one, many = ([sorted(map(tuple, streams.QUERIES[name](spark, d).collect())) for name in ("s09_incremental_table1", "s10_incremental_sizes")] for d in ("/root/testdata/sf0.001", sf))
    assert one[0] == many[0] != [] and [lang for lang, _ in one[1]] == [lang for lang, _ in many[1]] != []
    assert all(abs(x - y) < 0.03 * x for (_, x), (_, y) in zip(one[1], many[1]))  # sketches, merged in another order


def test_classes_are_counted_without_a_row_a_document(spark):
    counts = spark.createDataFrame([("en", "mono", 3_000_000_000), ("de", "mono", 2), ("de+en", "combo", 1)], "class string, class_kind string, n long")
    got = {r.language: r.files for r in compose.language_table(counts, files=F.sum("n")).collect()}
    assert got == {"en": 3_000_000_000, "de": 2, "Other": 1, "Total": 3_000_000_003}
