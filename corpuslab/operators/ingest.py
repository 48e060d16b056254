"""Reports in: census, exclusion, windows of publication."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from corpuslab.functions.text import html_to_text

REPORT = "report_id long, file_id long, title string, text string, lang string, pub_date date, countries array<string>, themes array<string>, _corrupt string"


def read_reports(spark: SparkSession, path: str, fmt: str = "json") -> DataFrame:
    """Report records; broken JSON lines come back with their text in _corrupt."""
    if fmt == "json":
        return spark.read.schema(REPORT).option("columnNameOfCorruptRecord", "_corrupt").json(path)
    if fmt in ("parquet", "orc"):
        return spark.read.format(fmt).load(path)
    if fmt == "text":
        return spark.read.option("wholetext", True).text(path).withColumnRenamed("value", "text")
    return spark.read.format(fmt).load(path)


def in_window(df: DataFrame, start: str, end: str, date_col: str = "pub_date") -> DataFrame:
    """Published from start to end, both included; a plain comparison, so that it is pushed down."""
    return df.where((F.col(date_col) >= F.lit(start).cast("date")) & (F.col(date_col) < F.date_add(F.lit(end).cast("date"), 1)))


def exclusion_reason(text: Column) -> Column:
    return F.when(text.isNull(), "missing").when(F.regexp_replace(text, r"[\x00-\x20\x7F]+", "") == "", "empty")


def exclude_empty(docs: DataFrame, text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(kept, excluded with their reason)."""
    reason = exclusion_reason(F.col(text_col))
    return docs.where(reason.isNull()), docs.where(reason.isNotNull()).withColumn("reason", reason)


def with_file_id(pages: DataFrame, docs: DataFrame) -> DataFrame:
    """HTML pages with file id 0 and text layers of files: (report_id, file_id, kind, text, lang)."""
    html = pages.select(F.col("page_id").alias("report_id"), F.lit(0).cast("long").alias("file_id"), F.lit("html").alias("kind"), html_to_text(F.col("html")).alias("text"), F.regexp_extract("html", r'<html lang="([a-z]+)"', 1).alias("lang"))
    files = docs.select(F.col("doc_id").alias("report_id"), (F.col("doc_id") + 1).alias("file_id"), F.lit("pdf").alias("kind"), "text", "lang")
    return html.unionByName(files)


def census(files: DataFrame) -> DataFrame:
    """Processed and excluded files by kind: (kind, files, excluded, bytes)."""
    out = exclusion_reason(F.col("text")).isNotNull()
    return files.groupBy("kind").agg(F.count(F.lit(1)).alias("files"), F.count_if(out).alias("excluded"), F.sum(F.octet_length(F.coalesce("text", F.lit("")))).alias("bytes"))
