"""Compiled corpora: token tables, sizes, indexes and subcorpora."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from corpuslab.operators.annotate import IS_WORD, words_of

CHUNK_DOCS = 4096
ROW_DOCS = 32  # whose places one row of postings holds: readers and writers hold thousands of rows at a time


def build(rows: DataFrame, path: str, by: tuple[str, ...] = ("corpus", "lang")) -> DataFrame:
    """Writes annotated sentences, a folder a corpus and language, documents in order within each file.
    No shuffle: files follow the input's."""
    rows.sortWithinPartitions(*by, "doc_id", "sent_id").write.partitionBy(*by).parquet(path)
    return open_corpus(rows.sparkSession, path)


def open_corpus(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(path)


def subcorpus(corpus: DataFrame, condition: Column | str) -> DataFrame:
    """By partition columns it is pruned; by metadata, join first."""
    return corpus.where(condition)


def doc_sizes(files: DataFrame) -> DataFrame:
    """(report_id, file_id, kind, lang, tokens, word_tokens), counted in the row: no token leaves it."""
    rows = files.select("report_id", "file_id", "kind", "lang", words_of(F.coalesce("text", F.lit("")), F.coalesce("lang", F.lit(""))).alias("w"))
    return rows.select("report_id", "file_id", "kind", "lang", F.size("w").cast("long").alias("tokens"), F.size(F.filter("w", lambda w: w.rlike(IS_WORD))).cast("long").alias("word_tokens"))


def sizes(doc_sizes: DataFrame) -> DataFrame:
    """Documents, word tokens, tokens and the PDF share of tokens by language; the total has the
    plain mean of the shares, and the share of the sums beside it."""
    pdf = F.sum(F.when(F.col("kind") == "pdf", F.col("tokens")).otherwise(0))
    by = doc_sizes.groupBy("lang").agg(F.count(F.lit(1)).alias("docs"), F.sum("word_tokens").alias("word_tokens"), F.sum("tokens").alias("tokens"), pdf.alias("pdf"))
    by = by.withColumn("share", F.when(F.col("tokens") > 0, 100 * F.col("pdf") / F.col("tokens")))
    total = by.agg(F.lit("Total").alias("lang"), *[F.sum(c).alias(c) for c in ("docs", "word_tokens", "tokens", "pdf")], F.avg("share").alias("share"))
    both = by.unionByName(total)
    return both.select("lang", "docs", "word_tokens", "tokens", F.round("share", 4).alias("pdf_share"), F.round(100 * F.col("pdf") / F.col("tokens"), 4).alias("weighted_pdf_share"))


def distinct_types(tokens: DataFrame, exact: bool = True) -> DataFrame:
    form = F.lower("word")
    words = tokens.where(F.col("word").rlike(IS_WORD))
    return words.groupBy("lang").agg((F.countDistinct(form) if exact else F.approx_count_distinct(form, 0.01)).alias("types"))


def type_sketches(tokens: DataFrame) -> DataFrame:
    """A mergeable sketch of the forms of each language; union two such tables and merge."""
    return tokens.where(F.col("word").rlike(IS_WORD)).groupBy("lang").agg(F.hll_sketch_agg(F.lower("word"), 14).alias("sketch"))


def merged_types(sketches: DataFrame) -> DataFrame:
    return sketches.groupBy("lang").agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("types"))


def lexicon(rows: DataFrame, attr: str = "lemma") -> DataFrame:
    """(attr, lang, value, freq, docs) of annotated sentences."""
    per_doc = rows.select("lang", "doc_id", F.explode(f"{attr}s").alias("value")).groupBy("lang", "value", "doc_id").agg(F.count(F.lit(1)).alias("n"))
    return per_doc.groupBy(F.lit(attr).alias("attr"), "lang", "value").agg(F.sum("n").alias("freq"), F.count(F.lit(1)).alias("docs"))


def index(rows: DataFrame, attr: str = "lemma", chunk: int = CHUNK_DOCS) -> DataFrame:
    """Postings (attr, value, chunk, n, hits) of annotated sentences: a value's places, n of them, within
    ROW_DOCS document ids of a chunk, so that the row of a frequent word has a bound."""
    places = rows.select("doc_id", "sent_id", "first_pos", F.posexplode(f"{attr}s").alias("nth", "value"))
    hit = F.struct("doc_id", "sent_id", (F.col("first_pos") + F.col("nth")).alias("pos"))
    within = [F.floor(F.col("doc_id") / k).alias(name) for name, k in (("chunk", chunk), ("_row", ROW_DOCS))]
    rows = places.groupBy(F.lit(attr).alias("attr"), "value", *within).agg(F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_list(hit)).alias("hits"))
    return rows.drop("_row")
