"""Tables that many workloads read: compiled once a session and data folder, then only read."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corpuslab.operators import annotate, corpus
from corpuslab.storage import new_path, read_table

_MADE: dict[tuple[str, str, str], str] = {}


def once(spark: SparkSession, sf: str, name: str, make: Callable[[], DataFrame], write: Callable[[DataFrame, str], object] | None = None) -> DataFrame:
    """What make() gives, written to the shared folder at the first call of a session."""
    key = (spark.sparkContext.applicationId, sf, name)
    if key not in _MADE:
        path = new_path(spark, name)
        write(make(), path) if write else make().write.parquet(path)
        _MADE[key] = path
    return spark.read.parquet(_MADE[key])


def corpora(spark: SparkSession, sf: str) -> DataFrame:
    """(corpus, doc_id, lang, text): the documents by language and the small older corpus."""
    new = read_table(spark, sf, "documents").select(F.col("lang").alias("corpus"), "doc_id", "lang", "text")
    old = read_table(spark, sf, "benchmark").select(F.lit("legacy").alias("corpus"), F.col("item_id").alias("doc_id"), F.lit("en").alias("lang"), "text")
    return new.unionByName(old)


def compiled(spark: SparkSession, sf: str) -> DataFrame:
    """Annotated sentences of all corpora, a folder a corpus and language."""
    return once(spark, sf, "compiled", lambda: annotate.annotated_sentences(corpora(spark, sf), ("corpus",)), corpus.build)


def documents(spark: SparkSession, sf: str) -> DataFrame:
    """Annotated sentences of the documents."""
    return compiled(spark, sf).where(F.coalesce(F.col("corpus") != "legacy", F.lit(True))).drop("corpus")


def lexicon(spark: SparkSession, sf: str) -> DataFrame:
    return once(spark, sf, "lexicon", lambda: corpus.lexicon(documents(spark, sf)))


def index(spark: SparkSession, sf: str) -> DataFrame:
    """Postings of lemmas, ordered by them so that a look-up skips most of the files."""
    return once(spark, sf, "index", lambda: corpus.index(documents(spark, sf)).repartitionByRange("value", "chunk").sortWithinPartitions("value", "chunk"))
