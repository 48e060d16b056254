"""A corpus-cleaning pipeline: run() takes the documents table through STAGES.

Each stage is given all that its predecessor kept, written as Parquet and read again, so that a
lost executor costs no more than the stage it was in. All but the last return the columns of
documents; the last returns packed pieces, a row each.

Defined cases, of all stages: an empty table gives an empty one; other columns stay as they are. By stage:

* quality: null and empty texts have the score of no words; without labels of both kinds one score holds
  for all, the smoothed share of label 1, and all stay or go. Null ids teach nothing and are scored.
* exact dedup: null text is empty; texts that differ in white space only are equal, and the longest, then
  the least id, stays; rows without an id stay, and rows that share an id stay or go together.
* near dedup: rows with a null id stay; texts without words count as alike.
* mixing: null sources are a source, the last; null ids share one draw; texts without words have size 0.
* packing: null text is the end id alone; a text of any length is cut into pieces.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from corpuslab.llm import exact_dedup, mixing, near_dedup, packing, quality
from corpuslab.storage import read_table, stage


def keep_good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier scores 0.5 or more. It is fitted on labelled documents
    that reach this stage, but for its held-out third."""
    return quality.keep_good(docs, quality.fit(docs, read_table(spark, sf_dir, "labels")))


def drop_exact_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.keep_first(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: five words a shingle, similarity 0.8 or more."""
    return near_dedup.keep_one(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mixed_documents(docs)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("quality classifier", keep_good_quality),
    ("exact dedup", drop_exact_copies),
    ("SimHash near-dedup", drop_near_copies),
    ("mixing sources to target weights", mix_sources),
    ("best-fit packing", pack_sequences),
]

#: The classifier, SimHash of five-word shingles and the tokenizer have no form in SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    for k, (name, step) in enumerate(STAGES):
        docs = step(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = stage(docs, f"stage{k + 1}")
    return docs
