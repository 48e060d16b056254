"""Distributions of text types over corpora, in tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def weights(doc_meta: DataFrame, attr: str, unit: str = "tokens") -> DataFrame:
    """(lang, value, weight, share): tokens of documents that have the value, each value once a
    document; shares are of the corpus, so those of lists may pass 100 %."""
    many = dict(doc_meta.dtypes)[attr].startswith("array")
    amount = F.col("tokens") if unit == "tokens" else F.lit(1).cast("long")
    rows = doc_meta.select("doc_id", "lang", amount.alias("amount"), (F.explode(attr) if many else F.col(attr)).alias("value"))
    by = rows.groupBy("lang", "value").agg(F.sum("amount").alias("weight"))
    whole = doc_meta.groupBy("lang").agg(F.sum(amount).alias("whole"))
    return by.join(F.broadcast(whole), "lang").select("lang", "value", "weight", F.round(100 * F.col("weight") / F.col("whole"), 4).alias("share"))  # a row a language


def top(doc_meta: DataFrame, attrs: tuple[str, ...], k: int = 5) -> DataFrame:
    """(lang, attribute, place, value, weight): all attributes in one pass and one shuffle."""
    kinds = dict(doc_meta.dtypes)
    values = [F.transform(F.col(a) if kinds[a].startswith("array") else F.array(a), _named(a)) for a in attrs]
    rows = doc_meta.select("lang", "tokens", F.explode(F.flatten(F.array(*values))).alias("v"))
    by = rows.groupBy("lang", "v.attribute", "v.value").agg(F.sum("tokens").alias("weight"))
    place = F.row_number().over(Window.partitionBy("lang", "attribute").orderBy(F.desc("weight"), "value"))
    return by.withColumn("place", place).where(F.col("place") <= k).select("lang", "attribute", "place", "value", "weight")


def _named(attribute: str):
    return lambda v: F.struct(F.lit(attribute).alias("attribute"), v.alias("value"))


def timeline(doc_meta: DataFrame) -> DataFrame:
    """Documents and tokens by year and language, with totals of each."""
    return doc_meta.cube("lang", "year").agg(F.count(F.lit(1)).alias("docs"), F.sum("tokens").alias("tokens"), F.grouping_id().alias("level"))
