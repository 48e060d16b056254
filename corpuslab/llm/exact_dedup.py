"""Exact duplicates with a heavy-hitter split, in DataFrame functions only.

Texts are equal when they are after every character of ``[\\x20\\x09-\\x0D]`` is deleted.
One scan turns each text into (SHA-256, normalised length, code points), staged on shared
storage; texts are never shuffled. A Misra-Gries-type frequent-items sketch (Spark's
``approx_top_k``, built per partition and merged) names the digests that may hold more than
one row in ``HEAVY_PARTS``; at most ``HEAVY_SLOTS`` of them exist at any data size. Those are
recounted exactly with map-side aggregation, and the verified winners are broadcast, so that
no row of a heavy group is shuffled. All other groups are smaller than 1/HEAVY_PARTS of the
rows and go through one ordinary exchange.

Defined cases: a null text counts as empty; all empty and blank texts form one group. A null
id never wins over a known one. Rows that repeat an id count in ``group_size`` and carry the
flag of that id. An empty table gives an empty result. Other columns are ignored, whatever
their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpuslab.storage import fresh, stage

BLANK = r"[\x20\x09-\x0D]+"
HEAVY_PARTS = 2000
HEAVY_SLOTS = 2048
TRACKED = 16384  # sketch entries; its error is below rows / 4,600


def normalised(text: Column) -> Column:
    return F.regexp_replace(F.coalesce(text, F.lit("")), BLANK, "")


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, digest, norm_len, n_chars) of each row."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.length(text).cast("long").alias("n_chars"), normalised(F.col(text_col)).alias("_norm")).select(
        "doc_id", "n_chars", F.sha2(F.col("_norm"), 256).alias("digest"), F.length("_norm").cast("long").alias("norm_len")
    )


def heavy_digests(rows: DataFrame, total: int) -> DataFrame:
    """At most HEAVY_SLOTS digests, among them each that holds over 1/HEAVY_PARTS of the rows."""
    floor = max(2, total // HEAVY_PARTS)
    top = rows.agg(F.expr(f"approx_top_k(digest, {HEAVY_SLOTS}, {TRACKED})").alias("top"))
    return top.select(F.explode("top").alias("t")).where(F.col("t.count") >= floor).select(F.col("t.item").alias("digest"))


def _best() -> Column:
    return F.struct((-F.col("n_chars")).alias("shorter"), F.col("doc_id").isNull().alias("unknown"), F.col("doc_id").alias("id"))


def duplicate_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256."""
    rows = stage(digests(docs, id_col, text_col), "digests")
    total = rows.count()
    heavy = stage(heavy_digests(rows, total), "heavy")
    in_heavy = rows.join(F.broadcast(heavy), "digest", "left_semi")
    winners = in_heavy.groupBy("digest", "norm_len").agg(F.min(_best()).alias("best"), F.count(F.lit(1)).alias("group_size"))
    hot = rows.join(F.broadcast(stage(winners, "winners")), ["digest", "norm_len"])
    group = Window.partitionBy("digest", "norm_len")
    rest = rows.join(F.broadcast(heavy), "digest", "left_anti").withColumns({"best": F.min(_best()).over(group), "group_size": F.count(F.lit(1)).over(group)})
    return hot.unionByName(rest).select(
        "doc_id", F.col("best.id").alias("keep_id"), "group_size", F.col("doc_id").eqNullSafe(F.col("best.id")).alias("kept"), F.col("digest").alias("text_sha256")
    )


def keep_first(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs that stay, all their columns as they were. Rows without an id stay, and so
    do all rows of an id of which one stays: there is nothing to tell them apart by."""
    name = fresh(docs, "dropped")
    by_id = duplicate_groups(docs, id_col, text_col).where(F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("kept").alias("kept"))
    dropped = by_id.where(~F.col("kept")).select(F.col("doc_id").alias(name))
    return docs.join(dropped, docs[id_col] == F.col(name), "left_anti")
