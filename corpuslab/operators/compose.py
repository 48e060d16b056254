"""What the database is made of, from the dictionaries of its documents (``lid.doc_mix``)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from corpuslab.functions.lid import LANGUAGES


def language_table(mix: DataFrame, named: int = 4, files: Column | None = None) -> DataFrame:
    """Files and per cent for the commonest languages, all else as Other, and the total. A row of mix is a
    file, or as many as files, an aggregate, says."""
    mono = F.col("class_kind") == "mono"
    counts = mix.groupBy(F.when(mono, F.col("class")).alias("language")).agg((F.count(F.lit(1)) if files is None else files).alias("files"))
    rank = F.row_number().over(Window.partitionBy(F.col("language").isNull()).orderBy(F.desc("files"), "language"))  # a row a language
    counts = counts.withColumn("language", F.when(F.col("language").isNotNull() & (rank <= named), F.col("language")).otherwise("Other"))
    table = counts.rollup("language").agg(F.sum("files").alias("files")).withColumn("language", F.coalesce("language", F.lit("Total")))
    total = F.max(F.when(F.col("language") == "Total", F.col("files"))).over(Window.partitionBy())
    return table.withColumn("percent", F.round(100 * F.col("files") / total, 2)).where(F.col("files") > 0)


def monolingual_share(mix: DataFrame) -> DataFrame:
    mono = F.count_if(F.col("class_kind") == "mono")
    return mix.agg(mono.alias("monolingual"), F.count(F.lit(1)).alias("files")).withColumn("share", F.round(F.col("monolingual") / F.col("files"), 6))


def _at_least(label: str, part: int, of: int) -> Column:
    return of * F.coalesce(F.col("label_bytes")[label], F.lit(0)) >= part * F.col("total_bytes")


def residual(mix: DataFrame) -> DataFrame:
    """Documents with half or more of their bytes unknown, or short."""
    some = F.col("total_bytes") > 0
    return mix.agg(F.count_if(some & _at_least("unknown", 1, 2)).alias("half_unknown"), F.count_if(some & _at_least("short", 1, 2)).alias("half_short"), F.count_if(~some).alias("no_bytes"))


def sample(df: DataFrame, by: str, n: int = 20, seed: str = "s", id_col: str = "doc_id") -> DataFrame:
    """n rows of each group by a hash of seed and id: the same rows each time. Spark keeps n rows
    a group and task before it shuffles."""
    key = F.md5(F.concat(F.lit(seed), F.col(id_col).cast("string")))
    rank = F.row_number().over(Window.partitionBy(by).orderBy(key, id_col))
    return df.withColumn("nth", rank).where(F.col("nth") <= n)


def pairs(mix: DataFrame) -> DataFrame:
    return mix.where((F.col("n_labels") == 2) & F.forall(F.map_keys("kept"), lambda k: k.isin(*LANGUAGES))).groupBy("class").agg(F.count(F.lit(1)).alias("files")).orderBy(F.desc("files"), "class")


def combinations(mix: DataFrame) -> DataFrame:
    return mix.where("n_labels >= 2").groupBy("class").agg(F.count(F.lit(1)).alias("files"))


def bands(mix: DataFrame, edges: tuple[int, ...]) -> DataFrame:
    """Languages by how many monolingual files they have: (language, files, band); band i has
    edges[i - 1] or more and fewer than edges[i]."""
    counts = mix.where("class_kind = 'mono'").groupBy(F.col("class").alias("language")).agg(F.count(F.lit(1)).alias("files"))
    return counts.withColumn("band", sum((F.col("files") >= e).cast("int") for e in edges))


def suspect_pairs(mix: DataFrame, minor: float = 0.25) -> DataFrame:
    """Documents of two languages of which one has at most that share: likely headings and tables."""
    two = (F.col("n_labels") == 2) & F.forall(F.map_keys("kept"), lambda k: k.isin(*LANGUAGES))
    return mix.where(two & (F.array_min(F.map_values("kept")) <= minor * F.col("total_bytes")))


def parallel_candidates(mix: DataFrame, min_each: float = 0.4) -> DataFrame:
    """Documents of two languages that each have at least that share."""
    return mix.where(F.size(F.map_filter("label_bytes", lambda k, v: k.isin(*LANGUAGES) & (v >= min_each * F.col("total_bytes")))) == 2)


def block_switches(lines: DataFrame) -> DataFrame:
    """How often the language of a document's lines changes: few switches are blocks of
    translation. lines: ``lid.line_table``."""
    known = lines.where(F.col("label").isin(*LANGUAGES))
    before = F.lag("label").over(Window.partitionBy("doc_id").orderBy("line_no"))
    return known.withColumn("turn", (before != F.col("label")).cast("int")).groupBy("doc_id").agg(F.coalesce(F.sum("turn"), F.lit(0)).alias("switches"))
