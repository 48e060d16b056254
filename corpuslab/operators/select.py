"""Selection of monolingual documents by their share of bytes, and what it costs.

Shares are of all bytes, dropped labels included. They are compared as whole numbers: a share of
0.8 is 100 x bytes >= 80 x total.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpuslab.functions.lid import LANGUAGES

GRID = (40, 45, 50, 55, 60, 65, 70, 75, 80, 85, 90, 95)


def bytes_in(lang: str) -> Column:
    return F.coalesce(F.col("label_bytes")[lang], F.lit(0))


def passes(part: Column, whole: Column, percent: Column | int) -> Column:
    return (whole > 0) & (100 * part >= percent * whole)


def by_share(mix: DataFrame, lang: str, percent: int = 80) -> DataFrame:
    return mix.where(passes(bytes_in(lang), F.col("total_bytes"), percent))


def by_language(mix: DataFrame) -> DataFrame:
    """(doc_id, lang, part, total_bytes, dominant, mono) for each language that a document has."""
    langs = F.map_filter("label_bytes", lambda k, v: k.isin(*LANGUAGES))
    most = F.array_max(F.map_values("label_bytes"))
    keep = [c for c in mix.columns if c in ("source",)]
    long = mix.select("doc_id", *keep, "total_bytes", "class", most.alias("most"), F.explode(langs).alias("lang", "part"))
    return long.select("doc_id", *keep, "lang", "part", "total_bytes", (F.col("part") == F.col("most")).alias("dominant"), (F.col("class") == F.col("lang")).alias("mono"))


def selected(mix: DataFrame, percent: int = 80) -> DataFrame:
    return by_language(mix).where(passes(F.col("part"), F.col("total_bytes"), percent))


def sweep(mix: DataFrame, grid: tuple[int, ...] = GRID) -> DataFrame:
    """(percent, lang, files, kept_bytes) at each threshold, in one pass."""
    long = by_language(mix).withColumn("percent", F.explode(F.array(*map(F.lit, grid))))
    return long.where(passes(F.col("part"), F.col("total_bytes"), F.col("percent"))).groupBy("percent", "lang").agg(F.count(F.lit(1)).alias("files"), F.sum("total_bytes").alias("kept_bytes"))


def loss(mix: DataFrame, percent: int = 80, base: str = "any") -> DataFrame:
    """(lang, base_files, kept_files, base_bytes, kept_bytes, files_lost, bytes_lost), the losses in
    per cent of the base: documents with any of the language, where it is dominant, or mono."""
    long = by_language(mix)
    if base != "any":
        long = long.where(base)
    ok = passes(F.col("part"), F.col("total_bytes"), percent)
    out = long.groupBy("lang").agg(F.count(F.lit(1)).alias("base_files"), F.count_if(ok).alias("kept_files"), F.sum("total_bytes").alias("base_bytes"), F.coalesce(F.sum(F.when(ok, F.col("total_bytes"))), F.lit(0)).alias("kept_bytes"))
    cut = lambda kept, all_: F.round(100 - 100 * F.col(kept) / F.col(all_), 4)
    return out.withColumn("files_lost", cut("kept_files", "base_files")).withColumn("bytes_lost", cut("kept_bytes", "base_bytes"))


def coverage(mix: DataFrame, percent: int = 80, langs: tuple[str, ...] = ("en", "es", "fr")) -> DataFrame:
    """Share of dominant documents of the languages that selection keeps."""
    long = by_language(mix).where(F.col("dominant") & F.col("lang").isin(*langs))
    kept = F.count_if(passes(F.col("part"), F.col("total_bytes"), percent))
    return long.agg(kept.alias("kept"), F.count(F.lit(1)).alias("available")).withColumn("coverage", F.round(F.col("kept") / F.col("available"), 6))


def noise(mix: DataFrame, grid: tuple[int, ...] = (40, 60, 80, 95)) -> DataFrame:
    """Bytes in other labels among what is kept, and kept documents of two labels or more."""
    two = mix.select("doc_id", (F.col("n_labels") >= 2).alias("mixed"))
    long = by_language(mix).join(two, "doc_id").withColumn("percent", F.explode(F.array(*map(F.lit, grid))))
    out = long.where(passes(F.col("part"), F.col("total_bytes"), F.col("percent"))).groupBy("percent", "lang").agg(F.sum("total_bytes").alias("kept_bytes"), F.sum(F.col("total_bytes") - F.col("part")).alias("other_bytes"), F.count_if("mixed").alias("mixed_files"))
    return out.withColumn("noise", F.round(F.col("other_bytes") / F.col("kept_bytes"), 6))


def overstrict(mix: DataFrame, percent: int = 95) -> DataFrame:
    """Dominant documents that a strict threshold loses though half or more of their other bytes
    are only unknown or short: tables and strings too short to tell."""
    lost = by_language(mix).where(F.col("dominant") & ~passes(F.col("part"), F.col("total_bytes"), percent))
    soft = mix.select("doc_id", (bytes_in("unknown") + bytes_in("short")).alias("soft"))
    return lost.join(soft, "doc_id").where(2 * F.col("soft") >= F.col("total_bytes") - F.col("part")).groupBy("lang").agg(F.count(F.lit(1)).alias("files"), F.sum("total_bytes").alias("bytes"))


def borderline(mix: DataFrame, percent: int = 80, within: int = 2, n: int = 20) -> DataFrame:
    """The n documents just above the threshold."""
    over = 100 * F.col("part") - percent * F.col("total_bytes")
    return by_language(mix).where((over >= 0) & (over <= within * F.col("total_bytes"))).withColumn("over", F.round(over / F.col("total_bytes"), 6)).orderBy("over", "doc_id").limit(n).select("doc_id", "lang", "part", "total_bytes", "over")
