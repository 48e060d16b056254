"""Frequencies of concepts, and how corpora, languages, years and organisations differ."""

from __future__ import annotations

import itertools

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def concept_hits(tokens: DataFrame, concepts: DataFrame, by: tuple[str, ...] = ("corpus",)) -> DataFrame:
    """Occurrences of single-word variants: (…by, concept, freq). concepts: (concept, variant), a
    dimension of some hundreds of rows."""
    return tokens.select(*by, F.lower("word").alias("variant")).join(F.broadcast(concepts), "variant").groupBy(*by, "concept").agg(F.count(F.lit(1)).alias("freq"))


def phrase_hits(docs: DataFrame, concepts: dict[str, list[str]], by: tuple[str, ...] = ("corpus",)) -> DataFrame:
    """Occurrences of concepts with variants of several words: one pass, an expression a concept."""
    columns = {}
    for name, variants in concepts.items():
        body = "|".join(sorted(map(_literal, variants), key=len, reverse=True))
        columns[name] = F.regexp_count("text", F.lit(rf"(?i)(?<![\p{{L}}\p{{M}}])(?:{body})(?![\p{{L}}\p{{M}}])"))
    rows = docs.select(*by, *[c.alias(k) for k, c in columns.items()])
    summed = rows.groupBy(*by).agg(*[F.sum(k).alias(k) for k in columns])
    return summed.unpivot(list(by), list(columns), "concept", "freq")


def _literal(text: str) -> str:
    import re

    return re.escape(text).replace("\\ ", "[ \\n-]").replace("\\-", "[ -]")


def bands(freqs: DataFrame, edges: tuple[int, int, int] = (1000, 5000, 10000)) -> DataFrame:
    """Concepts below the first two edges and above the third."""
    low, middle, high = edges
    return freqs.groupBy("corpus").agg(F.count_if(F.col("freq") < low).alias("under_low"), F.count_if(F.col("freq") < middle).alias("under_middle"), F.count_if(F.col("freq") > high).alias("over_high"), F.count(F.lit(1)).alias("concepts"))


def per_million(freqs: DataFrame, sizes: DataFrame) -> DataFrame:
    """sizes: (corpus, tokens)."""
    return freqs.join(F.broadcast(sizes), "corpus").withColumn("fpm", F.round(1e6 * F.col("freq") / F.col("tokens"), 4))


def sufficiency(freqs: DataFrame, min_n: int) -> DataFrame:
    """Cells of (subcorpus, concept) with enough occurrences to study."""
    return freqs.where(F.col("freq") >= min_n)


def keyness(focus: DataFrame, reference: DataFrame, focus_size: int, reference_size: int, n: float = 1.0) -> DataFrame:
    """(value, f, r, simple, loglik): frequencies per million, smoothed by n, as a ratio; and twice
    the log-likelihood ratio. focus, reference: (value, freq)."""
    both = focus.select("value", F.col("freq").alias("f")).join(reference.select("value", F.col("freq").alias("r")), "value", "full").fillna(0, ["f", "r"])
    fpm = lambda c, size: F.col(c) * 1e6 / size
    expected = lambda size: (F.col("f") + F.col("r")) * size / (focus_size + reference_size)
    part = lambda c, size: F.when(F.col(c) > 0, F.col(c) * F.log(F.col(c) / expected(size))).otherwise(0.0)
    return both.select("value", "f", "r", F.round((fpm("f", focus_size) + n) / (fpm("r", reference_size) + n), 4).alias("simple"), F.round(2 * (part("f", focus_size) + part("r", reference_size)), 4).alias("loglik"))


def trend(yearly: DataFrame) -> DataFrame:
    """(concept, years, slope): least squares of frequency per million on year. yearly: (concept, year, fpm)."""
    return yearly.groupBy("concept").agg(F.count(F.lit(1)).alias("years"), F.round(F.regr_slope("fpm", "year"), 6).alias("slope"))


def robust_trend(yearly: DataFrame) -> DataFrame:
    """Median of the slopes between all pairs of years; a concept's years are few."""

    def slopes(rows: pd.DataFrame) -> pd.DataFrame:
        points = sorted(zip(rows["year"], rows["fpm"]))
        pairs = [(b[1] - a[1]) / (b[0] - a[0]) for a, b in itertools.combinations(points, 2) if b[0] != a[0]]
        return pd.DataFrame({"concept": [rows["concept"].iloc[0]], "slope": [round(float(pd.Series(pairs).median()), 6) if pairs else None]})

    return yearly.groupBy("concept").applyInPandas(slopes, "concept string, slope double")


def by_type(rows: DataFrame, kind: str = "org_type", item: str = "candidate") -> DataFrame:
    """(lang, role, item, kind, n)."""
    return rows.groupBy("lang", "role", item, kind).agg(F.count(F.lit(1)).alias("n"))


def leaders(counts: DataFrame, kind: str = "org_type", item: str = "candidate") -> DataFrame:
    """The commonest item of each kind, and whether it differs from that of the corpus."""
    first = Window.partitionBy("lang", "role", kind).orderBy(F.desc("n"), item)
    overall = counts.groupBy("lang", "role", item).agg(F.sum("n").alias("all")).withColumn("k", F.row_number().over(Window.partitionBy("lang", "role").orderBy(F.desc("all"), item))).where("k = 1").select("lang", "role", F.col(item).alias("overall"))
    best = counts.withColumn("k", F.row_number().over(first)).where("k = 1").drop("k")
    return best.join(overall, ["lang", "role"]).withColumn("exception", F.col(item) != F.col("overall"))


def contrast(counts: DataFrame, mapping: DataFrame, a: str, b: str) -> DataFrame:
    """Items of two languages under the concepts that a map gives their forms: shared or only in
    one, with shares and ranks rather than counts, since sizes differ. counts: (lang, item, n);
    mapping: (lang, item, concept)."""
    named = counts.join(F.broadcast(mapping), ["lang", "item"], "left").withColumn("concept", F.coalesce("concept", F.concat("lang", F.lit(":"), "item")))
    by = named.groupBy("lang", "concept").agg(F.sum("n").alias("n"))
    whole = by.groupBy("lang").agg(F.sum("n").alias("whole"))
    rank = F.rank().over(Window.partitionBy("lang").orderBy(F.desc("n")))
    by = by.join(F.broadcast(whole), "lang").select("lang", "concept", "n", F.round(F.col("n") / F.col("whole"), 8).alias("share"), rank.alias("rank"))
    side = lambda k: by.where(F.col("lang") == k).select("concept", F.col("n").alias(f"n_{k}"), F.col("share").alias(f"share_{k}"), F.col("rank").alias(f"rank_{k}"))
    both = side(a).join(side(b), "concept", "full")
    where = F.when(F.col(f"n_{a}").isNull(), f"only_{b}").when(F.col(f"n_{b}").isNull(), f"only_{a}").otherwise("shared")
    return both.select("concept", where.alias("found"), f"n_{a}", f"n_{b}", f"share_{a}", f"share_{b}", (F.col(f"rank_{a}") - F.col(f"rank_{b}")).alias("rank_gap"))


def feed(rows: DataFrame, item: str = "candidate", kind: str = "org_type") -> DataFrame:
    """Hierarchical rows of a chart: role, then kind, then item, with subtotals."""
    return rows.groupingSets([["role"], ["role", kind], ["role", kind, item]], "role", kind, item).agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


def nested_feed(rows: DataFrame, item: str = "candidate", kind: str = "org_type") -> DataFrame:
    """The same as one JSON document a role and kind."""
    counts = rows.groupBy("role", kind, item).agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("role", kind).agg(F.to_json(F.array_sort(F.collect_list(F.struct(F.col(item).alias("name"), F.col("n").alias("value"))))).alias("children"))
