"""Derived tables as views, functions for SQL, and plans to read."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corpuslab.functions import lid
from corpuslab.operators import annotate, corpus, ingest, meta
from corpuslab.storage import read_table

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def python_token_regex() -> str:
    """TOKEN for Python's re, which has no classes by Unicode property: letters with their marks,
    and digits, by what isn't anything else."""
    return annotate.TOKEN.replace(r"[\p{L}\p{M}]", r"[^\W\d_]").replace(r"\p{L}", r"[^\W\d_]").replace(r"[[^\W\d_]\p{N}._%+-]", r"[\w.%+-]").replace(r"[[^\W\d_]\p{N}.-]", r"[\w.-]").replace(r"\p{N}", r"\d")


def register(spark: SparkSession, sf_dir: str) -> None:
    """Views of the given tables that are there, of docmix, lines, tokens, doc_sizes and doc_meta, and
    the table function tokenise(text)."""
    for t in TABLES:
        try:
            read_table(spark, sf_dir, t).createOrReplaceTempView(t)
        except Exception as e:
            if "PATH_NOT_FOUND" not in str(e):
                raise
    docs = spark.table("documents")
    lid.doc_mix(docs).createOrReplaceTempView("docmix")
    lid.line_table(docs).createOrReplaceTempView("lines")
    annotate.annotated(docs).createOrReplaceTempView("tokens")
    corpus.doc_sizes(ingest.with_file_id(spark.table("pages"), docs)).createOrReplaceTempView("doc_sizes")
    meta.enrich(docs, {t: spark.table(t) for t in TABLES[:7]}).createOrReplaceTempView("doc_meta")
    pattern = python_token_regex()

    @F.udtf(returnType="pos int, word string")
    class Tokenise:
        def eval(self, text: str):
            for pos, m in enumerate(re.finditer(pattern, text or "")):
                yield pos, m[0]

    spark.udtf.register("tokenise", Tokenise)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION share_passes(part BIGINT, whole BIGINT, percent INT) RETURNS BOOLEAN RETURN whole > 0 AND 100 * part >= percent * whole")


def explained(df: DataFrame) -> str:
    """The formatted plan, as text."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def exchanges(df: DataFrame) -> int:
    """How often the plan, before it runs, shuffles."""
    return len(re.findall(r"^.*\bExchange (?:hash|range|Single|RoundRobin)", df._jdf.queryExecution().executedPlan().toString(), re.M))
