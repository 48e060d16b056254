"""XML and vertical text out of documents and tokens, and files of bounded size."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def escaped(value: Column, quotes: bool = False) -> Column:
    out = F.replace(F.replace(F.replace(value, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))
    return F.replace(out, F.lit('"'), F.lit("&quot;")) if quotes else out


def doc_tag(attributes: dict[str, Column]) -> Column:
    parts = [F.concat(F.lit(f' {k}="'), escaped(F.coalesce(v.cast("string"), F.lit("")), True), F.lit('"')) for k, v in attributes.items()]
    return F.concat(F.lit("<doc"), *parts, F.lit(">"))


def doc_xml(docs: DataFrame, attributes: tuple[str, ...] = ("doc_id", "lang", "source")) -> DataFrame:
    """(doc_id, xml)."""
    return docs.select("doc_id", F.concat(doc_tag({k: F.col(k) for k in attributes}), F.lit("\n"), escaped(F.coalesce("text", F.lit(""))), F.lit("\n</doc>")).alias("xml"))


def vertical(tokens: DataFrame) -> DataFrame:
    """(doc_id, vertical): a token a line with lemma and tag, sentences between <s> and </s>.
    One document's tokens are gathered, never more."""
    line = F.concat_ws("\t", "word", "lemma", "tag")
    rows = tokens.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("pos", F.when(F.col("nth") == 0, F.concat(F.when(F.col("pos") > 0, "</s>\n").otherwise(""), F.lit("<s>\n"), line)).otherwise(line).alias("line")))).alias("lines"))
    return rows.select("doc_id", F.concat(F.array_join(F.transform("lines", lambda x: x["line"]), "\n"), F.lit("\n</s>")).alias("vertical"))


def write_chunks(rows: DataFrame, path: str, column: str = "xml", per_file: int = 10_000, by: tuple[str, ...] = ("doc_id",)) -> None:
    """Text files of at most per_file documents, in the order of ``by``."""
    rows.repartitionByRange(*by).sortWithinPartitions(*by).select(F.col(column).alias("value")).write.option("maxRecordsPerFile", per_file).text(path)
