"""Text functions: normalisation, HTML to text, lines. Native but for NFC."""

from __future__ import annotations

import unicodedata
from collections.abc import Callable, Iterator
from html.parser import HTMLParser

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

CONTROL = r"[\x00-\x1F\x7F]"
NEWLINE = r"\r\n|\r|\n"
#: Named entities that are decoded; the ampersand comes last, so nothing is decoded twice.
ENTITIES = {"&lt;": "<", "&gt;": ">", "&quot;": '"', "&#39;": "'", "&nbsp;": " ", "&copy;": "©", "&middot;": "·", "&amp;": "&"}
INVISIBLE = r"[​‌‍⁠﻿]"


@F.pandas_udf(StringType())
def _nfc(texts: pd.Series) -> pd.Series:
    return texts.map(lambda t: t if t is None or t.isascii() else unicodedata.normalize("NFC", t))


def tidy(text: Column) -> Column:
    """Line ends to newlines, no-break spaces to spaces, zero-width characters out."""
    return F.regexp_replace(F.regexp_replace(F.regexp_replace(text, r"\r\n?", "\n"), " ", " "), INVISIBLE, "")


#: Characters that may change under NFC: marks, and blocks that hold letters with another composed form.
MAY_COMPOSE = r"[\p{M}\u0374\u037E\u0387\u1100-\u11FF\u1F00-\u1FFF\u2000\u2001\u2126\u212A\u212B\u2329\u232A\u2ADC\u0900-\u0FFF\uA960-\uA97F\uD7B0-\uD7FF\uF900-\uFAFF\uFB1D-\uFB4F\x{11000}-\x{11FFF}\x{16100}-\x{16FFF}\x{1D100}-\x{1D1FF}\x{2F800}-\x{2FA1F}]"


def normalise(df: DataFrame, text_col: str = "text", form: str = "NFC") -> DataFrame:
    """tidy() and NFC. Rows without characters that NFC may change never leave the JVM: a guard
    inside one expression would not keep a Python function from running on them."""
    df = df.withColumn(text_col, tidy(F.col(text_col)))
    if form != "NFC":
        return df
    plain = F.coalesce((F.length(text_col) == F.octet_length(text_col)) | ~F.col(text_col).rlike(MAY_COMPOSE), F.lit(True))
    return df.where(plain).unionByName(df.where(~plain).withColumn(text_col, _nfc(F.col(text_col))))


def html_to_text(html: Column) -> Column:
    """Scripts, styles, comments, heads and navigation go; blocks end lines; tags go; entities are decoded."""
    t = F.regexp_replace(html, r"(?is)<!--.*?-->|<script\b.*?</script>|<style\b.*?</style>|<head\b.*?</head>|<nav\b.*?</nav>", " ")
    t = F.regexp_replace(t, r"(?i)<(?:br|/?(?:p|div|li|ul|ol|h[1-6]|tr|table|article|section|footer|header))\b[^>]*>", "\n")
    t = F.regexp_replace(t, r"<[^>]*>", "")
    for name, char in ENTITIES.items():
        t = F.replace(t, F.lit(name), F.lit(char))
    t = F.regexp_replace(F.regexp_replace(t, r"[ \t]+", " "), r" ?\n[ \n]*", "\n")
    return F.regexp_replace(t, r"^[ \n]+|[ \n]+$", "")


def strip_tags(html: Column) -> Column:
    """The naive extractor: tags go, all else stays."""
    return F.trim(F.regexp_replace(F.regexp_replace(html, r"<[^>]*>", " "), r"\s+", " "))


class _Reader(HTMLParser):
    SKIP = {"script", "style", "head", "nav"}

    def __init__(self):
        super().__init__()
        self.out, self.depth = [], 0

    def handle_starttag(self, tag, attrs):
        self.depth += tag in self.SKIP
        if tag in ("br", "p", "div", "li", "h1", "h2", "h3", "article", "footer"):
            self.out.append("\n")

    def handle_endtag(self, tag):
        self.depth -= tag in self.SKIP and self.depth > 0

    def handle_data(self, data):
        if not self.depth:
            self.out.append(data)


@F.pandas_udf(StringType())
def parsed_text(html: pd.Series) -> pd.Series:
    """The extractor on an HTML parser."""

    def read(page):
        if page is None:
            return None
        reader = _Reader()
        reader.feed(page)
        return "\n".join(x.strip() for x in "".join(reader.out).split("\n") if x.strip())

    return html.map(read)


def block_text(html: Column) -> Column:
    """The extractor that keeps what stands in paragraphs, list items, cells and headings only."""
    blocks = F.regexp_extract_all(html, F.lit(r"(?is)<(?:p|li|td|th|h[1-6])\b[^>]*+>(.*?)</(?:p|li|td|th|h[1-6])>"), 1)
    return F.when(html.isNotNull(), F.array_join(F.transform(blocks, strip_tags), "\n"))


def from_text_layer(files: DataFrame, extract: Callable[[bytes], str | None], path_col: str = "path", content_col: str = "content") -> DataFrame:
    """(path, text, error): text layers of binary files (``spark.read.format("binaryFile")``) by an extractor of
    the caller's, a file at a time; a file that it can't read gives its error instead."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        def one(data: bytes) -> tuple[str | None, str | None]:
            try:
                return extract(bytes(data)), None
            except Exception as e:  # what any extractor may raise is part of the result
                return None, f"{type(e).__name__}: {e}"

        for batch in batches:
            found = [one(data) for data in batch["content"]]
            yield pd.DataFrame({"path": batch["path"], "text": [t for t, _ in found], "error": [e for _, e in found]})

    return files.select(F.col(path_col).alias("path"), F.col(content_col).alias("content")).mapInPandas(run, "path string, text string, error string")


#: Extractors to compare; each takes a column of HTML.
EXTRACTORS = {"regex": html_to_text, "naive": strip_tags, "blocks": block_text, "parser": parsed_text}


def compare_extractors(pages: DataFrame, html_col: str = "html", reference: str = "regex") -> DataFrame:
    """(extractor, pages, characters, agreement): how much text each extractor yields, and the mean
    share of distinct words that it has in common with the reference."""
    wide = pages.select(*[f(F.col(html_col)).alias(k) for k, f in EXTRACTORS.items()])
    words = lambda k: F.array_distinct(F.split(F.lower(k), r"[^\p{L}\p{N}]+"))
    out = None
    for k in EXTRACTORS:
        both = F.size(F.array_intersect(words(k), words(reference))) / F.size(F.array_union(words(k), words(reference)))
        part = wide.agg(F.lit(k).alias("extractor"), F.count(F.lit(1)).alias("pages"), F.sum(F.length(k)).alias("characters"), F.round(F.avg(both), 4).alias("agreement"))
        out = part if out is None else out.unionByName(part)
    return out


def split_lines(text: Column, brk: str = "control") -> Column:
    return F.split(text, CONTROL if brk == "control" else NEWLINE)


def one_word_lines(text: Column, ratio: float = 0.5, min_lines: int = 4) -> Column:
    """Whether at least ratio of the lines that aren't blank, min_lines or more, hold one word."""
    lines = F.filter(F.transform(split_lines(text), lambda x: F.trim(x)), lambda x: x != "")
    single = F.size(F.filter(lines, lambda x: F.size(F.split(x, " +")) == 1))
    return F.coalesce((F.size(lines) >= min_lines) & (single >= ratio * F.size(lines)), F.lit(False))
