"""Joins that Spark has no operator for."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def range_join(points: DataFrame, spans: DataFrame, point: str, start: str, stop: str, width: int, keys: tuple[str, ...] = ()) -> DataFrame:
    """Points with start <= point < stop: both are cut into bins of width, joined on equal bins and
    keys, and the bounds checked. Pick a width near the usual span: a span has a row a bin."""
    bins = F.sequence(F.floor(F.col(start) / width), F.floor((F.col(stop) - 1) / width))
    cut = spans.where(F.col(stop) > F.col(start)).withColumn("_bin", F.explode(bins))
    return points.withColumn("_bin", F.floor(F.col(point) / width)).join(cut, [*keys, "_bin"]).where((F.col(point) >= F.col(start)) & (F.col(point) < F.col(stop))).drop("_bin")


def salted_join(large: DataFrame, small: DataFrame, key: str, salts: int = 16, how: str = "inner") -> DataFrame:
    """An equi-join whose hot keys are dealt over so many partitions; the other side is repeated."""
    left = large.withColumn("_salt", F.pmod(F.xxhash64(*large.columns), F.lit(salts)).cast("int"))
    right = small.withColumn("_salt", F.explode(F.array(*map(F.lit, range(salts)))))
    return left.join(right, [key, "_salt"], how).drop("_salt")
