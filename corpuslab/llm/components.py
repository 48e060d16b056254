"""Connected components by alternating large and small stars.

Each round is two aggregations and two joins over the edges, staged on shared storage; the
number of rounds grows with the logarithm of the longest path. Nothing is collected but a row
count and a checksum a round. A node with very many neighbours is pre-aggregated where it is
read, and its join is one that Spark may split.

Defined cases: edges that repeat, stand both ways or lead from a node to itself count once or not at all;
edges with a null end are left out; no edges give no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpuslab.storage import stage


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Links the larger (else the smaller or equal) neighbours of each node to its least one."""
    if large:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    else:
        both = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    linked = both.join(least, "a")
    out = linked.where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b")) if large else linked.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b")))
    return out.where(F.col("a") != F.col("b")).distinct()


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges: (a, b), longs. Returns (node, root), root the least node reachable; nodes
    without an edge to another have no row."""
    edges = stage(edges.where(F.col("a") != F.col("b")).select("a", "b").distinct(), "edges")
    seen = None
    for _ in range(max_rounds):
        edges = stage(_star(_star(edges, True), False), "stars")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == seen:
            break
        seen = now
    else:
        raise RuntimeError(f"components have not settled after {max_rounds} rounds")
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
