import math

import numpy as np
import pytest

from corpuslab.llm import ball_tree


def brute(rows, k):
    sound = [(i, [math.floor(256 * x) for x in v]) for i, v in rows if i is not None and v and None not in v and all(map(math.isfinite, v))]
    out = set()
    for q, a in sound:
        if q % 50 == 0:
            scores = sorted((-sum(x * y for x, y in zip(a, b)), i) for i, b in sound if i != q)[:k]
            out |= {(q, rank, i, -s) for rank, (s, i) in enumerate(scores, 1)}
    return out


def got(df):
    return {(r.query_id, r["rank"], r.vec_id, r.score) for r in df.collect()}


def test_whole_table_against_brute_force(spark):
    table = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet")
    rows = [(r.vec_id, r.embedding) for r in table.collect()]
    assert got(ball_tree.top_k(table, "vec_id % 50 = 0")) == brute(rows, 5)


def test_several_shards_blocks_and_ties(spark, monkeypatch):
    monkeypatch.setattr(ball_tree, "SHARD_ROWS", 64)
    monkeypatch.setattr(ball_tree, "LEAF_ROWS", 8)
    monkeypatch.setattr(ball_tree, "BLOCK_QUERIES", 8)
    rng = np.random.default_rng(2)
    rows = [(i, [float(x) for x in rng.choice([-1, 0, 0.25, 1], 4)] if i % 3 else [1.0, 0.5, 0.0, -1.0]) for i in range(900)]
    rows += [(1000, None), (1050, [1.0, None, 1.0, 1.0]), (1100, [math.nan] * 4), (1150, [math.inf] * 4), (None, [1.0] * 4)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("*", "1 AS score", "'x' AS v")
    assert got(ball_tree.top_k(table, "vec_id % 50 = 0")) == brute(rows, 5)


def test_small_tables(spark):
    table = spark.createDataFrame([(0, [1.0, 2.0]), (7, [3.0, -1.0])], "vec_id long, embedding array<float>")
    assert got(ball_tree.top_k(table, "vec_id % 50 = 0")) == {(0, 1, 7, 256 * 256)}
    assert ball_tree.top_k(table.limit(0), "vec_id % 50 = 0").count() == 0
    assert ball_tree.top_k(table, "vec_id = 3").count() == 0


def test_bounds_prune():
    rng = np.random.default_rng(4)
    centres = rng.normal(0, 300, (20, 16))
    vectors = np.floor(np.repeat(centres, 200, 0) + rng.normal(0, 10, (4000, 16)))
    tree = ball_tree.BallTree(vectors, np.arange(4000))
    best = []
    scored = tree.search(vectors[5], vectors[5].astype(np.int64), 5, best, 5, None)
    truth = sorted(((int(s), -i) for i, s in enumerate((vectors @ vectors[5]).astype(np.int64)) if i != 5), reverse=True)[:5]
    assert sorted(best, reverse=True) == truth and scored < 2500


def test_large_components_take_part(spark):
    rows = [(0, [1.0, 2.0]), (1, [3000.0, 1.0]), (2, [1.0, 1.0]), (50, [-3e9, 1.0]), (3, [-4e3, 7.5]), (4, [2e3, -1e3])]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    assert got(ball_tree.top_k(table, "vec_id % 50 = 0")) == brute(rows, 5)
    with pytest.raises(Exception):  # noqa: B017
        ball_tree.top_k(spark.createDataFrame([(0, [1e300]), (1, [1.0])], "vec_id long, embedding array<double>"), "vec_id = 0").collect()
    rng = np.random.default_rng(6)
    rows = [(i, [float(x) for x in rng.normal(0, 10 ** rng.integers(0, 7), 3)]) for i in range(400)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    assert got(ball_tree.top_k(table, "vec_id % 50 = 0")) == brute(rows, 5)
