import zlib

import numpy as np
import pyarrow as pa

from corpuslab.llm import quality

SF = "/root/testdata/sf0.1"


def area(scores, labels):
    """Chance that a row with label 1 scores above one with label 0."""
    order = np.argsort(scores, kind="stable")
    ranks = np.empty(len(order))
    ranks[order] = np.arange(len(order))
    good = labels == 1
    return (ranks[good].mean() - (good.sum() - 1) / 2) / (~good).sum()


def test_held_out_accuracy_and_calibration(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    model = quality.fit(docs, labels)
    rows = quality.score(docs, model).join(labels, "doc_id").collect()
    assert {r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) for r in rows} == {True}
    rows = [r for r in rows if r.held_out]
    scores, y = np.array([r.score for r in rows]), np.array([r.quality for r in rows])
    assert area(scores, y) > 0.98
    assert np.mean((scores >= 0.5) == y) > 0.97
    assert abs(scores.mean() - y.mean()) < 0.02
    kept = quality.keep_good(docs, model)
    assert kept.columns == docs.columns and kept.count() == quality.score(docs, model).where("predicted = 1").count()


def test_edges(spark):
    docs = spark.createDataFrame([(1, None, 0.1), (2, "", 0.1), (None, "x " * 60000, 0.1), (1, "again", 0.1)], "doc_id long, text string, score double")
    none = spark.createDataFrame([], "doc_id long, quality int")
    rows = quality.score(docs, quality.fit(docs, none)).collect()
    assert len(rows) == 4 and {r.score for r in rows} == {0.5}
    many = spark.range(90).selectExpr("id AS doc_id", "if(id % 2 = 0, 'Plain words stand here.', '### ### !!!') AS text")
    labels = many.selectExpr("doc_id", "int(doc_id % 2 = 0) AS quality").union(spark.createDataFrame([(None, 1), (3, None)], "doc_id long, quality int"))
    model = quality.fit(many, labels)
    got = {r.doc_id: r.predicted for r in quality.score(many, model).collect()}
    assert got == {i: int(i % 2 == 0) for i in range(90)}
    again = {r.doc_id: r.score for r in quality.score(many, quality.fit(many, labels)).collect()}
    assert again == {r.doc_id: r.score for r in quality.score(many, model).collect()}
    assert len(quality.score(docs, model).collect()) == 4 and quality.score(docs.limit(0), model).count() == 0


def test_the_sample_passes_over_what_does_not_fit(spark, monkeypatch):
    monkeypatch.setattr(quality, "SAMPLE_BYTES", 40_000)
    many = spark.range(90).selectExpr("id AS doc_id", "if(id = 7, repeat('long ', 9000), if(id % 2 = 0, 'Plain words stand here.', '### ### !!!')) AS text")
    labels = many.selectExpr("doc_id", "int(doc_id % 2 = 0) AS quality").union(spark.range(1000, 9000).selectExpr("id", "0"))
    sample = quality.training_sample(many.union(many.where("doc_id = 8")), labels, "doc_id", "text", "quality")
    wanted = [i for i in range(90) if i != 7 and zlib.crc32(str(i).encode()) % 3 != 1]
    assert len(sample) == len(wanted) + (8 in wanted)
    monkeypatch.setattr(quality, "SAMPLE_BYTES", 300)
    assert len(quality.training_sample(many, labels, "doc_id", "text", "quality")) == 2


def test_neighbour_sums_over_all_texts(spark, monkeypatch):
    monkeypatch.setattr(quality, "CHUNK", 7)
    texts = ["a b a c", "", None, "c", "b b A 12 a a a a a a a"]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    memo = quality.Units()
    for k, got in enumerate(quality.neighbour_sums(docs, "text")):
        index, want = quality.index_vectors(k), np.zeros((quality.ROWS, quality.DIMS), np.int64)
        for t in texts:
            units = memo.of(pa.array([t or ""]))[0][k]
            for i, u in enumerate(units):
                want[u] += index[units[max(0, i - 2) : i + 3]].sum(0)
        assert (got == want).all()
    both, counts = memo.of(pa.array(["", " x  x ", "x", "\t", "y"]))
    assert counts.tolist() == [0, 2, 1, 0, 1] and len(both[0]) == 4 and both[1][0] != both[1][1] and both[1][0] == both[1][2]
    assert (quality.neighbour_sums(docs.limit(0), "text")[0] == 0).all()
