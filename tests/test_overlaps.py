"""Hits of a pattern that share tokens, against the SQL of the queries, which counts each place."""

import pytest

from corpuslab import plans
from corpuslab.operators import annotate, corpus, query
from tests.oracle import compare, connect

TEXTS = [("de", "Und be die be die erheit und be die\nbe der Wald."), ("en", "It is the end and are the ends."), ("de", "be der be der be der be der be"), (None, "be die be die be")]
NAMES = ("w44_pattern_a", "w44_pattern_b", "w44_pattern_c", "w44d_planned", "w45_kwic")


@pytest.fixture(scope="module")
def tables(spark, tmp_path_factory):
    path = str(tmp_path_factory.mktemp("overlaps"))
    docs = spark.createDataFrame([(i, text, lang, "s", len(text)) for i, (lang, text) in enumerate(TEXTS)], "doc_id long, text string, lang string, source string, n_chars long")
    docs.write.parquet(f"{path}/documents.parquet")
    spark.createDataFrame([(0, "It was a test.")], "item_id long, text string").write.parquet(f"{path}/benchmark.parquet")
    return path


@pytest.mark.parametrize("name", NAMES)
def test_each_place_is_a_hit(spark, tables, name):
    got = plans.QUERIES[name](spark, tables)
    assert compare(got, connect(tables), plans.ORACLE_SQL[name]) == "" and got.count() > 5


@pytest.mark.parametrize("pattern", ["lemma=be tag=DET tag=NOUN", "[] []", "lemma=be [] lemma=be", "tag=DET"])
def test_overlapping_hits_of_all_plans_agree(spark, tables, pattern):
    rows = annotate.annotated_sentences(spark.read.parquet(f"{tables}/documents.parquet"))
    a, b, c = (sorted(map(tuple, query.run(rows, pattern, how, corpus.lexicon(rows), corpus.index(rows), overlapping=True).collect())) for how in "ABC")
    assert a == b == c and len(a) > 5


def test_overlapping_hits_are_the_longest_at_their_places(spark):
    rows = annotate.annotated_sentences(spark.createDataFrame([(0, "en", "x a b c y")], "doc_id long, lang string, text string"))
    got = query.run(rows, "word=a|b|c+:run", overlapping=True).orderBy("pos").collect()
    assert [(r.pos, r.length, r.hit, r.run) for r in got] == [(1, 3, "a b c", "a b c"), (2, 2, "b c", "b c"), (3, 1, "c", "c")]
