from collections import Counter

import pytest

pipeline = pytest.importorskip("corpus_pipeline")

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark):
    """What each stage returned, written and read again."""
    from corpuslab.storage import read_table, stage

    out = [read_table(spark, SF, "documents")]
    for _, step in pipeline.STAGES:
        out.append(stage(step(spark, out[-1], SF), "test"))
    return out


def test_every_stage_but_the_last_returns_documents(stages):
    assert all(s.columns == stages[0].columns for s in stages[:-1])
    before = {tuple(r) for r in stages[0].collect()}
    assert all({tuple(r) for r in s.collect()} <= before for s in stages[1:-1])


def test_copies_go_and_clean_documents_stay(stages):
    from tests.llm.test_near_dedup import brute

    squeeze = lambda t: "".join((t or "").split(" ")).replace("\n", "")
    good = stages[1].collect()
    assert len({squeeze(r.text) for r in good}) == stages[2].count()
    rows = [(r.doc_id, r.text) for r in stages[2].collect()]
    assert {r.doc_id for r in stages[3].collect()} == brute(rows)


def test_the_mix_meets_its_targets(stages):
    words = lambda r: len((r.text or "").split())
    had, got = Counter(), Counter()
    for r in stages[3].collect():
        had[r.source] += words(r)
    for r in stages[4].collect():
        got[r.source] += words(r)
    assert all(got[s] <= 2 * had[s] for s in had)
    assert abs(sum(got.values()) - 1.5 * sum(had.values())) < 0.1 * sum(had.values())


def test_the_last_stage_packs_all_it_is_given(stages):
    pieces = stages[5].collect()
    ends = Counter()
    for r in pieces:
        ends[r.sequence_id] += r.length
    assert max(ends.values()) <= 2048
    assert Counter(r.doc_id for r in pieces if r.piece == 0) == Counter(r.doc_id for r in stages[4].collect())


def test_run_is_the_stages(spark, stages):
    assert pipeline.run(spark, SF).count() == stages[5].count()


@pytest.mark.parametrize("rows", [[], [(None, None, None, None, None), (1, None, "en", None, 3), (1, "Plain words stand here.", "en", "a", 3), (2, "Plain words  stand here.", None, None, None), (3, "x " * 70000, "en", "a", 1), (None, "Other words are here.", "en", "b", 1)]])
def test_stages_take_empty_tables_and_nulls(spark, rows):
    docs = spark.createDataFrame([(*r, "k", 0.5) for r in rows], "doc_id long, text string, lang string, source string, n_chars long, plan string, kept double")
    for name, step in pipeline.STAGES:
        out = step(spark, docs, SF)
        if name != pipeline.STAGES[-1][0]:
            assert out.columns == docs.columns
            docs = out
        out.collect()
