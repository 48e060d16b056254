from collections import defaultdict
from hashlib import sha256

import pytest

from corpuslab.llm import exact_dedup, mixing
from corpuslab.llm.queries import ORACLE_SQL, QUERIES
from tests.oracle import compare, connect

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", sorted(ORACLE_SQL))
def test_against_sql(spark, name):
    assert compare(QUERIES[name](spark, SF), connect(SF), ORACLE_SQL[name]) == ""


def brute(rows):
    groups = defaultdict(list)
    norm = lambda t: "".join(c for c in t or "" if c not in " \t\n\x0b\x0c\r")
    for d, t in rows:
        groups[norm(t)].append((-len(t or ""), d is None, d))
    return {(d, min(groups[norm(t)])[2], len(groups[norm(t)]), sha256(norm(t).encode()).hexdigest()) for d, t in rows}


@pytest.mark.parametrize("parts", [2000, 5])
def test_groups_with_and_without_heavy_digests(spark, monkeypatch, parts):
    monkeypatch.setattr(exact_dedup, "HEAVY_PARTS", parts)
    rows = [(k, "hot text" if k % 3 == 0 else f"t{k % 40}" + " " * (k % 7)) for k in range(300)]
    rows += [(1000, None), (1001, ""), (1002, " \t\x0b"), (None, "t1"), (None, "alone"), (1003, "long " * 30000), (1004, "long" * 30000)]
    docs = spark.createDataFrame([(*r, "d", 1) for r in rows], "doc_id long, text string, digest string, best int")
    got = {(r.doc_id, r.keep_id, r.group_size, r.text_sha256) for r in exact_dedup.duplicate_groups(docs).collect()}
    assert got == brute(rows)
    kept = exact_dedup.keep_first(docs)
    # a row a group, and the one without an id that another beats
    assert kept.columns == docs.columns and kept.count() == len({x[3] for x in brute(rows)}) + 1
    assert exact_dedup.duplicate_groups(docs.limit(0)).count() == 0


def test_mix_edges(spark):
    rows = [(k, "word " * (k % 9), "a" if k % 3 else None) for k in range(60)] + [(None, "x y z", "b"), (61, None, "b"), (62, "q " * 40000, "c")]
    docs = spark.createDataFrame([(*r, 1, "z") for r in rows], "doc_id long, text string, source string, size int, taken string")
    got = mixing.mix(docs).collect()
    assert len(got) == len(rows)
    taken, target, size = defaultdict(int), {}, defaultdict(int)
    for r in got:
        assert 0 <= r.taken <= 2 * r.size
        taken[r.source] += r.taken
        size[r.source] += r.size
        target[r.source] = r.target
    assert all(abs(taken[s] - target[s]) <= 1 for s in taken) and all(target[s] <= 2 * size[s] for s in size)
    assert sorted(map(tuple, got), key=str) == sorted(map(tuple, mixing.mix(docs).collect()), key=str)
    assert mixing.mix(docs.limit(0)).count() == 0
    assert mixing.mixed_documents(docs).columns == docs.columns


def test_heavier_documents_are_drawn_more_often(spark):
    docs = spark.range(4000).selectExpr("id AS doc_id", "if(id % 2 = 0, 'plain words here now', '1 2 3 4') AS text", "if(id < 3600, 'a', 'b') AS source")
    got = mixing.mix(docs, weights=(1, 30)).where("source = 'a' AND taken > 0").groupBy((mixing.F.col("doc_id") % 2).alias("k")).count().collect()
    by = {r.k: r["count"] for r in got}
    assert by[0] >= by.get(1, 0)
