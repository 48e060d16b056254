import re
from collections import defaultdict

import numpy as np
import pytest
import xxhash

from corpuslab.llm import components, simhash

SF = "/root/testdata/sf0.001"


def slow_fingerprint(text, k):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    if not words:
        return 0
    grams = [" ".join(words[i : i + k]) for i in range(max(1, len(words) - k + 1))]
    hashes = [xxhash.xxh64_intdigest(g.encode(), seed=42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def slow_components(ids, fps, radius=3):
    root = list(range(len(fps)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(fps)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= radius:
                root[max(find(i), find(j))] = min(find(i), find(j))
    groups = defaultdict(list)
    for i in range(len(fps)):
        groups[find(i)].append(ids[i])
    return {x: min(g) for g in groups.values() for x in g}


def test_whole_table_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = docs.select("doc_id", "text").collect()
    fps = [slow_fingerprint(r.text, 3) for r in rows]
    expected = slow_components([r.doc_id for r in rows], fps)
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.near_duplicates(docs).collect()}
    assert got == {r.doc_id: (f"{f:016x}", expected[r.doc_id]) for r, f in zip(rows, fps)}


@pytest.mark.parametrize("radius", [1, 3])
def test_links_of_clustered_fingerprints(spark, radius):
    rng = np.random.default_rng(radius)
    fps = set()
    for centre in rng.integers(0, 2**63, 30):
        for _ in range(8):
            x = int(centre)
            for bit in rng.choice(63, rng.integers(0, 5), replace=False):
                x ^= 1 << int(bit)
            fps.add(x)
    fps = sorted(fps)
    got = {(r.a, r.b) for r in simhash.links(spark.createDataFrame([(x,) for x in fps], "fp long"), radius).collect()}
    assert got == {(a, b) for a in fps for b in fps if a < b and (a ^ b).bit_count() <= radius}


def test_edges_and_names(spark):
    long = "word " * 30000
    rows = [(1, None, 0), (2, "", 0), (3, " \n", 0), (4, "A b", 0), (5, "a\tB", 0), (6, long, 0), (7, long, 0), (None, "solitary words here now", 0), (4, "A b", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, fp int").withColumnRenamed("fp", "key")
    got = sorted((str(r.doc_id), r.fingerprint, r.component_id) for r in simhash.near_duplicates(docs).collect())
    assert len(got) == 9
    by_id = {d: (f, c) for d, f, c in got}
    assert by_id["1"] == by_id["2"] == by_id["3"] == ("0" * 16, 1)
    assert by_id["4"] == by_id["5"] and by_id["5"][1] == 4
    assert by_id["7"][1] == 6 and by_id["None"][1] is None
    assert simhash.near_duplicates(docs.limit(0)).count() == 0
    kept = simhash.keep_one(docs)
    assert kept.columns == docs.columns and sorted(str(r.doc_id) for r in kept.collect()) == ["1", "4", "4", "6", "None"]


def test_components_of_a_long_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(100)] + [(500, 501), (7, 7)], "a long, b long")
    got = {r.node: r.root for r in components.connected_components(edges).collect()}
    assert got == {**{i: 0 for i in range(101)}, 500: 500, 501: 500}


def test_thresholds_meet_the_pigeonhole_sum():
    counts = np.random.default_rng(0).integers(1, 50, (8, 256))
    for radius in (0, 1, 3):
        plan = simhash.Plan(list(range(64)), counts, 1000, radius)
        values = np.random.default_rng(1).integers(0, 256, (40, 8)).astype(np.uint8)
        for parts in (1, 2, 4, 8):
            t, _ = plan.allocate(plan.costs(values, parts))
            assert ((t + 1).sum(1) == radius + 1).all() and (t >= -1).all()
