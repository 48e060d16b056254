import numpy as np

from corpuslab.llm import near_dedup

SF = "/root/testdata/sf0.001"


def grams(text):
    words = (text or "").encode().lower().split()
    return {b" ".join(words[i : i + 5]) for i in range(max(1, len(words) - 4))}


def brute(rows):
    sets = {d: grams(t) for d, t in rows}
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b]):
                root[max(find(a), find(b))] = min(find(a), find(b))
    return {d for d in ids if find(d) == d}


def test_kept_documents_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = {r.doc_id for r in near_dedup.keep_one(docs).collect()}
    assert kept == brute([(r.doc_id, r.text) for r in docs.collect()])


def test_large_groups_and_odd_rows(spark):
    rng = np.random.default_rng(0)
    words = [f"w{k}" for k in range(2000)]
    base = list(rng.choice(words, 200))
    rows = [(1, None), (2, " "), (3, "two words")]
    for k in range(40):
        edited = list(base)
        for at in rng.choice(200, rng.integers(1, 6), replace=False):
            edited[at] = f"new{k}"
        rows.append((10 + k, " ".join(edited)))
    rows += [(100 + k, " ".join(rng.choice(words, 100))) for k in range(40)]
    docs = spark.createDataFrame([(*r, 1, 2) for r in [*rows, (None, "no id")]], "doc_id long, text string, fp int, root int")
    kept = near_dedup.keep_one(docs)
    got = [r.doc_id for r in kept.collect()]
    truth = brute(rows)
    assert kept.columns == docs.columns and None in got and truth <= set(got) and len(set(got) - {None} - truth) <= 1
    assert near_dedup.keep_one(docs.limit(0)).count() == 0
