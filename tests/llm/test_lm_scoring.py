import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from corpuslab.llm import lm_scoring as lm

SF = "/root/testdata/sf0.001"


def tokens(text):
    return [*re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or "")), "\n"]


def expected(rows):
    out = zlib.crc32
    train = Counter(t for d, x in rows if d is None or out(str(d).encode()) % 10 for t in tokens(x))
    n, v = sum(train.values()), len(train)
    got = []
    for d, x in rows:
        own = tokens(x)
        base = sum(math.log10((train[t] + 0.1) / (n + 0.1 * (v + 1))) for t in own)
        got.append((d, d is not None and out(str(d).encode()) % 10 == 0, len(own), sum(train[t] > 0 for t in own), n, round(base, 6)))
    return sorted(got, key=str)


def rounded(df):
    return sorted(((r.doc_id, r.held_out, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in df.collect()), key=str)


@pytest.mark.parametrize("broadcast_words", [lm.BROADCAST_WORDS, 0])
def test_exact_parts_by_both_ways(spark, broadcast_words):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert rounded(lm.score(docs, broadcast_words=broadcast_words)) == expected([(r.doc_id, r.text) for r in docs.collect()])


def test_scores_are_better_than_words_alone(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = lm.score(docs).collect()
    unseen = [r for r in rows if r.held_out]
    assert all(r.score <= 0 for r in rows)
    assert sum(r.score for r in unseen) > sum(r.base_score for r in unseen) - 0.02 * sum(r.n_tokens for r in unseen)
    assert sum(r.score for r in rows) > sum(r.base_score for r in rows)


def test_filter_gives_counts_back_with_errors_on_one_side():
    rng = np.random.default_rng(3)
    h, c = rng.integers(0, 2**63, 4000, np.uint64), (rng.pareto(1, 4000) * 3 + 2).astype(np.int64)
    sizes = np.zeros((4, lm.LEVELS + 1), np.int64)
    sizes[lm.PAIRS] = 2 * np.bincount(lm.level_of(c), minlength=lm.LEVELS + 1)
    size = lm.slice_bytes(lm.bits_of(sizes, lm.LEAST), 2)
    filt = lm.Filter(np.zeros(2 * size, np.uint8), 2, lm.LEAST)
    own = np.zeros(size * 8, np.uint8)
    filt.add(own, lm.PAIRS, h, c)
    filt.bits[:size] = np.packbits(own, bitorder="little")
    truth = lm.COUNT_OF[lm.level_of(c)]
    got = filt.counts(lm.PAIRS, h)
    assert (got >= truth).all() and (got == truth).mean() > 0.97
    assert (filt.counts(lm.PAIRS, rng.integers(0, 2**63, 20000, np.uint64)) > 0).mean() < 0.03


def test_pairs_keep_their_contexts_apart():
    rng = np.random.default_rng(5)
    words = rng.integers(0, 2**64, 300_000, np.uint64)
    left, right = words[rng.integers(0, len(words), 400_000)], words[rng.integers(0, len(words), 400_000)]
    keys, which = np.unique(lm.pair_keys(left, right), return_inverse=True)
    assert len(keys) == len(np.unique(np.stack((left, right), 1), axis=0))
    assert len(np.unique(lm.context_of(words))) == len(np.unique(words))
    assert (keys[which] >> np.uint64(44) == left >> np.uint64(44)).all()


def test_counts_beyond_32_bits_do_not_wrap(spark):
    h, x = np.array([1 << 63], np.uint64), np.array([7], np.uint32)
    part = {"kind": lm.PAIRS, "bucket": 1, "hashes": h.tobytes(), "contexts": x.tobytes(), "counts": np.array([(1 << 32) - 1], lm.PART).tobytes()}
    word = {**part, "kind": lm.WORDS, "contexts": b""}
    rows = spark.createDataFrame([tuple(r[c] for c in ("kind", "bucket", "hashes", "counts", "contexts")) for r in [part, word] * 3], lm.NGRAMS)
    got = {r.kind: np.frombuffer(r.counts, lm.SUM).tolist() for r in lm.merge_counts(rows).collect()}
    assert got == {k: [3 * ((1 << 32) - 1)] for k in (lm.WORDS, lm.PAIRS, lm.CONTEXTS)}
    assert lm._vocabulary(lm.merge_counts(rows)).first()["count"] == 3 * ((1 << 32) - 1)


def test_levels_and_edges(spark):
    assert lm.level_of(np.array([1, 2, 3, 4])).tolist() == [1, 3, 4, 5] and lm.COUNT_OF[[1, 3, 4, 5]].tolist() == [1, 2, 3, 4.5]
    rows = [(1, None), (2, ""), (3, "A a\x0ba"), (None, "b"), (3, "A a\x0ba"), (4, "x " * 50000)]
    docs = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, score int")
    assert rounded(lm.score(docs)) == expected(rows)
    assert lm.score(docs.limit(0)).count() == 0
    only = docs.where("doc_id = 4").selectExpr("10L AS doc_id", "text")
    alone = next(i for i in range(100) if zlib.crc32(str(i).encode()) % 10 == 0)
    assert [r.train_tokens for r in lm.score(only.selectExpr(f"{alone}L AS doc_id", "text")).collect()] == [0]


def test_beyond_the_bound_nothing_is_left_out(spark, monkeypatch):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    docs = docs.select("doc_id", "text").unionByName(spark.createDataFrame([(None, "b"), (3, None), (7, "x " * 50000)], "doc_id long, text string"))
    by_score = lambda df: sorted(((r.doc_id, r.n_tokens, round(r.score, 6)) for r in df.collect()), key=str)
    whole = lm.score(docs)
    monkeypatch.setattr(lm, "MAX_BITS", 1 << 10)
    monkeypatch.setattr(lm, "SLICE_BITS", 1)  # a slice a bucket, as in the whole filter
    sliced = lm.score(docs)
    assert by_score(sliced) == by_score(whole) and rounded(sliced) == rounded(whole)
    monkeypatch.setattr(lm, "SLICE_BITS", 1 << 26)
    got, want = ({(i, n): s for i, n, s in by_score(df)} for df in (lm.score(docs), whole))
    assert got.keys() == want.keys() and abs(sum(got.values()) / sum(want.values()) - 1) < 0.01
    assert lm.score(docs.limit(0)).count() == 0
