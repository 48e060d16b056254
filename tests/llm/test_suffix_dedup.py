from hashlib import sha256

import numpy as np
import pytest

from corpuslab.llm import suffix_dedup as sd

SF = "/root/testdata/sf0.001"


def brute(rows):
    """doc_id -> (bytes, removed, spans, digest), one row an id."""
    seen, out = set(), {}
    for doc, text in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        data = (text or "").encode()
        gone = np.zeros(len(data) + 1, bool)
        for i in range(len(data) - sd.LENGTH + 1):
            w = data[i : i + sd.LENGTH]
            if w in seen:
                gone[i : i + sd.LENGTH] = True
            seen.add(w)
        kept = bytes(b for b, g in zip(data, gone) if not g)
        out[doc] = (len(data), int(gone.sum()), int((np.diff(gone.astype(int), prepend=0) == 1).sum()), sha256(kept).hexdigest())
    return out


def got(df):
    return {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in df.collect()}


def test_whole_table_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert got(sd.deduplicate(docs)) == brute([(r.doc_id, r.text) for r in docs.collect()])


def odd_rows():
    rng = np.random.default_rng(8)
    words = ["".join(rng.choice(list("abcdefé"), 5)) for _ in range(300)]
    say = lambda n: " ".join(rng.choice(words, n))
    passage, exact = say(30), "x" * 100
    rows = [(9, say(40) + passage + say(40)), (3, passage), (4, "tail " + passage[:99]), (5, passage[:100] + "!" + passage), (1, None), (2, ""), (6, "ab" * 400), (7, "ab" * 60), (8, "a" * 100), (10, "a" * 101), (12, exact), (11, exact), (-5, say(50))]
    rows += [(100 + k, say(int(rng.integers(0, 30))) + " " + passage + " " + say(int(rng.integers(0, 30)))) for k in range(60)]
    rows += [(300 + k, rows[0][1].replace(words[k], "zzz")) for k in range(20)]
    rows.append((None, say(20) + passage))
    return rows


def test_both_ways_of_refining_agree(monkeypatch):
    rng = np.random.default_rng(3)
    pieces = [bytes(rng.integers(97, 99, int(rng.integers(100, 260)), np.uint8)) for _ in range(30)]
    pieces += [p[7:] + p[:50] for p in pieces if len(p) > 110]
    data, lengths = b"".join(pieces), np.array([len(p) for p in pieces])
    threes = sd.SuffixArray(data, lengths).order
    monkeypatch.setattr(sd, "BY_THREES", sd.BY_TWOS)
    assert (threes == sd.SuffixArray(data, lengths).order).all()


@pytest.mark.parametrize("shard, chunk", [(2_000_000, 1 << 21), (3000, 500)])
def test_odd_texts_in_one_and_in_many_shards(spark, monkeypatch, shard, chunk):
    monkeypatch.setattr(sd, "SHARD_BYTES", shard)
    monkeypatch.setattr(sd, "CHUNK", chunk)
    monkeypatch.setattr(sd, "RANGE_BYTES", shard // 5)
    rows = odd_rows()
    docs = spark.createDataFrame([(*r, "k", 1) for r in rows], "doc_id long, text string, key string, start int").repartition(5)
    assert got(sd.deduplicate(docs)) == brute(rows)
    full = {r.doc_id: r for r in sd.deduplicate(docs, keep_text=True).collect()}
    for doc, text in rows:
        data, r = (text or "").encode(), full[doc]
        assert sha256(bytes(r.kept)).hexdigest() == r.kept_sha256 and sum(s.stop - s.start for s in r.spans) == r.n_removed == len(data) - len(r.kept)


def test_repeated_rows_and_empty_tables(spark):
    text = "same text " * 30
    docs = spark.createDataFrame([(1, text), (1, text), (2, text)], "doc_id long, text string")
    rows = sorted(map(tuple, sd.deduplicate(docs).select("doc_id", "n_removed").collect()))
    one = brute([(1, text), (2, text)])
    assert rows == [(1, one[1][1]), (1, one[1][1]), (2, len(text))]
    assert sd.deduplicate(docs.limit(0)).count() == 0


def test_common_prefixes_are_those_of_neighbours():
    rng = np.random.default_rng(1)
    base = bytes(rng.integers(97, 99, 400, np.uint8))
    pieces = [base[a:b] for a, b in ((0, 300), (50, 250), (0, 150), (120, 400))] + [b"a" * 260, b"a" * 130]
    array = sd.SuffixArray(b"".join(pieces), np.array([len(p) for p in pieces]))
    data = b"".join(pieces)
    windows = [data[i : i + sd.LENGTH] for i in array.order]
    assert windows == sorted(windows) and len(windows) == sum(len(p) - sd.LENGTH + 1 for p in pieces)
    share = lambda a, b: next((k for k, (x, y) in enumerate(zip(a, b)) if x != y), sd.LENGTH)
    assert array.common().tolist() == [0, *map(share, windows, windows[1:])]


def test_every_equal_window_has_the_same_hash():
    rng = np.random.default_rng(5)
    text = bytes(rng.integers(97, 123, 3000, np.uint8))
    a, b = sd.Chunk([text]), sd.Chunk([b"head" * 7, text[500:900], b""])
    assert (a.least[500 : 900 - 99] == b.least[28 : 28 + 301]).all() and (b.least[:28] == 0).all()
    assert set(sd.spread(a.least).tolist()) == set(a.places().tolist())
