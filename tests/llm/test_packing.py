import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from corpuslab.llm import packing

SF = "/root/testdata/sf0.001"


def check(rows, texts):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(packing.default_tokenizer())
    by_doc, by_sequence = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r)
        by_sequence[r.sequence_id].append((r.offset, r.length))
    assert set(by_doc) == set(texts)
    for doc, text in texts.items():
        ids = np.array([*tok.encode(text or "", add_special_tokens=False).ids, 0], "<u4")
        parts = sorted(by_doc[doc], key=lambda r: r.piece)
        assert [r.piece for r in parts] == list(range(-(-len(ids) // 2048)))
        assert [(r.start, r.length, r.ids_crc32) for r in parts] == [(s, len(ids[s : s + 2048]), zlib.crc32(ids[s : s + 2048].tobytes())) for s in range(0, len(ids), 2048)]
    for places in by_sequence.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 2048
    return len(by_sequence), sum(r.length for r in rows)


def test_whole_table(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = packing.pack(docs).collect()
    bins, tokens = check(rows, {r.doc_id: r.text for r in docs.collect()})
    assert bins <= 1.02 * -(-tokens // 2048) + 1


def test_odd_texts(spark):
    texts = {1: None, 2: "", 3: "It's 12 O'Clock now é \x0b x", 4: "a <|endoftext|> b <|ENDOFTEXT|>", 5: "\x01 a\x01b ΑΣ ΣΑΣ", 6: "w" * 9000, 7: "long words " * 4000, 8: "x" * 300_000, 9: "a." * 100_000, 10: "Éa,ÉA. İx, x'SY don't, 1,2.3 ﬁ ǆ ﷺ \u0958, e\u0301, a\u0301b ,'s it's,x", 11: "a\u00a0b\u2003c\x1cd \x85 e", 12: "日本語 text, 한국어. ελλάδΑΣ, ß ẞ"}
    docs = spark.createDataFrame([(k, v, 1) for k, v in texts.items()], "doc_id long, text string, task int")
    check(packing.pack(docs).collect(), texts)
    twice = packing.pack(docs.union(docs)).collect()
    assert len(twice) == 2 * len(packing.pack(docs).collect()) and len({(r.sequence_id, r.offset) for r in twice}) == len(twice)
    assert packing.pack(docs.limit(0)).count() == 0


@settings(max_examples=60, deadline=None)
@given(st.dictionaries(st.integers(1, 64), st.integers(1, 9), min_size=1, max_size=20))
def test_packings_hold_every_piece(counts):
    first = packing.best_fit(counts, 64)
    better = packing.local_search(first, 64)
    for made in (first, better):
        held = Counter()
        for pattern, times in made.items():
            assert sum(pattern) <= 64 and times > 0
            held.update({k: n * times for k, n in Counter(pattern).items()})
        assert held == Counter(counts)
    assert sum(better.values()) <= sum(first.values())
    squares = lambda m: sum(n * sum(p) ** 2 for p, n in m.items())
    assert squares(better) >= squares(first)


@pytest.mark.parametrize("made, bins", [({(30, 30): 1, (34, 4): 1, (26, 4): 1}, 2), ({(40, 20): 2, (4,): 1}, 2), ({(33, 20): 1, (31, 11): 1, (9,): 1, (24,): 1}, 2)])
def test_local_search_empties_bins(made, bins):
    assert sum(packing.local_search(Counter(made), 64).values()) <= bins
