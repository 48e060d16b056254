"""Bigram language-model scores from a log-frequency Bloom filter.

Training counts words and word pairs of whole texts: each task sorts what it read and adds up
equal ones, and ships packed hashes by hash bucket, so that a frequent word is one number a
task. A count c has the level 1 + floor(log(c) / log(BASE)); the filter holds the n-gram once
for each level up to its own, and probing level after level until one is missing gives the
count back, quantised, with errors on one side. It holds words, pairs seen ``MIN_PAIR`` times or
more, and for each context the sum of those pairs. Each bucket owns a slice of the bits and is
built by one task; while they need ``MAX_BITS`` at most together, the driver strings the slices
together and broadcasts them. Beyond that the filter stays in slices of about ``SLICE_BITS``: the
n-grams that a chunk of texts has are sent to their slices, and the levels found there back to
the chunk (``_by_slices``). No n-gram is left out at any size.

p(w | v) = DISCOUNT c(v w) / c(v) + (1 - DISCOUNT c(v kept) / c(v)) p(w), with p(w) additively
smoothed; the first word of a text has p(w). The base score is exact: counts of all words are
broadcast while there are at most ``BROADCAST_WORDS`` (12 bytes each), else joined by shuffling
(document, word) counts; both give the same.

Defined cases: null text is empty, one end token; texts may be of any length. A null id is
trained on and not held out. Rows that repeat an id count and are scored each. Without training
rows N = V = 0 and each token has chance 1. Empty tables give empty results.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpuslab.llm.packed import COUNTS_ARROW, PART, SUM, added, bucket_count, slices, summed
from corpuslab.llm.workers import tidied
from corpuslab.storage import stage

END = b"\n"  # no word holds white space
BASE = math.sqrt(2)
LEVELS = 120
MIN_PAIR = 2
DISCOUNT = 0.75
BITS_AN_ITEM = 10
PROBES = 7
MAX_BITS = 1 << 29
SLICE_BITS = 1 << 26
BROADCAST_WORDS = 6_000_000
CHUNK = 1_500_000  # tokens that a task holds before it adds up
MEMO = 200_000
WORDS, PAIRS, CONTEXTS = 1, 2, 3
GOLDEN = np.uint64(0x9E3779B97F4A7C15)
DEALT = 20  # bits of a hash that buckets may go by
CONTEXT_HIGH = np.uint64(((1 << DEALT) - 1) << (64 - DEALT))
CONTEXT = np.uint64(((1 << DEALT + 32) - 1) << (32 - DEALT))
#: Counts of n-grams; of pairs also the 32 bits of the context that follow those in the hash.
NGRAMS = "kind int, bucket int, hashes binary, counts binary, contexts binary"
NGRAMS_ARROW = COUNTS_ARROW.append(pa.field("contexts", pa.binary()))
BLOCK = np.uint64(512)  # bits


def held_out(doc_id: Column, parts: int = 10) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % parts == 0, F.lit(False))


def level_of(count: np.ndarray) -> np.ndarray:
    return (1 + np.floor(np.log(np.maximum(count, 1)) / math.log(BASE) + 1e-9)).astype(np.int64).clip(1, LEVELS)


#: The count that a level stands for: the mean of the whole numbers that have it.
COUNT_OF = np.zeros(LEVELS + 2)
for _level in range(1, LEVELS + 1):
    _low, _high = math.ceil(BASE ** (_level - 1) - 1e-9), math.ceil(BASE**_level - 1e-9) - 1
    COUNT_OF[_level] = (_low + max(_low, _high)) / 2


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    return h ^ (h >> np.uint64(29))


def pair_keys(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """64 bits, the highest DEALT of which are the context's: all pairs of a context share a bucket."""
    both = mixed((left * GOLDEN) ^ (right + (left >> np.uint64(7))))
    return (left & CONTEXT_HIGH) | (both >> np.uint64(DEALT))


def context_of(word: np.ndarray) -> np.ndarray:
    """What a word is counted by as a context: its highest DEALT + 32 bits."""
    return word & CONTEXT


class Words(dict):
    """Hashes of words, kept while they are few."""

    def __missing__(self, word: bytes) -> int:
        self[word] = h = xxhash.xxh64_intdigest(word, 7)
        return h

    def of(self, text: bytes) -> np.ndarray:
        if len(self) > MEMO:
            self.clear()
        words = text.lower().split()
        words.append(END)
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def _texts(batch: pa.RecordBatch, column: int) -> Iterator[bytes]:
    for t in batch.column(column).cast(pa.large_binary()):
        yield t.as_py() or b""


def _pair_slices(left: np.ndarray, right: np.ndarray, buckets: int) -> Iterator[dict]:
    """Rows of NGRAMS of pairs of words; those met once have no counts."""
    keys, first, counts = summed(pair_keys(left, right), np.ones(len(left), np.int64))
    contexts = ((left[first] >> np.uint64(32 - DEALT)) & np.uint64(0xFFFFFFFF)).astype("<u4")
    edges = np.searchsorted(keys, np.arange(1, buckets, dtype=np.uint64) * np.uint64((1 << 64) // buckets))
    for bucket, (h, x, c) in enumerate(zip(*(np.split(v, edges) for v in (keys, contexts, counts)))):
        for some, several in ((c == 1, False), (c > 1, True)):
            if some.any():
                yield {"kind": PAIRS, "bucket": bucket, "hashes": h[some].tobytes(), "contexts": x[some].tobytes(), "counts": c[some].astype(PART).tobytes() if several else b""}


def count_ngrams(texts: DataFrame, buckets: int) -> DataFrame:
    """texts: (text). NGRAMS of words and pairs, a few rows a task, kind and bucket."""

    @tidied
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, held, n = Words(), [], 0

        def added() -> Iterator[pa.RecordBatch]:
            tokens = np.concatenate(held)
            within = np.ones(len(tokens) - 1, bool)
            within[np.cumsum([len(t) for t in held])[:-1] - 1] = False
            for rows in (list(slices(WORDS, tokens, buckets)), list(_pair_slices(tokens[:-1][within], tokens[1:][within], buckets))):
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, NGRAMS_ARROW)

        for batch in batches:
            for text in _texts(batch, 0):
                held.append(words.of(text))
                n += len(held[-1])
                if n >= CHUNK:
                    yield from added()
                    held, n = [], 0
        if held:
            yield from added()

    return texts.mapInArrow(count, NGRAMS)


def _added_pairs(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted pairs, their contexts and the sums of their counts."""
    hashes, contexts, counts = [np.zeros(0, np.uint64)], [np.zeros(0, np.uint32)], [np.zeros(0, np.int64)]
    for k, h, x, c in zip(*(table.column(name) for name in ("kind", "hashes", "contexts", "counts"))):
        if k.as_py() == PAIRS:
            hashes.append(np.frombuffer(h.as_py(), "<u8"))
            contexts.append(np.frombuffer(x.as_py(), "<u4"))
            counts.append(np.frombuffer(c.as_py(), PART).astype(np.int64) if len(c.as_py()) else np.ones(len(hashes[-1]), np.int64))
    keys, first, sums = summed(np.concatenate(hashes), np.concatenate(counts))
    low = np.concatenate(contexts)[first].astype(np.uint64)
    return keys, (keys & CONTEXT_HIGH) | (low << np.uint64(32 - DEALT)), sums


def merge_counts(partial: DataFrame) -> DataFrame:
    """One row a bucket and kind: words with their counts, pairs of MIN_PAIR or more and their
    contexts. The pairs of a context share a bucket."""

    def merge(table: pa.Table) -> pa.Table:
        bucket = table.column("bucket")[0].as_py()
        words = added(table, WORDS)
        keys, contexts, counts = _added_pairs(table)
        often = counts >= MIN_PAIR
        context, _, sums = summed(contexts[often], counts[often])
        rows = [{"kind": k, "bucket": bucket, "hashes": h.tobytes(), "counts": c.astype(SUM).tobytes()} for k, h, c in ((WORDS, *words), (PAIRS, keys[often], counts[often]), (CONTEXTS, context, sums)) if len(h)]
        return pa.Table.from_pylist(rows, NGRAMS_ARROW)

    return partial.groupBy("bucket").applyInArrow(merge, NGRAMS).drop("contexts")


def level_sizes(ngrams: DataFrame) -> np.ndarray:
    """[kind, level]: how many n-grams have that level."""

    @tidied
    def tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((4, LEVELS + 1), np.int64)
        for batch in batches:
            for kind, counts in zip(batch.column(0).to_pylist(), batch.column(1)):
                total[kind] += np.bincount(level_of(np.frombuffer(counts.as_py(), SUM)), minlength=LEVELS + 1)
        kind, level = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(kind), pa.array(level), pa.array(total[kind, level])], ["kind", "level", "n"])

    out = np.zeros((4, LEVELS + 1), np.int64)
    for r in ngrams.select("kind", "counts").mapInArrow(tally, "kind long, level long, n long").groupBy("kind", "level").agg(F.sum("n").alias("n")).collect():
        out[r["kind"], r["level"]] = r["n"]
    return out


class Filter:
    """Bits in equal slices, a slice a hash bucket; levels from ``least[kind]`` up are stored."""

    def __init__(self, bits: np.ndarray, buckets: int, least: dict[int, int]):
        self.bits, self.least = bits, least
        self.shift = np.uint64(64 - (buckets.bit_length() - 1))  # buckets: a power of two, 2 at least
        self.slice = np.uint64(8 * len(bits) // buckets)

    def _steps(self, h: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
        """First bit of an item's block, and nine bits a probe that say where in it. The probes
        of an item share a block, and so a line of the processor's cache."""
        item = mixed(h + np.uint64(int(GOLDEN) * 2 * level % (1 << 64)))
        block = ((item >> np.uint64(32)) * (self.slice // BLOCK)) >> np.uint64(32)
        return block * BLOCK, item * GOLDEN

    @staticmethod
    def _at(block: np.ndarray, where: np.ndarray, k: int) -> np.ndarray:
        """Place k within the slice."""
        return block + ((where >> np.uint64(9 * k + 1)) & (BLOCK - np.uint64(1)))

    def add(self, own: np.ndarray, kind: int, h: np.ndarray, count: np.ndarray) -> None:
        """own: the bits, a byte each, of the slice that all of h have."""
        h, level = self.tagged(kind, h), level_of(count)
        for j in range(self.least[kind], int(level.max(initial=0)) + 1):
            start, step = self._steps(h[level >= j], j)
            for k in range(PROBES):
                own[self._at(start, step, k)] = 1

    @staticmethod
    def tagged(kind: int, h: np.ndarray) -> np.ndarray:
        """Its low bits tell kinds apart; its high ones still name the bucket."""
        return h ^ np.uint64(kind * 0x5BD1E995)

    def counts(self, kind: int, h: np.ndarray) -> np.ndarray:
        """Quantised counts; 0 where the first level that is stored is missing."""
        return COUNT_OF[self.levels(kind, h, (h >> self.shift) * self.slice)]

    def levels(self, kind: int, h: np.ndarray, base: np.ndarray) -> np.ndarray:
        """base: where the slice of each begins."""
        h, alive, level = self.tagged(kind, h), np.arange(len(h)), np.zeros(len(h), np.int64)
        for j in range(self.least[kind], LEVELS + 1):
            start, step = self._steps(h, j)
            for k in range(PROBES):
                at = base + self._at(start, step, k)
                there = np.flatnonzero((self.bits[at >> np.uint64(3)] >> (at & np.uint64(7)).astype(np.uint8)) & 1)
                if len(there) < len(at):
                    h, base, start, step, alive = h[there], base[there], start[there], step[there], alive[there]
                if not len(alive):
                    return level
            level[alive] = j
        return level


LEAST = {WORDS: 1, PAIRS: int(level_of(np.array([MIN_PAIR]))[0]), CONTEXTS: 1}


def bits_of(sizes: np.ndarray, least: dict[int, int]) -> int:
    """What all n-grams from those levels up need."""
    levels = np.arange(LEVELS + 1)
    return BITS_AN_ITEM * int(sum((sizes[k] * (levels - least[k] + 1).clip(0)).sum() for k in least))


def slice_bytes(bits: int, slices: int) -> int:
    return 64 * max(1, -(-bits // 512 // slices))


def build_filter(ngrams: DataFrame, sizes: np.ndarray, buckets: int) -> Filter:
    """All n-grams, whose bits fit MAX_BITS."""
    size = slice_bytes(bits_of(sizes, LEAST), buckets)
    shape, empty = Filter(np.zeros(size * buckets, np.uint8), buckets, LEAST), Filter(np.zeros(0, np.uint8), buckets, LEAST)
    empty.slice = shape.slice

    def fill(table: pa.Table) -> pa.Table:
        own = np.zeros(size * 8, np.uint8)
        for kind, h, c in zip(table.column("kind").to_pylist(), table.column("hashes"), table.column("counts")):
            empty.add(own, kind, np.frombuffer(h.as_py(), "<u8"), np.frombuffer(c.as_py(), SUM))
        return pa.table({"bucket": pa.array([table.column("bucket")[0].as_py()], pa.int32()), "bits": [np.packbits(own, bitorder="little").tobytes()]})

    for r in stage(ngrams.groupBy("bucket").applyInArrow(fill, "bucket int, bits binary"), "bits").toLocalIterator():
        shape.bits[r.bucket * size : (r.bucket + 1) * size] = np.frombuffer(r.bits, np.uint8)
    return shape


def smoothed(count: np.ndarray, total: int, distinct: int) -> np.ndarray:
    return (count + 0.1) / (total + 0.1 * (distinct + 1))


def log_chances(words: np.ndarray, starts: np.ndarray, single: np.ndarray, kept: np.ndarray, seen: np.ndarray, pair: np.ndarray) -> np.ndarray:
    """Of each token of texts that begin at starts. words: numbers that single, kept and seen go by;
    pair: counts of each token with the next."""
    alone, left = single[words], words[:-1]
    kept, seen = kept[left], seen[left]
    chance = np.concatenate((alone[:1], DISCOUNT * np.minimum(pair, kept) / seen + (1 - DISCOUNT * kept / seen) * alone[1:]))
    chance[starts] = alone[starts]
    return np.log10(chance.clip(max=1))


class Known(dict):
    """word -> a running number; what is known of a word is looked up once and kept by number."""

    def __init__(self):
        super().__init__()
        self.hashes: list[int] = []

    def __missing__(self, word: bytes) -> int:
        self[word] = n = len(self.hashes)
        self.hashes.append(xxhash.xxh64_intdigest(word, 7))
        return n


class Scorer:
    """Scores texts with the filter, and with exact word counts where they are given."""

    def __init__(self, filt: Filter, total: int, distinct: int, exact: tuple[np.ndarray, np.ndarray] | None):
        self.filt, self.total, self.distinct, self.exact = filt, total, distinct, exact
        self.forget()

    def forget(self) -> None:
        self.known = Known()
        self.hashes = np.zeros(0, np.uint64)
        self.single, self.kept, self.seen, self.base = (np.zeros(0) for _ in range(4))
        self.met = np.zeros(0, bool)

    def numbers(self, text: bytes) -> np.ndarray:
        words = text.lower().split()
        words.append(END)
        return np.fromiter(map(self.known.__getitem__, words), np.int64, len(words))

    def _learn(self) -> None:
        h = np.array(self.known.hashes[len(self.hashes) :], np.uint64)
        if not len(h):
            return
        single = self.filt.counts(WORDS, h)
        kept = self.filt.counts(CONTEXTS, context_of(h))
        # at least what the kept pairs and the word itself say, so that no chance exceeds 1
        columns = {"hashes": h, "single": self.smooth(single), "kept": kept, "seen": np.maximum(np.maximum(single, kept), 1)}
        if self.exact:
            count = self.exact_counts(h)
            columns |= {"base": np.log10(self.smooth(count)), "met": count > 0}
        for name, more in columns.items():
            setattr(self, name, np.concatenate((getattr(self, name), more)))

    def exact_counts(self, h: np.ndarray) -> np.ndarray:
        keys, counts = self.exact
        if not len(keys):
            return np.zeros(len(h), np.int64)
        at = np.searchsorted(keys, h).clip(max=len(keys) - 1)
        return np.where(keys[at] == h, counts[at], 0)

    def smooth(self, count: np.ndarray) -> np.ndarray:
        return smoothed(count, self.total, self.distinct)

    def score(self, texts: list[np.ndarray]) -> dict[str, np.ndarray]:
        """texts: numbers() of each."""
        self._learn()
        words = np.concatenate(texts)
        starts = np.cumsum([0, *map(len, texts)])[:-1]
        tokens = self.hashes[words]
        pairs, which = np.unique(pair_keys(tokens[:-1], tokens[1:]), return_inverse=True)
        log = log_chances(words, starts, self.single, self.kept, self.seen, self.filt.counts(PAIRS, pairs)[which])
        out = {"n_tokens": np.diff(np.append(starts, len(words))), "score": np.add.reduceat(log, starts)}
        if self.exact:
            out |= {"n_known": np.add.reduceat(self.met[words].astype(np.int64), starts), "base_score": np.add.reduceat(self.base[words], starts)}
        return out


SCORED = "doc_id long, held_out boolean, n_tokens long, score double"


def _score(docs: DataFrame, shared, exact: bool) -> DataFrame:
    """docs: (doc_id, held_out, text). With exact counts n_known and base_score too, else the
    words of each row and how often it has them."""

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bits, buckets, least, total, distinct, counts = shared.value
        own, nth, task = Scorer(Filter(bits, buckets, least), total, distinct, counts), 0, TaskContext.get().partitionId()
        for batch in batches:
            held, n, first = [], 0, 0
            for i, text in enumerate(_texts(batch, 2)):
                held.append(own.numbers(text))
                n += len(held[-1])
                if n < CHUNK // 4 and i + 1 < batch.num_rows:
                    continue
                got = own.score(held)
                columns = [*batch.slice(first, len(held)).columns[:2], pa.array(got["n_tokens"]), pa.array(got["score"])]
                names = ["doc_id", "held_out", "n_tokens", "score"]
                if exact:
                    columns += [pa.array(got["n_known"]), pa.array(got["base_score"])]
                    names += ["n_known", "base_score"]
                else:
                    bags = [np.unique(own.hashes[t], return_counts=True) for t in held]
                    columns += [pa.array([task] * len(held), pa.int64()), pa.array(range(nth, nth + len(held)), pa.int64()), pa.array([k.view(np.int64) for k, _ in bags], pa.list_(pa.int64())), pa.array([c for _, c in bags], pa.list_(pa.int64()))]
                    names += ["task", "nth", "words", "times"]
                yield pa.RecordBatch.from_arrays(columns, names)
                nth += len(held)
                first, held, n = i + 1, [], 0
                if len(own.known) > MEMO:
                    own.forget()

    more = "n_known long, base_score double" if exact else "task long, nth long, words array<long>, times array<long>"
    return docs.mapInArrow(run, f"{SCORED}, {more}")


def _exact(ngrams: DataFrame, distinct: int, total: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of all words and their counts, filled in part by part: the driver never holds
    them twice."""
    parts = ngrams.where(F.col("kind") == WORDS)
    sizes = {r.bucket: r.n for r in parts.select("bucket", (F.octet_length("counts") / 8).cast("long").alias("n")).collect()}
    start, at = {}, 0
    for bucket in sorted(sizes):
        start[bucket], at = at, at + sizes[bucket]
    keys, counts = np.empty(distinct, np.uint64), np.empty(distinct, np.uint32 if total < 1 << 32 else np.uint64)
    for r in parts.select("bucket", "hashes", "counts").toLocalIterator():
        a = start[r.bucket]
        keys[a : a + sizes[r.bucket]] = np.frombuffer(r.hashes, "<u8")
        counts[a : a + sizes[r.bucket]] = np.frombuffer(r.counts, SUM)
    return keys, counts


def _vocabulary(ngrams: DataFrame) -> DataFrame:
    """(word, count) rows of the exact word counts."""

    @tidied
    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for h, c in zip(batch.column(0), batch.column(1)):
                yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(h.as_py(), "<i8")), pa.array(np.frombuffer(c.as_py(), SUM).astype(np.int64))], ["word", "count"])

    return ngrams.where(F.col("kind") == WORDS).select("hashes", "counts").mapInArrow(spread, "word long, count long")


# -- a filter beyond MAX_BITS ------------------------------------------------------------------------

ASKS = "part int, rank int, task long, nth long, kind int, a binary, b binary, c binary, d binary, ids array<long>, held array<boolean>, sizes array<long>"
ASKS_ARROW = pa.schema([("part", pa.int32()), ("rank", pa.int32()), ("task", pa.int64()), ("nth", pa.int64()), ("kind", pa.int32()), *((c, pa.binary()) for c in "abcd"), ("ids", pa.list_(pa.int64())), ("held", pa.list_(pa.bool_())), ("sizes", pa.list_(pa.int64()))])
NGRAM, ASK, PLAN = 0, 1, 2  # ranks: a slice is whole before it is asked


def _asks(docs: DataFrame, parts: int) -> DataFrame:
    """docs: (doc_id, held_out, text). For each chunk of texts an ASK row a slice, a = hashes of its
    words and b = its pairs, sorted, each once; and one PLAN row, a = hashes of all its words,
    b = their numbers in the order of the texts, low halves first."""
    edges = np.arange(1, parts, dtype=np.uint64) * np.uint64((1 << 64) // parts)

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, held, n, nth, task = Words(), [], 0, 0, TaskContext.get().partitionId()

        def chunk() -> pa.RecordBatch:
            tokens = np.concatenate([t for *_, t in held])
            own, at = np.unique(tokens, return_inverse=True)
            pairs = np.unique(pair_keys(tokens[:-1], tokens[1:]))
            cut = zip(np.split(own, np.searchsorted(own, edges)), np.split(pairs, np.searchsorted(pairs, edges)))
            rows = [{"part": i, "rank": ASK, "task": task, "nth": nth, "a": w.tobytes(), "b": p.tobytes()} for i, (w, p) in enumerate(cut) if len(w) or len(p)]
            halves = at.astype("<u4").view("<u2").reshape(-1, 2).T.tobytes()
            rows.append({"part": (task * 31 + nth) % parts, "rank": PLAN, "task": task, "nth": nth, "a": own.tobytes(), "b": halves, "ids": [i for i, *_ in held], "held": [h for _, h, _ in held], "sizes": [len(t) for *_, t in held]})
            return pa.RecordBatch.from_pylist(rows, ASKS_ARROW)

        for batch in batches:
            for i, h, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), _texts(batch, 2)):
                held.append((i, h, words.of(text)))
                n += len(held[-1][2])
                if n >= CHUNK // 4:
                    yield chunk()
                    held, n, nth = [], 0, nth + 1
        if held:
            yield chunk()

    return docs.mapInArrow(run, ASKS)


def _answers(rows: DataFrame, size: int) -> DataFrame:
    """rows: ASKS, sorted by part and rank. Each ASK row answered: a, b = levels of its words and their
    contexts, c = exact counts of its words, d = levels of its pairs. PLAN rows are passed on."""

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, own, exact, filt, keys, counts = -1, None, [], None, None, None
        for batch in batches:
            out = []
            for r in (row for i in range(batch.num_rows) for row in batch.slice(i, 1).to_pylist()):
                if r["rank"] == PLAN:
                    out.append(r)
                    continue
                if r["part"] != part:
                    part, own, exact, filt = r["part"], np.zeros(size * 8, np.uint8), [], None
                    shape = Filter(np.zeros(0, np.uint8), 2, LEAST)
                    shape.slice = np.uint64(size * 8)
                h = np.frombuffer(r["a"], "<u8")
                if r["rank"] == NGRAM:
                    c = np.frombuffer(r["b"], SUM)
                    shape.add(own, r["kind"], h, c)
                    if r["kind"] == WORDS:
                        exact.append((h, c))
                    continue
                if filt is None:
                    filt, shape.bits, own = shape, np.packbits(own, bitorder="little"), None
                    keys, counts = (np.concatenate(x) for x in zip(*exact)) if exact else (np.zeros(0, np.uint64), np.zeros(0, np.uint64))
                    order, exact = np.argsort(keys), []
                    keys, counts = keys[order], counts[order]
                pairs = np.frombuffer(r["b"], "<u8")
                level = {kind: filt.levels(kind, x, np.zeros(len(x), np.uint64)).astype(np.uint8).tobytes() for kind, x in ((WORDS, h), (CONTEXTS, context_of(h)), (PAIRS, pairs))}
                at = np.searchsorted(keys, h).clip(max=max(len(keys) - 1, 0))
                known = np.where(keys[at] == h, counts[at], 0) if len(keys) else np.zeros(len(h))
                out.append({"part": part, "rank": ASK, "task": r["task"], "nth": r["nth"], "a": level[WORDS], "b": level[CONTEXTS], "c": known.astype(SUM).tobytes(), "d": level[PAIRS]})
            if out:
                yield pa.RecordBatch.from_pylist(out, ASKS_ARROW)

    return rows.mapInArrow(run, ASKS)


def _by_slices(docs: DataFrame, ngrams: DataFrame, buckets: int, bits: int, total: int, distinct: int) -> DataFrame:
    """docs: (doc_id, held_out, text). SCORED with n_known and base_score."""
    parts = buckets
    while parts > 32 and bits // (parts // 2) <= SLICE_BITS:
        parts //= 2
    stored = ngrams.select((F.col("bucket") / F.lit(buckets // parts)).cast("int").alias("part"), F.lit(NGRAM).alias("rank"), "kind", F.col("hashes").alias("a"), F.col("counts").alias("b"))
    asked = _asks(docs, parts).unionByName(stored, allowMissingColumns=True).repartition(parts, "part").sortWithinPartitions("part", "rank")

    def finish(table: pa.Table) -> pa.Table:
        table = table.sort_by([("rank", "ascending"), ("part", "ascending")])
        plan, replies = table.slice(table.num_rows - 1).to_pylist()[0], table.slice(0, table.num_rows - 1)
        single, context, count, pair = (np.frombuffer(b"".join(replies.column(c).to_pylist()), kind) for c, kind in zip("abcd", ("u1", "u1", SUM, "u1")))
        hashes, halves = np.frombuffer(plan["a"], "<u8"), np.frombuffer(plan["b"], "<u2")
        words = halves.reshape(2, -1).T.astype(np.int64) @ np.array([1, 1 << 16])
        starts = np.cumsum([0, *plan["sizes"]])[:-1]
        single, kept = COUNT_OF[single], COUNT_OF[context]
        tokens = hashes[words]
        which = np.unique(pair_keys(tokens[:-1], tokens[1:]), return_inverse=True)[1]
        log = log_chances(words, starts, smoothed(single, total, distinct), kept, np.maximum(np.maximum(single, kept), 1), COUNT_OF[pair][which])
        base = np.log10(smoothed(count, total, distinct))[words]
        columns = [pa.array(plan["ids"], pa.int64()), pa.array(plan["held"]), pa.array(plan["sizes"], pa.int64()), np.add.reduceat(log, starts), np.add.reduceat((count > 0)[words].astype(np.int64), starts), np.add.reduceat(base, starts)]
        return pa.table(columns, ["doc_id", "held_out", "n_tokens", "score", "n_known", "base_score"])

    return _answers(asked, slice_bytes(bits, parts)).groupBy("task", "nth").applyInArrow(finish, f"{SCORED}, n_known long, base_score double")


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", broadcast_words: int = BROADCAST_WORDS) -> DataFrame:
    """One row per input row: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(F.col(id_col)).alias("held_out"), F.col(text_col).alias("text"))
    buckets = bucket_count(spark)
    ngrams = stage(merge_counts(count_ngrams(rows.where(~F.col("held_out")).select("text"), buckets)), "ngrams")
    sizes = level_sizes(ngrams)
    words = _vocabulary(ngrams)
    n = words.agg(F.count(F.lit(1)).alias("v"), F.coalesce(F.sum("count"), F.lit(0)).alias("n")).first()
    if (bits := bits_of(sizes, LEAST)) > MAX_BITS:
        scored = _by_slices(rows, ngrams, buckets, bits, n.n, n.v)
        return scored.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(n.n).cast("long").alias("train_tokens"), "base_score", "score")
    filt = build_filter(ngrams, sizes, buckets)
    few = n.v <= broadcast_words
    exact = None
    if few:
        exact = _exact(ngrams, n.v, n.n)
    shared = spark.sparkContext.broadcast((filt.bits, buckets, filt.least, n.n, n.v, exact))
    scored = stage(_score(rows, shared, few), "scored")
    shared.destroy()  # the largest thing that executors hold; what it was for is staged
    if not few:
        tokens = scored.select("task", "nth", F.explode(F.arrays_zip("words", "times")).alias("t")).select("task", "nth", F.col("t.words").alias("word"), F.col("t.times").alias("times"))
        count = F.coalesce(F.col("count"), F.lit(0))
        log = F.log10((count + 0.1) / (n.n + 0.1 * (n.v + 1)))
        known = tokens.join(words, "word", "left").groupBy("task", "nth").agg(F.sum(F.when(count > 0, F.col("times")).otherwise(0)).alias("n_known"), F.sum(F.col("times") * log).alias("base_score"))
        scored = scored.join(known, ["task", "nth"])
    return scored.select("doc_id", "held_out", "n_tokens", "n_known", F.lit(n.n).cast("long").alias("train_tokens"), "base_score", "score")
