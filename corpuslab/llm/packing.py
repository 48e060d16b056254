"""Best-fit packing of tokenised documents into sequences, improved by swaps.

Only counts of piece lengths reach the driver: at most ``capacity`` numbers at any data size.
The packing is made of them. A pattern is a multiset of lengths with a multiplicity; opening a
pattern for the longest piece left, best-filling the gap with one or two more, and repeating it
as often as the counts allow exhausts a length each time, so there are at most about as many
patterns as lengths. A local search then works on underfull patterns: it moves a piece, swaps
one for one, or two for one, whenever the sum of squared fills grows, for as many pairs of bins
as the two patterns have; patterns that empty go.

Workers tokenise once: they write pieces with a CRC, the task that wrote them and a running
number per length in that task. Prefix sums over (length, task) make it a rank per length, and
ranks are cut by the patterns into slots. No group of pieces meets in one task.

Workers encode distinct parts of words, and keep common ones; see ``WordTokenizer``. Texts holding
markers of special tokens go to the tokenizer whole.

Defined cases: null text is empty and makes one piece, the end id alone. Rows that repeat an
id are packed each. An empty table gives no sequence. Other columns are ignored.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right
from collections import Counter
from collections.abc import Iterator
from unicodedata import normalize

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corpuslab.llm.workers import tidied
from corpuslab.storage import stage

CAPACITY = 2048
END_ID = 0
CACHED_PARTS = 500_000
GROUP_BYTES = 8_000_000  # of text, tokenised in one step
SEARCH_STEPS = 20_000
SEPARATOR = "\x01"
#: Borders between units: on both sides of a digit, and where letters and marks meet. An apostrophe may
#: open an ending, so it is no mark here; other letters than lower-case ones may, normalized, end in a mark.
BORDERS = (("([0-9])", r" \1 "), (r"(\p{Ll})([!-&(-/:-@\[-`{-~])", r"\1 \2"), (r"([!-&(-/:-@\[-`{-~])(\p{Ll})", r"\1 \2"))
DOTTED = "\u0130"  # lower-cased to two characters
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, task long, nth long"


def default_tokenizer() -> str:
    from corpuslab import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


class WordTokenizer:
    """ids of whole texts.

    The tokenizer drops white space and cuts a text into units (letters, single digits, other
    characters, some English endings) that it encodes one by one. So the distinct words of some texts
    are cut at borders that are always between units; distinct parts are encoded once, and
    words and texts are strung together from them by number, in arrays. Parts met again and again
    are kept, CACHED_PARTS at most.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        # for letters that the normalizer leaves as they are
        self.bare = Tokenizer(self.tokenizer.model)
        self.bare.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        (self.mark,) = self._ids(SEPARATOR)
        vocabulary = self.tokenizer.get_vocab()
        self.ends_word = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends_word[[k for token, k in vocabulary.items() if token.endswith("</w>")]] = True
        self.known, self.met = pa.array([], pa.string()), np.zeros(0, np.int64)
        self.ids, self.counts = np.zeros(0, "<u4"), np.zeros(0, np.int64)

    def _ids(self, text: str) -> np.ndarray:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4")

    def _letters(self, parts: pa.Array) -> np.ndarray:
        """Which parts, composed as they are, are letters only and in lower case."""
        out = pc.match_substring_regex(parts, "^[a-z]+$").to_numpy(zero_copy_only=False)
        other = np.flatnonzero(~out)
        some = parts.take(pa.array(other))
        out[other] = pc.and_(pc.equal(pc.utf8_lower(some), some), pc.match_substring_regex(some, r"^\p{L}+$")).to_numpy(zero_copy_only=False)
        return out

    def _learn(self, parts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(order, ids, counts): ids of all parts on end, in that order, and how many each has."""
        letters = self._letters(parts)
        order, ids, counts = [], [], []
        for kind, own in ((self._run_together, np.flatnonzero(letters)), (self._apart, np.flatnonzero(~letters))):
            for at in np.split(own, range(4096, len(own), 4096)):
                if len(at):
                    found = kind(parts.take(pa.array(at)).to_pylist())
                    order.append(at)
                    ids.append(found[0])
                    counts.append(found[1])
        empty = np.zeros(0, np.int64)
        return np.concatenate([empty, *order]), np.concatenate([empty.astype("<u4"), *ids]), np.concatenate([empty, *counts])

    def _run_together(self, parts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Letters are one unit each, which ends with a token of a kind of its own."""
        (found,) = self.bare.encode_batch_fast([" ".join(parts)], add_special_tokens=False)
        ids = np.array(found.ids, "<u4")
        ends = np.flatnonzero(self.ends_word[ids]) + 1
        return (ids, np.diff(ends, prepend=0)) if len(ends) == len(parts) else self._apart(parts)

    def _apart(self, parts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Parts of any kind, with a unit between them that none of them holds."""
        if any(SEPARATOR in x for x in parts):
            found = [self._ids(x) for x in parts]
            return np.concatenate(found), np.array([len(x) for x in found])
        ids = self._ids(f" {SEPARATOR} ".join([*parts, ""]))
        marks = ids == self.mark
        return ids[~marks], np.diff(np.flatnonzero(marks), prepend=-1) - 1

    def _numbers(self, parts: pa.Array) -> np.ndarray:
        """Of distinct parts; those not known yet are learnt."""
        at = pc.index_in(parts, value_set=self.known).fill_null(-1).to_numpy(zero_copy_only=False).astype(np.int64)
        new = np.flatnonzero(at < 0)
        order, ids, counts = self._learn(parts.take(pa.array(new)))
        at[new[order]] = len(self.known) + np.arange(len(new))
        self.known = pa.concat_arrays([self.known, parts.take(pa.array(new[order]))])
        self.ids, self.counts = np.append(self.ids, ids), np.append(self.counts, counts)
        self.met = np.append(self.met, np.zeros(len(new), np.int64))
        self.met[at] += 1
        return at

    def _forget(self) -> None:
        """Only parts met by several groups of texts stay, half of CACHED_PARTS at most."""
        most = np.argsort(-self.met, kind="stable")[: CACHED_PARTS // 2]
        most = most[self.met[most] > 1]
        self.ids, self.counts = _gathered(self.ids, self.counts, most)
        self.known, self.met = self.known.take(pa.array(most)), self.met[most]

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Of texts without nulls the ids, END_ID behind those of each, and where each ends."""
        if len(self.known) > CACHED_PARTS:
            self._forget()
        marked = np.flatnonzero(pc.match_substring(texts, "<|").to_numpy(zero_copy_only=False))  # special tokens, perhaps
        split = pc.ascii_split_whitespace(pc.ascii_lower(texts))
        found = split.flatten().dictionary_encode()
        words = found.dictionary
        other = np.flatnonzero(pc.match_substring_regex(words, r"[^\x00-\x7F]").to_numpy(zero_copy_only=False))
        if len(other):
            where = np.zeros(len(words), bool)
            where[other] = True
            words = pc.replace_with_mask(words, pa.array(where), pa.array([normalize("NFC", w) for w in words.take(pa.array(other)).to_pylist()], pa.string()))
        words = pc.if_else(pc.match_substring(words, DOTTED), words, pc.utf8_lower(words))
        for border, apart in BORDERS:
            words = pc.replace_substring_regex(words, border, apart)
        cut = pc.ascii_split_whitespace(words)
        parts = cut.flatten().dictionary_encode()
        # a table of the words of these texts, and the end of a text as one more
        numbers = self._numbers(parts.dictionary)[parts.indices.to_numpy(zero_copy_only=False)]
        ids, counts = _gathered(self.ids, self.counts, numbers)
        stops = pc.list_value_length(cut).to_numpy(zero_copy_only=False).cumsum()
        counts = np.diff(np.append(0, counts.cumsum())[stops], prepend=0)
        stops = pc.list_value_length(split).to_numpy(zero_copy_only=False).cumsum()
        ids, counts = _gathered(np.append(ids, np.uint32(END_ID)), np.append(counts, 1), np.insert(found.indices.to_numpy(zero_copy_only=False), stops, len(counts)))
        ends = counts.cumsum()[stops + np.arange(len(stops))]
        if len(marked):
            parts = np.split(ids, ends[:-1])
            for k in marked:
                parts[k] = np.append(self._ids(texts[int(k)].as_py()), np.uint32(END_ID))
            ids, ends = np.concatenate(parts).astype("<u4"), np.cumsum([len(x) for x in parts])
        return ids, ends


def _gathered(ids: np.ndarray, counts: np.ndarray, numbers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """ids: of some things on end, counts[i] of thing i. Those of numbers on end, and how many each has."""
    own = counts[numbers]
    at = np.repeat((counts.cumsum() - counts)[numbers] - own.cumsum() + own, own)
    at += np.arange(len(at))
    return ids[at], own


def _groups(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """Rows whose texts are GROUP_BYTES or so together; a longer text is one by itself."""
    total = pc.binary_length(batch.column(1)).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64).cumsum()
    first = 0
    while first < batch.num_rows:
        before = total[first - 1] if first else 0
        stop = max(first + 1, int(np.searchsorted(total, before + GROUP_BYTES, side="right")))
        yield batch.slice(first, stop - first)
        first = stop


def pieces(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """PIECES of all rows. nth counts pieces of a length within the task that made them."""
    path = tokenizer or default_tokenizer()

    @tidied
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, seen, task = WordTokenizer(path), np.zeros(capacity + 1, np.int64), TaskContext.get().partitionId()
        for batch in (some for whole in batches for some in _groups(whole)):
            ids, ends = words.encode(batch.column(1).fill_null(""))
            sizes = np.diff(ends, prepend=0)
            parts = -(-sizes // capacity)
            doc = np.repeat(np.arange(len(parts)), parts)
            piece = np.arange(len(doc)) - np.repeat(np.cumsum(parts) - parts, parts)
            length = np.minimum(capacity, sizes[doc] - piece * capacity)
            stops = np.cumsum(length)
            crc = [zlib.crc32(ids[a:b]) for a, b in zip((stops - length).tolist(), stops.tolist())]
            order = np.argsort(length, kind="stable")
            firsts = np.flatnonzero(np.diff(length[order], prepend=-1))
            nth = np.empty(len(doc), np.int64)
            nth[order] = seen[length[order]] + np.arange(len(doc)) - np.repeat(firsts, np.diff(np.append(firsts, len(doc))))
            seen += np.bincount(length, minlength=capacity + 1)
            columns = [batch.column(0).take(pa.array(doc)), pa.array(piece.astype(np.int32)), *map(pa.array, (piece * capacity, length)), pa.array(crc, pa.int64()), pa.array(np.full(len(doc), task, np.int64)), pa.array(nth)]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "piece", "start", "length", "ids_crc32", "task", "nth"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(cut, PIECES)


Pattern = tuple[int, ...]


def best_fit(counts: dict[int, int], capacity: int = CAPACITY) -> Counter[Pattern]:
    """Packs counts[length] pieces of each length: patterns and how often each is used."""
    left = {k: n for k, n in counts.items() if n}
    lengths = sorted(left)
    made: Counter[Pattern] = Counter()
    while lengths:
        chosen = Counter([lengths[-1]])
        gap = capacity - lengths[-1]
        while gap >= lengths[0]:
            best = (0, ())
            low, high = 0, bisect_right(lengths, gap) - 1
            free = lambda k: left[k] - chosen[k]
            for k in range(high, -1, -1):
                if free(lengths[k]) > 0:
                    best = (lengths[k], (lengths[k],))
                    break
            while low <= high and best[0] < gap:
                a, b = lengths[low], lengths[high]
                if a + b > gap:
                    high -= 1
                elif free(a) > 0 and free(b) > (1 if a == b else 0):
                    best = max(best, (a + b, (a, b)))
                    low += 1
                elif free(b) <= 0 or a == b:
                    high -= 1
                else:
                    low += 1
            if not best[1]:
                break
            # a lone best fit closes the gap; of two only the larger is sure to be right
            take = best[1] if best[0] == gap else best[1][-1:]
            chosen.update(take)
            gap -= sum(take)
        times = min(left[k] // n for k, n in chosen.items())
        made[tuple(sorted(chosen.elements(), reverse=True))] += times
        for k, n in chosen.items():
            left[k] -= n * times
            if not left[k]:
                del left[k]
        lengths = [k for k in lengths if k in left]
    return made


def _exchanges(a: Pattern, b: Pattern) -> Iterator[tuple[int, Pattern, Pattern]]:
    """What a may give to b for what in return: (net gain of b, given, returned)."""
    for i, x in enumerate(a):
        yield x, (x,), ()
        for y in set(b):
            yield x - y, (x,), (y,)
        for z in a[i + 1 :]:
            for y in set(b):
                yield x + z - y, (x, z), (y,)
    for j, y in enumerate(b):
        for w in b[j + 1 :]:
            for x in set(a):
                yield x - y - w, (x,), (y, w)


def local_search(made: Counter[Pattern], capacity: int = CAPACITY, steps: int = SEARCH_STEPS) -> Counter[Pattern]:
    """Exchanges between underfull patterns while the sum of squared fills grows. It ends when no
    exchange helps, when no packing could have fewer bins, or after so many pairs of patterns;
    those are as many as lengths allow, at any number of pieces."""
    made = Counter(made)
    least = -(-sum(sum(p) * n for p, n in made.items()) // capacity)
    bins = sum(made.values())
    tried: set[tuple[Pattern, Pattern]] = set()
    for source in iter(lambda: min((p for p in made if sum(p) < capacity and (p, ()) not in tried), key=sum, default=None), None):
        tried.add((source, ()))
        targets = sorted((p for p in made if sum(p) < capacity and (p != source or made[p] > 1)), key=sum)
        for target in targets:
            if steps <= 0 or bins <= least:
                return made
            steps -= 1
            gap = capacity - sum(target)
            ahead = sum(target) - sum(source)
            gains = [(d * (ahead + d), d, given, back) for d, given, back in _exchanges(source, target) if 0 < d <= gap and ahead + d > 0]
            if not gains:
                continue
            _, _, given, back = max(gains)
            times = made[source] // 2 if target == source else min(made[source], made[target])
            for old, minus, plus in ((source, given, back), (target, back, given)):
                rest = Counter(old)
                rest.subtract(minus)
                rest.update(plus)
                made[old] -= times
                if not made[old]:
                    del made[old]
                if new := tuple(sorted(rest.elements(), reverse=True)):
                    made[new] += times
                    tried.discard((new, ()))
                else:
                    bins -= times
            if source not in made:
                break
    return made


def slots(made: Counter[Pattern]) -> dict[int, tuple[np.ndarray, ...]]:
    """By length: the first rank of each run of ranks, its sequence and its offset there."""
    runs: dict[int, list[tuple[int, int, int]]] = {}
    used: Counter[int] = Counter()
    base = 0
    for pattern, times in sorted(made.items()):
        offset = 0
        for length in pattern:
            runs.setdefault(length, []).append((used[length], base, offset))
            used[length] += times
            offset += length
        base += times
    return {k: tuple(np.array(c, np.int64) for c in zip(*v)) for k, v in runs.items()}


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", tokenizer: str | None = None, capacity: int = CAPACITY, search_steps: int = SEARCH_STEPS) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    rows = stage(pieces(docs, id_col, text_col, tokenizer, capacity), "pieces")
    counts = stage(rows.groupBy("length", "task").agg(F.count(F.lit(1)).alias("n")), "lengths")
    found = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most capacity rows
    where = slots(local_search(best_fit(found, capacity), capacity, search_steps))
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("length", "task", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    ranked = rows.join(offsets, ["length", "task"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("before") + F.col("nth")).alias("rank"))

    @tidied
    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            length, rank = (batch.column(k).to_numpy(zero_copy_only=False) for k in (3, 5))
            sequence, offset = np.empty(len(rank), np.int64), np.empty(len(rank), np.int64)
            for k in np.unique(length):
                at = np.flatnonzero(length == k)
                first, base, off = where[int(k)]
                run = np.searchsorted(first, rank[at], side="right") - 1
                sequence[at], offset[at] = base[run] + rank[at] - first[run], off[run]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(sequence), pa.array(offset)], ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
