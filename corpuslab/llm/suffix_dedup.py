"""Removal of byte strings of LENGTH or more that occur earlier, by suffix arrays.

A window is LENGTH bytes of a text; a byte goes if a window over it equals one that starts
earlier. Equal windows hold the same least hash among their GRAM-byte substrings, so windows are
dealt by that hash: all copies of a window meet, and each stretch of text travels once for every
run of windows that share it.

1. Least hashes are counted over all texts, packed. One that stands at a single place cannot
   belong to a repeated window. The others go into a bit filter whose size has a bound,
   ``FILTER_BITS``; a false yes costs work, never a result.
2. Runs of windows whose hash is in the filter are cut out and dealt by hash range into shards of
   about ``SHARD_BYTES``. A range too large for one is dealt to several, by document.
3. Of each shard a suffix array of its windows is built: ranks by 8 bytes, refined as by Larsson
   and Sadakane: only groups not yet told apart are sorted again, by the ranks further on: three
   at a time where those fit 64 bits (24, 72, LENGTH bytes deep), else by pairs. Kasai's common prefixes, computed for many runs in step, say where
   neighbours agree on LENGTH bytes; of such neighbours all but the first in the order of
   documents are marked.
4. Shards of one range are merged: 128 bits of each distinct window, sorted, are dealt on by those bits
   and looked up by binary search in those of the shards before; the later ones are marked too. So no
   task gets more of a range, however large, than the share of one in MERGE_PARTS or so.
5. Marks are united per document and bytes are removed.

Documents are ordered by id, null first, then by a hash of the text. Defined cases: null text is
empty; texts below LENGTH bytes lose nothing; rows of the same id and text are one document and
get the same result; an empty table gives an empty result. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import sha256

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpuslab.llm.packed import COUNTS, COUNTS_ARROW, SUM, added, bucket_count, bucket_of, slices
from corpuslab.llm.workers import tidied
from corpuslab.storage import stage

LENGTH = 100
GRAM = 20
SPAN = LENGTH - GRAM + 1  # substrings of a window
CHUNK = 1 << 20  # bytes of text taken in one step
SHARD_BYTES = 1_000_000
RANGE_BYTES = 400_000
SPLIT = 2  # a range is dealt to several shards beyond so many SHARD_BYTES
HOLD_BYTES = 8_000_000  # of pieces that a task packs at a time
FILTER_BITS = 1 << 29
PROBES = 3
HOT_RANGES = 1 << 17  # no range beyond the largest so many can hold more than that share of all bytes
MERGE_PARTS = 64  # that the windows of a divided range are merged in
LANE = 128
LOWEST = -(1 << 63)


def window_hashes(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """128 bits of the LENGTH bytes from each place, as two columns."""
    out = np.empty((len(at), 2), np.uint64)
    padded = np.append(data, np.zeros(8, np.uint8))
    words = np.ndarray((len(padded) - 7,), "<u8", padded, strides=(1,))
    for k, (seed, odd) in enumerate(((0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93), (0xC2B2AE3D27D4EB4F, 0xFF51AFD7ED558CCD))):
        x = np.full(len(at), seed, np.uint64)
        for step in (*range(0, LENGTH - 7, 8), LENGTH - 8):
            x = (x ^ words[at + step]) * np.uint64(odd)
            x ^= x >> np.uint64(29 + k)
        out[:, k] = spread(x)
    return out


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """A hash of the GRAM bytes from each place. data: bytes, padded with 8 more."""
    n = len(data) - 8 - GRAM + 1
    words = np.ndarray((len(data) - 7,), "<u8", data, strides=(1,)).copy()
    x = words[:n] * np.uint64(0x9E3779B97F4A7C15)
    x ^= x >> np.uint64(29)
    x += words[8 : n + 8] * np.uint64(0xC2B2AE3D27D4EB4F)
    x ^= x >> np.uint64(32)
    x += words[12 : n + 12]
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(31)
    return x


def sliding(x: np.ndarray, width: int, best: np.ufunc) -> np.ndarray:
    """best of x[i : i + width] for each i."""
    have, out = 1, x
    while 2 * have <= width:
        out = best(out[: len(out) - have], out[have:])
        have *= 2
    return best(out[: len(x) - width + 1], out[width - have : width - have + len(x) - width + 1]) if have < width else out


def spread(h: np.ndarray) -> np.ndarray:
    """Least hashes are small numbers; this one-to-one mixing makes their high bits even."""
    h = h * np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(32)
    return h * np.uint64(0xC4CEB9FE1A85EC53)


class Chunk:
    """Some whole texts on end, with the least hash of each window; 0 where none starts."""

    def __init__(self, texts: list[bytes]):
        self.data = np.frombuffer(b"".join(texts) + bytes(8), np.uint8)
        self.ends = np.cumsum([len(t) for t in texts])
        self.starts = self.ends - [len(t) for t in texts]
        n = len(self.data) - 8
        if n < LENGTH:
            self.hashes = self.least = np.zeros(0, np.uint64)
            return
        self.hashes = gram_hashes(self.data)
        self.least = sliding(self.hashes, SPAN, np.minimum)
        off = np.zeros(n + 1, np.int32)
        np.add.at(off, np.maximum(self.starts, self.ends - LENGTH + 1), 1)
        np.add.at(off, self.ends, -1)
        self.least[np.cumsum(off[:-1])[: len(self.least)] > 0] = 0

    def places(self) -> np.ndarray:
        """The hash at each place that is the least of some window."""
        if not len(self.least):
            return self.least
        most = sliding(np.concatenate((np.zeros(SPAN - 1, np.uint64), self.least, np.zeros(SPAN - 1, np.uint64))), SPAN, np.maximum)
        return spread(self.hashes[(most == self.hashes) & (most > 0)])

    def runs(self, wanted) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(first window, windows, hash) of runs with one hash that wanted() accepts."""
        edge = np.flatnonzero(self.least[1:] != self.least[:-1]) + 1
        firsts = np.concatenate((np.zeros(min(1, len(self.least)), np.int64), edge))
        # no run goes from a text into the next: windows that would are 0 in between
        counts = np.diff(np.append(firsts, len(self.least)))
        hashes = self.least[firsts]
        keep = hashes > 0
        firsts, counts, hashes = firsts[keep], counts[keep], spread(hashes[keep])
        keep = wanted(hashes)
        return firsts[keep], counts[keep], hashes[keep]


def chunks(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[tuple[pa.RecordBatch, list[bytes]]]:
    """Rows, some at a time, with their texts as bytes."""
    for batch in batches:
        held, n, first = [], 0, 0
        for i, t in enumerate(batch.column(column).cast(pa.large_binary())):
            held.append(t.as_py() or b"")
            n += len(held[-1])
            if n >= CHUNK or i + 1 == batch.num_rows:
                yield batch.slice(first, len(held)), held
                held, n, first = [], 0, i + 1


class Repeated:
    """A bit filter of hashes, in equal slices by bucket."""

    def __init__(self, size: int, buckets: int, bits: np.ndarray | None = None):
        self.size, self.buckets, self.bits = size, buckets, bits

    def at(self, h: np.ndarray, k: int) -> np.ndarray:
        step = (h >> np.uint64(20)) | np.uint64(1)
        return ((h ^ (h << np.uint64(17))) + np.uint64(k) * step) % np.uint64(8 * self.size)

    def slice_of(self, h: np.ndarray) -> bytes:
        own = np.zeros(8 * self.size, np.uint8)
        for k in range(PROBES):
            own[self.at(h, k)] = 1
        return np.packbits(own, bitorder="little").tobytes()

    def found(self, h: np.ndarray) -> np.ndarray:
        base = bucket_of(h, self.buckets) * np.uint64(8 * self.size)
        out = np.ones(len(h), bool)
        for k in range(PROBES):
            at = base + self.at(h, k)
            out &= (self.bits[at >> np.uint64(3)] >> (at & np.uint64(7)).astype(np.uint8)) & 1 == 1
        return out


def repeated_hashes(rows: DataFrame, buckets: int) -> DataFrame:
    """rows: (text). COUNTS rows of the least hashes that stand at two places or more."""

    @tidied
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for _, texts in chunks(batches, 0):
            held.append(Chunk(texts).places())
            n += len(held[-1])
            if n > 500_000:
                yield pa.RecordBatch.from_pylist(list(slices(1, np.concatenate(held), buckets)), COUNTS_ARROW)
                held, n = [], 0
        if n:
            yield pa.RecordBatch.from_pylist(list(slices(1, np.concatenate(held), buckets)), COUNTS_ARROW)

    def keep(table: pa.Table) -> pa.Table:
        h, c = added(table, 1)
        h, c = h[c > 1], c[c > 1]
        rows = [{"kind": 1, "bucket": table.column("bucket")[0].as_py(), "hashes": h.tobytes(), "counts": c.astype(SUM).tobytes()}] if len(h) else []
        return pa.Table.from_pylist(rows, COUNTS_ARROW)

    return rows.mapInArrow(count, COUNTS).groupBy("bucket").applyInArrow(keep, COUNTS)


def repeated_filter(found: DataFrame, buckets: int) -> tuple[Repeated, int]:
    """The filter of all hashes in found, and at how many places they stand."""

    @tidied
    def tally(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, places = 0, 0
        for batch in batches:
            for c in batch.column(0):
                counts = np.frombuffer(c.as_py(), SUM)
                n, places = n + len(counts), places + int(counts.sum())
        yield pa.RecordBatch.from_pydict({"n": [n], "places": [places]})

    total = found.select("counts").mapInArrow(tally, "n long, places long").agg(F.sum("n").alias("n"), F.sum("places").alias("places")).first()
    n, places = total.n or 0, total.places or 0
    shape = Repeated(min(FILTER_BITS // 8 // buckets, max(64, n * 12 // 8 // buckets + 1)), buckets)

    @tidied
    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for bucket, h in zip(batch.column(0), batch.column(1)):
                yield pa.RecordBatch.from_arrays([pa.array([bucket.as_py()], pa.int32()), pa.array([shape.slice_of(np.frombuffer(h.as_py(), "<u8"))])], ["bucket", "bits"])

    bits = np.zeros(shape.size * buckets, np.uint8)
    for r in found.select("bucket", "hashes").mapInArrow(fill, "bucket int, bits binary").collect():  # within FILTER_BITS
        bits[r.bucket * shape.size : (r.bucket + 1) * shape.size] = np.frombuffer(r.bits, np.uint8)
    return Repeated(shape.size, buckets, bits), places


def hot_ranges(found: DataFrame, ranges: int) -> dict[int, int]:
    """The largest ranges, HOT_RANGES at most: over how many shards each is dealt."""

    @tidied
    def load(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for h, c in zip(batch.column(0), batch.column(1)):
                r = bucket_of(np.frombuffer(h.as_py(), "<u8"), ranges).astype(np.int64)
                n = np.bincount(r - r.min(), np.frombuffer(c.as_py(), SUM))
                at = np.flatnonzero(n * 150 > SPLIT * SHARD_BYTES)  # of 150 bytes or so each
                yield pa.RecordBatch.from_arrays([pa.array(at + r.min()), pa.array(n[at].astype(np.int64))], ["r", "n"])

    rows = found.select("hashes", "counts").mapInArrow(load, "r long, n long").orderBy(F.desc("n"), "r").limit(HOT_RANGES).collect()
    return {r.r: int(r.n * 150 // SHARD_BYTES) + 1 for r in rows}


PIECES = "r long, salt int, hot boolean, size long, docs binary, keys binary, starts binary, lengths binary, bytes binary"


def cut_out(rows: DataFrame, shared, ranges: int, hot: dict[int, int]) -> DataFrame:
    """rows: (doc, key, text). PIECES: runs of wanted windows with their text, packed by range."""

    def packed(held: list[tuple[np.ndarray, ...]], data: list[bytes]) -> pa.RecordBatch:
        r, salt, spread_, doc, key, start, n, no = (np.concatenate(x) for x in zip(*held))
        order = np.lexsort((salt, r))
        group = np.flatnonzero(np.append(1, np.diff(r[order]) | np.diff(salt[order])))
        out = []
        for rows in np.split(order, group[1:]):
            text = b"".join([data[k] for k in no[rows].tolist()])
            out.append({"r": int(r[rows[0]]), "salt": int(salt[rows[0]]), "hot": bool(spread_[rows[0]] > 0), "size": len(text), "docs": doc[rows].tobytes(), "keys": key[rows].tobytes(), "starts": start[rows].tobytes(), "lengths": n[rows].tobytes(), "bytes": text})
        return pa.RecordBatch.from_pylist(out, PIECES_ARROW)

    @tidied
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, data, size = [], [], 0
        wanted = Repeated(*shared.value).found
        for batch, texts in chunks(batches, 2):
            chunk = Chunk(texts)
            if not len(chunk.least):
                continue
            first, count, h = chunk.runs(wanted)
            if not len(first):
                continue
            r = bucket_of(h, ranges).astype(np.int64)
            text_no = np.searchsorted(chunk.ends, first, side="right")
            doc, key = (batch.column(k).to_numpy(zero_copy_only=False)[text_no] for k in (0, 1))
            shards = np.array([hot.get(int(x), 0) for x in r]) if hot else np.zeros(len(r), np.int64)
            salt = np.where(shards > 0, key.view(np.uint64) % np.maximum(shards, 1).astype(np.uint64), 0).astype(np.int64)
            n = count + LENGTH - 1
            held.append((r, salt, shards, doc, key, first - chunk.starts[text_no], n, np.arange(len(data), len(data) + len(n))))
            text = chunk.data.tobytes()
            data += [text[a : a + m] for a, m in zip(first.tolist(), n.tolist())]
            size += int(n.sum())
            if size >= HOLD_BYTES:
                yield packed(held, data)
                held, data, size = [], [], 0
        if held:
            yield packed(held, data)

    return rows.mapInArrow(cut, PIECES)


PIECES_ARROW = pa.schema([("r", pa.int64()), ("salt", pa.int32()), ("hot", pa.bool_()), ("size", pa.int64()), *((c, pa.binary()) for c in ("docs", "keys", "starts", "lengths", "bytes"))])


#: How deep ranks go after a round, and how far on the ranks stand that it adds; the last overlap.
BY_THREES = ((24, (8, 16)), (72, (24, 48)), (LENGTH, (LENGTH - 72,)))
BY_TWOS = ((16, (8,)), (32, (16,)), (64, (32,)), (LENGTH, (LENGTH - 64,)))


class SuffixArray:
    """Windows of pieces of text, in the order of their LENGTH bytes, equal ones as they stand.

    lengths: of the pieces that data is made of, each LENGTH at least.
    """

    def __init__(self, data: bytes, lengths: np.ndarray):
        n = len(data)
        padded = np.frombuffer(data + bytes(LENGTH + 8), np.uint8)
        self.words = np.ndarray((n + LENGTH,), "<u8", padded, strides=(1,)).copy()
        ends = np.cumsum(lengths)
        room = np.repeat(ends, lengths) - np.arange(n)  # bytes left in the piece
        bits = n.bit_length()
        rank, told = self._by_words(np.flatnonzero(room >= 8), n)
        for depth, steps in BY_THREES if 3 * bits <= 64 else BY_TWOS:
            self._refine(rank, told, np.flatnonzero(room >= depth), steps, bits)
        self.windows = np.flatnonzero(room >= LENGTH)
        self.order = self.windows[np.argsort(rank[self.windows], kind="stable")]
        self.place = np.full(n + 1, -1, np.int64)
        self.place[self.order] = np.arange(len(self.order))
        self.lengths = lengths

    def _by_words(self, at: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
        keys = self.words[at].byteswap()
        order = np.argsort(keys)
        rank, told = np.zeros(n + LENGTH, np.uint32), np.ones(n + LENGTH, bool)
        self._settle(rank, told, at[order], keys[order], None)
        return rank, told

    @staticmethod
    def _settle(rank: np.ndarray, told: np.ndarray, at: np.ndarray, keys: np.ndarray, old: np.ndarray | None) -> None:
        """Gives sorted places the rank of the first of their key, counted from their old rank."""
        new = np.append(True, keys[1:] != keys[:-1])
        firsts = np.flatnonzero(new).astype(np.uint32)
        sizes = np.diff(np.append(firsts, len(at)))
        if old is not None:
            begins = np.append(True, old[1:] != old[:-1])
            group = np.maximum.accumulate(np.where(begins, np.arange(len(at), dtype=np.uint32), np.uint32(0)))
            firsts = firsts - group[firsts] + old[firsts].astype(np.uint32)
        rank[at] = np.repeat(firsts, sizes)
        told[at] = np.repeat(sizes == 1, sizes)

    def _refine(self, rank: np.ndarray, told: np.ndarray, at: np.ndarray, steps: tuple[int, ...], bits: int) -> None:
        """Orders places of one rank by the ranks some steps on; those told apart stay."""
        at = at[~told[at]]
        if not len(at):
            return
        keys = rank[at].astype(np.uint64)
        for step in steps:
            keys = (keys << np.uint64(bits)) | rank[at + step]
        order = np.argsort(keys)
        keys = keys[order]
        self._settle(rank, told, at[order], keys, keys >> np.uint64(bits * len(steps)))

    def common(self) -> np.ndarray:
        """Bytes, LENGTH at most, that each window in order shares with the one before.

        Kasai: going from a window to the next in the text, what it shares with its
        predecessor shrinks by one at most. Runs of windows are lanes that go in step. Where the
        order is cut off at LENGTH bytes, that holds unless both shared all of them and the
        predecessor's next stands after this one's; then counting starts anew.
        """
        counts = self.lengths - LENGTH + 1
        lane_of = np.repeat(np.arange(len(counts)), -(-counts // LANE))
        nth = np.arange(len(lane_of)) - np.repeat(np.cumsum(-(-counts // LANE)) - -(-counts // LANE), -(-counts // LANE))
        start = (np.cumsum(self.lengths) - self.lengths)[lane_of] + nth * LANE
        left = np.minimum(LANE, counts[lane_of] - nth * LANE)
        out = np.zeros(len(self.order), np.int64)
        shared, before = np.zeros(len(start), np.int64), np.full(len(start), -1, np.int64)
        for t in range(int(left.max(initial=0))):
            go = left > t
            if not go.all():
                start, left, shared, before = start[go], left[go], shared[go], before[go]
            i = start + t
            place = self.place[i]
            follows = np.where(before >= 0, self.place[np.minimum(before + 1, len(self.place) - 1)], -1)
            sound = (follows >= 0) & ((shared < LENGTH) | (follows < place))
            h = np.where(sound, np.maximum(shared - 1, 0), 0)
            j = np.where(place > 0, self.order[np.maximum(place - 1, 0)], -1)
            open_ = np.flatnonzero(j >= 0)
            while len(open_):
                differ = self.words[i[open_] + h[open_]] ^ self.words[j[open_] + h[open_]]
                same = differ == 0
                low = differ & (~differ + np.uint64(1))
                h[open_] += np.where(same, 8, (np.log2(np.maximum(low, 1).astype(np.float64)) // 8).astype(np.int64))
                open_ = open_[same & (h[open_] < LENGTH)]
            h = np.where(j >= 0, np.minimum(h, LENGTH), 0)
            out[place] = h
            shared, before = h, j
        return out


def _joined(flags: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """flags: by place, windows to remove. Stretches of bytes as (piece, from, to) in the piece."""
    at = np.flatnonzero(flags)
    ends = np.cumsum(lengths)
    piece = np.searchsorted(ends, at, side="right")
    first = np.append(True, (np.diff(at) > LENGTH) | (np.diff(piece) > 0)) if len(at) else np.zeros(0, bool)
    last = np.append(first[1:], True) if len(at) else first
    base = (ends - lengths)[piece]
    return piece[first], (at - base)[first], (at - base)[last] + LENGTH


MARKS = "r long, part int, doc long, key long, start long, stop long, keys binary, docs binary, textkeys binary, starts binary"
MARKS_ARROW = pa.schema([("r", pa.int64()), ("part", pa.int32()), ("doc", pa.int64()), ("key", pa.int64()), ("start", pa.int64()), ("stop", pa.int64()), *((c, pa.binary()) for c in ("keys", "docs", "textkeys", "starts"))])


def _marks(doc: np.ndarray, key: np.ndarray, start: np.ndarray, stop: np.ndarray) -> pa.RecordBatch:
    n = len(doc)
    return pa.RecordBatch.from_arrays([pa.nulls(n, pa.int64()), pa.nulls(n, pa.int32()), *(pa.array(x.astype(np.int64)) for x in (doc, key, start, stop)), *(pa.nulls(n, pa.binary()) for _ in range(4))], schema=MARKS_ARROW)


class Shard:
    """Pieces of text from any documents."""

    def __init__(self):
        self.rows, self.size = [], 0

    def add(self, row: dict) -> None:
        self.rows.append(row)
        self.size += row["size"]

    def marks(self, r: int | None) -> Iterator[pa.RecordBatch]:
        """Marks of all but the first of equal windows; with r, also its distinct windows."""
        doc, key, start, length = (np.concatenate([np.frombuffer(x[c], "<i8") for x in self.rows]) for c in ("docs", "keys", "starts", "lengths"))
        data = b"".join(x["bytes"] for x in self.rows)
        offset = np.cumsum(length) - length
        order = np.lexsort((start, key, doc))
        same = [np.diff(x[order], prepend=x[order[0]] + 1) == 0 for x in (doc, key, start)]
        order = order[~(same[0] & same[1] & same[2])]  # rows that repeat are one document
        seen: set[bytes] = set()
        first = np.zeros(len(order), bool)
        for i, (a, n) in enumerate(zip(offset[order].tolist(), length[order].tolist())):
            if (piece := data[a : a + n]) not in seen:
                seen.add(piece)
                first[i] = True
        # a piece that is all the same as an earlier one goes as a whole and needs no sorting
        whole = order[~first]
        yield _marks(doc[whole], key[whole], start[whole], start[whole] + length[whole])
        order = order[first]
        data = b"".join(data[a : a + n] for a, n in zip(offset[order].tolist(), length[order].tolist()))
        doc, key, start, length = doc[order], key[order], start[order], length[order]
        array = SuffixArray(data, length)
        again = array.common() >= LENGTH
        flags = np.zeros(len(data), bool)
        flags[array.order[again]] = True
        piece, a, b = _joined(flags, length)
        yield _marks(doc[piece], key[piece], start[piece] + a, start[piece] + b)
        if r is not None:
            at = array.order[~again]
            ends = np.cumsum(length)
            piece = np.searchsorted(ends, at, side="right")
            keys = window_hashes(np.frombuffer(data, np.uint8), at)
            order = np.lexsort((keys[:, 1], keys[:, 0]))
            keys, at, piece = keys[order], at[order], piece[order]
            columns = keys, doc[piece], key[piece], start[piece] + at - (ends - length)[piece]
            edges = np.searchsorted(keys[:, 0], np.arange(1, MERGE_PARTS, dtype=np.uint64) * np.uint64((1 << 64) // MERGE_PARTS))
            rows = zip(*(np.split(c, edges) for c in columns))
            yield pa.RecordBatch.from_pylist([{"r": r, "part": n, **{c: x.tobytes() for c, x in zip(("keys", "docs", "textkeys", "starts"), row)}} for n, row in enumerate(rows) if len(row[0])], MARKS_ARROW)


def shard_marks(pieces: DataFrame, partitions: int) -> DataFrame:
    """MARKS of each shard. A range that takes several shards adds what step 4 merges."""

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        whole, own, at, split = Shard(), Shard(), None, False
        for batch in batches:
            for row in batch.to_pylist():
                if at is not None and (row["r"], row["salt"]) != at:
                    if split:
                        yield from own.marks(at[0]) if own.rows else ()
                    else:
                        whole.rows += own.rows
                        whole.size += own.size
                    own, split = Shard(), False
                    if whole.size >= SHARD_BYTES:
                        yield from whole.marks(None)
                        whole = Shard()
                at = row["r"], row["salt"]
                own.add(row)
                split = split or row["hot"]
                if own.size >= (1 if split else SPLIT) * SHARD_BYTES:
                    yield from own.marks(at[0])
                    own, split = Shard(), True
        if split and own.rows:
            yield from own.marks(at[0])
        elif own.rows:
            whole.rows += own.rows
        if whole.rows:
            yield from whole.marks(None)

    dealt = pieces.repartition(partitions, "r", "salt").sortWithinPartitions("r", "salt")
    return dealt.mapInArrow(run, MARKS)


def merge_shards(marks: DataFrame) -> DataFrame:
    """marks: rows of distinct windows. Marks of those that another shard of the range has earlier."""

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, known, where = None, None, None
        for batch in batches:
            for row in (r for i in range(batch.num_rows) for r in batch.slice(i, 1).to_pylist()):
                keys = np.frombuffer(row["keys"], KEY)
                own = np.stack([np.frombuffer(row[c], "<i8") for c in ("docs", "textkeys", "starts")], 1)
                if (row["r"], row["part"]) != at:
                    at, known, where = (row["r"], row["part"]), keys, own
                    continue
                pos = _places(known, keys)
                both = np.flatnonzero(known[pos] == keys)
                both_same = (own[both] == where[pos[both]]).all(1)
                marked = both[~both_same]
                here, there = own[marked], where[pos[marked]]
                later = _after(here, there)
                lost = np.where(later[:, None], here, there)
                yield _marks(lost[:, 0], lost[:, 1], lost[:, 2], lost[:, 2] + LENGTH)
                where = where.copy()
                where[pos[marked]] = np.where(later[:, None], there, here)
                fresh = np.setdiff1d(np.arange(len(keys)), both, assume_unique=True)
                spot = np.searchsorted(known["high"], keys["high"][fresh])
                known, where = np.insert(known, spot, keys[fresh]), np.insert(where, spot, own[fresh], 0)

    return marks.repartition("r", "part").sortWithinPartitions("r", "part").mapInArrow(run, MARKS)


KEY = np.dtype([("high", "<u8"), ("low", "<u8")])


def _places(known: np.ndarray, keys: np.ndarray) -> np.ndarray:
    """Where each key stands in known, which is sorted by its first half; some place if it doesn't."""
    pos = np.searchsorted(known["high"], keys["high"]).clip(max=len(known) - 1)
    astray = np.flatnonzero((known["high"][pos] == keys["high"]) & (known["low"][pos] != keys["low"]))
    for i in astray:  # other windows of the same first half stand beside it
        stop = np.searchsorted(known["high"], keys["high"][i], side="right")
        pos[i] += int((known["low"][pos[i] : stop] == keys["low"][i]).argmax())
    return pos


def _after(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether (doc, key, start) of a stands after that of b."""
    d, k = a[:, 0] != b[:, 0], a[:, 1] != b[:, 1]
    return np.where(d, a[:, 0] > b[:, 0], np.where(k, a[:, 1] > b[:, 1], a[:, 2] > b[:, 2]))


def united(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def repeated_spans(rows: DataFrame) -> DataFrame:
    """rows: (doc, key, text). (doc, key, start, stop) of bytes to remove; they may overlap."""
    spark = rows.sparkSession
    buckets = bucket_count(spark)
    found = stage(repeated_hashes(rows.select("text"), buckets), "repeated")
    filt, places = repeated_filter(found, buckets)
    ranges = max(buckets, 1 << max(0, places * 150 // RANGE_BYTES).bit_length())
    shared = spark.sparkContext.broadcast((filt.size, filt.buckets, filt.bits))  # within FILTER_BITS
    pieces = cut_out(rows, shared, ranges, hot_ranges(found, ranges))
    partitions = max(int(spark.conf.get("spark.sql.shuffle.partitions")), places * 150 // (8 * SHARD_BYTES))
    marks = stage(shard_marks(pieces, partitions), "marks")
    spans = marks.where(F.col("r").isNull()).select("doc", "key", "start", "stop")
    return spans.unionByName(merge_shards(marks.where(F.col("r").isNotNull())).select("doc", "key", "start", "stop"))


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep_text: bool = False) -> DataFrame:
    """One row per input row: doc_id, n_bytes, n_removed, n_spans, kept_sha256; with keep_text
    also kept, the bytes that stay, and spans, where those stood that don't."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(LOWEST)).alias("doc"), F.xxhash64(text).alias("key"), text.alias("text"), F.col(id_col).isNull().alias("no_id"))
    spans = repeated_spans(rows.select("doc", "key", "text")).groupBy("doc", "key").agg(F.sort_array(F.collect_list(F.struct("start", "stop"))).alias("spans"))
    joined = rows.join(spans, ["doc", "key"], "left").select("doc", "no_id", "text", "spans")

    @tidied
    def remove(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 500):
                some = batch.slice(k, 500)
                out = []
                for doc, no_id, t, marks in zip(some.column(0).to_pylist(), some.column(1).to_pylist(), some.column(2).cast(pa.large_binary()), some.column(3)):
                    data = t.as_py()
                    gone = united([(m["start"], m["stop"]) for m in marks.as_py() or ()])
                    edges = [0, *(x for span in gone for x in span), len(data)]
                    kept = b"".join(data[a:b] for a, b in zip(edges[::2], edges[1::2]))
                    out.append({"doc_id": None if no_id else doc, "n_bytes": len(data), "n_removed": len(data) - len(kept), "n_spans": len(gone), "kept_sha256": sha256(kept).hexdigest()} | ({"kept": kept, "spans": [{"start": a, "stop": b} for a, b in gone]} if keep_text else {}))
                yield pa.RecordBatch.from_pylist(out, pa.schema(RESULT + (TEXTS if keep_text else [])))

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"
    return joined.mapInArrow(remove, schema + (", kept binary, spans array<struct<start: long, stop: long>>" if keep_text else ""))


RESULT = [("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())]
TEXTS = [("kept", pa.binary()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])))]
