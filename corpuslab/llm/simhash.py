"""SimHash near-duplicates by the generalised pigeonhole principle.

A document's fingerprint has bit i set if more than half of the XXH64 values of its word
shingles have it. Two fingerprints within ``radius`` bits, cut into m partitions, differ by at
most t_i bits in some partition i whenever the sum of (t_i + 1) is radius + 1; t_i = -1 leaves a
partition out. So each distinct fingerprint

1. is cut into partitions of correlated bits (from the 64 x 64 correlations of all of them),
2. gets thresholds of its own by dynamic programming on the candidates that 8-bit histograms
   predict for each partition and threshold, plus the probes that the threshold costs,
3. probes an index of (partition, bits) -> fingerprint with every value within the thresholds;
   the equi-join yields candidates, which are verified by their bit count.

The number of partitions is the one with the least predicted cost for ``PLAN_ROWS``
fingerprints or as many as there are, whichever is more: candidates grow with the square of the
rows and probes don't, so a plan for few rows would not last. Copies of a fingerprint are one
node; links are closed to components.

Defined cases: null text is empty; a text without words has fingerprint zero, linked like any
other; fewer words than a shingle make one shingle. A component is named by its least known id,
null if it has none. Rows that repeat an id are returned each. Empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpuslab.llm.components import connected_components
from corpuslab.llm.workers import tidied
from corpuslab.storage import fresh, stage

BITS = 64
SEED = 42
PLAN_ROWS = 50_000_000
PARTITION_CHOICES = (2, 4)  # widths that whole 8-bit histograms fill
PROBE_ROWS = 200_000  # rows of an Arrow batch of probes


def fingerprint(text: bytes, shingle: int) -> int:
    """text: UTF-8. Bytes A-Z are lowered and the six ASCII blanks split, nothing else."""
    words = text.lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    n = max(1, len(words) - shingle + 1)
    starts = np.concatenate(([0], ends[:-1] + 1))[:n].tolist()
    stops = ends[-n:].tolist()
    digest = xxhash.xxh64_intdigest
    values = np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts, stops)), np.uint64, n)
    ones = sum(np.unpackbits(values[i : i + 16384].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64) for i in range(0, n, 16384))
    return int.from_bytes(np.packbits(2 * ones > n, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3) -> DataFrame:
    """(doc_id, fp) of each row; fp is the fingerprint as a signed long."""

    @tidied
    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(1).cast(pa.large_binary())
            found = np.fromiter((fingerprint(t.as_py() or b"", shingle) for t in texts), np.uint64, len(texts))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found.view(np.int64))], ["doc_id", "fp"])

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(read, "doc_id long, fp long")


def _bits(fps: np.ndarray) -> np.ndarray:
    return np.unpackbits(fps.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")


def _fps(batch: pa.RecordBatch) -> np.ndarray:
    return batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64)


def _totals(classes: DataFrame, cells: Callable[[np.ndarray], np.ndarray], shape: tuple[int, int]) -> np.ndarray:
    """Sums a small table of counts over all fingerprints; a row a cell and task is shuffled."""

    @tidied
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(shape, np.int64)
        for batch in batches:
            if batch.num_rows:
                total += cells(_fps(batch)).astype(np.int64)
        i, j = np.nonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(i), pa.array(j), pa.array(total[i, j])], ["i", "j", "n"])

    out = np.zeros(shape, np.int64)
    for r in classes.mapInArrow(count, "i long, j long, n long").groupBy("i", "j").agg(F.sum("n").alias("n")).collect():
        out[r.i, r.j] = r.n
    return out


def correlated_order(together: np.ndarray, total: int) -> list[int]:
    """Bits so ordered that each follows those it correlates with most."""
    p = together / max(1, total)
    mean = np.diag(p)
    spread = np.sqrt(np.maximum(mean * (1 - mean), 1e-12))
    corr = np.abs((p - np.outer(mean, mean)) / np.outer(spread, spread))
    np.fill_diagonal(corr, -1)
    order = [int(corr.max(1).argmax())]
    while len(order) < BITS:
        score = corr[order[-8:]].sum(0)
        score[order] = -np.inf
        order.append(int(score.argmax()))
    return order


def _arranged(fps: np.ndarray, order: list[int]) -> np.ndarray:
    """Fingerprints with their bits in that order, as 8 bytes a row."""
    return np.packbits(_bits(fps)[:, order], axis=1, bitorder="little")


class Plan:
    """Partitions, and what each threshold of each partition is predicted to cost."""

    def __init__(self, order: list[int], byte_counts: np.ndarray, rows: int, radius: int):
        self.order, self.radius, self.rows = order, radius, max(rows, PLAN_ROWS)
        share = byte_counts / np.maximum(1, byte_counts.sum(1, keepdims=True))
        apart = np.bitwise_count(np.arange(256, dtype=np.uint8)[:, None] ^ np.arange(256, dtype=np.uint8)[None, :])
        self.near = np.stack([np.stack([(share[b][None, :] * (apart == d)).sum(1) for d in range(radius + 1)], 1) for b in range(8)])  # byte, value, distance
        self.share = share
        self.parts = min(PARTITION_CHOICES, key=self.expected)

    def _within(self, per_byte: list[np.ndarray]) -> np.ndarray:
        """Chance of each total distance, up to the radius, over bytes that vary by themselves."""
        out = per_byte[0]
        for nxt in per_byte[1:]:
            out = np.stack([sum(out[:, a] * nxt[:, d - a] for a in range(d + 1)) for d in range(self.radius + 1)], 1)
        return out.cumsum(1)

    def costs(self, values: np.ndarray, parts: int) -> np.ndarray:
        """(row, partition, t + 1): predicted candidates and probes of threshold t."""
        wide = 8 // parts
        out = np.zeros((len(values), parts, self.radius + 2))
        for i in range(parts):
            within = self._within([self.near[b][values[:, b]] for b in range(i * wide, (i + 1) * wide)])
            probes = np.cumsum([comb(8 * wide, d) for d in range(self.radius + 1)])
            out[:, i, 1:] = self.rows * within + probes
        return out

    def expected(self, parts: int) -> float:
        wide, out = 8 // parts, np.zeros((1, parts, self.radius + 2))
        for i in range(parts):
            within = self._within([(self.share[b] @ self.near[b])[None, :] for b in range(i * wide, (i + 1) * wide)])
            out[:, i, 1:] = self.rows * within + np.cumsum([comb(8 * wide, d) for d in range(self.radius + 1)])
        return float(self.allocate(out)[1][0])

    def allocate(self, costs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Thresholds of each row and partition whose (t + 1) sum to radius + 1 at least cost."""
        n, parts, units = costs.shape[0], costs.shape[1], self.radius + 1
        best = costs[:, 0, :].copy()
        picks = []
        for i in range(1, parts):
            trial = np.full((n, units + 1, units + 1), np.inf)  # total, of which to this one
            for total in range(units + 1):
                for own in range(total + 1):
                    trial[:, total, own] = best[:, total - own] + costs[:, i, own]
            picks.append(trial.argmin(2))
            best = trial.min(2)
        left, out = np.full(n, units), np.zeros((n, parts), np.int64)
        for i in range(parts - 1, 0, -1):
            out[:, i] = picks[i - 1][np.arange(n), left]
            left = left - out[:, i]
        out[:, 0] = left
        return out - 1, best[:, units]


def make_plan(classes: DataFrame, radius: int) -> Plan:
    """classes: distinct fingerprints, column fp first."""
    together = _totals(classes, lambda fps: (b := _bits(fps).astype(np.float64)).T @ b, (BITS, BITS)) if radius else np.zeros((BITS, BITS), np.int64)
    rows = classes.count()
    order = correlated_order(together, rows)
    counts = _totals(classes, lambda fps: np.stack([np.bincount(c, minlength=256) for c in _arranged(fps, order).T]), (8, 256))
    return Plan(order, counts, rows, radius)


def _masks(width: int, radius: int) -> list[np.ndarray]:
    """By threshold: all values of at most so many bits."""
    out, so_far = [], []
    for d in range(radius + 1):
        so_far += [sum(1 << b for b in bits) for bits in combinations(range(width), d)]
        out.append(np.array(so_far, np.uint64))
    return out


def links(classes: DataFrame, radius: int = 3) -> DataFrame:
    """classes: distinct fingerprints (fp long). Pairs (a, b), a < b, within the radius."""
    plan = make_plan(classes, radius)
    width = BITS // plan.parts
    masks = _masks(width, radius)

    def keys(values: np.ndarray, i: int) -> np.ndarray:
        return np.ascontiguousarray(values[:, i * width // 8 : (i + 1) * width // 8]).view(f"<u{width // 8}").ravel().astype(np.uint64)

    def packed(part: int, value: np.ndarray) -> np.ndarray:
        # 32-bit values leave room for the partition; their number is in the lowest bits
        return ((value << np.uint64(8)) | np.uint64(part)).view(np.int64)

    @tidied
    def index(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            values, fps = _arranged(_fps(batch), plan.order), batch.column(0)
            for i in range(plan.parts):
                yield pa.RecordBatch.from_arrays([pa.array(packed(i, keys(values, i))), fps], ["key", "b"])

    @tidied
    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = _fps(batch)
            values = _arranged(fps, plan.order)
            within, _ = plan.allocate(plan.costs(values, plan.parts))
            for i in range(plan.parts):
                own = keys(values, i)
                for t in range(radius + 1):
                    at = np.flatnonzero(within[:, i] == t)
                    step = max(1, PROBE_ROWS // len(masks[t]))
                    for k in range(0, len(at), step):
                        rows = at[k : k + step]
                        probes = (own[rows][:, None] ^ masks[t][None, :]).ravel()
                        yield pa.RecordBatch.from_arrays([pa.array(packed(i, probes)), pa.array(np.repeat(fps[rows], len(masks[t])).view(np.int64))], ["key", "a"])

    only = classes.select("fp")
    pairs = only.mapInArrow(probe, "key long, a long").join(only.mapInArrow(index, "key long, b long"), "key")
    return pairs.where((F.col("a") < F.col("b")) & (F.bit_count(F.col("a").bitwiseXOR(F.col("b"))) <= radius)).select("a", "b")


def hexadecimal(fp: Column) -> Column:
    return F.lower(F.lpad(F.hex(fp), 16, "0"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 3, radius: int = 3) -> DataFrame:
    """One row per input row: doc_id, fingerprint (16 hex digits), component_id."""
    rows = stage(fingerprints(docs, id_col, text_col, shingle), "fingerprints")
    classes = stage(rows.groupBy("fp").agg(F.min("doc_id").alias("first_id")), "classes")
    roots = stage(connected_components(links(classes, radius)), "roots")
    named = classes.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    names = named.groupBy("root").agg(F.min("first_id").alias("component_id"))
    of_class = named.join(names, "root").select("fp", "component_id")
    return rows.join(of_class, "fp").select("doc_id", hexadecimal(F.col("fp")).alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = 5, radius: int = 3) -> DataFrame:
    """The rows of docs that stay: of each component, the one with the least id."""
    name = fresh(docs, "dropped")
    groups = near_duplicates(docs, id_col, text_col, shingle, radius)
    dropped = groups.where(F.col("doc_id") != F.col("component_id")).select(F.col("doc_id").alias(name))
    return docs.join(dropped, docs[id_col] == F.col(name), "left_anti")
