"""Exact maximum-inner-product search by ball trees, one a shard, with branch and bound.

Rows are packed into shards of ``SHARD_ROWS`` vectors, dealt by a hash of the id. The ball tree of each
shard is built once and staged. For each query of a block, a task visits the nodes of its trees by
the upper bound q.c + |q| r of what they hold, until no bound reaches the query's kth score. That score
is carried from shard to shard within the task, and a first pass over a few thousand rows
that are the same for all tasks gives every task a floor to start from. Each task returns k rows a
query; the best k of all tasks are the answer.

Queries go in blocks of ``BLOCK_QUERIES`` vectors, the only thing broadcast, of fixed size; a
block is one pass over the trees, and its rows are staged before the next, so that neither plans nor
what the driver holds grow with the number of blocks.

Scores are inner products of floor(scale * x), exact: in 64-bit integers where no product can leave
them, else in Python's. Bounds are rounded up by more than what sums of products can lose, so that
rounding never prunes a true answer. Ties go to the smaller id.

Defined cases: vectors that are null, empty, of another length than most, or hold null or
non-finite components take no part, neither do null ids; all others do, however large. A component of
floor(scale * x) or a score in the answer that needs more than 63 bits is an error, as no long holds it.
Rows that repeat an id are each a candidate, but for the query's own id; of queries that repeat an id
the least vector asks. Fewer candidates than k: all. Equal vectors end in one leaf of radius 0.
Empty tables: no rows.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from corpuslab.llm.workers import tidied
from corpuslab.storage import new_path, stage

SCALE = 256
SHARD_ROWS = 8192
LEAF_ROWS = 128
BLOCK_QUERIES = 4096
FLOOR_ROWS = 4096
TREE = "vectors binary, ids binary, centres binary, radii binary, children binary, spans binary"


class BallTree:
    """ids sorted within each leaf; nodes in arrays: centre, radius, children (0 in a leaf) and rows."""

    def __init__(self, vectors: np.ndarray, ids: np.ndarray):
        """vectors: of integers."""
        self.order = np.arange(len(ids))
        self.vectors, self.ids = vectors.astype(np.float64), ids
        self.centres, self.radii, self.children, self.spans = [], [], [], []
        if len(ids):
            self._grow(0, len(ids))
        self._settle(vectors[self.order], ids[self.order], *map(np.array, (self.centres, self.radii, self.children, self.spans)))

    def _settle(self, exact: np.ndarray, ids: np.ndarray, centres: np.ndarray, radii: np.ndarray, children: np.ndarray, spans: np.ndarray) -> None:
        self.exact, self.ids, self.centres, self.radii, self.children, self.spans = exact, ids, centres, radii, children, spans
        self.reach = np.linalg.norm(centres, axis=1) + radii if len(ids) else radii

    def row(self, kind: str) -> dict[str, bytes]:
        """As a row of TREE; kind: of integer that holds the vectors."""
        return {"vectors": self.exact.astype(kind).tobytes(), "ids": self.ids.astype("<i8").tobytes(), "centres": self.centres.tobytes(), "radii": self.radii.tobytes(), "children": self.children.astype("<i4").tobytes(), "spans": self.spans.astype("<i4").tobytes()}

    @classmethod
    def of_row(cls, row: dict[str, bytes], dims: int, kind: str, wide: bool) -> BallTree:
        """wide: with Python's integers."""
        tree = cls.__new__(cls)
        exact = np.frombuffer(row["vectors"], kind).reshape(-1, dims).astype(np.int64)
        pairs = [np.frombuffer(row[c], "<i4").reshape(-1, 2) for c in ("children", "spans")]
        tree._settle(exact.astype(object) if wide else exact, np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["centres"], "<f8").reshape(-1, dims), np.frombuffer(row["radii"], "<f8"), *pairs)
        return tree

    def _grow(self, low: int, high: int) -> int:
        rows = self.order[low:high]
        part = self.vectors[rows]
        centre = part.mean(0)
        apart = np.linalg.norm(part - centre, axis=1)
        node = len(self.centres)
        self.centres.append(centre)
        self.radii.append(float(apart.max()) * (1 + 1e-9) + 1e-6)
        self.children.append((0, 0))
        self.spans.append((low, high))
        if high - low > LEAF_ROWS and apart.max() > 1e-9:
            a = part[apart.argmax()]
            b = part[np.linalg.norm(part - a, axis=1).argmax()]
            side = part @ (b - a)
            split = np.argsort(side, kind="stable")
            self.order[low:high] = rows[split]
            middle = (low + high) // 2
            self.children[node] = (self._grow(low, middle), self._grow(middle, high))
        else:
            self.order[low:high] = rows[np.argsort(self.ids[rows], kind="stable")]
        return node

    def search(self, query: np.ndarray, exact: np.ndarray, own: int, best: list[tuple[int, int]], k: int, floor: int | None) -> int:
        """best: heap of the k best (score, -id) so far, changed in place. Nodes whose bound is
        below the kth score, or below floor, are left. Returns how many rows were scored."""
        if not len(self.ids):
            return 0
        length = float(np.linalg.norm(query))
        bounds = self.centres @ query + self.radii * length + self.reach * (length * 1e-9) + 1e-3
        heap, scored = [(-bounds[0], 0)], 0
        while heap:
            bound, node = heapq.heappop(heap)
            least = best[0][0] if len(best) >= k else floor
            if least is not None and -bound < least:
                break
            if self.children[node][0]:
                for child in self.children[node]:
                    if least is None or bounds[child] >= least:
                        heapq.heappush(heap, (-bounds[child], child))
                continue
            low, high = self.spans[node]
            scores = self.exact[low:high] @ exact
            scored += high - low
            at = np.flatnonzero(scores >= least) if least is not None else np.arange(high - low)
            if len(at) > 2 * k + 2:  # the best k + 1, ties to the smaller id
                first = sorted(at.tolist(), key=lambda i: (-scores[i], self.ids[low + i])) if scores.dtype == object else at[np.lexsort((self.ids[low:high][at], -scores[at]))]
                at = first[: k + 1 + int((self.ids[low:high] == own).sum())]
            for i in at:
                if (doc := int(self.ids[low + i])) != own:
                    entry = (int(scores[i]), -doc)
                    if len(best) < k:
                        heapq.heappush(best, entry)
                    elif entry > best[0]:
                        heapq.heapreplace(best, entry)
        return scored


def quantised(vectors: DataFrame, id_col: str, vector_col: str, scale: int) -> DataFrame:
    """(vec_id, v): those that take part, v the integer components."""
    v = F.col("_v")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("_v"))
    sound = F.col("vec_id").isNotNull() & v.isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return rows.where(F.coalesce(sound, F.lit(False))).select("vec_id", F.transform("_v", lambda x: F.floor(x * scale).cast("long")).alias("v"))


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1) if len(column) else np.zeros((0, 0), np.int64)


def trees(rows: DataFrame, dims: int, kind: str) -> DataFrame:
    """TREE rows of SHARD_ROWS vectors, or what is left of a task."""

    @tidied
    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, held, n = [], [], 0

        def built() -> pa.RecordBatch:
            return pa.RecordBatch.from_pylist([BallTree(np.concatenate(held), np.concatenate(ids)).row(kind)])

        for batch in batches:
            for k in range(0, batch.num_rows, SHARD_ROWS):
                some = batch.slice(k, SHARD_ROWS)
                if n + some.num_rows > SHARD_ROWS and n:
                    yield built()
                    ids, held, n = [], [], 0
                ids.append(some.column(0).to_numpy(zero_copy_only=False))
                held.append(_matrix(some.column(1)))
                n += some.num_rows
        if n:
            yield built()

    return rows.where(F.size("v") == dims).mapInArrow(build, TREE)


def _floors(queries: np.ndarray, own: np.ndarray, sample: tuple[np.ndarray, np.ndarray], k: int) -> np.ndarray | None:
    """A score that at least k rows reach for each query: the kth best of some of the rows."""
    vectors, ids = sample
    if len(ids) < k + 1:
        return None
    out = np.empty(len(queries), np.int64)
    for a in range(0, len(queries), 256):
        scores = queries[a : a + 256] @ vectors.T
        scores[own[a : a + 256, None] == ids[None, :]] = np.iinfo(np.int64).min
        out[a : a + 256] = np.partition(scores, -k, axis=1)[:, -k]
    return out


def top_k(vectors: DataFrame, is_query, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", scale: int = SCALE) -> DataFrame:
    """is_query: a condition on the id column, as SQL on ``vec_id``. Rows: query_id, rank, vec_id, score."""
    spark = vectors.sparkSession
    schema = "query_id long, vec_id long, score long"
    rows = stage(quantised(vectors, id_col, vector_col, scale), "vectors")
    usual = rows.groupBy(F.size("v").alias("d")).agg(F.count(F.lit(1)).alias("n"), F.max(F.greatest(F.array_max("v"), -F.array_min("v"))).alias("most")).orderBy(F.desc("n"), "d").first()
    if usual is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    dims, most = usual.d, usual.most
    if most >= (1 << 63) - 1:
        raise OverflowError(f"a component of floor({scale} * x) needs more than 63 bits")
    wide, kind = dims * most * most >= 1 << 63, "<i4" if most < 1 << 31 else "<i8"
    grown = stage(trees(rows.repartition(F.xxhash64("vec_id")), dims, kind), "trees")
    asked = stage(rows.where(F.size("v") == dims).where(is_query).groupBy("vec_id").agg(F.min("v").alias("v")), "queries")
    blocks = -(-asked.count() // (BLOCK_QUERIES // 2))
    blocked, answers = new_path(spark, "blocks"), new_path(spark, "answers")
    asked.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(max(1, blocks))).cast("int")).repartition("block").write.partitionBy("block").parquet(blocked)
    size = np.dtype(kind).itemsize
    first = grown.select(F.substring("vectors", 1, FLOOR_ROWS * dims * size).alias("vectors"), F.substring("ids", 1, FLOOR_ROWS * 8).alias("ids")).orderBy("ids").first()
    sample = np.frombuffer(bytes(first.vectors), kind).reshape(-1, dims).astype(np.int64), np.frombuffer(bytes(first.ids), "<i8")
    for block in range(blocks):
        part = spark.read.schema("vec_id long, v array<long>, block int").parquet(blocked).where(F.col("block") == block).drop("block").orderBy("vec_id").collect()  # about BLOCK_QUERIES / 2 rows
        if not part:
            continue
        own = np.array([r.vec_id for r in part])
        queries = np.array([r.v for r in part], np.int64)
        shared = spark.sparkContext.broadcast((own, queries, None if wide else _floors(queries, own, sample, k)))

        @tidied
        def search(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            own, queries, floors = shared.value
            best: list[list[tuple[int, int]]] = [[] for _ in own]
            real, exact = queries.astype(np.float64), queries.astype(object) if wide else queries
            for batch in batches:
                for i in range(batch.num_rows):
                    (row,) = batch.slice(i, 1).to_pylist()
                    tree = BallTree.of_row(row, dims, kind, wide)
                    for q in range(len(own)):
                        tree.search(real[q], exact[q], int(own[q]), best[q], k, None if floors is None else int(floors[q]))
            out = [(int(own[q]), -neg, score) for q in range(len(own)) for score, neg in best[q]]
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in (zip(*out) if out else ((), (), ()))], ["query_id", "vec_id", "score"])

        grown.mapInArrow(search, schema).write.mode("append").parquet(answers)
        shared.destroy()
    if not blocks:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    found = spark.read.schema(schema).parquet(answers)
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
