"""Near-duplicate documents at a given Jaccard similarity of word shingles.

SimHash links (see ``simhash``) find fingerprints that differ by a few bits. Measured on the
given tables, pairs that share 80 to 90 % of their five-word shingles differ by 4 to 14 of 64
bits, further than any index of 64-bit fingerprints can search at scale; so SimHash alone cannot
give right results at 0.8. It is joined here by minwise bands over the same shingle hashes: two
documents are candidates if a whole band of minima agrees. Every candidate, of either kind, is
verified by the Jaccard similarity of all its shingles, told apart by 32 bits of their hashes (two of a
document of 20,000 words share them with a chance of one in twenty), and links are closed to groups.

Buckets are not expanded to all their pairs. Each document is first held against the least and
the greatest of its bucket; groups are closed; then only pairs of one bucket that are still in different groups, and whose
sketches of a bit a minimum don't differ too much, are held against one another. So every pair of a bucket is verified or known to be of one group,
and a bucket of thousands of copies costs a row each.

Defined cases: null text is empty; texts without words count as alike; documents with a null id
are kept. Ids must be unique, as they are behind exact deduplication: rows that repeat an id
stay or go together. Empty tables give empty results.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpuslab.llm.simhash import SEED, links
from corpuslab.llm.components import connected_components
from corpuslab.llm.workers import tidied
from corpuslab.storage import fresh, stage

SHINGLE = 5
SIMILARITY = 0.8
BANDS, DEPTH = 40, 10  # a pair at 0.8 is missed by all bands with a chance of 1.1 %, at 0.9 never
SKETCH_WORDS = -(-BANDS * DEPTH // 64)
MINIMA = np.random.default_rng(1).integers(1 << 40, 1 << 63, BANDS * DEPTH, np.uint64) | np.uint64(1)


def shingle_hashes(text: bytes, shingle: int) -> np.ndarray:
    words = text.lower().split()
    joined = b" ".join(words)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    n = max(1, len(words) - shingle + 1)
    starts = np.concatenate(([0], ends[:-1] + 1))[:n].tolist()
    stops = ends[-n:].tolist() or [0]
    return np.fromiter((xxhash.xxh64_intdigest(joined[a:b], SEED) for a, b in zip(starts, stops)), np.uint64, n)


def bands(hashes: np.ndarray) -> tuple[list[int], list[int]]:
    """A key a band, and a bit of each minimum: of those, a share of (1 + similarity) / 2 agrees."""
    least = np.full(len(MINIMA), np.iinfo(np.uint64).max, np.uint64)
    for k in range(0, len(hashes), 2048):
        np.minimum(least, (hashes[k : k + 2048, None] * MINIMA[None, :]).min(0), out=least)
    keys = np.array([xxhash.xxh64_intdigest(least[b * DEPTH : (b + 1) * DEPTH].tobytes(), b) for b in range(BANDS)], np.uint64)
    bits = np.zeros(64 * SKETCH_WORDS, np.uint8)
    bits[: len(least)] = (least >> np.uint64(20)).astype(np.uint8) & 1
    return keys.view(np.int64).tolist(), np.packbits(bits, bitorder="little").view(np.int64).tolist()


def most_differing(similarity: float) -> int:
    """Bits of two sketches that differ at that similarity, with four deviations of room."""
    n, p = BANDS * DEPTH, (1 - similarity) / 2
    return int(n * p + 4 * (n * p * (1 - p)) ** 0.5)


def features(docs: DataFrame, shingle: int) -> DataFrame:
    """docs: (doc, text). (doc, fp, bands, sketch)."""

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                some = batch.slice(k, 512)
                fps, found, sketches = [], [], []
                for t in some.column(1).cast(pa.large_binary()):
                    h = shingle_hashes(t.as_py() or b"", shingle)
                    ones = sum(np.unpackbits(h[i : i + 16384].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64) for i in range(0, len(h), 16384))
                    fps.append(int(np.packbits(2 * ones > len(h), bitorder="little").view(np.int64)[0]))
                    keys, sketch = bands(np.unique(h))
                    found.append(keys)
                    sketches.append(sketch)
                yield pa.RecordBatch.from_arrays([some.column(0), pa.array(fps, pa.int64()), pa.array(found, pa.list_(pa.int64())), pa.array(sketches, pa.list_(pa.int64()))], ["doc", "fp", "bands", "sketch"])

    return docs.mapInArrow(run, "doc long, fp long, bands array<long>, sketch array<long>")


def shingle_sets(docs: DataFrame, ids: DataFrame, shingle: int) -> DataFrame:
    """(doc, shingles): 32 bits of each distinct shingle hash of the documents named by ids."""

    @tidied
    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                some = batch.slice(k, 512)
                held = [np.unique((shingle_hashes(t.as_py() or b"", shingle) >> np.uint64(32)).astype(np.uint32).view(np.int32)) for t in some.column(1).cast(pa.large_binary())]
                yield pa.RecordBatch.from_arrays([some.column(0), pa.array(held, pa.list_(pa.int32()))], ["doc", "shingles"])

    return stage(docs.join(ids, "doc", "left_semi").mapInArrow(sets, "doc long, shingles array<int>"), "shingles")


def verified(pairs: DataFrame, own: DataFrame, similarity: float) -> DataFrame:
    """pairs: (a, b) of documents. Those that are at least so similar."""

    left = own.select(F.col("doc").alias("a"), F.col("shingles").alias("x"))
    right = own.select(F.col("doc").alias("b"), F.col("shingles").alias("y"))
    # in the JVM, a row at a time: a batch of pairs of long documents has no bound on its bytes
    both = F.size(F.array_intersect("x", "y"))
    alike = both >= similarity * (F.size("x") + F.size("y") - both) - 1e-9
    return stage(pairs.join(left, "a").join(right, "b").where(alike).select("a", "b"), "links")


def groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, similarity: float = SIMILARITY, radius: int = 3) -> DataFrame:
    """(node, root) of documents that have a near-duplicate; root is the least of the group."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).alias("text")).where(F.col("doc").isNotNull())
    seen = stage(features(rows, shingle), "features")
    classes = stage(seen.groupBy("fp").agg(F.min("doc").alias("first")), "classes")
    near = links(classes, radius).withColumnsRenamed({"a": "p", "b": "q"})
    near = near.join(classes.select(F.col("fp").alias("p"), F.col("first").alias("x")), "p").join(classes.select(F.col("fp").alias("q"), F.col("first").alias("y")), "q")
    near = stage(near.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")), "near")
    keyed = seen.select("doc", "sketch", F.concat("bands", F.array(F.xxhash64("fp"))).alias("keys"))
    keys = keyed.select("doc", F.explode("keys").alias("key"))
    firsts = keys.groupBy("key").agg(F.min("doc").alias("first"), F.max("doc").alias("last")).where(F.col("first") < F.col("last"))
    held = stage(keys.join(firsts, "key"), "buckets")
    spokes = [held.where(F.col("first") < F.col("doc")).select(F.col("first").alias("a"), F.col("doc").alias("b")), held.where(F.col("doc") < F.col("last")).select(F.col("doc").alias("a"), F.col("last").alias("b"))]
    star = stage(spokes[0].unionByName(spokes[1]).unionByName(near).distinct(), "star")
    ids = held.select("doc").unionByName(near.select(F.col("a").alias("doc"))).unionByName(near.select(F.col("b").alias("doc"))).distinct()
    own = shingle_sets(rows, ids, shingle)
    found = verified(star, own, similarity)
    roots = stage(connected_components(found), "roots")
    named = held.select("key", "doc").join(roots.withColumnRenamed("node", "doc"), "doc", "left").withColumn("root", F.coalesce("root", "doc"))
    mixed = named.groupBy("key").agg(F.min("root").alias("low"), F.max("root").alias("high")).where(F.col("low") < F.col("high")).select("key")
    named = stage(named.join(mixed, "key").join(keyed, "doc"), "mixed")
    other = named.select(F.col("key").alias("key_b"), F.col("doc").alias("b"), F.col("root").alias("other"), F.col("sketch").alias("sketch_b"), F.col("keys").alias("keys_b"))
    differing = sum(F.bit_count(F.col("sketch")[k].bitwiseXOR(F.col("sketch_b")[k])) for k in range(SKETCH_WORDS))
    # compared within the join: pairs too far apart never become rows, and others do once, under
    # the first key that they share
    first_shared = F.get(F.array_intersect("keys", "keys_b"), F.lit(0)) == F.col("key")
    apart = (F.col("a") < F.col("b")) & (F.col("root") != F.col("other")) & (differing <= most_differing(similarity))
    rest = named.withColumnRenamed("doc", "a").join(other, (F.col("key") == F.col("key_b")) & apart & first_shared).select("a", "b")
    more = verified(rest.join(star, ["a", "b"], "left_anti"), own, similarity)
    return connected_components(found.unionByName(more))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The rows of docs that stay: of each group, the one with the least id."""
    name = fresh(docs, "dropped")
    dropped = groups(docs, id_col, text_col, **options).where(F.col("node") != F.col("root")).select(F.col("node").alias(name))
    return docs.join(dropped, docs[id_col] == F.col(name), "left_anti")
