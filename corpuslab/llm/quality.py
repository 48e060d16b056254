"""Document quality: random-indexing word vectors, pooled, under a small calibrated network.

A word has two units: the word and its shape (runs of upper-case letters, other letters,
digits and each other character; whether it repeats the word before). Each unit hashes to a
row, which has a sparse ternary index vector; a unit's context vector is the sum of the index
vectors of the units around it. A document is the mean of the context vectors of its words and
of its shapes. A two-layer network, trained by Adam in numpy, turns that into a logit, and a
temperature fitted on a part it didn't see makes it a probability.

Context vectors are sums over the whole texts of all documents, labelled or not: each task, of
``MOST_TASKS`` at most, adds up tables of fixed size, whole numbers, and these are added by blocks. The network is fitted on at most ``SAMPLE_DOCS`` labelled rows and ``SAMPLE_BYTES`` of text,
those with the least hash of their id; these bounds hold what the driver holds. The model is of fixed
size (2 tables of ROWS x DIMS and the network), and scoring is a map over whole texts.

Defined cases: null and empty texts have zero vectors and get the score of that. Labels that are
null or of null or held-out ids teach nothing; of several for an id the mean decides, ties for 1.
Without labels, or with one class only, the score is the smoothed share of label 1.
Rows that repeat an id are scored each; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corpuslab.llm.workers import give_back, tidied

ROWS = 1 << 14
DIMS = 48
HIDDEN = 32
WINDOW = 2
NONZERO = 6
SAMPLE_DOCS = 6000
SAMPLE_BYTES = 48_000_000
SAMPLE_STEP = 200  # rows that the driver takes at a time
ROW_BYTES = 100  # that a row counts for besides its text
VALIDATION = 5  # one in so many sampled rows only sets the temperature and the stopping point
EPOCHS = 60
MEMO = 150_000
GATHER = 200_000
GROUP_BYTES = 2_000_000  # of text, cut into words in one step
CHUNK = 400_000  # units whose neighbours are added up at a time
MOST_TASKS = 4096  # that add up tables; more cores than that raise it
BLOCKS = 64  # of a table, that are added by a task each
#: Classes of bytes: A upper case, 9 digits, a other letters and all of non-ASCII text.
CLASSES = bytes(ord("A") if 65 <= b <= 90 else ord("a") if 97 <= b <= 122 or b >= 128 else ord("9") if 48 <= b <= 57 else b for b in range(256))


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


class Units:
    """The two units of each word, as row of the word + ROWS x row of its shape."""

    def __init__(self):
        self.known: dict[bytes, int] = {}
        self.shapes: dict[bytes, int] = {}

    def _learn(self, words: list[bytes]) -> None:
        """Shapes are cut out of all words at once: a byte that is as the one before goes."""
        classes = np.frombuffer(b"\n".join(words).translate(CLASSES), np.uint8)
        runs = np.append(True, classes[1:] != classes[:-1])[: len(classes)]
        if len(self.shapes) > MEMO:
            self.shapes.clear()
        for word, shape in zip(words, classes[runs].tobytes().split(b"\n")):
            if (code := self.shapes.get(shape[:12])) is None:
                self.shapes[shape[:12]] = code = ROWS * (xxhash.xxh32_intdigest(shape[:12], 2) % ROWS)
            self.known[word] = xxhash.xxh32_intdigest(word, 1) % ROWS + code

    def of(self, texts: pa.Array) -> tuple[tuple[np.ndarray, np.ndarray], np.ndarray]:
        """texts: without nulls. Rows of words and of shapes of all texts on end, and how many each text has."""
        split = pc.ascii_split_whitespace(texts)
        found = split.flatten().dictionary_encode()
        words = found.dictionary.cast(pa.binary()).to_pylist()
        if len(self.known) > MEMO:
            self.known.clear()
        self.known[b""] = -1
        self._learn([w for w in words if w not in self.known])
        codes = np.fromiter(map(self.known.__getitem__, words), np.int64, len(words))[found.indices.to_numpy(zero_copy_only=False)]
        counts = pc.list_value_length(split).to_numpy(zero_copy_only=False).astype(np.int64)
        if len(blank := np.flatnonzero(codes == -1)):  # an edge of white space is no word
            counts = counts - np.bincount(np.searchsorted(counts.cumsum(), blank, side="right"), minlength=len(counts))
            codes = np.delete(codes, blank)
        again = np.zeros(len(codes), np.int64)
        again[1:] = codes[1:] == codes[:-1]
        starts = counts.cumsum() - counts
        again[starts[counts > 0]] = 0
        return ((codes % ROWS).astype(np.int32), ((codes // ROWS + again * 7919) % ROWS).astype(np.int32)), counts


def grouped(texts: pa.Array) -> Iterator[pa.Array]:
    """Texts, nulls as empty ones, some at a time; a long one is by itself."""
    total = pc.binary_length(texts).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64).cumsum()
    first = 0
    while first < len(texts):
        stop = max(first + 1, int(np.searchsorted(total, (total[first - 1] if first else 0) + GROUP_BYTES, side="right")))
        yield texts.slice(first, stop - first).fill_null("")
        first = stop


def index_parts(seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Columns and signs of the NONZERO places of each index vector."""
    rng = np.random.default_rng(seed)
    columns = rng.permuted(np.tile(np.arange(DIMS), (ROWS, 1)), axis=1)[:, :NONZERO]
    return columns, rng.choice(np.array([-1, 1], np.int64), (ROWS, NONZERO))


def index_vectors(seed: int) -> np.ndarray:
    columns, signs = index_parts(seed)
    out = np.zeros((ROWS, DIMS), np.int64)
    np.put_along_axis(out, columns, signs, 1)
    return out


class Neighbours:
    """Row by row the sum of the index vectors within WINDOW, the row's own included."""

    def __init__(self, seed: int):
        self.columns, self.signs = index_parts(seed)
        self.index, self.seen = index_vectors(seed), np.zeros(ROWS, np.int64)
        self.sums = np.zeros(ROWS * DIMS)  # whole numbers

    def add(self, units: np.ndarray) -> None:
        """units: of texts, with WINDOW times -1 behind each."""
        for k in range(0, len(units), CHUNK):
            part = units[k : k + CHUNK + WINDOW].astype(np.int64)
            here = min(CHUNK, len(units) - k)
            own = part[:here]
            self.seen += np.bincount(own[own >= 0], minlength=ROWS)
            pairs = []
            for shift in range(1, WINDOW + 1):
                near = part[shift : here + shift]
                left = own[: len(near)]
                pairs.append((left * ROWS + near)[(left >= 0) & (near >= 0)])
            keys, times = np.unique(np.concatenate(pairs), return_counts=True)
            left, near = keys // ROWS, keys % ROWS
            for a, b in ((left, near), (near, left)):
                for j in range(NONZERO):
                    self.sums += np.bincount(a * DIMS + self.columns[b, j], times * self.signs[b, j], ROWS * DIMS)

    def total(self) -> np.ndarray:
        return self.sums.astype(np.int64).reshape(ROWS, DIMS) + self.seen[:, None] * self.index


def neighbour_sums(docs: DataFrame, text_col: str) -> list[np.ndarray]:
    """Neighbours.total() of words and of shapes over all texts."""
    spark = docs.sparkSession
    texts = docs.select(F.col(text_col).alias("text")).coalesce(max(MOST_TASKS, spark.sparkContext.defaultParallelism))

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo, kinds = Units(), [Neighbours(k) for k in (0, 1)]
        for batch in batches:
            for some in grouped(batch.column(0)):
                units, counts = memo.of(some)
                gaps = np.repeat(counts.cumsum(), WINDOW)
                for own, rows in zip(kinds, units):
                    own.add(np.insert(rows, gaps, -1))
        for k, own in enumerate(kinds):
            for block, part in enumerate(np.split(own.total(), BLOCKS)):
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([block], pa.int32()), pa.array([zlib.compress(part.tobytes(), 1)])], ["kind", "block", "sums"])

    def add(table: pa.Table) -> pa.Table:
        total = sum(np.frombuffer(zlib.decompress(x.as_py()), np.int64) for x in table.column("sums"))
        return pa.table({"kind": table.column("kind")[:1], "block": table.column("block")[:1], "sums": [zlib.compress(total.tobytes(), 1)]})

    schema = "kind int, block int, sums binary"
    parts = {(r.kind, r.block): np.frombuffer(zlib.decompress(r.sums), np.int64) for r in texts.mapInArrow(run, schema).groupBy("kind", "block").applyInArrow(add, schema).collect()}  # 2 tables
    return [np.concatenate([parts[k, b] for b in range(BLOCKS)]).reshape(ROWS, DIMS) if parts else np.zeros((ROWS, DIMS), np.int64) for k in (0, 1)]


def context_vectors(sums: np.ndarray, seed: int) -> np.ndarray:
    """At unit length."""
    length = np.linalg.norm(sums.astype(np.float64), axis=1, keepdims=True)
    # a unit never met keeps its index vector, so that it still counts as one
    return np.where(length > 0, sums / np.maximum(length, 1e-9), index_vectors(seed) / np.sqrt(NONZERO)).astype(np.float32)


def pooled(tables: tuple[np.ndarray, np.ndarray], units: tuple[np.ndarray, np.ndarray], counts: np.ndarray) -> np.ndarray:
    """A row of means a text, and the logarithm of its number of words. units: of all texts on end."""
    out = np.zeros((len(counts), 2 * DIMS + 1), np.float32)
    ends = counts.cumsum()
    for i, (end, n) in enumerate(zip(ends.tolist(), counts.tolist())):
        for k, (table, rows) in enumerate(zip(tables, units)):
            if n:
                total = sum(table[rows[a : min(a + GATHER, end)]].sum(0, dtype=np.float64) for a in range(end - n, end, GATHER))
                out[i, k * DIMS : (k + 1) * DIMS] = total / n
    out[:, -1] = np.log1p(counts) / 10
    return out


@dataclass
class Network:
    mean: np.ndarray
    spread: np.ndarray
    weights: list[np.ndarray]
    temperature: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        w1, b1, w2, b2 = self.weights
        return np.tanh((x - self.mean) / self.spread @ w1 + b1) @ w2 + b2[0]

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x).astype(np.float64) / self.temperature, -40, 40)))


def _loss(logits: np.ndarray, y: np.ndarray) -> float:
    return float(np.mean(np.logaddexp(0, logits) - y * logits))


def train(x: np.ndarray, y: np.ndarray, seed: int = 5) -> Network:
    """Adam on the log loss; every VALIDATION-th row is kept for stopping and temperature."""
    rng = np.random.default_rng(seed)
    apart = np.arange(len(x)) % VALIDATION == 0
    fit_x, fit_y, val_x, val_y = x[~apart].astype(np.float64), y[~apart], x[apart].astype(np.float64), y[apart]
    mean, spread = fit_x.mean(0), fit_x.std(0) + 1e-3
    shapes = [(x.shape[1], HIDDEN), (HIDDEN,), (HIDDEN,), (1,)]
    net = Network(mean, spread, [rng.normal(0, 1 / np.sqrt(s[0]), s) if len(s) == 2 or k == 2 else np.zeros(s) for k, s in enumerate(shapes)])
    moments = [(np.zeros(s), np.zeros(s)) for s in shapes]
    scaled, best, step = (fit_x - mean) / spread, (np.inf, net.weights), 0
    for _ in range(EPOCHS):
        order = rng.permutation(len(scaled))
        for k in range(0, len(order), 64):
            a, t = scaled[order[k : k + 64]], fit_y[order[k : k + 64]]
            w1, b1, w2, b2 = net.weights
            h = np.tanh(a @ w1 + b1)
            error = (1 / (1 + np.exp(-np.clip(h @ w2 + b2[0], -40, 40))) - t) / len(a)
            back = np.outer(error, w2) * (1 - h * h)
            grads = [a.T @ back + 1e-4 * w1, back.sum(0), h.T @ error + 1e-4 * w2, np.array([error.sum()])]
            step += 1
            fresh = []
            for w, g, (m, v) in zip(net.weights, grads, moments):
                m += 0.1 * (g - m)
                v += 0.001 * (g * g - v)
                fresh.append(w - 0.003 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8))
            net.weights = fresh
        if (now := _loss(net.logits(val_x), val_y)) < best[0]:
            best = (now, net.weights)
    net.weights = best[1]
    logits = net.logits(val_x)
    net.temperature = float(min(np.geomspace(0.25, 8, 61), key=lambda t: _loss(logits / t, val_y)))
    return net


@dataclass
class Model:
    """tables and network, or a constant where labels didn't allow more."""

    tables: tuple[np.ndarray, np.ndarray] | None
    network: Network | None
    constant: float = 0.5

    def plain(self) -> tuple:
        """Arrays and numbers only: what is broadcast must not need this package to be read."""
        net = self.network
        return self.tables, net and (net.mean, net.spread, net.weights, net.temperature), self.constant

    def scores(self, memo: Units, texts: pa.Array) -> np.ndarray:
        if self.network is None:
            return np.full(len(texts), self.constant)
        return np.concatenate([np.zeros(0), *(self.network.probability(pooled(self.tables, *memo.of(some))) for some in grouped(texts))])


def rebuilt(plain: tuple) -> Model:
    tables, net, constant = plain
    return Model(tables, net and Network(*net), constant)


def training_sample(docs: DataFrame, labels: DataFrame, id_col: str, text_col: str, label_col: str) -> list[tuple[bytes, int]]:
    """Whole texts with labels, in the order of a hash of the id, within both bounds: an id whose
    texts no longer fit is passed over for the next. Ids are chosen from labels of rows that docs has;
    only chosen texts are read out."""
    texts = docs.select(F.col(id_col).cast("long").alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_t"))
    marks = labels.select(F.col(id_col).cast("long").alias("_id"), F.col(label_col).alias("_y")).where(F.col("_id").isNotNull() & F.col("_y").isNotNull())
    marks = marks.where(~held_out(F.col("_id"))).groupBy("_id").agg((F.avg("_y") >= 0.5).cast("int").alias("_y"))
    chosen = marks.join(texts.select("_id"), "_id", "left_semi").orderBy(F.xxhash64("_id"), "_id").limit(SAMPLE_DOCS)
    rows = texts.join(F.broadcast(chosen), "_id")  # at most SAMPLE_DOCS ids
    sizes = rows.groupBy("_id").agg(F.sum(F.octet_length("_t").cast("long") + ROW_BYTES).alias("n")).select(F.xxhash64("_id").alias("h"), "_id", "n")
    within, used = [], 0
    for r in sorted(sizes.collect()):
        if used + r.n <= SAMPLE_BYTES:
            within.append(r._id)
            used += r.n
    if not within:
        return []
    place = {doc: k for k, doc in enumerate(within)}
    ids = docs.sparkSession.createDataFrame([(d,) for d in place], "_id long")
    found = rows.join(F.broadcast(ids), "_id").select("_id", "_t", "_y").collect()
    return [(r._t.encode(), r._y) for r in sorted(found, key=lambda r: (place[r._id], r._t))]


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Model:
    sample = training_sample(docs, labels, id_col, text_col, label_col)
    y = np.array([q for _, q in sample], np.float64)
    if len(y) < 2 * VALIDATION or y.min() == y.max():
        return Model(None, None, (y.sum() + 1) / (len(y) + 2))
    give_back()
    tables = tuple(context_vectors(sums, k) for k, sums in enumerate(neighbour_sums(docs, text_col)))
    give_back()
    memo, rows = Units(), []
    for k in range(0, len(sample), SAMPLE_STEP):
        texts = pa.array([t.decode() for t, _ in sample[k : k + SAMPLE_STEP]], pa.large_string())
        rows += [pooled(tables, *memo.of(some)) for some in grouped(texts)]
    del sample, memo, texts
    give_back()
    return Model(tables, train(np.concatenate(rows), y))


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, held_out, score, predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model.plain())  # of fixed size

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo, own = Units(), rebuilt(shared.value)
        for batch in batches:
            p = own.scores(memo, batch.column(2))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(p), pa.array((p >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(F.col(id_col)).alias("held_out"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The rows of docs that the model doesn't reject, all their columns as they were."""
    shared = docs.sparkSession.sparkContext.broadcast(model.plain())

    @tidied
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        memo, own = Units(), rebuilt(shared.value)
        for batch in batches:
            yield batch.filter(pa.array(own.scores(memo, batch.column(batch.schema.names.index(text_col))) >= 0.5))

    return docs.mapInArrow(run, docs.schema)
