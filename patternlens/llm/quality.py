"""Quality classifier: random-indexing word vectors, pooled per document, under a two-layer network with calibrated probabilities.

Words are hashed into WORDS rows, their shapes (runs of upper case, lower case, digits and each other character, collapsed) into SHAPES
rows. Each row has a sparse random index vector; a row's vector is the sum of the index vectors of its neighbours in the training
texts, scaled to length one (a row never met keeps its index vector). A document is the mean of its words' vectors, the mean of its
shapes' vectors, the lengths of both means and the share of words whose vector is that of the word before (texts that repeat themselves
have large ones). A two-layer network gives a logit; a
temperature, fitted on a fifth of the training rows kept from the network, turns it into a probability.

Training reads all labelled documents that are not held out. Vectors are summed on the executors in a table of fixed size; the pooled
vectors of the training rows (a fixed number of floats each) are written once. The network is fitted on all of them by a quasi-Newton
method on the driver, of which each step is a pass that returns GROUPS sums of fixed size; one more pass tries all temperatures. Rows are
dealt to the groups by their values and sorted there, so that sums don't depend on the partitions. The broadcast model is 5 MB, whatever the input.

Scale: one pass in Arrow batches without a shuffle. Defined cases: null text counts as empty and gets the score of a zero vector, as
texts without words do; with labels of one kind only, or none, the score is their share (0.5 without labels); rows with several labels
count as several; repeated rows and null ids pass; other columns are not looked at.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternlens.llm.common import _SPACE, documents, gathered, lean, mix64, pieces, small_batches, sum_tables, table_slices, without, word_hashes, written
from patternlens.llm.language_id import held_out

WORDS, SHAPES, WIDTH, SPARSE, NEAR = 1 << 15, 1 << 12, 32, 4, 2
ROWS, SLICES = WORDS + SHAPES, 64
HIDDEN, LEAST_SCORE = 24, 0.3
#: Steps of the fit, at most; steps that the quasi-Newton method remembers; groups that training rows are summed in; rows that are summed at once.
STEPS, MEMORY, GROUPS, CHUNK = 60, 10, 64, 256
FEATURES = 2 * WIDTH + 3

_KIND = np.arange(256, dtype=np.uint8)
_KIND[65:91], _KIND[97:123], _KIND[128:], _KIND[48:58] = 1, 2, 2, 3


def _shapes(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words' shapes as texts of their own: the bytes of all rows with each run of one kind in a word cut to its first byte, and the offsets."""
    kind = _KIND[raw]
    keep = np.ones(len(raw), bool)
    keep[1:] = kind[1:] != kind[:-1]
    keep |= _SPACE[raw]
    heads = at[:-1][at[:-1] < at[1:]]
    keep[heads] = True
    ends = np.concatenate(([0], np.cumsum(keep)))
    return np.where(_SPACE[raw[keep]], raw[keep], kind[keep]), ends[at]


def tokens(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of the words and of their shapes, and where each text's words begin."""
    words, first = word_hashes(raw, at, lower=False)
    cut, cut_at = _shapes(raw, at)
    shapes, _ = word_hashes(cut, cut_at, lower=False)
    return (words % np.uint64(WORDS)).astype(np.int64), (shapes % np.uint64(SHAPES)).astype(np.int64) + WORDS, first


def index_vectors() -> np.ndarray:
    """For each row the places of its SPARSE entries, and their signs in the next columns."""
    h = mix64(np.arange(ROWS * SPARSE, dtype=np.uint64) + np.uint64(991)).reshape(ROWS, SPARSE)
    return np.concatenate(((h % np.uint64(WIDTH)).astype(np.int64), np.where(h >> np.uint64(40) & np.uint64(1), 1, -1)), axis=1)


def add_contexts(table: np.ndarray, raw: np.ndarray, at: np.ndarray, index: np.ndarray) -> None:
    words, shapes, first = tokens(raw, at)
    text = np.repeat(np.arange(len(first) - 1), np.diff(first))
    for seen, met in ((words, words), (words, shapes), (shapes, shapes)):
        for gap in range(1, NEAR + 1):
            same = text[gap:] == text[:-gap]
            for a, b in ((seen[gap:], met[:-gap]), (seen[:-gap], met[gap:])):
                of, to = a[same], index[b[same]]
                for k in range(SPARSE):
                    table += np.bincount(of * WIDTH + to[:, k], to[:, SPARSE + k], len(table))


def word_vectors(texts: DataFrame) -> np.ndarray:
    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table, index = np.zeros(ROWS * WIDTH), index_vectors()
        for b in batches:
            for _, _, raw, at in pieces(b.column("text"), 2_000_000):  # a piece costs a few passes over the table besides
                add_contexts(table, raw, at, index)
        yield table_slices(table, SLICES)

    sums = gathered(sum_tables(texts.select("text").mapInArrow(lean(count), "slice int, data binary"), SLICES), ROWS * WIDTH, SLICES).reshape(ROWS, WIDTH)
    index = index_vectors()
    own = np.zeros((ROWS, WIDTH))
    for k in range(SPARSE):
        np.add.at(own, (np.arange(ROWS), index[:, k]), index[:, SPARSE + k])
    sums = np.where(np.abs(sums).sum(axis=1, keepdims=True) > 0, sums, own)
    return (sums / np.maximum(np.linalg.norm(sums, axis=1, keepdims=True), 1e-9)).astype(np.float32)


def pooled(raw: np.ndarray, at: np.ndarray, vectors: np.ndarray) -> np.ndarray:
    """One row of FEATURES for each text."""
    words, shapes, first = tokens(raw, at)
    n, counts = len(at) - 1, np.diff(first)
    out = np.zeros((n, FEATURES), np.float32)
    some = np.flatnonzero(counts)
    if not len(some):
        return out
    over = np.maximum(counts, 1)[:, None]
    for k in range(0, len(some), 64):
        rows = some[k : k + 64]
        lo, hi = first[rows[0]], first[rows[-1] + 1]
        out[rows, :WIDTH] = np.add.reduceat(vectors[words[lo:hi]], first[rows] - lo, axis=0)
    text = np.repeat(np.arange(n), counts)
    for k in range(0, n, 256):
        inside = slice(first[k], first[min(n, k + 256)])
        size = min(256, n - k)
        seen = np.bincount((text[inside] - k) * SHAPES + shapes[inside] - WORDS, minlength=size * SHAPES).reshape(size, SHAPES)
        used = np.flatnonzero(seen.any(axis=0))
        out[k : k + size, WIDTH : 2 * WIDTH] = seen[:, used].astype(np.float32) @ vectors[WORDS + used]
    out[:, : 2 * WIDTH] /= over
    out[:, 2 * WIDTH] = np.linalg.norm(out[:, :WIDTH], axis=1)
    out[:, 2 * WIDTH + 1] = np.linalg.norm(out[:, WIDTH : 2 * WIDTH], axis=1)
    again = text[1:][(words[1:] == words[:-1]) & (text[1:] == text[:-1])]
    out[:, 2 * WIDTH + 2] = np.bincount(again, minlength=n) / over[:, 0]
    return out


_LAYERS = ((FEATURES, HIDDEN), (HIDDEN,), (HIDDEN,), (1,))
_ENDS = np.cumsum([int(np.prod(n)) for n in _LAYERS])


def _layers(flat: np.ndarray) -> list[np.ndarray]:
    return [part.reshape(n) for part, n in zip(np.split(flat, _ENDS[:-1]), _LAYERS, strict=True)]


class Network:
    """Two layers and a temperature. With one kind of label only, or fewer than 20 rows, their share."""

    def __init__(self, share: float | None = 0.5) -> None:
        self.share = share
        self.temperature = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.tanh((x - self.mean) / self.scale @ self.params[0] + self.params[1]) @ self.params[2] + self.params[3]

    def gradient(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Sums over the rows: the loss, its derivatives by the parameters."""
        z = (x - self.mean) / self.scale
        hidden = np.tanh(z @ self.params[0] + self.params[1])
        logits = hidden @ self.params[2] + self.params[3]
        error = 1 / (1 + np.exp(-np.clip(logits, -50, 50))) - y
        back = np.outer(error, self.params[2]) * (1 - hidden**2)
        loss = np.logaddexp(0, np.where(y > 0, -logits, logits)).sum()
        return np.concatenate(([loss], (z.T @ back).ravel(), back.sum(axis=0), hidden.T @ error, [error.sum()]))

    def __call__(self, x: np.ndarray) -> np.ndarray:
        if self.share is not None:
            return np.full(len(x), self.share)
        return 1 / (1 + np.exp(-np.clip(self.logits(x.astype(np.float64)) / self.temperature, -50, 50)))


def _summed(rows: DataFrame, f, size: int) -> np.ndarray:
    """Sum of f(x, y) over all rows (part, quality, x), added chunk by chunk in each group and then in the order of the groups."""

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        left: dict[int, tuple[np.ndarray, np.ndarray]] = {}

        def take(g: int, x: np.ndarray, y: np.ndarray, least: int) -> None:
            k = 0
            while len(y) - k >= least:
                sums[g] = sums.get(g, 0) + f(x[k : k + CHUNK], y[k : k + CHUNK])
                k += CHUNK
            left[g] = (x[k:], y[k:])

        for b in batches:
            part, y = b.column("part").to_numpy(), b.column("quality").to_numpy().astype(np.float64)
            x = np.frombuffer(b"".join(b.column("x").to_pylist()), np.float32).reshape(-1, FEATURES).astype(np.float64)
            for g in np.unique(part).tolist():
                own = part == g
                before = left.get(g, (np.zeros((0, FEATURES)), np.zeros(0)))
                take(g, np.concatenate((before[0], x[own])), np.concatenate((before[1], y[own])), CHUNK)
        for g, (x, y) in list(left.items()):
            take(g, x, y, 1)
        if sums:
            yield pa.record_batch({"part": pa.array(list(sums), pa.int32()), "data": pa.array([v.tobytes() for v in sums.values()], pa.binary())})

    out = np.zeros(size)
    for r in sorted(rows.mapInArrow(lean(add), "part int, data binary").collect()):
        out += np.frombuffer(r["data"], np.float64)
    return out


def _descent(at: np.ndarray, loss) -> np.ndarray:
    """Limited-memory BFGS with halved steps; loss: a point to its value and gradient."""
    value, slope = loss(at)
    pairs: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(STEPS):
        way, kept = -slope, []
        for s, y in reversed(pairs):
            kept.append(s @ way / (s @ y))
            way = way - kept[-1] * y
        way = way * (pairs[-1][0] @ pairs[-1][1] / (pairs[-1][1] @ pairs[-1][1]) if pairs else 1 / max(1.0, np.linalg.norm(slope)))
        for (s, y), a in zip(pairs, reversed(kept), strict=True):
            way = way + s * (a - y @ way / (s @ y))
        step, fall = 1.0, slope @ way
        while True:
            there = at + step * way
            new, its = loss(there)
            if new <= value + 1e-4 * step * fall:
                break
            step /= 2
            if step < 1e-4:
                return at
        if (there - at) @ (its - slope) > 1e-12:
            pairs = [*pairs, (there - at, its - slope)][-MEMORY:]
        done = value - new < 1e-4 * value
        at, value, slope = there, new, its
        if done:
            break
    return at


def fitted(rows: DataFrame) -> Network:
    """The network for rows (part, quality, x). A fifth of the groups is kept from the descent for the temperature."""
    moments = _summed(rows, lambda x, y: np.concatenate(([len(y), y.sum()], x.sum(axis=0), (x * x).sum(axis=0))), 2 + 2 * FEATURES)
    n, ones = moments[:2]
    if n < 20 or ones in (0, n):
        return Network(float(ones / n) if n else 0.5)
    net = Network(None)
    net.mean = moments[2 : 2 + FEATURES] / n
    net.scale = np.sqrt(np.maximum(moments[2 + FEATURES :] / n - net.mean**2, 0)) + 1e-6
    train, hold = rows.where("part % 5 <> 0"), rows.where("part % 5 = 0")
    size = _summed(train, lambda x, y: np.array([len(y)], np.float64), 1)[0]
    shared = rows.sparkSession.sparkContext.broadcast
    weights = np.concatenate([np.full(int(np.prod(s)), float(i in (0, 2))) for i, s in enumerate(_LAYERS)]) * 1e-4

    def loss(flat: np.ndarray) -> tuple[float, np.ndarray]:
        net.params = _layers(flat)
        held = shared(net)
        sums = _summed(train, lambda x, y: held.value.gradient(x, y), 1 + int(_ENDS[-1])) / max(1.0, size)
        held.unpersist()
        return sums[0] + 0.5 * (weights * flat) @ flat, sums[1:] + weights * flat

    rng = np.random.default_rng(5)
    start = (rng.normal(0, 1 / np.sqrt(FEATURES), _LAYERS[0]), np.zeros(HIDDEN), rng.normal(0, 1 / np.sqrt(HIDDEN), HIDDEN), np.zeros(1))
    net.params = _layers(_descent(np.concatenate([p.ravel() for p in start]), loss))
    held, tried = shared(net), np.geomspace(0.25, 16, 49)
    losses = _summed(hold, lambda x, y: np.logaddexp(0, np.where(y > 0, -1, 1)[:, None] * held.value.logits(x)[:, None] / tried).sum(axis=0), len(tried))
    net.temperature = float(tried[np.argmin(losses)]) if losses.any() else 1.0
    return net


class Model:
    def __init__(self, vectors: np.ndarray, network: Network):
        self.vectors, self.network = vectors, network


def learn(labelled: DataFrame) -> Model:
    """From all rows (text, quality)."""
    rows = written(labelled.select("text", F.col("quality").cast("int").alias("quality")).where("quality is not null"), "quality-training")
    vectors = word_vectors(rows)
    shared = rows.sparkSession.sparkContext.broadcast(vectors)

    def pool(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i, j, raw, at in pieces(b.column("text")):
                x = pooled(raw, at, shared.value)
                yield pa.record_batch({"quality": b.column("quality").slice(i, j - i), "x": pa.array([v.tobytes() for v in x], pa.binary())})

    got = rows.mapInArrow(lean(pool), "quality int, x binary").withColumn("part", F.pmod(F.xxhash64("quality", "x"), F.lit(GROUPS)).cast("int"))
    return Model(vectors, fitted(written(got.repartition(GROUPS, "part").sortWithinPartitions("part", "quality", "x"), "quality-pooled")))


def scored(docs: DataFrame, model: Model, keep: list[str], text: str = "text") -> DataFrame:
    """The columns `keep`, score, predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for b in batches:
            for i, j, raw, at in pieces(b.column("_text")):
                score = m.network(pooled(raw, at, m.vectors))
                yield pa.record_batch({**{c: b.column(c).slice(i, j - i) for c in keep}, "score": pa.array(score, pa.float64()), "predicted": pa.array((score >= LEAST_SCORE).astype(np.int32), pa.int32())})

    return docs.select(*keep, F.col(text).alias("_text")).mapInArrow(lean(run), f"{fields}, score double, predicted int")


#: Labels that are broadcast, and rejected documents, at most (16 bytes each); beyond that they are joined by shuffle.
MOST_BROADCAST = 2_000_000


def training_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """text and quality of all labelled documents that are not held out."""
    known = labels.where(F.col("quality").isNotNull() & ~held_out(F.col("doc_id"), 5, 0)).select("doc_id", "quality")
    known = written(known, "quality-labels")
    return docs.select("doc_id", "text").join(F.broadcast(known) if known.count() <= MOST_BROADCAST else known, "doc_id").select("text", "quality")


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs without those that the classifier rejects; all columns as they are. Texts go to Python for their scores but do not come back."""
    small_batches(docs.sparkSession)
    model = learn(training_rows(docs, labels))
    tag = F.xxhash64(F.coalesce("text", F.lit("")))
    marked = scored(docs.select("doc_id", tag.alias("tag"), "text"), model, ["doc_id", "tag"])
    gone = written(marked.where("predicted = 0").select("doc_id", "tag").distinct(), "quality-rejected")
    return without(docs, gone, {"doc_id": F.col("doc_id"), "tag": tag}, gone.count() <= MOST_BROADCAST)


def op8_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = learn(training_rows(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))
    return scored(docs.select("doc_id", "text", held_out(F.col("doc_id"), 5, 0).alias("held_out")), model, ["doc_id", "held_out"])
