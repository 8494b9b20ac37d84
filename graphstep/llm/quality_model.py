"""Quality classifier: random-indexing word vectors and a two-layer network.

1. Terms are runs of letters and digits, or runs of other marks; they are hashed
   to ``BUCKETS`` rows.  Each bucket has a sparse random index vector, and its
   context vector is the sum of the index vectors of the terms within ``REACH``
   of each of its occurrences, over all documents.  The table has a fixed size
   (8 MB in doubles) and is added up block by block.
2. A document is pooled to the mean and spread of its terms' context vectors,
   its length and its share of distinct buckets.
3. A network with one hidden layer is trained in numpy on labelled documents:
   at most ``MAX_TRAIN`` of them, those with the least hash of their id.  Rows
   whose hashed id falls in the held-out fold are never among them.  A fifth of
   the rest sets the temperature that calibrates the probabilities.

Labels, language, source and id are never inputs of a score.

Defined cases: null and empty texts get the score of a document with no terms;
without labels of both kinds every score is the share of label 1, or 0.5
without labels; conflicting labels of one id count by their mean; rows with a
null id are scored and held out; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..store import stage
from . import sums
from . import text as tx

BUCKETS, DIMS, REACH, ACTIVE = 1 << 15, 32, 2, 2
HIDDEN, MAX_TRAIN, FOLDS, THRESHOLD = 32, 20_000, 5, 0.3
_BLOCKS = 64

_WORDY = np.zeros(256, bool)
_WORDY[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True


def terms(p: tx.Piece) -> tuple[np.ndarray, np.ndarray]:
    """(bucket, row) of every term of a piece."""
    data, n = p.data, len(p.data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    kind = np.where(tx.IS_SPACE[data], 0, np.where(_WORDY[data], 1, 2)).astype(np.int8)
    turn = np.ones(n + 1, bool)
    turn[1:-1] = kind[1:] != kind[:-1]
    turn[p.offsets] = True
    at = np.flatnonzero(turn)
    start, end = at[:-1], at[1:]
    real = kind[start] > 0
    start, end = start[real], end[real]
    row = np.searchsorted(p.offsets[1:], start, side="right")
    return (tx.span_hashes(data, start, end) & np.uint64(BUCKETS - 1)).astype(np.int64), row


def _index_vectors() -> tuple[np.ndarray, np.ndarray]:
    """Of each bucket, the places of its non-zero components, and their signs."""
    rng = np.random.default_rng(7)
    return rng.integers(0, DIMS, (BUCKETS, ACTIVE)), rng.choice([-1.0, 1.0], (BUCKETS, ACTIVE))


def context_vectors(docs: DataFrame, text: str) -> np.ndarray:
    """The table of context vectors over all documents, rows of unit length."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        places, signs = _index_vectors()
        table = np.zeros(BUCKETS * DIMS)
        for batch in batches:
            for p in tx.pieces(batch.column(0), 4 << 20, words=False):
                bucket, row = terms(p)
                for k in range(1, REACH + 1):
                    same = row[k:] == row[:-k]
                    a, b = bucket[k:][same], bucket[:-k][same]
                    for x, y in ((a, b), (b, a)):
                        for j in range(ACTIVE):
                            table += np.bincount(x * DIMS + places[y, j], weights=signs[y, j], minlength=len(table))
        yield sums.blocks(table, _BLOCKS)

    table = sums.total(docs.select(text).mapInArrow(run, sums.SCHEMA), BUCKETS * DIMS, _BLOCKS).reshape(BUCKETS, DIMS)
    norm = np.sqrt((table * table).sum(axis=1, keepdims=True))
    return (table / np.maximum(norm, 1e-12)).astype(np.float32)


def pooled(docs: DataFrame, id_col: str, text: str, table: np.ndarray) -> DataFrame:
    """(id, x): each document's pooled vector."""
    known = docs.sparkSession.sparkContext.broadcast(table)  # a fixed size
    width = 2 * DIMS + 2

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in tx.pieces(batch.column(1), words=False):
                bucket, row = terms(p)
                x = np.zeros((p.rows, width), np.float32)
                n = np.bincount(row, minlength=p.rows)
                some = np.flatnonzero(n)
                if len(some):
                    v = known.value[bucket].astype(np.float64)
                    cut = np.searchsorted(row, some)
                    m = n[some, None]
                    mean = np.add.reduceat(v, cut) / m
                    x[some, :DIMS] = mean
                    x[some, DIMS : 2 * DIMS] = np.sqrt(np.maximum(np.add.reduceat(v * v, cut) / m - mean * mean, 0))
                    distinct = np.unique(row * BUCKETS + bucket) // BUCKETS
                    x[:, -2] = np.log1p(n) / 10
                    x[some, -1] = np.bincount(distinct, minlength=p.rows)[some] / n[some]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(p.first, p.rows), pa.array([r.tobytes() for r in x], pa.binary())], ["id", "x"])

    return docs.select(F.col(id_col).cast("long").alias("id"), text).mapInArrow(run, "id long, x binary")


class Network:
    """Inputs scaled, one hidden layer of rectified units, a logit over a temperature."""

    def __init__(self, width: int, hidden: int = HIDDEN, seed: int = 3):
        rng = np.random.default_rng(seed)
        self.w1, self.b1 = rng.normal(0, (2 / width) ** 0.5, (width, hidden)), np.zeros(hidden)
        self.w2, self.b2 = rng.normal(0, (1 / hidden) ** 0.5, hidden), 0.0
        self.shift, self.scale, self.heat, self.fixed = np.zeros(width), np.ones(width), 1.0, None

    def logits(self, x: np.ndarray) -> np.ndarray:
        h = np.maximum((x - self.shift) / self.scale @ self.w1 + self.b1, 0)
        return h @ self.w2 + self.b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        if self.fixed is not None:
            return np.full(len(x), self.fixed)
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.heat, -40, 40)))

    def fit(self, x: np.ndarray, y: np.ndarray, rounds: int = 60, batch: int = 128, rate: float = 3e-3, decay: float = 1e-4) -> None:
        """Adam on the log loss."""
        rng = np.random.default_rng(5)
        self.shift, self.scale = x.mean(axis=0), x.std(axis=0) + 1e-3
        names = ("w1", "b1", "w2", "b2")
        first, second, t = {k: 0.0 for k in names}, {k: 0.0 for k in names}, 0
        z = (x - self.shift) / self.scale
        for _ in range(rounds):
            order = rng.permutation(len(z))
            for at in range(0, len(z), batch):
                some = order[at : at + batch]
                pre = z[some] @ self.w1 + self.b1
                h = np.maximum(pre, 0)
                err = (1 / (1 + np.exp(-np.clip(h @ self.w2 + self.b2, -40, 40))) - y[some]) / len(some)
                back = np.outer(err, self.w2) * (pre > 0)
                grads = {"w1": z[some].T @ back + decay * self.w1, "b1": back.sum(axis=0), "w2": h.T @ err + decay * self.w2, "b2": err.sum()}
                t += 1
                for k, g in grads.items():
                    first[k] = 0.9 * first[k] + 0.1 * g
                    second[k] = 0.999 * second[k] + 0.001 * g * g
                    setattr(self, k, getattr(self, k) - rate * (first[k] / (1 - 0.9**t)) / (np.sqrt(second[k] / (1 - 0.999**t)) + 1e-8))

    def calibrate(self, x: np.ndarray, y: np.ndarray) -> None:
        """The temperature with the least log loss on rows not trained on."""
        z = self.logits(x)
        loss = lambda heat: np.logaddexp(0, np.where(y > 0.5, -z, z) / heat).mean()
        self.heat = float(min(np.geomspace(0.25, 8, 61), key=loss))


def fold(id_col: str = "id"):
    """The fold of a row, from the CRC of its id as text."""
    return F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(FOLDS))


def train(features: DataFrame, labels: DataFrame, id_col: str, label: str, max_train: int = MAX_TRAIN) -> Network:
    """Fits on at most so many labelled rows outside the held-out fold."""
    marks = labels.select(F.col(id_col).cast("long").alias("id"), F.col(label).cast("double").alias("y")).dropna().where(fold() != 0).groupBy("id").agg(F.avg("y").alias("y"))
    chosen = marks.orderBy(F.xxhash64("id"), "id").limit(max_train)  # the documented bound
    rows = features.join(F.broadcast(chosen), "id").select("id", "x", "y", fold().alias("fold")).dropDuplicates(["id"]).collect()
    rows.sort(key=lambda r: r.id)
    width = 2 * DIMS + 2
    x = np.array([np.frombuffer(r.x, np.float32) for r in rows], np.float64).reshape(-1, width)
    y = np.array([float(r.y >= 0.5) for r in rows])
    side = np.array([r.fold for r in rows]) == 1
    net = Network(width)
    if not 0 < y.sum() < len(y) or not 0 < y[~side].sum() < (~side).sum():
        net.fixed = float(y.mean()) if len(y) else 0.5
        return net
    net.fit(x[~side], y[~side])
    if side.any():
        net.calibrate(x[side], y[side])
    return net


def score_quality(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text: str = "text", label: str = "quality", threshold: float = THRESHOLD, max_train: int = MAX_TRAIN) -> DataFrame:
    """(id, held_out, score, predicted) of every row."""
    features = stage(pooled(docs, id_col, text, context_vectors(docs, text)), "pooled")
    net = docs.sparkSession.sparkContext.broadcast(train(features, labels, id_col, label, max_train))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = np.frombuffer(b"".join(batch.column(1).to_pylist()), np.float32).reshape(batch.num_rows, -1).astype(np.float64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(net.value.probability(x) if batch.num_rows else [], pa.float64())], ["id", "score"])

    scored = features.mapInArrow(run, "id long, score double")
    return scored.select("id", F.coalesce(fold() == 0, F.lit(True)).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
