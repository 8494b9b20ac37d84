"""Masked pseudo-likelihood of documents under a bidirectional window network.

Every word is predicted from the ``SIDE`` words on either side of it, itself
hidden; the sum of the log-probabilities of a document's words scores it.

1. *Counts.*  The words of all documents are hashed to ``BUCKETS`` and counted.
2. *Output tree.*  Buckets, by falling count, are the leaves of a binary tree;
   a word's probability is the product of the turns on its way from the root,
   each of them a sigmoid of the hidden layer.  So every bucket has a
   probability of its own in every context, at a cost of ``DEPTH`` turns.  The
   turns' offsets start from the counts, so an untrained network gives each word
   its share of the corpus.
3. *Training*, in numpy.  Texts are cut into runs of at most ``RUN`` words, with
   the words beside them; equal runs are one run with a weight.  A run's hash
   deals it to a shard and to a round and gives its place there, so neither the
   layout of the input nor the number of tasks changes what is learnt.  In a
   round each shard descends from the same weights over its runs, and the
   weights are averaged by words.  Every word is a target of training once.
4. *Scoring* of every word of every document.

The network has a fixed size (1 MB); shards grow in number with the words, and
beyond ``MOST_SHARDS`` in length.  What is shuffled is three bytes a word, once.

Defined cases: null and empty texts have no words, a sum of 0 and no mean; rows
of any id, null included, are scored, repeated rows alike; columns that are not
named are not looked at; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..store import drop, stage
from . import sums
from . import text as tx

DEPTH, INPUTS, DIM, HIDDEN, SIDE = 13, 1 << 13, 12, 16, 2
BUCKETS = 1 << DEPTH
ROUNDS, RATE, BATCH, RUN = 2, 0.1, 1024, 4096
SHARD_WORDS, MOST_SHARDS = 1_000_000, 1 << 14
_DENSE, _FAR = 6, 7  # levels of the tree near its root, and hidden units that the levels below look at
_BLOCKS = 64
_LEVELS = np.arange(DEPTH, 0, -1, dtype=np.int32)[:, None]


def bucket_counts(docs: DataFrame, text: str) -> np.ndarray:
    """How often each bucket occurs in all documents."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(BUCKETS, np.int64)
        for batch in batches:
            for p in tx.pieces(batch.column(0)):
                counts += np.bincount((p.word_hashes() & np.uint64(BUCKETS - 1)).astype(np.int64), minlength=BUCKETS)
        some = np.flatnonzero(counts)
        for at in range(0, len(some), 10_000):
            k = some[at : at + 10_000]
            yield pa.RecordBatch.from_arrays([pa.array(k.astype(np.int32)), pa.array(counts[k])], ["bucket", "n"])

    per = docs.select(text).mapInArrow(run, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n"))
    out = np.zeros(BUCKETS, np.int64)
    for row in per.toLocalIterator():  # at most BUCKETS rows
        out[row.bucket] = row.n
    return out


def leaves(counts: np.ndarray) -> np.ndarray:
    """The leaf of each bucket: its rank by falling count."""
    leaf = np.empty(len(counts), np.int32)
    leaf[np.lexsort((np.arange(len(counts)), -counts))] = np.arange(len(counts))
    return leaf


def _offsets(counts: np.ndarray, leaf: np.ndarray) -> np.ndarray:
    """Of each node, numbered from 1 at the root: the logarithm of the odds of its left branch in the corpus."""
    mass = np.zeros(2 * BUCKETS)
    mass[BUCKETS + leaf] = counts + 0.5
    for node in range(DEPTH - 1, -1, -1):
        below = mass[2 << node : 4 << node]
        mass[1 << node : 2 << node] = below[::2] + below[1::2]
    out = np.zeros(BUCKETS)
    out[1:] = np.log(mass[2::2] / mass[3::2])
    return out


_ROWS = 128  # of a product, so few that the linear algebra library keeps to the task's own thread


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a @ b, some rows of a at a time."""
    n = len(a) - len(a) % _ROWS
    if not n:
        return a @ b
    many = np.matmul(a[:n].reshape(-1, _ROWS, a.shape[1]), b).reshape(n, -1)
    return many if n == len(a) else np.concatenate([many, a[n:] @ b])


def _summed(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """a.T @ b, some rows of both at a time."""
    n = len(a) - len(a) % _ROWS
    if not n:
        return a.T @ b
    many = np.matmul(a[:n].reshape(-1, _ROWS, a.shape[1]).transpose(0, 2, 1), b[:n].reshape(-1, _ROWS, b.shape[1])).sum(axis=0)
    return many if n == len(a) else many + a[n:].T @ b[n:]


class Window:
    """Weights of the network; input 0 stands for the world beyond a text's ends."""

    SHAPES = ((INPUTS + 1, DIM), (2 * SIDE * DIM, HIDDEN), (HIDDEN,), (1 << _DENSE, HIDDEN + 1), (BUCKETS, _FAR + 1))

    def __init__(self, flat: np.ndarray):
        self.parts, self.squares, at = [], [], 0
        for shape in self.SHAPES:
            size = int(np.prod(shape))
            self.parts.append(flat[at : at + size].reshape(shape).astype(np.float32))
            self.squares.append(np.full(shape[0], 1e-8, np.float32))
            at += size

    @classmethod
    def size(cls) -> int:
        return sum(int(np.prod(s)) for s in cls.SHAPES)

    @classmethod
    def fresh(cls, offsets: np.ndarray, seed: int = 11) -> np.ndarray:
        """Small weights, but for the turns: those have none besides their offset, the last column."""
        rng = np.random.default_rng(seed)
        out = [rng.normal(0, s, shape) for s, shape in zip((0.3, (1 / (2 * SIDE * DIM)) ** 0.5), cls.SHAPES)]
        near, far = np.zeros(cls.SHAPES[3]), np.zeros(cls.SHAPES[4])
        near[:, -1], far[:, -1] = offsets[: len(near)], offsets
        return np.concatenate([x.ravel() for x in (*out, np.zeros(HIDDEN), near, far)])

    def flat(self) -> np.ndarray:
        return np.concatenate([p.ravel() for p in self.parts]).astype(np.float64)

    def _forward(self, context: np.ndarray, leaf: np.ndarray):
        """Inputs, hidden layer with a one, nodes on the way to each leaf and whether it turns right there, rows of the far nodes, scores; by level."""
        e, w1, b1, near, far = self.parts
        x = np.take(e, context, axis=0).reshape(len(context), -1)
        h = np.ones((len(x), HIDDEN + 1), np.float32)
        np.tanh(_times(x, w1) + b1, out=h[:, :HIDDEN])
        nodes = (leaf + BUCKETS) >> _LEVELS
        right = ((leaf >> (_LEVELS - 1)) & 1).astype(bool)
        z = np.empty(nodes.shape, np.float32)
        z[:_DENSE] = np.take(_times(h, near.T), nodes[:_DENSE] + np.arange(0, len(h) * len(near), len(near)))
        rows = np.take(far, nodes[_DENSE:], axis=0)
        np.einsum("lbk,bk->lb", rows, h[:, -_FAR - 1 :], out=z[_DENSE:])
        return x, h, nodes, right, rows, z

    def log_likelihood(self, context: np.ndarray, leaf: np.ndarray) -> np.ndarray:
        """Of each word, given the words beside it."""
        *_, right, _, z = self._forward(context, leaf)
        np.negative(z, out=z, where=right)
        # One logarithm a word: the product of DEPTH factors from 1 to 2.
        low = np.minimum(z, 0).sum(axis=0, dtype=np.float64)
        np.abs(z, out=z)
        np.exp(np.negative(z, out=z), out=z)
        z += 1
        return low - np.log(np.multiply.reduce(z, axis=0).astype(np.float64))

    def _step(self, k: int, rate: float, grad: np.ndarray, rows: np.ndarray | slice = slice(None)) -> None:
        """A step against the gradient; each row's is scaled by the mean square of the gradients it has seen."""
        square = np.einsum("ij,ij->i", grad, grad) / grad.shape[1] if grad.ndim > 1 else grad * grad
        square += self.squares[k][rows]
        self.squares[k][rows] = square
        scale = rate / np.sqrt(square)
        self.parts[k][rows] -= grad * (scale[:, None] if grad.ndim > 1 else scale)

    def _gather(self, k: int, rate: float, rows: np.ndarray, grad: np.ndarray) -> None:
        """Steps for rows named in ascending order, the gradients of each summed up."""
        cut = np.concatenate([[0], np.flatnonzero(rows[1:] != rows[:-1]) + 1])
        self._step(k, rate, np.add.reduceat(grad, cut), rows[cut])

    def learn(self, context: np.ndarray, leaf: np.ndarray, weight: np.ndarray, rate: float) -> None:
        """One step down the weighted mean of the log loss."""
        order = np.argsort(leaf, kind="stable")  # so that the nodes of every level, and of all, ascend
        context, leaf, weight = np.take(context, order, axis=0), leaf[order], weight[order]
        w1, near = self.parts[1], self.parts[3]
        x, h, nodes, right, rows, z = self._forward(context, leaf)
        # The derivative of the loss by each turn's score: the chance of left, less whether it was left.
        g = 1 / (1 + np.exp(-z))
        g -= ~right
        g *= weight / weight.sum()
        dense = np.zeros((len(h), len(near)), np.float32)
        dense.ravel()[nodes[:_DENSE] + np.arange(0, dense.size, len(near))] = g[:_DENSE]
        gh = _times(dense, near)[:, :HIDDEN]
        gh[:, -_FAR:] += np.einsum("lb,lbk->bk", g[_DENSE:], rows)[:, :_FAR]
        gh *= 1 - h[:, :HIDDEN] ** 2
        gx = _times(gh, w1.T).reshape(-1, DIM)
        self._step(3, rate, _summed(dense, h))
        self._gather(4, rate, nodes[_DENSE:].ravel(), (np.ascontiguousarray(h[:, -_FAR - 1 :].T)[:, None] * g[_DENSE:]).reshape(_FAR + 1, -1).T)
        self._step(1, rate, _summed(x, gh))
        self._step(2, rate, gh.sum(axis=0))
        inputs = context.astype(np.uint16).ravel()
        order = np.argsort(inputs, kind="stable")
        self._gather(0, rate, inputs[order], np.take(gx, order, axis=0))


def _buckets(p: tx.Piece) -> np.ndarray:
    return (p.word_hashes() & np.uint64(BUCKETS - 1)).astype(np.int32)


def _beside(inputs: np.ndarray, doc: np.ndarray) -> np.ndarray:
    """The inputs on either side of each word, 0 beyond the ends of its text."""
    beside = np.zeros((len(inputs), 2 * SIDE), np.int32)
    for k in range(1, SIDE + 1):
        same = doc[k:] == doc[:-k]
        beside[k:, SIDE - k] = np.where(same, inputs[:-k], 0)
        beside[:-k, SIDE + k - 1] = np.where(same, inputs[k:], 0)
    return beside


def _inputs(buckets: np.ndarray) -> np.ndarray:
    return (buckets & (INPUTS - 1)) + 1


def runs(docs: DataFrame, text: str) -> DataFrame:
    """(h, n, words, copies): runs of at most ``RUN`` words as 16-bit buckets, with ``SIDE`` more at each end.

    Beyond the ends of a text stand buckets of all ones.  A task counts equal
    runs among those that it holds, some megabytes at a time.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[bytes, int] = {}
        size = 0

        def out() -> pa.RecordBatch:
            rows = list(held)
            h = [int.from_bytes(hashlib.blake2b(r, digest_size=8).digest(), "little", signed=True) for r in rows]
            return pa.RecordBatch.from_arrays([pa.array(h, pa.int64()), pa.array([len(r) // 2 - 2 * SIDE for r in rows], pa.int64()), pa.array(rows, pa.binary()), pa.array(list(held.values()), pa.int64())], ["h", "n", "words", "copies"])

        for batch in batches:
            for p in tx.pieces(batch.column(0)):
                buckets, at = _buckets(p).astype("<u2"), np.searchsorted(p.doc, np.arange(p.rows + 1))
                for a, b in zip(at, at[1:]):
                    words = np.full(b - a + 2 * SIDE, 0xFFFF, "<u2")
                    words[SIDE : SIDE + b - a] = buckets[a:b]
                    for k in range(0, b - a, RUN):
                        row = words[k : min(k + RUN, b - a) + 2 * SIDE].tobytes()
                        size += 0 if row in held else len(row) + 100
                        held[row] = held.get(row, 0) + 1
                if size > 8 << 20:
                    yield out()
                    held, size = {}, 0
        if held:
            yield out()

    return docs.select(text).mapInArrow(run, "h long, n long, words binary, copies long")


def train(docs: DataFrame, text: str, counts: np.ndarray, rounds: int = ROUNDS, shard_words: int = SHARD_WORDS) -> np.ndarray:
    """Weights after so many rounds, in each of which every shard learns from its share of the runs."""
    sc = docs.sparkSession.sparkContext
    leaf = leaves(counts)
    weights, size = Window.fresh(_offsets(counts, leaf)), Window.size()
    shards = min(MOST_SHARDS, -(-int(counts.sum()) // (shard_words * rounds)))
    if not shards:
        return weights
    leaf_of = sc.broadcast(leaf)
    all_runs = stage(runs(docs, text), "runs")
    for k in range(rounds):
        start, rate = sc.broadcast(weights.astype(np.float32)), RATE / (1 + k)

        def learnt(batches: Iterator[pa.RecordBatch], start=start, rate=rate) -> Iterator[pa.RecordBatch]:
            net, shard, seen, some, waiting, row, times = None, None, 0, [], 0, None, 0

            def learn(least: int) -> None:
                """Steps over what waits, as long as there is so much."""
                nonlocal some, waiting
                context, leaf, weight = (np.concatenate(x) for x in zip(*some))
                at = 0
                while len(leaf) - at >= least and at < len(leaf):
                    net.learn(context[at : at + BATCH], leaf[at : at + BATCH], weight[at : at + BATCH], rate)
                    at += BATCH
                some, waiting = [(context[at:], leaf[at:], weight[at:])], max(0, len(leaf) - at)

            def add() -> None:
                """The run held back, which other tasks may have had too."""
                nonlocal seen, waiting
                words = np.frombuffer(row, "<u2").astype(np.int32)
                inside = np.where(words == 0xFFFF, 0, _inputs(words))
                n = len(words) - 2 * SIDE
                context = np.stack([inside[k : k + n] for k in range(2 * SIDE + 1) if k != SIDE], axis=1)
                some.append((context, leaf_of.value[words[SIDE : SIDE + n]], np.full(n, times, np.float32)))
                waiting += n
                seen += n * times
                if waiting >= 8 * BATCH:
                    learn(BATCH)

            def close() -> pa.RecordBatch:
                add()
                learn(1)
                return sums.blocks(np.append(net.flat() * seen, seen), _BLOCKS)

            for batch in batches:
                for own, words, copies in zip(*(batch.column(c).to_pylist() for c in range(3))):
                    if own == shard and words == row:
                        times += copies
                        continue
                    if own != shard:
                        if net is not None:
                            yield close()
                        net, shard, seen, some, waiting = Window(start.value), own, 0, [], 0
                    else:
                        add()
                    row, times = words, copies
            if net is not None:
                yield close()

        mine = all_runs.where(F.pmod("h", F.lit(rounds)) == k)
        dealt = mine.withColumn("shard", F.pmod(F.shiftright("h", 8), F.lit(shards)).cast("int"))
        dealt = dealt.repartitionById(shards, F.col("shard")).sortWithinPartitions("shard", "h", "words").select("shard", "words", "copies")
        total = sums.total(dealt.mapInArrow(learnt, sums.SCHEMA), size + 1, _BLOCKS)
        if total[-1]:
            weights = total[:-1] / total[-1]
    drop(all_runs)
    return weights


def score(docs: DataFrame, id_col: str = "doc_id", text: str = "text", rounds: int = ROUNDS, shard_words: int = SHARD_WORDS) -> DataFrame:
    """(id, n_words, log_likelihood, mean_log_likelihood) of every row."""
    counts = bucket_counts(docs, text)
    weights = train(docs, text, counts, rounds, shard_words).astype(np.float32)
    model = docs.sparkSession.sparkContext.broadcast((weights, leaves(counts)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weights, leaf = model.value
        net = Window(weights)
        for batch in batches:
            for p in tx.pieces(batch.column(1)):
                buckets = _buckets(p)
                beside = _beside(_inputs(buckets), p.doc)
                logs = np.zeros(len(buckets))
                for at in range(0, len(buckets), BATCH):
                    some = slice(at, at + BATCH)
                    logs[some] = net.log_likelihood(beside[some], leaf[buckets[some]])
                n = p.counts()
                total = np.bincount(p.doc, weights=logs, minlength=p.rows)
                mean = pa.array(total / np.maximum(n, 1), mask=n == 0)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(p.first, p.rows), pa.array(n, pa.int64()), pa.array(total), mean], ["id", "n_words", "log_likelihood", "mean_log_likelihood"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text)).mapInArrow(run, "id long, n_words long, log_likelihood double, mean_log_likelihood double")
