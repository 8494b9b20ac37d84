"""Searches from every vertex of a graph whose edges fit in a task.

Work that needs all pairs of vertices is not shuffled: each task holds the
edges, takes some of the sources and gives back sums.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Edges and vertices that a task holds, at most; larger graphs go by joins.
HELD = 1 << 23
_CHUNK = 1 << 17  # edges looked at in one go
_CELLS = 1 << 16  # numbers added up in one go
_PIECE = 1 << 10  # numbers of a run added up in one go
_VISITS = 4  # rows that a search looks at, as a multiple of the vertices


class Held:
    """Vertices numbered by rising id; edges by tail (``first``, ``ends``), and by head (``tail``, ``head``).

    Sources that are near each other in the graph follow each other, whatever
    their ids: those of a block then reach the same vertices in the same steps.
    """

    def __init__(self, ids: np.ndarray, src: np.ndarray, dst: np.ndarray):
        self.ids = np.unique(np.concatenate([ids, src, dst]))
        s, d = (np.searchsorted(self.ids, x).astype(np.int32) for x in (src, dst))
        order = np.lexsort((d, s))
        self.ends = d[order]
        self.first = np.concatenate([[0], np.cumsum(np.bincount(s, minlength=len(self.ids)))])
        order = np.lexsort((s, d))
        self.tail, self.head = s[order], d[order]
        some = np.zeros(len(self.ids), bool)
        some[np.searchsorted(self.ids, ids)] = True
        found = self.found()
        self.sources = found[some[found]]

    def found(self) -> np.ndarray:
        """All vertices in the order that searches find them, each from the first vertex not found before."""
        unseen, order = np.ones(len(self.ids), bool), []
        for root in range(len(self.ids)):
            rows = np.array([root] if unseen[root] else [], int)
            while len(rows):
                unseen[rows] = False
                order.append(rows)
                to = self.out(rows)[0]
                to, at = np.unique(to[unseen[to]], return_index=True)
                rows = to[np.argsort(at)]  # none of them found before
        return np.concatenate(order) if order else np.zeros(0, int)

    def out(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The heads of the edges out of these vertices, and how many each has."""
        begin = self.first[rows]
        many = self.first[rows + 1] - begin
        at = np.arange(many.sum()) + np.repeat(begin - (np.cumsum(many) - many), many)
        return self.ends[at], many

    def into(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The edges out of these vertices by rising head: places of their tails among the vertices, and heads."""
        many = self.first[rows + 1] - self.first[rows]
        if 8 * many.sum() < len(self.head):
            head = self.out(rows)[0]
            order = np.argsort(head, kind="stable")
            return np.repeat(np.arange(len(rows)), many)[order], head[order]
        place = np.full(len(self.ids), -1)
        place[rows] = np.arange(len(rows))
        tail = place[self.tail]
        some = np.flatnonzero(tail >= 0)
        return tail[some], self.head[some]


def _runs(x: np.ndarray) -> np.ndarray:
    """Where each run of equal values begins, and the end."""
    return np.concatenate([[0], np.flatnonzero(x[1:] != x[:-1]) + 1, [len(x)]]) if len(x) else np.zeros(1, int)


def _spans(cut: np.ndarray) -> Iterator[tuple[int, int]]:
    """Whole runs that have no more than a chunk of edges together, or one run."""
    i = 0
    while i < len(cut) - 1:
        j = max(i + 1, int(np.searchsorted(cut, cut[i] + _CHUNK, "right")) - 1)
        yield i, j
        i = j


def hold(edges: DataFrame, vertices: DataFrame, most: int | None = None) -> Held | None:
    """The graph, or None if it has more edges or vertices than a task may hold, or a vertex without id."""
    most = HELD if most is None else most
    if edges.count() > most or vertices.count() > most:
        return None
    e, v = edges.select("src", "dst").toArrow(), vertices.select("vid").toArrow()
    if v["vid"].null_count:
        return None
    return Held(v["vid"].to_numpy(), e["src"].to_numpy(), e["dst"].to_numpy())


def _over_sources(df: DataFrame, h: Held, block: int, each: Callable[[Held, np.ndarray, dict], None], schema: str, names: list[str], result: Callable[[Held, dict], list[np.ndarray]]) -> DataFrame:
    """Sums of the blocks of sources that each task takes; neighbours cost alike, so they are dealt in turn."""
    spark = df.sparkSession
    blocks = -(-len(h.sources) // block)
    tasks = max(1, min(blocks, 4 * spark.sparkContext.defaultParallelism))
    shared = spark.sparkContext.broadcast(h)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, found = shared.value, {}
        for batch in batches:
            for task in batch.column(0).to_pylist():
                for k in range(task, blocks, tasks):
                    each(held, held.sources[k * block : (k + 1) * block], found)
        if found:
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in result(held, found)], names)

    return spark.range(0, tasks, 1, tasks).mapInArrow(run, schema)


def _reached(h: Held, sources: np.ndarray, most: int | None) -> list[int]:
    """Pairs of these sources and vertices first reached by each number of hops; a bit for each source."""
    k, words = np.arange(len(sources)), -(-len(sources) // 64)
    seen = np.zeros((len(h.ids), words), np.uint64)
    np.bitwise_or.at(seen, (sources, k >> 6), np.uint64(1) << (k & 63).astype(np.uint64))
    rows, out = np.unique(sources), [len(sources)]
    front = seen[rows]  # only of the vertices that some source has just reached
    while most is None or len(out) <= most:
        tail, head = h.into(rows)
        cut = _runs(head)
        heads = head[cut[:-1]]
        new = np.empty((len(heads), words), np.uint64)
        for i, j in _spans(cut):
            new[i:j] = np.bitwise_or.reduceat(front[tail[cut[i] : cut[j]]], cut[i:j] - cut[i], axis=0)
        new &= ~seen[heads]
        many = np.bitwise_count(new).sum(axis=1, dtype=np.int64)
        n = int(many.sum())
        if not n:
            break
        out.append(n)
        rows, front = heads[many > 0], new[many > 0]
        seen[rows] |= front
    return out


def reached(df: DataFrame, h: Held, most: int | None = None) -> DataFrame:
    """(t, new_pairs) of the searches from all sources."""

    def each(held: Held, sources: np.ndarray, found: dict) -> None:
        for t, n in enumerate(_reached(held, sources, most)):
            found[t] = found.get(t, 0) + n

    words = max(1, min(8, (1 << 22) // max(1, len(h.ids))))
    per = _over_sources(df, h, 64 * words, each, "t int, new_pairs long", ["t", "new_pairs"], lambda held, found: [np.array(list(found), np.int32), np.array(list(found.values()), np.int64)])
    return per.groupBy("t").agg(F.sum("new_pairs").alias("new_pairs"))


def _sums(x: np.ndarray, at: np.ndarray, cut: np.ndarray) -> np.ndarray:
    """Sums of the rows ``x[at]`` over runs, in pieces of a power of two, each size in one go."""
    many = np.diff(cut)
    if len(at) == len(many):
        return x[at]
    out, size = np.zeros((len(many), x.shape[1])), 1
    while size <= min(_PIECE, many.max()):
        if size < _PIECE:
            run = np.flatnonzero(many & size)
            begin = cut[run] + (many[run] & (size - 1))
        else:  # any number of the largest size
            times = many // size
            run = np.repeat(np.arange(len(many)), times)
            nth = np.arange(len(run)) - np.repeat(np.cumsum(times) - times, times)
            begin = cut[run] + (many[run] & (size - 1)) + size * nth
        step = max(1, _CELLS // (size * x.shape[1]))
        for i in range(0, len(run), step):
            some = x[at[begin[i : i + step, None] + np.arange(size)]].sum(axis=1)
            if size < _PIECE:
                out[run[i : i + step]] += some
            else:
                np.add.at(out, run[i : i + step], some)
        size *= 2
    return out


def _dependencies(h: Held, sources: np.ndarray, most: int | None) -> np.ndarray:
    """Of each vertex: the share of shortest paths from these sources that lead on through it, summed over their ends.

    A column for each source.  Sources that reach the vertices in so different
    steps that rows would be looked at too often are searched in two halves.
    """
    n, width = len(h.ids), len(sources)
    seen = np.zeros((n, width), bool)
    seen[sources, np.arange(width)] = True
    left = width - np.count_nonzero(seen, axis=1)
    rows, steps, visits = np.unique(sources), [], 0
    paths = seen[rows].astype(float)  # of the vertices just reached; none where reached before
    while len(rows):
        steps.append((rows, paths))
        visits += len(rows)
        if visits > _VISITS * n and width > 1:
            del seen, left, steps, paths
            return _dependencies(h, sources[: width // 2], most) + _dependencies(h, sources[width // 2 :], most)
        if most is not None and len(steps) > most:
            break
        tail, head = h.into(rows)
        some = left[head] > 0
        tail, head = tail[some], head[some]
        cut = _runs(head)
        rows = head[cut[:-1]]
        paths, before = _sums(paths, tail, cut), seen[rows]
        np.copyto(paths, 0, where=before)
        fresh = paths > 0
        many = np.bitwise_count(np.packbits(fresh, axis=1)).sum(axis=1, dtype=np.int64)
        if not many.all():
            some = np.flatnonzero(many)
            rows, paths, before, fresh, many = (x[some] for x in (rows, paths, before, fresh, many))
        seen[rows] = before | fresh
        left[rows] -= many
    total, place = np.zeros(n), np.full(n, -1)
    rows, paths = steps.pop()
    delta = np.zeros_like(paths)
    while steps:
        share = 1 + delta
        share /= np.maximum(paths, 1)
        share *= paths > 0
        place[rows] = np.arange(len(rows))
        before, paths = steps.pop()
        to, many = h.out(before)
        at = place[to]
        place[rows] = -1
        some = np.flatnonzero(at >= 0)
        tail = np.repeat(np.arange(len(before)), many)[some]
        cut = _runs(tail)
        delta = np.zeros_like(paths)
        delta[tail[cut[:-1]]] = _sums(share, at[some], cut)
        delta *= paths
        rows = before
        if steps:  # the sources themselves do not count
            total[rows] += delta.sum(axis=1)
    return total


def dependencies(df: DataFrame, h: Held, most: int | None = None) -> DataFrame:
    """(vid, delta): dependencies summed over all sources, where there are any."""

    def each(held: Held, sources: np.ndarray, found: dict) -> None:
        found["total"] = found.get("total", 0) + _dependencies(held, sources, most)

    def result(held: Held, found: dict) -> list[np.ndarray]:
        some = np.flatnonzero(found["total"])
        return [held.ids[some], found["total"][some]]

    width = max(1, min(64, (1 << 23) // max(1, len(h.ids))))
    return _over_sources(df, h, width, each, "vid long, delta double", ["vid", "delta"], result).groupBy("vid").agg(F.sum("delta").alias("delta"))
