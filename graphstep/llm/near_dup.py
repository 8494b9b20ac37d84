"""Near duplicates by banded MinHash with sequential Bayesian verification.

1. Every document becomes the set of its ``size``-word shingles, a signature of
   ``bands * rows`` minima, and a 128-bit digest of the whole set.  Documents
   with equal sets form one class, so copies never meet each other again.
2. Classes that agree on a band share a bucket.  Each is first compared with
   the smallest of each of its buckets, which is linear in the classes.
3. Signatures are compared in batches.  After each batch the posterior of the
   similarity, from a uniform prior, bounds the chance that the pair reaches
   the threshold; a pair goes when that chance is below ``miss``.
4. Survivors are confirmed on the full sets, exactly in integers.
5. Components of the confirmed links.  In buckets that still hold two or more
   components, all pairs across components are compared by steps 3 and 4, in
   blocks of bounded size spread over tasks, so no candidate is left out; what
   a block gives is one link for each two components that it joins.

A pair at the threshold shares no bucket with probability
``(1 - t ** rows) ** bands`` (3e-6 at the defaults).

Defined cases: texts without words have an empty set and link with nothing;
fewer words than a shingle make one shingle of the whole sequence; rows with a
null id take no part and are kept; rows that share an id count as one document;
an empty table gives an empty result; other columns pass through, and those
named like a result give way.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..kernels.star import star_components
from ..store import stage
from . import text as tx

BANDS, ROWS, BATCH = 32, 5, 16
MISS = 1e-6
BLOCK, BLOCK_SHINGLES = 4096, 1_500_000  # most classes, and about the most shingles, of one block of a bucket
_BITMAP = 1 << 27  # of ids asked for; 16 MB whatever the data


def shingle_sets(p: tx.Piece, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of a piece, ascending within each row, and the rows' offsets."""
    h = p.word_hashes(lower=True)
    counts = p.counts()
    runs = tx.run_hashes(h, size)
    inside = np.flatnonzero(p.doc[: len(runs)] == p.doc[size - 1 :]) if len(runs) else np.zeros(0, np.int64)
    values, docs = tx.mix(runs[inside]), p.doc[inside]
    short = np.flatnonzero((counts > 0) & (counts < size))
    if len(short):
        firsts = np.searchsorted(p.doc, short)
        whole = [tx.mix(tx.run_hashes(h[f : f + counts[r]], int(counts[r])) + np.uint64(counts[r]))[0] for r, f in zip(short, firsts)]
        values, docs = np.concatenate([values, np.array(whole, np.uint64)]), np.concatenate([docs, short])
    order = np.lexsort((values, docs))
    values, docs = values[order], docs[order]
    if len(values):
        new = np.ones(len(values), bool)
        new[1:] = (values[1:] != values[:-1]) | (docs[1:] != docs[:-1])
        values, docs = values[new], docs[new]
    return values, np.searchsorted(docs, np.arange(p.rows + 1))


def _hash_family(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240607)
    return rng.integers(1, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 1 << 63, n, dtype=np.uint64)


def signatures(docs: DataFrame, id_col: str, text: str, size: int, bands: int, rows: int) -> DataFrame:
    """(id, n, s1, s2, sig) of every row; sig: the minima, 16 bits of each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = _hash_family(bands * rows)
        for batch in batches:
            ids = batch.column(0)
            for p in tx.pieces(batch.column(1)):
                values, at = shingle_sets(p, size)
                n = np.diff(at)
                some = np.flatnonzero(n)
                sig = np.zeros((p.rows, bands * rows), "<u2")
                s1, s2 = np.zeros(p.rows, np.uint64), np.zeros(p.rows, np.uint64)
                if len(some):
                    cut = at[some]
                    for k in range(bands * rows):
                        sig[some, k] = tx.mix(np.minimum.reduceat(values * a[k] + b[k], cut)) & np.uint64(0xFFFF)
                    s1[some] = np.add.reduceat(tx.mix(values), cut)
                    s2[some] = np.add.reduceat(tx.mix(values ^ np.uint64(0x5851F42D4C957F2D)), cut)
                raw = sig.tobytes()
                step = 2 * bands * rows
                yield pa.RecordBatch.from_arrays(
                    [ids.slice(p.first, p.rows), pa.array(n, pa.int64()), pa.array(s1.view(np.int64)), pa.array(s2.view(np.int64)), pa.array([raw[k * step : (k + 1) * step] for k in range(p.rows)], pa.binary())],
                    ["id", "n", "s1", "s2", "sig"],
                )

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text)).mapInArrow(run, "id long, n long, s1 long, s2 long, sig binary")


def least_matches(total: int, threshold: float, miss: float, batch: int = BATCH) -> list[tuple[int, int]]:
    """After how many hashes, how many must agree for the pair to stay.

    With a uniform prior, m agreements of k leave a Beta(m + 1, k - m + 1)
    posterior, whose upper tail is a binomial sum.
    """
    out = []
    for k in [*range(batch, total, batch), total]:
        tail = 0.0
        for m in range(k + 1):
            tail += comb(k + 1, m) * threshold**m * (1 - threshold) ** (k + 1 - m)
            if tail >= miss:
                break
        out.append((k, m))
    return out


def _as_matrix(column: pa.Array, width: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), "<u2").reshape(-1, width)


def _survive(x: np.ndarray, y: np.ndarray, stops: list[tuple[int, int]]) -> tuple[np.ndarray, np.ndarray]:
    """Rows whose signatures stay likely to the end, and how many hashes they share."""
    alive, shared, k0 = np.arange(len(x)), np.zeros(len(x), np.int64), 0
    for k, least in stops:
        shared = shared + (x[alive, k0:k] == y[alive, k0:k]).sum(axis=1)
        stay = shared >= least
        alive, shared, k0 = alive[stay], shared[stay], k
    return alive, shared


def _prune(pairs: DataFrame, classes: DataFrame, percent: int, miss: float, width: int) -> DataFrame:
    """(a, b, shared) of the pairs that sequential verification leaves."""
    left = classes.select(F.col("id").alias("a"), F.col("n").alias("na"), F.col("sig").alias("sa"))
    right = classes.select(F.col("id").alias("b"), F.col("n").alias("nb"), F.col("sig").alias("sb"))
    sized = (100 * F.least("na", "nb")) >= (percent * F.greatest("na", "nb"))
    joined = pairs.join(left, "a").join(right, "b").where(sized).select("a", "b", "sa", "sb")
    stops = least_matches(width, percent / 100, miss)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                alive, shared = _survive(_as_matrix(batch.column(2), width), _as_matrix(batch.column(3), width), stops)
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(alive)), batch.column(1).take(pa.array(alive)), pa.array(shared)], ["a", "b", "shared"])

    return joined.mapInArrow(run, "a long, b long, shared long")


def _slot(x):
    return F.pmod(x.bitwiseXOR(F.shiftrightunsigned(x, 17)).bitwiseXOR(F.shiftrightunsigned(x, 37)), F.lit(_BITMAP))


def _asked(ids: DataFrame) -> np.ndarray:
    """A bitmap of hashed ids, of a size that does not depend on their number: at most 4096 rows of 4 KB."""
    slot = _slot(F.col("id"))
    per = ids.groupBy(F.floor(slot / 32768).cast("int").alias("k")).agg(F.bitmap_construct_agg(F.pmod(slot, F.lit(32768))).alias("bits"))
    out = np.zeros(_BITMAP // 8, np.uint8)
    for row in per.collect():
        out[row.k * 4096 : (row.k + 1) * 4096] = np.frombuffer(row.bits, np.uint8)
    return out


def _full_sets(docs: DataFrame, id_col: str, text: str, size: int, ids: DataFrame) -> DataFrame:
    """(id, s) of the documents asked for and a few more; s: the ascending shingle hashes."""
    wanted = docs.sparkSession.sparkContext.broadcast(_asked(ids))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            known = batch.column(0).is_valid()
            ids = np.asarray(batch.column(0).fill_null(0)).astype(np.int64)
            u = ids.view(np.uint64)
            slot = ((u ^ (u >> np.uint64(17)) ^ (u >> np.uint64(37))).view(np.int64) % _BITMAP).astype(np.int64)
            hit = np.flatnonzero(((wanted.value[slot >> 3] >> (slot & 7).astype(np.uint8)) & 1).astype(bool) & np.asarray(known))
            if not len(hit):
                continue
            some = batch.take(pa.array(hit))
            for p in tx.pieces(some.column(1)):
                values, at = shingle_sets(p, size)
                raw = values.astype("<u8").tobytes()
                yield pa.RecordBatch.from_arrays([some.column(0).slice(p.first, p.rows), pa.array([raw[8 * at[r] : 8 * at[r + 1]] for r in range(p.rows)], pa.binary())], ["id", "s"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text)).mapInArrow(run, "id long, s binary")


def _confirm(pairs: DataFrame, docs: DataFrame, id_col: str, text: str, size: int, percent: int) -> DataFrame:
    """(a, b) of the pairs whose full sets reach the threshold."""
    ids = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    sets = _full_sets(docs, id_col, text, size, ids)
    joined = pairs.select("a", "b").join(sets.select(F.col("id").alias("a"), F.col("s").alias("sa")), "a").join(sets.select(F.col("id").alias("b"), F.col("s").alias("sb")), "b").select("a", "b", "sa", "sb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            good = []
            for k in range(batch.num_rows):
                x, y = (np.frombuffer(batch.column(c)[k].as_buffer(), "<u8") for c in (2, 3))
                both = np.concatenate([x, y])
                both.sort(kind="stable")
                shared = int((both[1:] == both[:-1]).sum())
                good.append(100 * shared >= percent * (len(x) + len(y) - shared))
            keep = pa.array(np.flatnonzero(good), pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0).take(keep), batch.column(1).take(keep)], ["a", "b"])

    return joined.mapInArrow(run, "a long, b long").distinct()


def _across(rows: DataFrame, payload: DataFrame, percent: int, miss: float, width: int) -> DataFrame:
    """(a, b) linked, of all pairs of different components within a bucket; rows: key, id, comp, n; payload: id, sig, s.

    A large bucket is cut into blocks, and each pair of blocks is one group of
    bounded size, so its work spreads over tasks.  Sets are compared where the
    pairs meet, and a group gives at most one link for each two components that
    it joins: what leaves it is linear in its documents.
    """
    per = rows.groupBy("key").agg(F.ceil(F.greatest(F.count("*") / BLOCK, F.sum("n") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
    cut = rows.join(per, "key").withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    # Each row goes to the block pairs that its own block is part of.
    dealt = cut.select("*", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")).select("key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "id", "comp")
    full = dealt.join(payload, "id").select("key", "i", "j", "own", "id", "comp", "sig", "s")
    grouped = full.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")
    stops = least_matches(width, percent / 100, miss)

    def compare(group: pa.Table) -> pa.RecordBatch | None:
        ids, label, own = group.column("id").to_numpy(), group.column("comp").to_numpy().copy(), group.column("own").to_numpy()
        if (label == label[0]).all():
            return None
        i, j = group.column("i")[0].as_py(), group.column("j")[0].as_py()
        sig = _as_matrix(group.column("sig"), width)
        raw = group.column("s").to_pylist()
        n = np.array([len(r) // 8 for r in raw])
        at = np.concatenate([[0], np.cumsum(n)])
        distinct, local = np.unique(np.frombuffer(b"".join(raw), "<u8"), return_inverse=True)
        mark = np.zeros(len(distinct), bool)
        a, b = [], []
        for k in range(len(ids)):
            if i == j:
                others = np.arange(k + 1, len(ids))
            elif own[k] == i:
                others = np.flatnonzero(own == j)
            else:
                continue
            others = others[label[others] != label[k]]
            others = others[100 * np.minimum(n[others], n[k]) >= percent * np.maximum(n[others], n[k])]
            if not len(others):
                continue
            alive, _ = _survive(np.broadcast_to(sig[k], (len(others), width)), sig[others], stops)
            others = others[alive]
            if not len(others):
                continue
            mine = local[at[k] : at[k + 1]]
            mark[mine] = True
            taken = np.concatenate([local[at[o] : at[o + 1]] for o in others])
            shared = np.add.reduceat(mark[taken].astype(np.int64), np.cumsum(n[others]) - n[others])
            mark[mine] = False
            for o in others[100 * shared >= percent * (n[k] + n[others] - shared)]:
                if label[o] != label[k]:
                    a.append(ids[k])
                    b.append(ids[o])
                    label[(label == label[k]) | (label == label[o])] = min(label[k], label[o])
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b), pa.int64()), pa.array(np.maximum(a, b), pa.int64())], ["a", "b"]) if a else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            key, i, j = (batch.column(c).to_numpy() for c in range(3))
            edges = [0, *(np.flatnonzero((key[1:] != key[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])) + 1).tolist(), batch.num_rows]
            for x, y in zip(edges, edges[1:]):
                if held and last != (key[x], i[x], j[x]):
                    if (found := compare(pa.Table.from_batches(held))) is not None:
                        yield found
                    held = []
                held.append(batch.slice(x, y - x))  # a group may go on in the next batch
                last = (key[x], i[x], j[x])
        if held and (found := compare(pa.Table.from_batches(held))) is not None:
            yield found

    return grouped.mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text: str = "text", size: int = 5, percent: int = 80, bands: int = BANDS, rows: int = ROWS, miss: float = MISS) -> DataFrame:
    """(id, n_shingles, component_id, kept) for every row: the smallest linked id, and whether it is the row's own."""
    width = bands * rows
    signed = stage(signatures(docs, id_col, text, size, bands, rows), "signed")
    filled = signed.where("n > 0 and id is not null")
    classes = stage(filled.groupBy("s1", "s2", "n").agg(F.min("id").alias("id"), F.first("sig").alias("sig")), "classes")
    keys = F.array(*(F.xxhash64(F.lit(k), F.substring("sig", 1 + 2 * rows * k, 2 * rows)) for k in range(bands)))
    entries = classes.select("id", F.explode(keys).alias("key"))
    buckets = entries.groupBy("key").agg(F.min("id").alias("first"), F.max("id").alias("last")).where("first < last")
    members = stage(entries.join(buckets.select("key", "first"), "key").select("key", "id", "first"), "members")

    led = members.where("id != first").select(F.col("first").alias("a"), F.col("id").alias("b")).distinct()
    likely = _prune(led, classes, percent, miss, width)
    best = stage(likely.groupBy("b").agg(F.max_by("a", F.struct("shared", -F.col("a"))).alias("a")).select("a", "b"), "best")
    links = stage(_confirm(best, docs, id_col, text, size, percent), "links")
    first = star_components(links, "a", "b")

    held = members.join(first.withColumnRenamed("vid", "id"), "id", "left").select("key", "id", F.coalesce("comp", "id").alias("comp"))
    mixed = held.groupBy("key").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("key")
    open_rows = stage(held.join(mixed, "key").join(classes.select("id", "n"), "id").select("key", "id", "comp", "n"), "open")
    sets = _full_sets(docs, id_col, text, size, open_rows.select("id").distinct())
    payload = sets.join(classes.select("id", "sig"), "id")
    confirmed = _across(open_rows, payload, percent, miss, width)
    label = first.select(F.col("vid").alias("id"), "comp")
    joined = confirmed.join(label.select(F.col("id").alias("a"), F.col("comp").alias("ca")), "a", "left").join(label.select(F.col("id").alias("b"), F.col("comp").alias("cb")), "b", "left")
    second = star_components(joined.select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b")), "a", "b").select(F.col("vid").alias("comp"), F.col("comp").alias("final"))

    head = classes.select("s1", "s2", "n", "id").join(label, "id", "left").select("s1", "s2", "n", F.coalesce("comp", "id").alias("comp")).join(second, "comp", "left").select("s1", "s2", "n", F.coalesce("final", "comp").alias("component_id"))
    out = signed.drop("sig").join(head, ["s1", "s2", "n"], "left")
    component = F.coalesce("component_id", "id")
    return out.select("id", F.col("n").alias("n_shingles"), component.alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))


def drop_near_duplicates(docs: DataFrame, id_col: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """The documents, of each near-duplicate group only the one with the smallest id, with their columns unchanged."""
    gone = near_duplicates(docs, id_col, text, **options).where("not kept").select(F.col("id").alias("__gone")).distinct()
    return docs.join(gone, F.col(id_col).cast("long") == F.col("__gone"), "left_anti")
