"""Near duplicates among vectors by an index of pivot permutations.

1. Equal vectors form one class with a count, so copies never meet each other.
2. Reference points (pivots) are a bounded sample of the classes, the ones with
   the least hash: ``4 * sqrt(classes)``, at most ``max_pivots`` and
   ``PIVOT_BYTES`` in all.  Each class is described by its ``prefix`` nearest
   pivots, nearest first.
3. Crowded classes have a whole prefix of pivots within twice the threshold
   angle; the order of pivots so close says little.  They are compared exactly.
   Centres are pivots more than twice that angle apart; a crowded class is at
   home at its nearest centre.  By the triangle inequality of angles, whatever
   lies within the threshold of a class at home lies within the threshold of
   the cell's radius, so every class that does visits the cell and is compared
   with all that are at home there.  Cells are cut into blocks of at most
   ``CELL`` classes.  Where a crowd was a quarter of the classes or more, the
   rest is described anew by pivots of its own.
4. Of the rest, inverted lists hold, for each pivot, the classes that have it in
   their prefix.  Candidates share two pivots, so a list of more than ``BLOCK``
   classes is dealt again by each further pivot that its classes have, which
   loses none and keeps lists short as classes outgrow pivots.  What is still
   longer is cut into blocks, and each pair of blocks is one group.
5. Within a group, pairs that share ``min_shared`` pivots are candidates, and
   their cosine is checked in double precision.  A pair counts only in the list
   of the first pivot, or first two, that it shares.  A group gives link counts
   and a spanning set of links, never all pairs.

Every vector is indexed; only the pivots are a sample.

Defined cases: vectors that are null, empty, zero, or hold a null or non-finite
component link with nothing, whatever their magnitude else; vectors of different lengths never link; rows with
a null id take no part and are kept; repeated rows count as vectors of their
own for ``n_links``; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import acos, cos, isqrt, pi

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..kernels.star import star_components
from ..store import stage

MAX_PIVOTS, PIVOT_BYTES, PREFIX, MIN_SHARED, BLOCK, CELL = 1 << 14, 64 << 20, 12, 2, 1024, 2048
_AWAY = 1 << 30  # the home of classes that have none


def packed(vectors: DataFrame, id_col: str, vec: str) -> DataFrame:
    """(id, raw): the components as little-endian doubles, null for vectors that take no part."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column, out = batch.column(1), []
            flat = column.values
            holes = np.asarray(flat.is_null()) if flat.null_count else None
            values = np.asarray(flat.fill_null(0.0) if flat.null_count else flat, dtype="<f8") + 0.0
            at, known = np.asarray(column.offsets), np.asarray(column.is_valid())
            for k in range(len(column)):
                x = values[at[k] : at[k + 1]]
                bad = not known[k] or not len(x) or (holes is not None and holes[at[k] : at[k + 1]].any())
                out.append(None if bad or not np.isfinite(x).all() or not x.any() else x.tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary())], ["id", "raw"])

    return vectors.select(F.col(id_col).cast("long").alias("id"), F.col(vec).cast("array<double>").alias("v")).mapInArrow(run, "id long, raw binary")


def _unit(raws: list[bytes], dim: int) -> np.ndarray:
    x = np.frombuffer(b"".join(raws), "<f8").reshape(-1, dim)
    # By a power of two, which changes no digit and keeps squares within range.
    x = np.ldexp(x, -np.frexp(np.abs(x).max(axis=1, keepdims=True))[1]) if len(x) else x
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def _centres(pivots: np.ndarray, crowd: float) -> np.ndarray:
    """Pivots of which no two have a cosine above ``crowd``; every other pivot has one with some of them."""
    close, free, out = pivots @ pivots.T > crowd, np.ones(len(pivots), bool), []
    for k in range(len(pivots)):
        if free[k]:
            out.append(k)
            free &= ~close[k]
    return pivots[out]


def _angles(unit: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return np.arccos(np.clip(unit @ centres.T, -1, 1))


def _described(classes: DataFrame, pivots: np.ndarray, centres: np.ndarray, prefix: int, crowd: float) -> DataFrame:
    """(id, n, raw, near, home, angle): the nearest pivots of each class, nearest first; of crowded ones the nearest centre."""
    at = classes.sparkSession.sparkContext.broadcast((pivots, centres))  # at most MAX_PIVOTS vectors each
    dim = pivots.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pivots, centres = at.value
        for batch in batches:
            if not batch.num_rows:
                continue
            unit = _unit(batch.column(2).to_pylist(), dim)
            close = unit @ pivots.T
            take = min(prefix, close.shape[1])
            near = np.argpartition(-close, take - 1, axis=1)[:, :take] if take < close.shape[1] else np.tile(np.arange(take), (len(unit), 1))
            near = np.take_along_axis(near, np.argsort(-np.take_along_axis(close, near, axis=1), axis=1, kind="stable"), axis=1).astype(np.int32)
            crowded = np.take_along_axis(close, near[:, -1:], axis=1)[:, 0] >= crowd
            home, angle = np.full(len(unit), _AWAY, np.int32), np.zeros(len(unit))
            if crowded.any():
                angles = _angles(unit[crowded], centres)
                home[crowded], angle[crowded] = angles.argmin(axis=1), angles.min(axis=1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(list(near), pa.list_(pa.int32())), pa.array(home), pa.array(angle)], ["id", "n", "raw", "near", "home", "angle"])

    return classes.select("id", "n", "raw").mapInArrow(run, "id long, n long, raw binary, near array<int>, home int, angle double")


def _visits(described: DataFrame, centres: np.ndarray, reach: np.ndarray) -> DataFrame:
    """(id, n, raw, home, cell): each class once for every cell that it is at home in or may have links to."""
    at = described.sparkSession.sparkContext.broadcast((centres, reach))
    dim = centres.shape[1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        centres, reach = at.value
        for batch in batches:
            if not batch.num_rows:
                continue
            row, cell = np.nonzero(_angles(_unit(batch.column(2).to_pylist(), dim), centres) <= reach)
            for k in range(0, len(row), 4096):
                some = batch.take(pa.array(row[k : k + 4096]))
                yield pa.RecordBatch.from_arrays([*some.columns, pa.array(cell[k : k + 4096].astype(np.int32))], ["id", "n", "raw", "home", "cell"])

    return described.select("id", "n", "raw", "home").mapInArrow(run, "id long, n long, raw binary, home int, cell int")


def _table(ids: np.ndarray, n: np.ndarray, link: np.ndarray, a: np.ndarray, b: np.ndarray, same: bool) -> pa.Table:
    """Link counts of a group, and of each class the smallest that it reaches; ``link`` has rows ``a`` and columns ``b``."""
    if same:
        np.fill_diagonal(link, False)
    x, y = np.nonzero(link)
    counts = np.zeros(len(ids), np.int64)
    counts[a] += link @ n[b]
    if not same:
        counts[b] += n[a] @ link
    # Smallest reachable id within the group, by repeated minima over the links.
    label = ids.copy()
    while len(x):
        new = label.copy()
        np.minimum.at(new, a[x], label[b[y]])
        np.minimum.at(new, b[y], label[a[x]])
        if (new == label).all():
            break
        label = new
    some = np.flatnonzero(counts > 0)
    return pa.table({"id": pa.array(ids[some]), "n_links": pa.array(counts[some]), "to": pa.array(label[some])})


def _linked(threshold: float, min_shared: int, dim: int):
    def compare(key: tuple, group: pa.Table) -> pa.Table:
        pivot, second, i, j = (k.as_py() for k in key)
        ids, n, own = (group.column(c).to_numpy() for c in ("id", "n", "own"))
        unit = _unit(group.column("raw").to_pylist(), dim)
        near = np.array(group.column("near").to_pylist(), np.int32)
        pivots, local = np.unique(near, return_inverse=True)
        has = np.zeros((len(ids), len(pivots)), np.float32)
        np.put_along_axis(has, local.reshape(near.shape), 1, axis=1)
        # A pair counts where the key is its first shared pivot, or its first two.
        before = has[:, (pivots < second) & (pivots != pivot)] if second >= 0 else has[:, pivots < pivot]
        a = np.flatnonzero(own == i)
        b = np.flatnonzero(own == j)
        link = (has[a] @ has[b].T >= min(min_shared, near.shape[1])) & (before[a] @ before[b].T == 0) & (unit[a] @ unit[b].T >= threshold)
        return _table(ids, n, link, a, b, i == j)

    return compare


def _linked_in_cell(threshold: float, dim: int):
    def compare(key: tuple, group: pa.Table) -> pa.Table:
        cell, i, j = (k.as_py() for k in key)
        ids, n, own, home = (group.column(c).to_numpy() for c in ("id", "n", "own", "home"))
        unit = _unit(group.column("raw").to_pylist(), dim)
        a = np.flatnonzero(own == i)
        b = np.flatnonzero(own == j)
        # A pair of two homes counts in the first of them.
        link = (unit[a] @ unit[b].T >= threshold) & (np.minimum.outer(home[a], home[b]) == cell)
        return _table(ids, n, link, a, b, i == j)

    return compare


def _crowds(described: DataFrame, centres: np.ndarray, radius: dict[int, float], threshold: float) -> DataFrame:
    """Links that have a crowded class at an end: all of them."""
    reach = np.full(len(centres), -1.0)
    for cell, angle in radius.items():
        reach[cell] = angle + acos(threshold) + 1e-6  # beyond what rounding does to an angle near 0
    visits = _visits(described, centres, reach)
    at_home = F.col("home") == F.col("cell")
    sizes = visits.groupBy("cell").agg(F.ceil(F.count(F.when(at_home, 1)) / CELL).cast("int").alias("homes"), F.ceil(F.count(F.when(~at_home, 1)) / CELL).cast("int").alias("guests"))
    cut = visits.join(F.broadcast(sizes), "cell")  # at most MAX_PIVOTS rows
    dealt = F.xxhash64("id")
    cut = cut.withColumn("own", F.when(at_home, F.pmod(dealt, F.col("homes"))).otherwise(F.col("homes") + F.pmod(dealt, F.greatest("guests", F.lit(1)))).cast("int"))
    last = F.col("homes") - 1 + F.when(at_home, F.col("guests")).otherwise(0)  # guests meet those at home only
    dealt = cut.select("id", "n", "raw", "home", "cell", "own", F.explode(F.sequence(F.lit(0), last)).alias("other"))
    dealt = dealt.select("id", "n", "raw", "home", "cell", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
    return dealt.groupBy("cell", "i", "j").applyInArrow(_linked_in_cell(threshold, centres.shape[1]), "id long, n_links long, to long")


def _links(own: DataFrame, dim: int, threshold: float, max_pivots: int, prefix: int, min_shared: int) -> list[DataFrame]:
    """Tables (id, n_links, to) that hold the links among classes of one length."""
    parts, crowd = [], cos(min(2 * acos(threshold), pi / 2))
    while size := own.count():
        n_pivots = min(max_pivots, max(2 * prefix, PIVOT_BYTES // (8 * dim)), max(2 * prefix, 4 * isqrt(size)))
        pivots = _unit([bytes(r.raw) for r in own.select("raw").orderBy(F.xxhash64("raw"), "raw").limit(n_pivots).collect()], dim)
        centres = _centres(pivots, crowd)
        described = stage(_described(own, pivots, centres, prefix, crowd), "described")
        cells = described.where(F.col("home") != _AWAY).groupBy("home").agg(F.max("angle").alias("angle"), F.count("*").alias("n")).collect()  # at most max_pivots rows
        rest = described.where(F.col("home") == _AWAY)
        if cells:
            parts.append(_crowds(described, centres, {r.home: r.angle for r in cells}, threshold))
        if 4 * sum(r.n for r in cells) >= size:
            own = rest.select("id", "n", "raw")
            continue
        entries = rest.select("id", "n", "raw", F.array_sort("near").alias("near"), F.explode("near").alias("pivot"))
        lengths = rest.select(F.explode("near").alias("pivot")).groupBy("pivot").agg(F.count("*").alias("size"))
        sized = entries.join(F.broadcast(lengths), "pivot")  # at most max_pivots rows
        long = (F.col("size") > BLOCK) & (F.lit(min_shared) >= 2)
        further = F.when(long, F.filter("near", lambda p: p > F.col("pivot"))).otherwise(F.array(F.lit(-1)))
        keyed = sized.select("id", "n", "raw", "near", "pivot", F.explode(further).alias("second"))
        per = keyed.groupBy("pivot", "second").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("blocks")).where("blocks > 1")
        # Only lists longer than a block have a row here.
        cut = keyed.join(per, ["pivot", "second"], "left").withColumn("blocks", F.coalesce("blocks", F.lit(1))).withColumn("own", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
        dealt = cut.select("id", "n", "raw", "near", "pivot", "second", "own", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
        dealt = dealt.select("id", "n", "raw", "near", "pivot", "second", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"))
        parts.append(dealt.groupBy("pivot", "second", "i", "j").applyInArrow(_linked(threshold, min_shared, dim), "id long, n_links long, to long"))
        break
    return parts


def embedding_duplicates(vectors: DataFrame, id_col: str = "vec_id", vec: str = "embedding", threshold: float = 0.9, max_pivots: int = MAX_PIVOTS, prefix: int = PREFIX, min_shared: int = MIN_SHARED) -> DataFrame:
    """(id, n_links, component_id, kept) for every row."""
    rows = stage(packed(vectors, id_col, vec), "vectors")
    good = rows.where("raw is not null and id is not null")
    classes = stage(good.groupBy("raw").agg(F.min("id").alias("id"), F.count("*").alias("n")), "classes")
    found = None
    for (size,) in sorted(classes.select(F.length("raw")).distinct().collect()):  # one length as a rule
        for part in _links(classes.where(F.length("raw") == size), size // 8, threshold, max_pivots, prefix, min_shared):
            found = part if found is None else found.unionByName(part)
    if found is None:
        return rows.select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component_id"), F.lit(True).alias("kept"))
    found = stage(found, "found")
    label = star_components(found, "id", "to").withColumnRenamed("vid", "id")
    links = found.groupBy("id").agg(F.sum("n_links").alias("links"))
    head = classes.join(links, "id", "left").join(label, "id", "left").select("raw", (F.col("n") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"), F.coalesce("comp", "id").alias("component_id"))
    component = F.coalesce("component_id", "id")
    out = rows.join(head, "raw", "left")
    taking = F.col("id").isNotNull()
    return out.select("id", F.when(taking, F.coalesce("n_links", F.lit(0))).otherwise(0).cast("long").alias("n_links"), F.when(taking, component).alias("component_id"), F.coalesce(F.col("id") == component, F.lit(True)).alias("kept"))
