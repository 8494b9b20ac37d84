"""Sparse linear algebra on edge lists: vectors are (i, x), matrices (src, dst, weight) with rows at src."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .placement import Placement
from .store import drop, stage

#: name -> (product of an entry and a component, sum of products)
SEMIRINGS = {
    "plus_times": (lambda a, x: a * x, F.sum),
    "min_plus": (lambda a, x: a + x, F.min),
    "min_second": (lambda a, x: x, F.min),
    "max_times": (lambda a, x: a * x, F.max),
    "or_and": (lambda a, x: (a != 0) & x.cast("boolean"), F.bool_or),
}


# ---- level 1 ----
def dot(x: DataFrame, y: DataFrame) -> float:
    row = x.join(y.select("i", F.col("x").alias("y")), "i").agg(F.sum(F.col("x") * F.col("y"))).first()
    return float(row[0] or 0.0)


def axpy(a: float, x: DataFrame, y: DataFrame) -> DataFrame:
    both = x.select("i", (a * F.col("x")).alias("x")).unionByName(y.select("i", "x"))
    return both.groupBy("i").agg(F.sum("x").alias("x"))


def scal(a: float, x: DataFrame) -> DataFrame:
    return x.select("i", (a * F.col("x")).alias("x"))


def nrm2(x: DataFrame) -> float:
    return float(x.agg(F.sqrt(F.sum(F.col("x") * F.col("x")))).first()[0] or 0.0)


def asum(x: DataFrame) -> float:
    return float(x.agg(F.sum(F.abs("x"))).first()[0] or 0.0)


def amax(x: DataFrame) -> int:
    """The index of the largest magnitude, the smallest if several."""
    return x.agg(F.min_by("i", F.struct(-F.abs("x"), "i"))).first()[0]


def multiply(x: DataFrame, y: DataFrame) -> DataFrame:
    return x.join(y.select("i", F.col("x").alias("y")), "i").select("i", (F.col("x") * F.col("y")).alias("x"))


# ---- level 2 ----
def spmv(m: DataFrame, x: DataFrame, alpha: float = 1.0, beta: float = 0.0, y: DataFrame | None = None, trans: bool = False, semiring: str = "plus_times", placement: Placement | None = None) -> DataFrame:
    """alpha A x + beta y; over another semiring, A x alone.

    With a placement, products meet by block first, so each block sends one
    partial sum for each of its rows.
    """
    row, col = ("dst", "src") if trans else ("src", "dst")
    times, plus = SEMIRINGS[semiring]
    part = [placement.part().alias("part")] if placement else []
    joined = m.select(F.col(row).alias("r"), F.col(col).alias("i"), "weight", *part).join(x, "i")
    prod = joined.select("r", *(["part"] if placement else []), times(F.col("weight"), F.col("x")).alias("x"))
    if placement:
        prod = prod.repartitionById(placement.places, F.col("part")).groupBy("part", "r").agg(plus("x").alias("x"))
    out = prod.groupBy(F.col("r").alias("i")).agg(plus("x").alias("x"))
    if semiring != "plus_times":
        return out
    out = out if alpha == 1.0 else scal(alpha, out)
    return axpy(beta, y, out) if y is not None and beta else out


def spmm(m: DataFrame, x: DataFrame) -> DataFrame:
    """A X for X of rows (i, x: array); columns are summed as one row of sums, without Python."""
    width = x.select(F.size("x").alias("n")).first().n
    joined = m.select(F.col("src").alias("r"), F.col("dst").alias("i"), "weight").join(x, "i")
    sums = [F.sum(F.col("weight") * F.col("x")[k]).alias(f"c{k}") for k in range(width)]
    return joined.groupBy(F.col("r").alias("i")).agg(*sums).select("i", F.array(*(f"c{k}" for k in range(width))).alias("x"))


# ---- matrices ----
def spgemm(a: DataFrame, b: DataFrame) -> DataFrame:
    right = b.select(F.col("src").alias("k"), F.col("dst").alias("j"), F.col("weight").alias("w"))
    return a.join(right, a.dst == right.k).groupBy("src", F.col("j").alias("dst")).agg(F.sum(F.col("weight") * F.col("w")).alias("weight"))


def add(a: DataFrame, b: DataFrame, alpha: float = 1.0, beta: float = 1.0) -> DataFrame:
    both = a.select("src", "dst", (alpha * F.col("weight")).alias("weight")).unionByName(b.select("src", "dst", (beta * F.col("weight")).alias("weight")))
    return both.groupBy("src", "dst").agg(F.sum("weight").alias("weight"))


def transpose(a: DataFrame) -> DataFrame:
    return a.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight")


def scale_rows(a: DataFrame, d: DataFrame) -> DataFrame:
    return a.join(d.select(F.col("i").alias("src"), "x"), "src").select("src", "dst", (F.col("weight") * F.col("x")).alias("weight"))


def scale_cols(a: DataFrame, d: DataFrame) -> DataFrame:
    return a.join(d.select(F.col("i").alias("dst"), "x"), "dst").select("src", "dst", (F.col("weight") * F.col("x")).alias("weight"))


def row_sums(a: DataFrame) -> DataFrame:
    return a.groupBy(F.col("src").alias("i")).agg(F.sum("weight").alias("x"))


def col_sums(a: DataFrame) -> DataFrame:
    return a.groupBy(F.col("dst").alias("i")).agg(F.sum("weight").alias("x"))


def laplacian(a: DataFrame, kind: str = "plain") -> DataFrame:
    """Of a symmetric matrix: D - A, I - D^-1/2 A D^-1/2 ("sym") or I - D^-1 A ("walk")."""
    d = row_sums(a)
    if kind == "plain":
        diag, off = d.select(F.col("i").alias("src"), F.col("i").alias("dst"), F.col("x").alias("weight")), a
    else:
        diag = d.select(F.col("i").alias("src"), F.col("i").alias("dst"), F.lit(1.0).alias("weight"))
        off = normalised(a) if kind == "sym" else scale_rows(a, d.select("i", (1 / F.col("x")).alias("x")))
    return add(diag, off, 1.0, -1.0)


def normalised(a: DataFrame) -> DataFrame:
    """D^-1/2 A D^-1/2."""
    d = row_sums(a).select("i", (1 / F.sqrt("x")).alias("x"))
    return scale_cols(scale_rows(a, d), d)


# ---- eigenvalues ----
@dataclass
class Eigen:
    values: np.ndarray
    residuals: np.ndarray
    vectors: DataFrame  # (i, x: array)
    products: int


def _combine(basis: DataFrame, weights: np.ndarray) -> DataFrame:
    """Columns of basis times weights, as arrays."""
    return basis.select("i", F.array(*(sum((float(w) * F.col("x")[k] for k, w in enumerate(column)), F.lit(0.0)) for column in weights.T)).alias("x"))


def _with_path(df: DataFrame, staged: DataFrame) -> DataFrame:
    """The frame, owning the table that it reads."""
    df._graphstep_path = staged._graphstep_path
    return df


def lanczos(m: DataFrame, k: int, ncv: int = 20, tol: float = 1e-6, max_restarts: int = 20, seed: int = 1, which: str = "LA") -> Eigen:
    """k extremal eigenvalues of a symmetric matrix: full re-orthogonalisation, thick restart.

    The basis is one array column, so all projections are one aggregate and one
    pass; the small problem is solved on the driver.  ``which``: "LA" largest,
    "SA" smallest.
    """
    matrix = stage(m.select("src", "dst", "weight"), "matrix")
    ids = matrix.select(F.col("src").alias("i")).union(matrix.select("dst")).distinct()
    n = ids.count()
    ncv = min(ncv, n)
    start = ids.select("i", F.array(F.pmod(F.xxhash64("i", F.lit(seed)), F.lit(2_000_003)) / 1_000_001.5 - 1).alias("x"))
    norm = float(start.agg(F.sqrt(F.sum(F.col("x")[0] ** 2))).first()[0])
    basis = stage(start.select("i", F.array(F.col("x")[0] / norm).alias("x")), "basis")
    small, size, products = np.zeros((ncv, ncv)), 1, 0
    for restart in range(max_restarts + 1):
        while True:
            j = size - 1
            last = basis.select("i", F.col("x")[j].alias("x"))
            w = spmv(matrix, last)
            products += 1
            cand = stage(basis.join(w.withColumnRenamed("x", "w"), "i", "left").select("i", "x", F.coalesce("w", F.lit(0.0)).alias("w")), "cand")
            first = np.array(cand.agg(*(F.sum(F.col("w") * F.col("x")[q]) for q in range(size))).first(), float)
            once = F.col("w") - sum((float(v) * F.col("x")[q] for q, v in enumerate(first)), F.lit(0.0))
            # Orthogonalise twice; the second projection and the norm come from one aggregate.
            *second, square = cand.withColumn("w", once).agg(*(F.sum(F.col("w") * F.col("x")[q]) for q in range(size)), F.sum(F.col("w") ** 2)).first()
            total = first + np.array(second, float)
            beta = float(np.sqrt(max(0.0, square - np.square(np.array(second, float)).sum())))
            cand = _with_path(cand.withColumn("w", F.col("w") - sum((float(v) * F.col("x")[q] for q, v in enumerate(total)), F.lit(0.0))), cand)
            small[:size, j] = small[j, :size] = total
            if beta < 1e-12 or size == ncv:
                break
            grown = stage(cand.select("i", F.concat("x", F.array(F.col("w") / beta)).alias("x")), "basis")
            drop(basis)
            drop(cand)
            basis = grown
            size += 1
        values, vectors = np.linalg.eigh(small[:size, :size])
        order = np.argsort(-values if which == "LA" else values)
        values, vectors = values[order], vectors[:, order]
        residuals = np.abs(beta * vectors[-1])
        want = min(k, size)
        if beta < 1e-12 or (residuals[:want] <= tol * np.maximum(1e-12, np.abs(values[:want]))).all() or restart == max_restarts:
            break
        keep = min(size - 1, max(want + 2, size // 2))
        mixed = _combine(basis, vectors[:, :keep]).join(cand.select("i", "w"), "i")
        after = stage(mixed.select("i", F.concat("x", F.array(F.col("w") / beta)).alias("x")), "basis")
        drop(basis)
        drop(cand)
        basis = after
        small[:] = 0
        small[range(keep), range(keep)] = values[:keep]
        size = keep + 1
    out = stage(_combine(basis, vectors[:, :want]), "eigen")
    drop(matrix)
    return Eigen(values[:want], residuals[:want], out, products)


def subspace(m: DataFrame, k: int, rounds: int = 60, seed: int = 1) -> Eigen:
    """k eigenvalues of the largest magnitude by block iteration: a reference for lanczos."""
    ids = m.select(F.col("src").alias("i")).union(m.select("dst")).distinct()
    x = stage(ids.select("i", F.array(*(F.pmod(F.xxhash64("i", F.lit(seed + c)), F.lit(2_000_003)) / 1_000_001.5 - 1 for c in range(k))).alias("x")), "block")
    for r in range(rounds):
        y = stage(spmm(m, x), "block") if r else x
        pairs = [(p, q) for p in range(k) for q in range(p, k)]
        g = y.agg(*(F.sum(F.col("x")[p] * F.col("x")[q]) for p, q in pairs)).first()
        gram = np.zeros((k, k))
        for (p, q), v in zip(pairs, g):
            gram[p, q] = gram[q, p] = v
        new = stage(_combine(y, np.linalg.inv(np.linalg.cholesky(gram)).T), "block")
        if y is not x:
            drop(y)
        drop(x)
        x = new
    y = spmm(m, x).select("i", F.col("x").alias("y"))
    h = x.join(y, "i").agg(*(F.sum(F.col("x")[p] * F.col("y")[q]) for p in range(k) for q in range(k))).first()
    values, vectors = np.linalg.eigh(np.array(h, float).reshape(k, k))
    order = np.argsort(-values)
    return Eigen(values[order], np.zeros(k), _combine(x, vectors[:, order]), rounds)
