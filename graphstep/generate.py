"""Synthetic graphs: R-MAT, uniform, planted blocks.

Draws are the first eight hexadecimal digits of an MD5 of a key, so a graph is
the same on any cluster and in any engine; ``fast`` uses a hash of Spark's own.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import Graph


def draw(*parts) -> Column:
    key = F.concat_ws(":", *(p.cast("string") if isinstance(p, Column) else F.lit(str(p)) for p in parts))
    return F.conv(F.substring(F.md5(key.cast("binary")), 1, 8), 16, 10).cast("long")


def _fast(*parts) -> Column:
    return F.pmod(F.xxhash64(*(p if isinstance(p, Column) else F.lit(p) for p in parts)), F.lit(1 << 32))


def numbered(rows: DataFrame, key: str) -> DataFrame:
    """The numbers of edges from the keys of a table: an edge for each row."""
    return rows.where(F.col(key).isNotNull()).select(F.col(key).cast("long").alias("id"))


def rmat_edges(spark: SparkSession, scale: int, edge_factor: int = 16, a: float = 0.45, b: float = 0.15, c: float = 0.15, d: float | None = None, seed: int = 42, normalise: bool = False, fast: bool = False, numbers: DataFrame | None = None) -> DataFrame:
    """(src, dst), repeated pairs kept.  Quadrants must sum to 1; the last is what the others leave, by default.

    An edge for each of the ``numbers`` (id) if given, else ``edge_factor`` for each vertex.
    """
    if normalise and d is not None:
        total = a + b + c + d
        a, b, c, d = a / total, b / total, c / total, d / total
    d = 1 - a - b - c if d is None else d
    if min(a, b, c, d) < 0 or abs(a + b + c + d - 1) > 1e-9:
        raise ValueError(f"quadrants sum to {a + b + c + d}; pass normalise=True to scale them")
    rows = (spark.range(edge_factor << scale) if numbers is None else numbers).withColumnRenamed("id", "e")
    src, dst = F.lit(0).cast("long"), F.lit(0).cast("long")
    cut = [round(100 * x, 6) for x in (a, a + b, a + b + c)]
    for level in range(scale):
        u = (_fast if fast else draw)(seed, F.col("e"), level) % 100
        down, right = (u >= cut[1]).cast("long"), (((u >= cut[0]) & (u < cut[1])) | (u >= cut[2])).cast("long")
        src, dst = src * 2 + down, dst * 2 + right
    return rows.select(src.alias("src"), dst.alias("dst"))


def rmat(spark: SparkSession, scale: int, keep_dups: bool = True, **options) -> Graph:
    e = rmat_edges(spark, scale, **options)
    return Graph.of(e if keep_dups else e.distinct())


def uniform_edges(spark: SparkSession, scale: int, edge_factor: int = 16, seed: int = 7, offset: int = 0, numbers: DataFrame | None = None) -> DataFrame:
    """(src, dst): an edge for each of the ``numbers`` (id) if given, else ``edge_factor`` for each vertex."""
    e = spark.range(edge_factor << scale) if numbers is None else numbers
    n = 1 << scale
    return e.select((draw(seed, "s", F.col("id")) % n + offset).alias("src"), (draw(seed, "d", F.col("id")) % n + offset).alias("dst"))


def uniform_graph(spark: SparkSession, scale: int, edge_factor: int = 16, seed: int = 7) -> Graph:
    return Graph.of(uniform_edges(spark, scale, edge_factor, seed))


def planted_blocks(spark: SparkSession, scale: int, edge_factor: int = 8, cross_edges: int = 16, seed: int = 5, numbers: tuple[DataFrame, DataFrame, DataFrame] | None = None) -> tuple[Graph, DataFrame]:
    """Two uniform halves and a few bridges; and (vid, block).  ``numbers`` (id) are those of the edges of both halves and of the bridges."""
    half = 1 << (scale - 1)
    first, second, across = numbers or (None, None, spark.range(cross_edges))
    bridges = across.select((draw(seed, "x", F.col("id")) % half).alias("src"), (draw(seed, "y", F.col("id")) % half + half).alias("dst"))
    e = uniform_edges(spark, scale - 1, edge_factor, seed, numbers=first).unionByName(uniform_edges(spark, scale - 1, edge_factor, seed + 1, half, second)).unionByName(bridges)
    g = Graph.of(e)
    return g, g.vertices.select("vid", (F.col("vid") >= half).cast("int").alias("block"))
