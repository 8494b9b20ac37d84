"""Connected components by alternating large and small stars.

Each round links the larger neighbours of a vertex to its smallest neighbour
(large star), then its smaller ones and itself (small star).  The number of
rounds grows with the logarithm of the vertices, not with the diameter.  Both
halves are a map-side combined minimum and a join, so a hub does not meet in
one task: the minimum is combined before the shuffle and the join may be split
at run time.  Each round is cut by a table in the shared folder.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..store import drop, stage


def _large(edges: DataFrame) -> DataFrame:
    """Links every larger neighbour of u to the smallest of u's neighbours and u."""
    both = edges.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(edges.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    # A larger neighbour v of u is an edge (hi=v, lo=u).
    joined = edges.join(least, edges.lo == least.u).select("hi", F.col("m").alias("lo"))
    return joined.where("hi != lo")


def _small(edges: DataFrame) -> DataFrame:
    """Links every smaller neighbour of u, and u, to the smallest of them."""
    least = edges.groupBy("hi").agg(F.min("lo").alias("m"))
    joined = edges.join(least, "hi")
    moved = joined.where("lo != m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
    return moved.unionByName(least.select("hi", F.col("m").alias("lo"))).distinct()


def star_components(pairs: DataFrame, a: str = "src", b: str = "dst", max_rounds: int = 60) -> DataFrame:
    """(vid, comp) for every vertex that has a link to another; comp: the smallest vertex of its component."""
    x, y = F.col(a).cast("long"), F.col(b).cast("long")
    edges = stage(pairs.where(x != y).select(F.greatest(x, y).alias("hi"), F.least(x, y).alias("lo")).distinct(), "links")
    for _ in range(max_rounds):
        # Done when no vertex has two smaller neighbours and none is both ends: a forest of stars.
        flat = edges.groupBy("hi").agg(F.count("*").alias("n")).where("n > 1").isEmpty() and edges.select(F.col("lo").alias("hi")).distinct().join(edges, "hi", "left_semi").isEmpty()
        if flat:
            break
        after = stage(_small(_large(edges).distinct()), "links")
        drop(edges)
        edges = after
    else:
        raise RuntimeError("components did not settle")
    return edges.select(F.col("hi").alias("vid"), F.col("lo").alias("comp")).unionByName(edges.select(F.col("lo").alias("vid"), F.col("lo").alias("comp")).distinct())
