"""Degrees and their distribution."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph


def degrees(g: Graph) -> DataFrame:
    """(vid, in_deg, out_deg) of every vertex: one pass over the edges, one shuffle of combined counts."""
    ends = g.edges.select(F.explode(F.array(F.struct(F.col("src").alias("vid"), F.lit(0).alias("i"), F.lit(1).alias("o")), F.struct(F.col("dst").alias("vid"), F.lit(1).alias("i"), F.lit(0).alias("o")))).alias("e")).select("e.*")
    every = ends.unionByName(g.vertices.select("vid", F.lit(0).alias("i"), F.lit(0).alias("o")))
    return every.groupBy("vid").agg(F.sum("i").alias("in_deg"), F.sum("o").alias("out_deg"))


def degree_distribution(g: Graph, kind: str = "both") -> DataFrame:
    """(degree, n_vertices)."""
    d = {"in": F.col("in_deg"), "out": F.col("out_deg"), "both": F.col("in_deg") + F.col("out_deg")}[kind]
    return degrees(g).groupBy(d.alias("degree")).agg(F.count("*").alias("n_vertices"))
