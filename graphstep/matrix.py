"""The immutable form of a graph: a sparse matrix in blocks, rows packed, for neighbour queries."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import Graph
from .placement import Placement


@dataclass(frozen=True)
class BlockMatrix:
    """``packed``: (part, src, cols, vals), columns ascending, one row for each block and source."""

    packed: DataFrame
    vertices: DataFrame
    placement: Placement

    def flat(self) -> DataFrame:
        return self.packed.select("part", "src", F.explode(F.arrays_zip("cols", "vals")).alias("e")).select("part", "src", F.col("e.cols").alias("dst"), F.col("e.vals").alias("weight"))

    def transpose(self) -> BlockMatrix:
        return to_matrix(Graph(self.vertices, self.flat().drop("part")).transpose(), self.placement)


def to_matrix(g: Graph, placement: Placement, transpose: bool = False, combine: str | None = None) -> BlockMatrix:
    """Parallel edges are kept unless they are combined by sum, min, max or count."""
    g = g.transpose() if transpose else g
    g = g.simplify(combine, loops=True) if combine else g
    placed = g.edges.select("src", "dst", "weight").withColumn("part", placement.part())
    rows = placed.groupBy("part", "src").agg(F.array_sort(F.collect_list(F.struct("dst", "weight"))).alias("e"))
    return BlockMatrix(rows.select("part", "src", F.col("e.dst").alias("cols"), F.col("e.weight").alias("vals")), g.vertices, placement)


def neighbors(m: BlockMatrix, vids: DataFrame, direction: str = "out") -> DataFrame:
    """(vid, neighbor, weight) of the vertices asked for."""
    ids = vids.select("vid").distinct()
    if direction == "out":
        rows = m.packed.join(ids, m.packed.src == ids.vid, "left_semi")
        e = rows.select("src", F.explode(F.arrays_zip("cols", "vals")).alias("e"))
        return e.select(F.col("src").alias("vid"), F.col("e.cols").alias("neighbor"), F.col("e.vals").alias("weight"))
    e = m.flat()
    return e.join(ids, e.dst == ids.vid, "left_semi").select(F.col("dst").alias("vid"), F.col("src").alias("neighbor"), "weight")


def vertex_attrs(m: BlockMatrix, vids: DataFrame) -> DataFrame:
    return m.vertices.join(vids.select("vid"), "vid", "left_semi")


def edge_attrs(m: BlockMatrix, pairs: DataFrame) -> DataFrame:
    return m.flat().join(pairs.select("src", "dst"), ["src", "dst"], "left_semi").select("src", "dst", "weight")
