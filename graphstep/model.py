"""The graph as two lists: vertices and weighted, directed edges."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .placement import owner


def edge_frame(df: DataFrame, src: str = "src", dst: str = "dst", weight: str | None = "weight") -> DataFrame:
    """src, dst and weight in their types, then any other columns as attributes; a missing weight is 1."""
    rest = [c for c in df.columns if c not in (src, dst, weight)]
    w = F.col(weight).cast("double") if weight and weight in df.columns else F.lit(1.0)
    return df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), w.alias("weight"), *rest)


@dataclass(frozen=True)
class Graph:
    """A graph; every edit gives a new one."""

    vertices: DataFrame
    edges: DataFrame

    @classmethod
    def of(cls, edges: DataFrame, vertices: DataFrame | None = None, **names) -> Graph:
        """From an edge list; vertices default to the endpoints."""
        e = edge_frame(edges, **names)
        ends = e.select(F.col("src").alias("vid")).union(e.select("dst")).distinct()
        return cls(ends if vertices is None else vertices.withColumn("vid", F.col("vid").cast("long")), e)

    # ---- edits ----
    def add_edges(self, df: DataFrame) -> Graph:
        more = edge_frame(df)
        ends = more.select(F.col("src").alias("vid")).union(more.select("dst")).distinct().join(self.vertices, "vid", "left_anti")
        return Graph(self.vertices.unionByName(ends, allowMissingColumns=True), self.edges.unionByName(more, allowMissingColumns=True))

    def remove_edges(self, df: DataFrame) -> Graph:
        return replace(self, edges=self.edges.join(df.select("src", "dst"), ["src", "dst"], "left_anti").select(*self.edges.columns))

    def update_edge_attr(self, df: DataFrame, name: str) -> Graph:
        """Values from (src, dst, name) where there are any."""
        new = df.select("src", "dst", F.col(name).alias("__new"))
        joined = self.edges.join(new, ["src", "dst"], "left")
        old = F.col(name) if name in self.edges.columns else F.lit(None)
        columns = [c for c in self.edges.columns if c != name]
        return replace(self, edges=joined.select(*columns, F.coalesce("__new", old).alias(name)))

    def add_vertices(self, df: DataFrame) -> Graph:
        return replace(self, vertices=self.vertices.unionByName(df.join(self.vertices.select("vid"), "vid", "left_anti"), allowMissingColumns=True))

    def remove_vertices(self, df: DataFrame) -> Graph:
        """The vertices go with all their edges."""
        gone = df.select("vid")
        e = self.edges.join(gone, self.edges.src == gone.vid, "left_anti")
        e = e.join(gone, e.dst == gone.vid, "left_anti")
        return Graph(self.vertices.join(gone, "vid", "left_anti"), e)

    def with_vertex_attr(self, df: DataFrame) -> Graph:
        return replace(self, vertices=self.vertices.join(df, "vid", "left"))

    def with_edge_attr(self, name: str, value: Column) -> Graph:
        return replace(self, edges=self.edges.withColumn(name, value))

    # ---- derived ----
    def transpose(self) -> Graph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return replace(self, edges=self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest))

    def simplify(self, weight: str = "sum", loops: bool = False) -> Graph:
        """One edge for each ordered pair; weights by sum, min, max or count."""
        kinds = {"sum": F.sum("weight"), "min": F.min("weight"), "max": F.max("weight"), "count": F.count("*").cast("double")}
        e = self.edges if loops else self.edges.where("src != dst")
        return replace(self, edges=e.groupBy("src", "dst").agg(kinds[weight].alias("weight")))

    def undirected(self, weight: str = "sum") -> Graph:
        """Each edge both ways, without loops, one edge for each ordered pair."""
        e = self.edges.select("src", "dst", "weight")
        both = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))
        return replace(self, edges=both).simplify(weight)

    def out_degrees(self) -> DataFrame:
        return self.edges.groupBy(F.col("src").alias("vid")).agg(F.count("*").alias("out_deg"))

    def owners(self, places: int) -> DataFrame:
        return self.vertices.withColumn("owner", owner("vid", places))
