"""Searches and labels as vertex programs: BFS, shortest paths, weak components."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..linalg import spmv
from ..model import Graph
from ..store import drop, stage
from ..superstep import RunReport, VertexProgram, iterate
from .star import star_components

def _none():
    return F.lit(None).cast("long")



def smallest_vertex(g: Graph) -> int:
    return g.vertices.agg(F.min("vid")).first()[0]


def bfs(g: Graph, sources: int | list[int], direction: str = "out", max_depth: int | None = None, delivery: str = "combine", places: int | None = None) -> tuple[DataFrame, RunReport]:
    """(vid, level, parent): edges from the nearest source, null if none leads there; the parent is the smallest possible."""
    at = F.col("vid").isin([sources] if isinstance(sources, int) else list(sources))
    new = F.col("level").isNull()
    program = VertexProgram(
        init={"level": F.when(at, 0).cast("long"), "parent": _none()},
        message=F.struct((F.col("level") + 1).alias("level"), F.col("vid").alias("parent")),
        merge="min",
        apply={"level": F.when(new, F.col("msg.level")).otherwise(F.col("level")), "parent": F.when(new, F.col("msg.parent")).otherwise(F.col("parent"))},
        halt=F.col("old_level").isNotNull() | F.col("level").isNull(),
        direction=direction,
        starts=at,
    )
    return iterate(g, program, delivery, max_depth or 1_000_000, places)


def sssp(g: Graph, source: int, delivery: str = "combine", places: int | None = None, allow_negative: bool = False) -> tuple[DataFrame, RunReport]:
    """(vid, dist, parent): least sum of weights from the source.

    Sends the distance alone and adds the weight where the edge is, so it may be
    delivered once for each place.
    """
    if not allow_negative and not g.edges.where("weight < 0").isEmpty():
        raise ValueError("an edge has a negative weight")
    better = F.col("dist").isNull() | (F.col("msg.dist") < F.col("dist"))
    got = F.col("msg").isNotNull() & better
    program = VertexProgram(
        init={"dist": F.when(F.col("vid") == source, 0.0), "parent": _none()},
        message=F.col("dist"),
        on_arrival=F.struct((F.col("msg") + F.col("weight")).alias("dist"), F.col("src").alias("parent")),
        merge="min",
        apply={"dist": F.when(got, F.col("msg.dist")).otherwise(F.col("dist")), "parent": F.when(got, F.col("msg.parent")).otherwise(F.col("parent"))},
        halt=F.col("dist").eqNullSafe(F.col("old_dist")),
        starts=F.col("vid") == source,
    )
    n = g.vertices.count()
    out, report = iterate(g, program, delivery, max(1, n), places)
    if report.status == "limit" and report.active[-1]:
        raise ValueError("a cycle of negative weight can be reached")
    return out, report


def sssp_matvec(g: Graph, source: int) -> DataFrame:
    """(vid, dist) by min-plus products until nothing falls."""
    x = stage(g.vertices.where(F.col("vid") == source).select(F.col("vid").alias("i"), F.lit(0.0).alias("x")), "x")
    transposed = g.transpose().edges
    while True:
        y = spmv(transposed, x, semiring="min_plus").unionByName(x).groupBy("i").agg(F.min("x").alias("x"))
        new = stage(y, "x")
        same = new.join(x, ["i", "x"], "left_anti").isEmpty()
        drop(x)
        x = new
        if same:
            return g.vertices.select("vid").join(x.select(F.col("i").alias("vid"), F.col("x").alias("dist")), "vid", "left")


def wcc(g: Graph, method: str = "label", delivery: str = "combine", places: int | None = None) -> DataFrame:
    """(vid, comp): the smallest vertex of each weakly connected component.

    ``label`` takes as many steps as the diameter; ``star`` a logarithm of the
    vertices, for large graphs; ``matvec`` repeats a (min, second) product.
    """
    if method == "label":
        program = VertexProgram(
            init={"comp": F.col("vid")},
            message=F.col("comp"),
            merge="min",
            apply={"comp": F.least("comp", "msg")},
            halt=F.col("comp") == F.col("old_comp"),
            direction="both",
        )
        return iterate(g, program, delivery, 1_000_000, places)[0]
    if method == "star":
        return g.vertices.select("vid").join(star_components(g.edges), "vid", "left").select("vid", F.coalesce("comp", "vid").alias("comp"))
    if method == "matvec":
        both = stage(g.undirected().edges, "both")
        x = stage(g.vertices.select(F.col("vid").alias("i"), F.col("vid").alias("x")), "x")
        while True:
            y = stage(spmv(both, x, semiring="min_second").unionByName(x).groupBy("i").agg(F.min("x").alias("x")), "x")
            same = y.join(x, ["i", "x"], "left_anti").isEmpty()
            drop(x)
            x = y
            if same:
                drop(both)
                return x.select(F.col("i").alias("vid"), F.col("x").alias("comp"))
    raise ValueError(f"no such method: {method}")


def _coloured(left: DataFrame, edges: DataFrame) -> DataFrame:
    """(vid, comp, region): the largest id spreads forward as a colour; what reaches a colour's root within the colour is its component."""
    spread = VertexProgram(init={"c": F.col("vid")}, message=F.col("c"), merge="max", apply={"c": F.greatest("c", "msg")}, halt=F.col("c") == F.col("old_c"))
    colour = stage(iterate(Graph(left, edges), spread, max_supersteps=1_000_000)[0], "colour")
    roots = colour.select("vid", F.col("c").alias("region"), (F.col("vid") == F.col("c")).alias("pivot"))
    hit = _reached(roots, _within(edges, roots), "in")
    found = hit.where("hit").groupBy("region").agg(F.min("vid").alias("comp"))
    return hit.join(found, "region").select("vid", F.when(F.col("hit"), F.col("comp")).alias("comp"), F.lit(0).cast("long").alias("region"))


def _both_ways(left: DataFrame, edges: DataFrame) -> DataFrame:
    """(vid, comp, region): what a region's smallest vertex reaches and what reaches it is one component; the other three sets are new regions."""
    first = left.groupBy("region").agg(F.min("vid").alias("comp"))
    marked = stage(left.join(first, "region").select("vid", "region", "comp", (F.col("vid") == F.col("comp")).alias("pivot")), "pivots")
    inner = stage(_within(edges, marked), "inner")
    ahead, behind = _reached(marked, inner, "out"), _reached(marked, inner, "in")
    met = marked.join(ahead.select("vid", F.col("hit").alias("f")), "vid").join(behind.select("vid", F.col("hit").alias("b")), "vid")
    # Equal hashes could only join regions, and a component lies in one region whichever are joined.
    return met.select("vid", F.when(F.col("f") & F.col("b"), F.col("comp")).alias("comp"), F.xxhash64("region", "f", "b").alias("region"))


def _within(edges: DataFrame, regions: DataFrame) -> DataFrame:
    """Edges with both ends in one region."""
    at = lambda end: regions.select(F.col("vid").alias(end), F.col("region").alias(f"{end}_region"))
    return edges.join(at("src"), "src").join(at("dst"), "dst").where("src_region = dst_region").select("src", "dst", "weight")


def _reached(marked: DataFrame, edges: DataFrame, direction: str) -> DataFrame:
    """(vid, region, hit): whether a pivot's search in this direction comes to the vertex."""
    spread = VertexProgram(init={"region": F.col("region"), "hit": F.col("pivot")}, message=F.col("hit"), merge="any", apply={"hit": F.col("hit") | F.coalesce("msg", F.lit(False))}, halt=F.col("hit") == F.col("old_hit"), starts=F.col("hit"), direction=direction)
    return iterate(Graph(marked, edges), spread, max_supersteps=1_000_000)[0]


def scc(g: Graph, max_rounds: int = 1000, method: str = "colour") -> DataFrame:
    """(vid, comp) of strongly connected components, after trimming.

    Each round: vertices without an edge in or out are alone, then ``colour``
    takes a component of each colour and ``forward_backward`` one of each region,
    all regions at once.
    """
    find = {"colour": _coloured, "forward_backward": _both_ways}[method]
    edges = stage(g.edges.where("src != dst").select("src", "dst").distinct().withColumn("weight", F.lit(1.0)), "scc")
    left = stage(g.vertices.select("vid", F.lit(0).cast("long").alias("region")), "scc-left")
    done = None

    def settle(rows: DataFrame, regions: DataFrame) -> None:
        nonlocal done, left, edges
        rows = stage(rows, "scc-done")
        done = rows if done is None else done.unionByName(rows)
        rest = stage(regions.join(rows.select("vid"), "vid", "left_anti").select("vid", "region"), "scc-left")
        kept = stage(_within(edges, rest), "scc")
        drop(left)
        drop(edges)
        left, edges = rest, kept

    for _ in range(max_rounds):
        if left.isEmpty():
            break
        while True:
            ends = edges.select(F.col("src").alias("vid")).distinct().join(edges.select(F.col("dst").alias("vid")).distinct(), "vid")
            lone = left.join(ends, "vid", "left_anti")
            if lone.isEmpty():
                break
            settle(lone.select("vid", F.col("vid").alias("comp")), left)
        if left.isEmpty():
            break
        found = stage(find(left, edges), "scc-found")
        settle(found.where("comp is not null").select("vid", "comp"), found)
        drop(found)
    return done if done is not None else left.select("vid", F.col("vid").alias("comp"))
