"""Neighbourhood functions: by counters of small size, and exactly; distances; diameter."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import Graph
from ..store import drop, stage
from . import held
from .traverse import bfs, smallest_vertex


def _draw(c):
    """32 bits of a vertex, the same in any engine: the first eight hexadecimal digits of an MD5."""
    return F.conv(F.substring(F.md5(c.cast("string").cast("binary")), 1, 8), 16, 10).cast("long")


def registers(g: Graph, b: int) -> DataFrame:
    """(vid, bucket, rank): each vertex's counter, holding itself."""
    h = _draw(F.col("vid"))
    rest = F.shiftright(h, b)
    rank = F.when(rest == 0, 32 - b + 1).otherwise(32 - b - F.length(F.bin(rest)) + 1)
    return g.vertices.select("vid", h.bitwiseAND(F.lit((1 << b) - 1)).cast("int").alias("bucket"), rank.cast("int").alias("rank"))


def estimates(regs: DataFrame, b: int) -> DataFrame:
    """(vid, est) by the raw estimate, or linear counting while buckets are empty and the estimate is small."""
    m = 1 << b
    alpha = {16: 0.673, 32: 0.697, 64: 0.709}.get(m, 0.7213 / (1 + 1.079 / m))
    per = regs.groupBy("vid").agg(F.sum(F.pow(F.lit(2.0), -F.col("rank"))).alias("s"), F.count("*").alias("n"))
    raw = alpha * m * m / (F.col("s") + (m - F.col("n")))
    small = m * F.log(F.lit(float(m)) / (m - F.col("n")))
    return per.select("vid", F.when((raw <= 2.5 * m) & (F.col("n") < m), small).otherwise(raw).alias("est"))


def hyperanf(g: Graph, b: int = 5, max_iter: int = 2, impl: str = "registers") -> tuple[DataFrame, DataFrame]:
    """((t, reached), (vid, est)): the estimated pairs within t hops, and each vertex's ball at the end.

    Counters travel against the edges, so a ball follows them.  ``registers``
    keeps them as rows, merged by a combined maximum, and sends on only what
    changed; ``sketch`` keeps one binary sketch for each vertex.
    """
    spark = g.edges.sparkSession
    out = []
    edges = g.edges.select("src", "dst").distinct()
    if impl == "registers":
        regs = stage(registers(g, b), "regs")
        changed = regs
        total = lambda r: estimates(r, b).agg(F.sum("est")).first()[0]
        out.append((0, total(regs)))
        for t in range(1, max_iter + 1):
            sent = changed.select(F.col("vid").alias("dst"), "bucket", "rank").join(edges, "dst").groupBy(F.col("src").alias("vid"), "bucket").agg(F.max("rank").alias("new"))
            joined = sent.join(regs, ["vid", "bucket"], "full").select("vid", "bucket", F.greatest("rank", "new").alias("rank"), (F.col("rank").isNull() | (F.col("new") > F.col("rank"))).alias("moved"))
            after = stage(joined, "regs")
            drop(regs)
            regs, changed = after.select("vid", "bucket", "rank"), after.where("moved").select("vid", "bucket", "rank")
            regs._graphstep_path = after._graphstep_path
            out.append((t, total(regs)))
            if changed.isEmpty():
                break
        final = estimates(regs, b)
    elif impl == "sketch":
        state = stage(g.vertices.groupBy("vid").agg(F.hll_sketch_agg("vid", F.lit(b)).alias("s")), "sketch")
        total = lambda r: float(r.agg(F.sum(F.hll_sketch_estimate("s"))).first()[0])
        out.append((0, total(state)))
        for t in range(1, max_iter + 1):
            sent = state.select(F.col("vid").alias("dst"), "s").join(edges, "dst").select(F.col("src").alias("vid"), "s")
            after = stage(sent.unionByName(state).groupBy("vid").agg(F.hll_union_agg("s").alias("s")), "sketch")
            drop(state)
            state = after
            out.append((t, total(state)))
            if t > 1 and out[-1][1] == out[-2][1]:
                break
        final = state.select("vid", F.hll_sketch_estimate("s").cast("double").alias("est"))
    else:
        raise ValueError(f"no such counter: {impl}")
    return spark.createDataFrame(out, "t int, reached double"), final


def neighbourhood_exact(g: Graph, max_t: int | None = None, most_held: int | None = None) -> DataFrame:
    """(t, new_pairs): ordered pairs first reached in t hops.

    Each task holds the edges and takes some sources; a graph with more edges
    than ``most_held`` goes by joins, for which its pairs must fit.
    """
    edges = stage(g.edges.where("src != dst").select("src", "dst").distinct(), "edges")
    if h := held.hold(edges, g.vertices, most_held):
        drop(edges)
        return held.reached(g.edges, h, max_t)
    seen = stage(g.vertices.select(F.col("vid").alias("x"), F.col("vid").alias("y"), F.lit(0).alias("t")), "pairs")
    front, t = seen, 0
    while max_t is None or t < max_t:
        t += 1
        new = front.join(edges, front.y == edges.src).select("x", F.col("dst").alias("y")).distinct().join(seen, ["x", "y"], "left_anti").withColumn("t", F.lit(t))
        front = stage(new, "pairs")
        if front.isEmpty():
            break
        seen = seen.unionByName(front)
    return seen.groupBy("t").agg(F.count("*").alias("new_pairs"))


def distance_stats(new_pairs: DataFrame, quantile: float = 0.9) -> DataFrame:
    """One row from (t, new_pairs): pairs reached, mean and harmonic mean distance, effective diameter (interpolated)."""
    rows = new_pairs.select("t", F.col("new_pairs").cast("double").alias("n"))
    w = Window.orderBy("t")  # a row for each hop
    grown = rows.withColumn("upto", F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, 0))).withColumn("goal", quantile * F.sum("n").over(Window.partitionBy()))
    cross = grown.where(F.col("upto") >= F.col("goal")).agg(F.min_by(F.col("t") - 1 + (F.col("goal") - (F.col("upto") - F.col("n"))) / F.col("n"), "t").alias("effective_diameter"))
    far = F.col("t") > 0
    means = rows.agg(F.sum(F.when(far, F.col("n"))).cast("long").alias("pairs"), (F.sum(F.when(far, F.col("t") * F.col("n"))) / F.sum(F.when(far, F.col("n")))).alias("mean_distance"), (F.sum(F.when(far, F.col("n"))) / F.sum(F.when(far, F.col("n") / F.col("t")))).alias("harmonic_mean"))
    return means.crossJoin(cross)  # one row each


def diameter_sweep(g: Graph, start: int | None = None) -> DataFrame:
    """(start, far, diameter): a lower bound from two searches without regard to direction."""
    start = smallest_vertex(g) if start is None else start
    first = bfs(g, start, "both")[0].where("level is not null").agg(F.min_by("vid", F.struct(-F.col("level"), "vid")).alias("far")).first().far
    second = bfs(g, first, "both")[0].agg(F.max("level")).first()[0]
    return g.edges.sparkSession.createDataFrame([(start, first, second)], "start long, far long, diameter long")
