"""Betweenness, spanning forests and maximum flow."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph
from ..store import drop, stage
from . import held
from .star import star_components


def betweenness(g: Graph, sources: list[int] | None = None, normalised: bool = False, max_hops: int | None = None, most_held: int | None = None) -> DataFrame:
    """(vid, bc) over shortest directed paths, by hop counts; over those of at most ``max_hops``, if given.

    All sources go forward level by level with path counts, then back from the
    deepest level with dependencies.  With given sources the sums are scaled by
    vertices over sources.  Each task holds the edges and takes some sources; a
    graph with more edges than ``most_held`` goes by joins, whose rows are
    sources times vertices.
    """
    edges = stage(g.edges.where("src != dst").select("src", "dst").distinct(), "edges")
    vs = g.vertices.select("vid")
    n = vs.count()
    start = vs if sources is None else vs.where(F.col("vid").isin(list(sources)))
    n_start = start.count()
    scale = n / max(1, n_start) / (float((n - 1) * (n - 2)) if normalised and n > 2 else 1.0)
    if h := held.hold(edges, start, most_held):
        summed = held.dependencies(edges, h, max_hops).select("vid", (F.col("delta") * scale).alias("bc"))
        drop(edges)
        return vs.join(summed, "vid", "left").select("vid", F.coalesce("bc", F.lit(0.0)).alias("bc"))
    levels = [stage(start.select(F.col("vid").alias("s"), F.col("vid").alias("v"), F.lit(1.0).alias("sigma")), "level")]
    seen = levels[0].select("s", "v")
    while max_hops is None or len(levels) <= max_hops:
        new = levels[-1].join(edges, F.col("v") == F.col("src")).groupBy("s", F.col("dst").alias("v")).agg(F.sum("sigma").alias("sigma")).join(seen, ["s", "v"], "left_anti")
        new = stage(new, "level")
        if new.isEmpty():
            break
        levels.append(new)
        seen = seen.unionByName(new.select("s", "v"))
    delta, parts = None, []
    for k in range(len(levels) - 1, 0, -1):
        own = levels[k].withColumn("delta", F.lit(0.0)) if delta is None else levels[k].join(delta, ["s", "v"], "left").select("s", "v", "sigma", F.coalesce("delta", F.lit(0.0)).alias("delta"))
        own = stage(own, "dependency")
        parts.append(own.select(F.col("v").alias("vid"), "delta"))
        back = own.select("s", F.col("v").alias("w"), F.col("sigma").alias("sw"), "delta").join(edges, F.col("w") == F.col("dst")).select("s", F.col("src").alias("v"), ((1 + F.col("delta")) / F.col("sw")).alias("part"))
        delta = back.join(levels[k - 1], ["s", "v"]).groupBy("s", "v").agg((F.first("sigma") * F.sum("part")).alias("delta"))
    if not parts:
        return vs.withColumn("bc", F.lit(0.0))
    every = parts[0]
    for p in parts[1:]:
        every = every.unionByName(p)
    summed = every.groupBy("vid").agg((F.sum("delta") * scale).alias("bc"))
    return vs.join(summed, "vid", "left").select("vid", F.coalesce("bc", F.lit(0.0)).alias("bc"))


def msf(g: Graph) -> DataFrame:
    """(src, dst, weight): the minimum spanning forest without regard to direction.

    Each round every component picks its lightest edge outward, in the total
    order of (weight, ends), and components joined by picks become one.
    """
    e = g.edges.where("src != dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b"), "weight").groupBy("a", "b").agg(F.min("weight").alias("w"))
    live = stage(e.select("a", "b", "w", F.col("a").alias("ca"), F.col("b").alias("cb")), "msf")
    picked = None
    while not live.isEmpty():
        order = F.struct("w", "a", "b", "ca", "cb")
        both = live.select(F.col("ca").alias("c"), order.alias("o")).unionByName(live.select(F.col("cb").alias("c"), order.alias("o")))
        best = stage(both.groupBy("c").agg(F.min("o").alias("o")).select("o.*").distinct(), "picked")
        picked = best.select("a", "b", "w") if picked is None else picked.unionByName(best.select("a", "b", "w"))
        label = star_components(best, "ca", "cb")
        moved = live.join(label.select(F.col("vid").alias("ca"), F.col("comp").alias("na")), "ca", "left").join(label.select(F.col("vid").alias("cb"), F.col("comp").alias("nb")), "cb", "left")
        after = stage(moved.select("a", "b", "w", F.coalesce("na", "ca").alias("ca"), F.coalesce("nb", "cb").alias("cb")).where("ca != cb"), "msf")
        drop(live)
        live = after
    if picked is None:
        return live.select(F.col("a").alias("src"), F.col("b").alias("dst"), F.col("w").alias("weight"))
    return picked.distinct().select(F.col("a").alias("src"), F.col("b").alias("dst"), F.col("w").alias("weight"))


def _heights(spark, residual: DataFrame, sink: int, source: int, n: int, vertices: DataFrame) -> DataFrame:
    """Heights as hops to the sink over residual edges; n where there is no way, and at the source."""
    edges = residual.where("res > 0").select("src", "dst")
    seen = spark.createDataFrame([(sink, 0)], "vid long, h long")
    front, k = seen, 0
    while True:
        k += 1
        new = stage(front.join(edges, F.col("vid") == F.col("dst")).select(F.col("src").alias("vid")).distinct().join(seen, "vid", "left_anti").withColumn("h", F.lit(k).cast("long")), "height")
        if new.isEmpty():
            break
        seen, front = seen.unionByName(new), new
    out = vertices.select("vid").join(seen, "vid", "left").select("vid", F.coalesce("h", F.lit(n)).cast("long").alias("h"))
    return out.select("vid", F.when(F.col("vid") == source, F.lit(n)).otherwise(F.col("h")).cast("long").alias("h"))


def max_flow(g: Graph, source: int, sink: int, relabel_every: int = 4, max_rounds: int = 10_000) -> tuple[float, DataFrame, DataFrame]:
    """(value, (src, dst, flow), (vid, source_side)): synchronous push and relabel.

    Pushing and relabelling are steps of their own.  A vertex hands out its
    excess to lower neighbours in order of id, by a running sum, so no capacity
    is exceeded.  Heights are set anew from the sink every few rounds.
    """
    from pyspark.sql import Window

    spark = g.edges.sparkSession
    cap = g.edges.where((F.col("src") != F.col("dst")) & (F.col("weight") > 0)).groupBy("src", "dst").agg(F.sum("weight").alias("cap"))
    both = cap.unionByName(cap.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(0.0).alias("cap"))).groupBy("src", "dst").agg(F.sum("cap").alias("cap"))
    # The source's edges start full.
    start = both.alias("e").join(both.select(F.col("src").alias("dst"), F.col("dst").alias("src"), F.col("cap").alias("rev")), ["src", "dst"])
    residual = stage(start.select("src", "dst", "cap", F.when(F.col("src") == source, 0.0).when(F.col("dst") == source, F.col("cap") + F.col("rev")).otherwise(F.col("cap")).alias("res")), "residual")
    n = g.vertices.count()
    excess = stage(g.vertices.select("vid").join(both.where(F.col("src") == source).select(F.col("dst").alias("vid"), F.col("cap").alias("x")), "vid", "left").select("vid", F.when(F.col("vid") == source, 0.0).otherwise(F.coalesce("x", F.lit(0.0))).alias("x")), "excess")
    height = stage(_heights(spark, residual, sink, source, n, g.vertices), "height")
    inner = ~F.col("vid").isin(source, sink)
    for k in range(1, max_rounds + 1):
        if excess.where(inner & (F.col("x") > 0)).isEmpty():
            break
        lower = excess.where(inner & (F.col("x") > 0)).join(height, "vid").join(residual.where("res > 0"), F.col("vid") == F.col("src")).join(height.select(F.col("vid").alias("dst"), F.col("h").alias("hd")), "dst").where("h = hd + 1")
        before = F.coalesce(F.sum("res").over(Window.partitionBy("src").orderBy("dst").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
        push = stage(lower.withColumn("before", before).select("src", "dst", F.greatest(F.lit(0.0), F.least("res", F.col("x") - F.col("before"))).alias("p")).where("p > 0"), "push")
        if not push.isEmpty():
            net = push.unionByName(push.select(F.col("dst").alias("src"), F.col("src").alias("dst"), (-F.col("p")).alias("p"))).groupBy("src", "dst").agg(F.sum("p").alias("p"))
            new_res = stage(residual.join(net, ["src", "dst"], "left").select("src", "dst", "cap", (F.col("res") - F.coalesce("p", F.lit(0.0))).alias("res")), "residual")
            moved = push.select(F.col("src").alias("vid"), (-F.col("p")).alias("d")).unionByName(push.select(F.col("dst").alias("vid"), F.col("p").alias("d"))).groupBy("vid").agg(F.sum("d").alias("d"))
            new_x = stage(excess.join(moved, "vid", "left").select("vid", (F.col("x") + F.coalesce("d", F.lit(0.0))).alias("x")), "excess")
            drop(residual)
            drop(excess)
            residual, excess = new_res, new_x
        drop(push)
        if k % relabel_every == 0:
            fresh = _heights(spark, residual, sink, source, n, g.vertices)
            up = height.join(fresh.withColumnRenamed("h", "f"), "vid").select("vid", F.greatest("h", "f").alias("h"))
        else:
            # A vertex with excess and no lower neighbour rises above its lowest one.
            open_ = residual.where("res > 0").join(height.select(F.col("vid").alias("dst"), F.col("h").alias("hd")), "dst").groupBy(F.col("src").alias("vid")).agg(F.min("hd").alias("least"))
            up = height.join(excess, "vid").join(open_, "vid", "left").select("vid", F.when(inner & (F.col("x") > 0) & (F.col("least") >= F.col("h")), F.col("least") + 1).otherwise(F.col("h")).alias("h"))
        new_h = stage(up, "height")
        drop(height)
        height = new_h
    value = float(excess.where(F.col("vid") == sink).first().x)
    flow = residual.where("cap > 0").select("src", "dst", F.greatest(F.lit(0.0), F.col("cap") - F.col("res")).alias("flow"))
    final = _heights(spark, residual, sink, -1, n, g.vertices)
    return value, flow, final.select("vid", (F.col("h") >= n).alias("source_side"))
