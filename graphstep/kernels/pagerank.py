"""PageRank as a vertex program."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Graph
from ..superstep import RunReport, VertexProgram, iterate


def program(n: int, damping: float, max_iter: int, eps: float | None, dangling: str, weighted: bool = False, personal: list[int] | None = None) -> VertexProgram:
    """dangling: "leak" loses the rank of vertices without out-edges, "redistribute" spreads it, "self" keeps it there."""
    sink = F.col("out_deg") == 0
    start = F.when(F.col("vid").isin(personal), 1.0 / len(personal)).otherwise(0.0) if personal else F.lit(1.0 / n)
    teleport = (1.0 - damping) * start
    got = F.coalesce("msg", F.lit(0.0))
    if dangling == "self":
        got = got + F.when(sink, F.col("rank")).otherwise(0.0)
    if dangling == "redistribute":
        got = got + F.col("lost")
    share = F.col("rank") if weighted else F.try_divide(F.col("rank"), F.col("out_deg"))
    return VertexProgram(
        init={"rank": start, "lost": F.lit(0.0)},
        message=share,
        on_arrival=F.col("msg") * F.col("share") if weighted else None,
        apply={"rank": teleport + damping * got},
        contribute={"delta": (F.abs(F.col("rank") - F.col("old_rank")), "sum"), "sunk": (F.when(sink, F.col("rank")).otherwise(0.0), "sum")},
        stop=lambda k, t: k >= max_iter or (eps is not None and t["delta"] < eps),
    )


def pagerank(g: Graph, damping: float = 0.85, max_iter: int = 30, eps: float | None = None, dangling: str = "leak", delivery: str = "combine", weighted: bool = False, personal: list[int] | None = None, places: int | None = None, keep_states: bool = False) -> tuple[DataFrame, RunReport]:
    """(vid, rank) after at most so many updates, and the report of the run."""
    n = g.vertices.count()
    if weighted:
        total = g.edges.groupBy("src").agg(F.sum("weight").alias("total"))
        g = Graph(g.vertices, g.edges.join(total, "src").withColumn("share", F.col("weight") / F.col("total")).drop("total"))
    if max_iter == 0:
        return g.vertices.select("vid", F.lit(1.0 / n).alias("rank")), RunReport(status="stopped")
    p = program(n, damping, max_iter, eps, dangling, weighted, personal)
    if dangling == "redistribute":
        sinks = g.vertices.join(g.edges.select(F.col("src").alias("vid")).distinct(), "vid", "left_anti").count()
        got = F.coalesce("msg", F.lit(0.0)) + F.coalesce(F.col("agg_sunk"), F.lit(0.0)) / n
        first = sinks / n / n  # what the sinks hold at the start, spread over all
        p = VertexProgram(
            init={"rank": F.lit(1.0 / n), "step": F.lit(0)},
            message=p.message,
            apply={"rank": F.lit((1.0 - damping) / n) + damping * F.when(F.col("step") == 0, F.coalesce("msg", F.lit(0.0)) + first).otherwise(got), "step": F.col("step") + 1},
            contribute=p.contribute,
            stop=p.stop,
            uses_aggregates=True,
        )
        p = _with_first_aggregate(p)
    out, report = iterate(g, p, delivery, max_iter, places, keep_states=keep_states)
    return out.select("vid", "rank"), report


def _with_first_aggregate(p: VertexProgram) -> VertexProgram:
    """Totals exist from the second step on; before it, the column is null."""
    from dataclasses import replace

    return replace(p, init={**p.init, "agg_sunk": F.lit(None).cast("double")})
