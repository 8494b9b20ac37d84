"""Small vertex programs, ready to run, one for each hook of the engine."""

from __future__ import annotations

from collections import Counter

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .closures import ClosureProgram, Outcome, iterate_closure
from .model import Graph
from .superstep import VertexProgram, iterate


def largest_value(g: Graph, delivery: str = "combine", direction: str = "out") -> DataFrame:
    """(vid, largest): the largest id that reaches a vertex, its own included."""
    program = VertexProgram(init={"largest": F.col("vid")}, message=F.col("largest"), merge="max", apply={"largest": F.greatest("largest", "msg")}, halt=F.col("largest") == F.col("old_largest"), direction=direction)
    return iterate(g, program, delivery, 1_000_000)[0]


def walks(g: Graph, steps: int, delivery: str = "combine") -> DataFrame:
    """(vid, walks): walks of so many edges that end at a vertex."""
    program = VertexProgram(init={"walks": F.lit(1).cast("long")}, message=F.col("walks"), merge="sum", apply={"walks": F.coalesce("msg", F.lit(0)).cast("long")}, halt=F.lit(False))
    return iterate(g, program, delivery, steps)[0]


def halved(g: Graph, delivery: str = "combine") -> DataFrame:
    """(vid, heard): in-edges, and vertices whose id halves to this one, which tell it without an edge."""
    one = F.lit(1).cast("long")
    program = VertexProgram(init={"heard": F.lit(0).cast("long")}, message=one, merge="sum", apply={"heard": F.coalesce("msg", F.lit(0)).cast("long")}, send_to=F.array(F.struct(F.shiftright("vid", 1).alias("dst"), one.alias("msg"))))
    return iterate(g, program, delivery, 1)[0]


def ascending_walks(g: Graph, steps: int, delivery: str = "combine") -> DataFrame:
    """(vid, walks): as walks(), but after a step a vertex keeps its edges to larger ids alone and has one to itself."""
    program = VertexProgram(
        init={"walks": F.lit(1).cast("long")},
        message=F.col("walks"),
        merge="sum",
        apply={"walks": F.coalesce("msg", F.lit(0)).cast("long")},
        halt=F.lit(False),
        keep_edge=F.col("edge_dst") > F.col("vid"),
        add_edges=F.array(F.struct(F.col("vid").alias("dst"), F.lit(1.0).alias("weight"))),
    )
    return iterate(g, program, delivery, steps)[0]


def label_votes(g: Graph, steps: int = 5) -> DataFrame:
    """(vid, label): each vertex takes the most frequent label of its in-neighbours, the smallest of equals."""

    def vote(step, vid, state, messages):
        counts = Counter(messages)
        label = min(counts, key=lambda x: (-counts[x], x)) if counts else state["label"]
        return Outcome({"label": label}, message=label, halt=False)

    program = ClosureProgram(vote, {"label": F.col("vid")}, {"label": "long"}, "long")
    return iterate_closure(g, program, steps)[0]
