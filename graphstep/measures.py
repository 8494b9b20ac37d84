"""Measures of cost and accuracy."""

from __future__ import annotations

import time
from collections.abc import Callable
from pathlib import Path
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .model import Graph
from .placement import Placement, owner


def count_messages(g: Graph, places: int, id_bytes: int = 8) -> DataFrame:
    """One row: records that each delivery sends over all edges, in all and to other places, and bytes of bitmaps.

    Two-level counts of distinct pairs, by shuffles on the pairs.
    """
    e = g.edges.select("src", "dst", owner("src", places).alias("a"), owner("dst", places).alias("b"))
    away = F.count_if(F.col("a") != F.col("b"))
    n = g.vertices.count()
    bitmap = -(-n // places)
    bitmap = -(-bitmap // 8)
    plain = e.agg(F.count("*").alias("plain"), away.alias("plain_remote"))
    combine = e.select("a", "b", "dst").distinct().agg(F.count("*").alias("combine"), away.alias("combine_remote"))
    sendall = e.select("a", "b", "src").distinct().agg(F.count("*").alias("sendall"), away.alias("sendall_remote"))
    pairs = e.select("a", "b").distinct().agg((F.count("*") * bitmap).alias("bitmap_bytes"))
    return plain.crossJoin(combine).crossJoin(sendall).crossJoin(pairs)  # one row each


def message_bytes(g: Graph, places: int, payload: int = 8, id_bytes: int = 8) -> DataFrame:
    """Bytes of each delivery: an id and a payload for each record, or payloads and one bitmap for each pair of places."""
    c = count_messages(g, places)
    each = F.lit(id_bytes + payload)
    return c.select((each * F.col("plain")).alias("plain_bytes"), (each * F.col("combine")).alias("combine_bytes"), (F.lit(payload) * F.col("sendall") + F.col("bitmap_bytes")).alias("sendall_bytes"))


def timed(run: Callable[[], Any]) -> tuple[Any, float]:
    began = time.perf_counter()
    out = run()
    return out, time.perf_counter() - began


def core_seconds(df: DataFrame) -> float:
    """Seconds to compute a frame whose inputs are ready, without writing it."""
    return timed(lambda: df.write.format("noop").mode("overwrite").save())[1]


def speedup(base: float, new: float) -> float:
    return base / new


def saving(before: float, after: float) -> tuple[float, float]:
    """Absolute and relative."""
    return before - after, (before - after) / before


def efficiency_weak(first: float, other: float) -> float:
    return first / other


def efficiency_strong(first: float, other: float, factor: float) -> float:
    return first / other / factor


def teps(edges: int, rounds: int, seconds: float) -> float:
    """Edges gone over in a second."""
    return edges * rounds / seconds


def relative_error(estimate: Column | float, exact: Column | float):
    return abs(estimate - exact) / exact if isinstance(exact, (int, float)) else F.abs(estimate - exact) / exact


def edge_cut(edges: DataFrame, parts: DataFrame) -> DataFrame:
    """One row: edges between parts and in all; parts: (vid, part)."""
    a, b = parts.select(F.col("vid").alias("src"), F.col("part").alias("pa")), parts.select(F.col("vid").alias("dst"), F.col("part").alias("pb"))
    return edges.join(a, "src").join(b, "dst").agg(F.count_if(F.col("pa") != F.col("pb")).alias("cut"), F.count("*").alias("edges"))


def imbalance(parts: DataFrame) -> float:
    """The largest part over the mean part."""
    row = parts.groupBy("part").count().agg(F.max("count").alias("m"), F.avg("count").alias("a")).first()
    return row.m / row.a


def placement_load(g: Graph, placement: Placement) -> DataFrame:
    return g.edges.groupBy(placement.part().alias("part")).agg(F.count("*").alias("n_edges"))


def cluster_agreement(labels: DataFrame, a: str, b: str) -> float:
    """Share of vertices on which two two-way labellings agree, whichever way their names match."""
    row = labels.agg(F.avg((F.col(a) == F.col(b)).cast("double")).alias("x")).first()
    return max(row.x, 1 - row.x)


def modularity(edges: DataFrame, parts: DataFrame) -> DataFrame:
    """One row (modularity): weight within parts, less what the parts' degrees alone would give; edges go one way."""
    a, b = parts.select(F.col("vid").alias("src"), F.col("part").alias("pa")), parts.select(F.col("vid").alias("dst"), F.col("part").alias("pb"))
    flow = edges.join(a, "src").join(b, "dst").groupBy("pa", "pb").agg(F.sum("weight").alias("w"))
    ends = flow.select(F.explode(F.array(F.struct(F.col("pa").alias("part"), F.col("w").alias("o"), F.lit(0.0).alias("i")), F.struct(F.col("pb").alias("part"), F.lit(0.0).alias("o"), F.col("w").alias("i")))).alias("e")).select("e.*")
    by_part = ends.groupBy("part").agg(F.sum("o").alias("o"), F.sum("i").alias("i")).agg(F.sum(F.col("o") * F.col("i")).alias("chance"))
    total = flow.agg(F.sum("w").alias("m"), F.sum(F.when(F.col("pa") == F.col("pb"), F.col("w")).otherwise(0.0)).alias("inside"))
    return total.crossJoin(by_part).select((F.col("inside") / F.col("m") - F.col("chance") / (F.col("m") * F.col("m"))).alias("modularity"))  # one row each


def adjusted_rand(labels: DataFrame, a: str, b: str) -> DataFrame:
    """One row (ari): agreement of two labellings beyond chance, from the counts of pairs of labels; 1 if both are constant."""
    pairs = lambda c: F.sum(F.col(c) * (F.col(c) - 1) / 2)
    table = labels.groupBy(a, b).agg(F.count("*").cast("double").alias("n"))
    both = table.agg(pairs("n").alias("both"), F.sum("n").alias("total"))
    one = [table.groupBy(c).agg(F.sum("n").alias("n")).agg(pairs("n").alias(x)) for c, x in ((a, "in_a"), (b, "in_b"))]
    chance = F.col("in_a") * F.col("in_b") / (F.col("total") * (F.col("total") - 1) / 2)
    best = (F.col("in_a") + F.col("in_b")) / 2
    return both.crossJoin(one[0]).crossJoin(one[1]).select(F.when(best == chance, 1.0).otherwise((F.col("both") - chance) / (best - chance)).alias("ari"))  # one row each


def lines_of_code(path: str) -> int:
    return sum(1 for x in Path(path).read_text().splitlines() if x.strip() and not x.strip().startswith("#"))
