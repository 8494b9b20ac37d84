"""Slower ways, kept to be measured against."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .linalg import spmv
from .model import Graph
from .store import drop, stage


def object_pagerank(g: Graph, damping: float = 0.85, max_iter: int = 30, workers: int = 1, threads: int = 12) -> DataFrame:
    """One Python object for each vertex, joined and grouped by RDD operations with many partitions.

    Stands for a framework with objects on a collected heap and no combiner.
    """
    spark = g.edges.sparkSession
    p, n = workers * threads, g.vertices.count()
    links = g.edges.select("src", "dst").rdd.map(lambda r: (r.src, r.dst)).groupByKey(p).mapValues(list)
    ranks = g.vertices.select("vid").rdd.map(lambda r: (r.vid, 1.0 / n)).partitionBy(p)
    for _ in range(max_iter):
        sent = ranks.leftOuterJoin(links, p).flatMap(lambda kv: [(d, kv[1][0] / len(kv[1][1])) for d in kv[1][1] or []])
        got = ranks.mapValues(lambda _: 0.0).leftOuterJoin(sent.groupByKey(p), p)
        ranks = got.mapValues(lambda v: (1 - damping) / n + damping * sum(v[1] or []))
    return spark.createDataFrame(ranks, "vid long, rank double")


def matvec_pagerank(g: Graph, damping: float = 0.85, max_iter: int = 30) -> DataFrame:
    """PageRank as repeated products with the column-stochastic matrix, without placement.

    The vector enters each round once, so a round adds a join and an aggregation
    to one plan, which is cut every few rounds.
    """
    n = g.vertices.count()
    degree = g.edges.groupBy("src").agg(F.count("*").alias("d"))
    m = stage(g.edges.join(degree, "src").select(F.col("dst").alias("src"), F.col("src").alias("dst"), (1.0 / F.col("d")).alias("weight")), "stochastic")
    zero = g.vertices.select(F.col("vid").alias("i"), F.lit(0.0).alias("x"))
    x, held = g.vertices.select(F.col("vid").alias("i"), F.lit(1.0 / n).alias("x")), None
    for k in range(max_iter):
        y = spmv(m, x).unionByName(zero).groupBy("i").agg(F.sum("x").alias("s"))
        x = y.select("i", ((1 - damping) / n + damping * F.col("s")).alias("x"))
        if k % 5 == 4:
            after = stage(x, "rank")
            drop(held)
            x = held = after
    return x.select(F.col("i").alias("vid"), F.col("x").alias("rank"))


def power_iteration_clusters(g: Graph, k: int = 2, rounds: int = 20) -> DataFrame:
    """(vid, cluster) by Spark's own power iteration on the undirected graph."""
    from pyspark.ml.clustering import PowerIterationClustering

    pairs = g.undirected().edges.where("src < dst").select("src", "dst", "weight")
    out = PowerIterationClustering(k=k, maxIter=rounds, initMode="degree", srcCol="src", dstCol="dst", weightCol="weight").assignClusters(pairs)
    return out.select(F.col("id").alias("vid"), "cluster")


def naive_loop(g: Graph, damping: float = 0.85, max_iter: int = 5) -> DataFrame:
    """A loop without placement or cuts: every round shuffles the edges again and the plan grows."""
    n = g.vertices.count()
    degree = g.edges.groupBy("src").agg(F.count("*").alias("d"))
    r = g.vertices.select("vid", F.lit(1.0 / n).alias("rank"))
    for _ in range(max_iter):
        sent = g.edges.join(degree, "src").join(r.withColumnRenamed("vid", "src"), "src").groupBy(F.col("dst").alias("vid")).agg(F.sum(F.col("rank") / F.col("d")).alias("s"))
        r = g.vertices.select("vid").join(sent, "vid", "left").select("vid", ((1 - damping) / n + damping * F.coalesce("s", F.lit(0.0))).alias("rank"))
    return r
