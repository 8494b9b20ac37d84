"""Graphs derived from the given tables."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .io import assign_ids
from .model import Graph


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def trade(spark: SparkSession, sf_dir: str) -> Graph:
    """Customers to the suppliers they buy from; weight: the quantity."""
    n = table(spark, sf_dir, "customer").count()
    o, l = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    e = o.join(l, F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_custkey").alias("src"), (F.col("l_suppkey") + n).alias("dst")).agg(F.sum("l_quantity").alias("weight"))
    return Graph.of(e)


def catalog(spark: SparkSession, sf_dir: str) -> Graph:
    """Parts to their suppliers."""
    n = table(spark, sf_dir, "part").count()
    e = table(spark, sf_dir, "lineitem").groupBy(F.col("l_partkey").alias("src"), (F.col("l_suppkey") + n).alias("dst")).agg(F.sum("l_quantity").alias("weight"))
    return Graph.of(e)


def basket(spark: SparkSession, sf_dir: str, before: str | None = None) -> Graph:
    """Customers to the parts they ordered, before a day if one is given."""
    n = table(spark, sf_dir, "customer").count()
    o = table(spark, sf_dir, "orders")
    o = (o if before is None else o.where(F.col("o_orderdate") < F.lit(before).cast("date"))).select("o_orderkey", "o_custkey")
    l = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    e = o.join(l, F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_custkey").alias("src"), (F.col("l_partkey") + n).alias("dst")).agg(F.sum("l_quantity").alias("weight"))
    return Graph.of(e)


def following(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, value): the user of each event and of the next one in time; the last has no next.

    The next event is found within hour buckets and across the edge of each to
    the next non-empty one, so no window runs over all rows in one task.
    """
    ev = table(spark, sf_dir, "events").select("ts", "event_id", "user_id", "value").withColumn("h", F.date_trunc("hour", F.col("ts").cast("timestamp")))
    w = Window.partitionBy("h").orderBy("ts", "event_id")
    inner = ev.withColumn("dst", F.lead("user_id").over(w))
    heads = ev.groupBy("h").agg(F.min_by("user_id", F.struct("ts", "event_id")).alias("head"))
    # One row for each hour: a small table, in order.
    after = heads.select("h", F.lead("head").over(Window.orderBy("h")).alias("next_head"))
    return inner.join(after, "h").select(F.col("user_id").alias("src"), F.coalesce("dst", "next_head").alias("dst"), "value")


def hop(spark: SparkSession, sf_dir: str) -> Graph:
    """The user of an event to the user of the next one in time."""
    e = following(spark, sf_dir).where(F.col("dst").isNotNull() & (F.col("src") != F.col("dst")))
    return Graph.of(e.groupBy("src", "dst").agg(F.min(F.round(F.col("value") * 100)).alias("weight")))


def link(spark: SparkSession, sf_dir: str) -> Graph:
    """Pages to the paths they link to; paths are numbered after the pages, in their order."""
    p = table(spark, sf_dir, "pages")
    n = p.count()
    pairs = p.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]+)"'), 1)).alias("path")).distinct()
    ids = assign_ids(pairs, "path")
    return Graph.of(ids.select(F.col("page_id").alias("src"), (F.col("vid") + n).alias("dst"), F.lit(1.0).alias("weight")))


def turn(spark: SparkSession, sf_dir: str) -> Graph:
    """Each turn of a conversation to the next; turns are numbered by conversation and place."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn").distinct()
    ids = assign_ids(c.select("conv_id", "turn", F.struct("conv_id", "turn").alias("k")), "k").select("conv_id", "turn", "vid")
    before = ids.select("conv_id", (F.col("turn") + 1).alias("turn"), F.col("vid").alias("src"))
    e = before.join(ids, ["conv_id", "turn"]).select("src", F.col("vid").alias("dst"), F.lit(1.0).alias("weight"))
    return Graph.of(e, ids.select("vid"))


def nation_flow(spark: SparkSession, sf_dir: str) -> Graph:
    """Nations of customers to nations of suppliers; capacity: the quantity traded."""
    o, l = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), table(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_quantity")
    c, s = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    flow = o.join(l, F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey", "l_suppkey").agg(F.sum("l_quantity").alias("q"))
    e = flow.join(c, F.col("o_custkey") == F.col("c_custkey")).join(s, F.col("l_suppkey") == F.col("s_suppkey")).where("c_nationkey != s_nationkey")
    return Graph.of(e.groupBy(F.col("c_nationkey").alias("src"), F.col("s_nationkey").alias("dst")).agg(F.sum("q").alias("weight")))


#: Vectors in one block of the nearest-neighbour search.
KNN_BLOCK = 4096


def _nearest(k: int):
    """The k nearest of one block to each vector of another, by products of the two blocks."""

    def run(key: tuple, group: pa.Table) -> pa.Table:
        i, j = (x.as_py() for x in key)
        ids, own = group.column("id").to_numpy(), group.column("own").to_numpy()
        flat = group.column("v").combine_chunks()
        x = np.asarray(flat.flatten(), dtype=float).reshape(len(ids), -1)
        a, b = (np.flatnonzero(own == at) for at in (i, j))
        b = b[np.argsort(ids[b], kind="stable")]
        dots = np.round(x[a] @ x[b].T, 6)
        dots[ids[a][:, None] == ids[b][None, :]] = -np.inf
        take = min(k, len(b))
        near = np.argsort(-dots, axis=1, kind="stable")[:, :take]  # ties to the smaller id
        weight = np.take_along_axis(dots, near, axis=1).ravel()
        real = np.isfinite(weight)
        return pa.table({"src": pa.array(np.repeat(ids[a], take)[real]), "dst": pa.array(ids[b][near].ravel()[real]), "weight": pa.array(weight[real])})

    return run


def knn(spark: SparkSession, sf_dir: str, k: int = 10) -> Graph:
    """Each vector to its k nearest by dot product, ties to the smaller id.

    Exact, so every pair of blocks is compared; a pair gives k rows for each
    vector, and a task holds two blocks, however many vectors there are.
    """
    v = table(spark, sf_dir, "embeddings").where("embedding is not null").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("v"))
    blocks = max(1, -(-v.count() // KNN_BLOCK))
    own = v.withColumn("own", F.pmod(F.xxhash64("id"), F.lit(blocks)).cast("int"))
    every = F.sequence(F.lit(0), F.lit(blocks - 1))
    as_row = own.select("id", "v", "own", F.explode(every).alias("j")).select("id", "v", "own", F.col("own").alias("i"), "j")
    as_column = own.select("id", "v", "own", F.explode(every).alias("i")).where(F.col("i") != F.col("own")).select("id", "v", "own", "i", F.col("own").alias("j"))
    d = as_row.unionByName(as_column).groupBy("i", "j").applyInArrow(_nearest(k), "src long, dst long, weight double")
    w = Window.partitionBy("src").orderBy(F.desc("weight"), "dst")
    return Graph.of(d.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k).drop("r"))
