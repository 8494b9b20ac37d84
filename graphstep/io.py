"""Parallel text and columnar sources and sinks for graphs; dense ids for arbitrary keys."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .model import Graph
from .store import stage


def read_edges(spark: SparkSession, path: str, fmt: str = "text", sep: str = "\t", comment: str = "#", schema: str = "src long, dst long, weight double") -> Graph:
    """Text is split by bytes at line ends, so each task reads its own even share; lines that do not parse are dropped."""
    if fmt == "text":
        part = F.split("value", sep)
        rows = spark.read.text(path).where(~F.startswith(F.trim("value"), F.lit(comment)) & (F.trim("value") != ""))
        df = rows.select(F.try_element_at(part, F.lit(1)).try_cast("long").alias("src"), F.try_element_at(part, F.lit(2)).try_cast("long").alias("dst"), F.coalesce(F.try_element_at(part, F.lit(3)).try_cast("double"), F.lit(1.0)).alias("weight")).where("src is not null and dst is not null")
    elif fmt == "csv":
        df = spark.read.schema(schema).option("sep", sep).option("comment", comment).csv(path)
    else:
        df = spark.read.schema(schema).format(fmt).load(path)
    return Graph.of(df)


def write_edges(g: Graph, path: str, fmt: str = "text", sep: str = "\t", mode: str = "error") -> None:
    e = g.edges.select("src", "dst", "weight")
    if fmt == "text":
        e.select(F.concat_ws(sep, "src", "dst", "weight").alias("value")).write.mode(mode).text(path)
    else:
        e.write.mode(mode).format(fmt).save(path)


def write_vertices(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "error", partition_by: list[str] | None = None) -> None:
    w = df.write.mode(mode).format(fmt)
    (w.partitionBy(*partition_by) if partition_by else w).save(path)


def assign_ids(df: DataFrame, key: str, method: str = "offset") -> DataFrame:
    """The rows with a dense ``vid`` from 0 in the order of the distinct keys.

    ``rank`` runs in one task, for small tables; ``offset`` sorts by ranges and
    adds to each range the number of keys before it.
    """
    keys = df.select(key).distinct()
    if method == "rank":
        ids = keys.select(key, (F.dense_rank().over(Window.orderBy(key)) - 1).cast("long").alias("vid"))
    else:
        ranged = keys.repartitionByRange(max(1, df.sparkSession.sparkContext.defaultParallelism), key).sortWithinPartitions(key)
        # Written once, so that both reads see the same ranges whatever executors are lost.
        ranged = stage(ranged.withColumn("p", F.spark_partition_id()).withColumn("m", F.monotonically_increasing_id()), "ids")
        sizes = {r.p: r.n for r in ranged.groupBy("p").agg(F.count("*").alias("n")).collect()}  # one row for each range
        before, at = {}, 0
        for p in sorted(sizes):
            before[p], at = at, at + sizes[p]
        shift = F.coalesce(F.element_at(F.create_map(*(F.lit(x) for kv in before.items() for x in kv)), F.col("p")), F.lit(0)) if before else F.lit(0)
        ids = ranged.select(key, (F.col("m").bitwiseAND(F.lit((1 << 33) - 1)) + shift).cast("long").alias("vid"))
    return df.join(ids, key)
