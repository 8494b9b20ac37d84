"""Relational operators around the kernels."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

BROADCAST_BYTES = 64 << 20


def planned_bytes(df: DataFrame) -> int:
    """The planner's estimate of a frame's size."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def join_hash(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    return a.join(b.hint("shuffle_hash"), on, how)


def join_merge(a: DataFrame, b: DataFrame, on, how: str = "inner") -> DataFrame:
    return a.join(b.hint("merge"), on, how)


def join_broadcast(a: DataFrame, b: DataFrame, on, how: str = "inner", limit: int = BROADCAST_BYTES) -> DataFrame:
    """Sends b to all tasks if its estimated size is below the limit, else an ordinary join."""
    return a.join(F.broadcast(b) if planned_bytes(b) <= limit else b, on, how)


def join_semi(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_semi")


def join_anti(a: DataFrame, b: DataFrame, on) -> DataFrame:
    return a.join(b, on, "left_anti")


def join_range(points: DataFrame, ranges: DataFrame, point: str, lo: str, hi: str, width: float) -> DataFrame:
    """lo <= point < hi, by bins: each range goes to the bins that it meets, each point to its own."""
    bin_of = lambda c: F.floor(c / width).cast("long")
    cut = ranges.withColumn("__bin", F.explode(F.sequence(bin_of(F.col(lo)), bin_of(F.col(hi)))))
    return points.withColumn("__bin", bin_of(F.col(point))).join(cut, "__bin").where((F.col(point) >= F.col(lo)) & (F.col(point) < F.col(hi))).drop("__bin")


def join_interval(a: DataFrame, b: DataFrame, key: str, a_ts: str, b_ts: str, seconds: int) -> DataFrame:
    """Rows of one key with b within so many seconds after a, by bins of time."""
    bin_of = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (seconds * 1_000_000)).cast("long")
    left = a.withColumn("__bin", F.explode(F.array(bin_of(a_ts), bin_of(a_ts) + 1)))
    gap = F.unix_micros(F.col(b_ts).cast("timestamp")) - F.unix_micros(F.col(a_ts).cast("timestamp"))
    return left.join(b.withColumn("__bin", bin_of(b_ts)), [key, "__bin"]).where((gap > 0) & (gap <= seconds * 1_000_000)).drop("__bin")


def join_asof(a: DataFrame, b: DataFrame, key: str, ts: str, value: str, direction: str = "backward") -> DataFrame:
    """a with the value of the last row of b at or before it (or the first at or after it), by one sort of both."""
    both = a.withColumn("__b", F.lit(1)).withColumn("__v", F.lit(None).cast(b.schema[value].dataType)).unionByName(b.select(key, ts, F.col(value).alias("__v")).withColumn("__b", F.lit(0)), allowMissingColumns=True)
    if direction == "backward":
        w = Window.partitionBy(key).orderBy(ts, "__b").rowsBetween(Window.unboundedPreceding, 0)
        found = F.last("__v", ignorenulls=True).over(w)
    else:
        w = Window.partitionBy(key).orderBy(ts, F.desc("__b")).rowsBetween(0, Window.unboundedFollowing)
        found = F.first("__v", ignorenulls=True).over(w)
    return both.withColumn(value, found).where("__b = 1").select(*a.columns, value)


def top_k(df: DataFrame, k: int, *order: Column) -> DataFrame:
    return df.orderBy(*order).limit(k)


def top_k_per_group(df: DataFrame, keys: list[str], k: int, *order: Column) -> DataFrame:
    return df.withColumn("__r", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("__r") <= k).drop("__r")


def sample_hash(df: DataFrame, key: str, percent: int) -> DataFrame:
    """The same rows each time: those whose hashed key falls below a percentage."""
    return df.where(F.conv(F.substring(F.md5(F.col(key).cast("string").cast("binary")), 1, 8), 16, 10).cast("long") % 100 < percent)


def agg_sets(df: DataFrame, sets: list[list[str]], *aggs: Column) -> DataFrame:
    every = list(dict.fromkeys(c for s in sets for c in s))
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *every).agg(*aggs)


def register(spark: SparkSession, sf_dir: str, names: list[str]) -> None:
    """Views for SQL users."""
    for n in names:
        spark.read.parquet(f"{sf_dir}/{n}.parquet").createOrReplaceTempView(n)


@F.udtf(returnType="src: bigint, dst: bigint")
class RingEdges:
    """rows of a ring of n vertices, as a table function."""

    def eval(self, n: int):
        for k in range(n):
            yield k, (k + 1) % n
