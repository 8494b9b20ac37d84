"""Graph edges and degrees from a stream of events."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from .store import fresh_path


def event_stream(spark: SparkSession, path: str, lateness: str = "10 minutes", files: int = 1) -> DataFrame:
    """The events of Parquet files as a stream; times are instants, as a watermark needs."""
    schema = spark.read.parquet(path).schema
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)


def windowed_degree(events: DataFrame, size: str, slide: str | None = None, gap: str | None = None) -> DataFrame:
    """Events of each user in tumbling, sliding or session windows."""
    w = F.session_window("ts", gap) if gap else F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(w.alias("w"), "user_id").agg(F.count("*").alias("n"), F.sum("value").alias("value")).select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "user_id", "n", "value")


def dedupe(events: DataFrame, keys: list[str]) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(keys)


class RunningDegree(StatefulProcessor):
    """The number of events of each user so far."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.count = handle.getValueState("count", "n long")

    def handleInputRows(self, key, rows, timerValues) -> Iterator[pd.DataFrame]:
        n = self.count.get()[0] if self.count.exists() else 0
        n += sum(len(pdf) for pdf in rows)
        self.count.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    def close(self) -> None:
        pass


def running_degree(events: DataFrame) -> DataFrame:
    return events.groupBy("user_id").transformWithStateInPandas(RunningDegree(), "user_id long, n long", "Update", "None")


def run_available(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Drives a stream over what there is, into Parquet or (whole results) memory, and gives what came out."""
    spark = stream.sparkSession
    name, at = f"s{uuid.uuid4().hex}", fresh_path(spark, "stream")
    if mode == "append":
        query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").format("parquet").option("path", f"{at}/out").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{at}/out")
    query = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{at}/state").format("memory").queryName(name).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def run_closed(stream: DataFrame, path: str, lateness: str, longest: str = "31 days") -> DataFrame:
    """Every window of a stream over the Parquet files of a folder, each given out once, when it is closed.

    The stream is driven over what there is; then one more row, later than the
    last by the lateness and the longest window, moves the watermark beyond all
    windows but its own, which stays open.  So no window goes through the
    driver, and none is written anew with every batch.
    """
    spark, at = stream.sparkSession, fresh_path(stream.sparkSession, "stream")
    files = spark.read.parquet(path)
    last = files.agg(F.max("ts").alias("ts")).where("ts is not null").withColumn("ts", F.col("ts") + F.expr(f"interval {lateness}") + F.expr(f"interval {longest}"))
    rows = last.select(*(F.col("ts") if c.name == "ts" else F.lit(None).cast(c.dataType).alias(c.name) for c in files.schema))
    if rows.isEmpty():
        return spark.createDataFrame([], stream.schema)
    rows = spark.createDataFrame(rows.collect(), files.schema)  # one row
    for ended in (False, True):
        if ended:
            rows.coalesce(1).write.mode("append").parquet(path)
        stream.writeStream.outputMode("append").option("checkpointLocation", f"{at}/state").format("parquet").option("path", f"{at}/out").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/out")


def incremental_components(edges: DataFrame, labels_path: str):
    """A foreachBatch writer: keeps (vid, comp) under insertions of (src, dst), each batch seeded with the old labels."""
    from .kernels.star import star_components

    def step(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        pairs = batch.select("src", "dst")
        if number:
            old = spark.read.parquet(f"{labels_path}/{number - 1}")
            pairs = pairs.unionByName(old.select(F.col("vid").alias("src"), F.col("comp").alias("dst")))
        star_components(pairs).write.mode("overwrite").parquet(f"{labels_path}/{number}")

    return edges.writeStream.foreachBatch(step).option("checkpointLocation", f"{labels_path}/state").trigger(availableNow=True)
