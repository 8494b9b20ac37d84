"""Session settings that a superstep loop needs for the whole life of its frames."""

from __future__ import annotations

import contextlib
from collections.abc import Iterator
from typing import Any

from pyspark.sql import Column, DataFrame, Observation, SparkSession

from .store import delete, shared_dir, size

#: Co-located joins need these before frames are made: adaptive execution makes
#: cut frames forget their placement, and joins on (place, id) must accept a
#: placement by place alone.
PINNED = {
    "spark.sql.adaptive.enabled": "false",
    "spark.sql.requireAllClusterKeysForCoPartition": "false",
    "spark.sql.autoBroadcastJoinThreshold": "-1",
}


@contextlib.contextmanager
def pinned(spark: SparkSession, places: int) -> Iterator[None]:
    wanted = PINNED | {"spark.sql.shuffle.partitions": str(places)}
    before = {k: spark.conf.get(k, None) for k in wanted}
    try:
        for k, v in wanted.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def default_places(spark: SparkSession) -> int:
    """A power of two near the number of shuffle partitions, 4 at least."""
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return max(4, 1 << max(0, min(n, spark.sparkContext.defaultParallelism) - 1).bit_length())


def _folder(spark: SparkSession) -> None:
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(shared_dir(spark))


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint in the shared folder; keeps the placement of the rows.
    """
    shared_dir(df.sparkSession)
    _folder(df.sparkSession)
    return df.checkpoint(eager=True)


def cut_files(df: DataFrame) -> str | None:
    """Where the files of a frame made by cut() are."""
    plan = df._jdf.queryExecution().analyzed()
    if plan.getClass().getSimpleName() != "LogicalRDD":
        return None
    at = plan.rdd().getCheckpointFile()
    return at.get() if at.isDefined() else None


class Steps:
    """The states of a loop, of which only the last is needed.

    Each is computed and cut in one job, which also yields the totals asked of
    it; plans that name the state before twice would double from step to step
    without the cut.  The files of the state before are deleted then, unless all
    states are to be kept.
    """

    def __init__(self, keep: bool = False):
        self.keep, self.files = keep, []

    def put(self, df: DataFrame, *totals: Column) -> tuple[DataFrame, dict[str, Any]]:
        spark = df.sparkSession
        _folder(spark)
        seen = Observation()
        out = (df.observe(seen, *totals) if totals else df).checkpoint(eager=True)
        row = seen.get if totals else {}
        if not self.keep:
            self.clear(spark)
        if at := cut_files(out):
            self.files.append(at)
        return out, row

    def clear(self, spark: SparkSession) -> None:
        """Deletes the files of every state put so far."""
        while self.files:
            delete(spark, self.files.pop())

    def stored(self, spark: SparkSession) -> int:
        """Bytes of the states whose files are still there."""
        return sum(size(spark, at) for at in self.files)
