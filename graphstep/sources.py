"""Generated graphs as a Spark data source and as a table function."""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import md5

import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .store import qualified, stage


def rmat_edge(edge: int, scale: int, seed: int, cut: tuple[float, float, float]) -> tuple[int, int]:
    """The same edge as generate.rmat_edges gives: one draw for each level."""
    src = dst = 0
    for level in range(scale):
        u = int(md5(f"{seed}:{edge}:{level}".encode()).hexdigest()[:8], 16) % 100
        src = src * 2 + (u >= cut[1])
        dst = dst * 2 + (cut[0] <= u < cut[1] or u >= cut[2])
    return src, dst


def _cut(a: float, b: float, c: float) -> tuple[float, float, float]:
    return tuple(round(100 * x, 6) for x in (a, a + b, a + b + c))


class _Range(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Numbers(InputPartition):
    """Edges numbered by the rows of a Parquet file."""

    def __init__(self, path: str):
        self.path = path


class _RmatReader(DataSourceReader):
    def __init__(self, options: dict):
        self.numbers = options.get("numbers")
        self.scale, self.seed = int(options.get("scale", 10)), int(options.get("seed", 42))
        self.m = int(options.get("edgefactor", 16)) << self.scale
        self.cut = _cut(*(float(options.get(k, v)) for k, v in (("a", 0.45), ("b", 0.15), ("c", 0.15))))
        self.parts = int(options.get("partitions", 8))

    def partitions(self) -> list[InputPartition]:
        if self.numbers:
            store, root = fs.FileSystem.from_uri(self.numbers)
            return [_Numbers(f.path) for f in store.get_file_info(fs.FileSelector(root)) if f.base_name.endswith(".parquet")] or [_Range(0, 0)]
        return [_Range(self.m * p // self.parts, self.m * (p + 1) // self.parts) for p in range(self.parts)]

    def read(self, partition: _Range | _Numbers) -> Iterator[tuple]:
        if isinstance(partition, _Numbers):
            store, _ = fs.FileSystem.from_uri(self.numbers)
            with store.open_input_file(partition.path) as f:
                for batch in pq.ParquetFile(f).iter_batches(columns=["id"]):
                    for e in batch.column(0).to_pylist():
                        yield rmat_edge(e, self.scale, self.seed, self.cut)
            return
        for e in range(partition.first, partition.last):
            yield rmat_edge(e, self.scale, self.seed, self.cut)


class RmatSource(DataSource):
    """``spark.read.format("graph_rmat")`` with scale, edgefactor, seed, a, b, c and partitions.

    With ``numbers``, a folder of Parquet files that all tasks reach, there is an
    edge for each of their rows (id), and a partition for each file.
    """

    @classmethod
    def name(cls) -> str:
        return "graph_rmat"

    def schema(self) -> str:
        return "src bigint, dst bigint"

    def reader(self, schema) -> DataSourceReader:
        return _RmatReader(self.options)


@F.udtf(returnType="src: bigint, dst: bigint")
class RmatEdges:
    """Table function: ``SELECT * FROM rmat_edges(scale, seed)``, in one task; for small scales."""

    def eval(self, scale: int, seed: int):
        for e in range(16 << scale):
            yield rmat_edge(e, scale, seed, _cut(0.45, 0.15, 0.15))


@F.udtf(returnType="src: bigint, dst: bigint")
class RmatEdge:
    """Table function: the edge of one number, to be joined to a table of them by LATERAL."""

    def eval(self, edge: int, scale: int, seed: int):
        yield rmat_edge(edge, scale, seed, _cut(0.45, 0.15, 0.15))


def numbers_folder(spark: SparkSession, numbers: DataFrame) -> str:
    """The numbers (id) of edges, as files in the shared folder for the source to read."""
    return qualified(spark, stage(numbers, "numbers")._graphstep_path)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(RmatSource)
    spark.udtf.register("rmat_edges", RmatEdges)
    spark.udtf.register("rmat_edge", RmatEdge)
