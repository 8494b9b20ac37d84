"""Working tables in the folder that driver and executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; where that is unset, a temporary one in local mode and an error on a cluster."""
    sc = spark.sparkContext
    folder = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not folder:
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir names no folder that driver and executors share")
        folder = "file://" + tempfile.mkdtemp(prefix="graphstep-")
        sc.setCheckpointDir(folder)
    return folder.rstrip("/")


def _path(spark: SparkSession, path: str):
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


def qualified(spark: SparkSession, path: str) -> str:
    """The path with its scheme, for libraries other than Spark."""
    fs, at = _path(spark, path)
    full = fs.makeQualified(at).toString()
    return "file://" + full[5:] if full.startswith("file:/") and not full.startswith("file://") else full


def fresh_path(spark: SparkSession, label: str) -> str:
    return f"{shared_dir(spark)}/graphstep/{label}-{uuid.uuid4().hex}"


def stage(df: DataFrame, label: str = "table") -> DataFrame:
    """Writes the rows as Parquet in the shared folder and reads them back.

    Cuts the lineage as a reliable checkpoint does, in a compressed form whose
    size the planner knows, and survives the loss of executors.
    """
    spark = df.sparkSession
    path = fresh_path(spark, label)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._graphstep_path = path
    return out


def drop(df: DataFrame | None) -> None:
    """Deletes a table made by stage() once nothing reads it any more."""
    if path := getattr(df, "_graphstep_path", None):
        fs, at = _path(df.sparkSession, path)
        fs.delete(at, True)


def write_bytes(spark: SparkSession, path: str, body: bytes) -> None:
    """Writes a small file by way of a temporary name."""
    fs, at = _path(spark, path)
    _, temporary = _path(spark, f"{path}.{uuid.uuid4().hex}.tmp")
    out = fs.create(temporary, True)
    out.write(bytearray(body))
    out.close()
    if fs.exists(at):
        fs.delete(at, False)
    if not fs.rename(temporary, at):
        raise OSError(f"could not rename to {path}")


def exists(spark: SparkSession, path: str) -> bool:
    fs, at = _path(spark, path)
    return fs.exists(at)


def delete(spark: SparkSession, pattern: str) -> None:
    """Deletes what the pattern names, folders with all that is in them."""
    fs, at = _path(spark, pattern)
    for found in fs.globStatus(at) or []:
        fs.delete(found.getPath(), True)


def size(spark: SparkSession, path: str) -> int:
    """Bytes of all files under the path."""
    fs, at = _path(spark, path)
    return int(fs.getContentSummary(at).getLength())
