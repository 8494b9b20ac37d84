"""Sums of large arrays over partitions, block by block."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

SCHEMA = "block int, body binary"


def blocks(values: np.ndarray, n: int) -> pa.RecordBatch:
    """One array as so many compressed blocks of doubles; blocks of zeros are left out."""
    parts = np.array_split(np.asarray(values, "<f8").ravel(), n)
    some = [(k, zlib.compress(p.tobytes(), 1)) for k, p in enumerate(parts) if p.any()]
    return pa.RecordBatch.from_arrays([pa.array([k for k, _ in some], pa.int32()), pa.array([b for _, b in some], pa.binary())], ["block", "body"])


def total(parts: DataFrame, size: int, n: int) -> np.ndarray:
    """The sum of all partitions' arrays.  Each block is added up by one task, one row at a time; the driver gets n rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, sum_ = None, None
        out = []
        for batch in batches:
            for block, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                x = np.frombuffer(zlib.decompress(body), "<f8")
                if block != at:
                    if at is not None:
                        out.append((at, zlib.compress(sum_.tobytes(), 1)))
                    at, sum_ = block, np.zeros(len(x))
                sum_ = sum_ + x
        if at is not None:
            out.append((at, zlib.compress(sum_.tobytes(), 1)))
        for block, body in out:
            yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([body], pa.binary())], ["block", "body"])

    merged = parts.repartition("block").sortWithinPartitions("block", "body").mapInArrow(run, SCHEMA)
    out = np.array_split(np.zeros(size), n)
    for row in merged.collect():
        out[row.block] = np.frombuffer(zlib.decompress(row.body), "<f8")
    return np.concatenate(out)
