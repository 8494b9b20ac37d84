"""Where large frames live: presets, and eager release of superseded steps."""

from __future__ import annotations

from collections import deque

from pyspark import StorageLevel
from pyspark.sql import DataFrame

LEVELS = {"offheap": StorageLevel.OFF_HEAP, "onheap": StorageLevel.MEMORY_ONLY, "disk": StorageLevel.DISK_ONLY, "both": StorageLevel.MEMORY_AND_DISK}


def profile(kind: str, size: str = "2g") -> dict[str, str]:
    """Settings for a session yet to start: small objects on the collected heap, large arrays outside it or on disk."""
    if kind == "offheap":
        return {"spark.memory.offHeap.enabled": "true", "spark.memory.offHeap.size": size}
    if kind in ("onheap", "disk"):
        return {"spark.memory.offHeap.enabled": "false"}
    raise ValueError(f"no such profile: {kind}")


class StepStore:
    """Keeps the frames of the last few steps and frees the rest at once."""

    def __init__(self, keep_last: int = 1, kind: str = "both"):
        self.keep_last, self.level, self.held = keep_last, LEVELS[kind], deque()

    def put(self, df: DataFrame) -> DataFrame:
        df = df.persist(self.level)
        df.count()
        self.held.append(df)
        while len(self.held) > self.keep_last:
            self.held.popleft().unpersist(blocking=True)
        return df

    def clear(self) -> None:
        while self.held:
            self.held.popleft().unpersist(blocking=True)


def stored_bytes(spark) -> int:
    """Bytes that live frames hold in memory."""
    return sum(int(i.memSize()) for i in spark.sparkContext._jsc.sc().getRDDStorageInfo())
