"""Ways to hand transformed rows to a learner: files, one plan, memory, a message log, parallel channels."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import DataFrame

from ..sources import scratch_path


def fused(df: DataFrame) -> DataFrame:
    """The learner consumes the lazy plan: nothing is staged."""
    return df


def memory(df: DataFrame, level: StorageLevel = StorageLevel.MEMORY_AND_DISK) -> DataFrame:
    """Rows kept in the executors' memory for a learner that reads them often; lost blocks are computed again."""
    return df.persist(level)


def files(df: DataFrame, path: str | None = None) -> DataFrame:
    """One write to and one read from shared storage: the hand-off that survives a restart of either side."""
    path = path or scratch_path(df.sparkSession, "handoff")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
