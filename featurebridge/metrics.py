"""Cost measures: stage times, passes over the data, staged bytes, ratios."""

from __future__ import annotations

import re
import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession


@dataclass
class Stages:
    """Seconds by stage (prep, trsfm, input, or merged ones) of one run; training is among them only in ``baselines.training_run``."""

    seconds: dict[str, float] = field(default_factory=dict)
    staged_bytes: int = 0
    hops: int = 0

    def run(self, name: str, action: Callable[[], object]) -> object:
        began = time.perf_counter()
        out = action()
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began
        return out

    @property
    def end_to_end(self) -> float:
        return sum(self.seconds.values())


def speed_up(slow: Stages, fast: Stages) -> float:
    return slow.end_to_end / max(fast.end_to_end, 1e-9)


def seconds_saved(slow: Stages, fast: Stages) -> float:
    return slow.end_to_end - fast.end_to_end


def planned_scans(df: DataFrame) -> int:
    """File scans in the plan before it runs (an adaptive plan prints its first form again once it has run)."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return len(re.findall(r"FileScan|Scan parquet|BatchScan", plan.split("== Initial Plan ==")[0]))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"\bExchange (?:hash|range|round|single)", df._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]))


def bytes_under(spark: SparkSession, path: str) -> int:
    """Bytes of the files under a path of any store."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


def input_bytes(df: DataFrame) -> int:
    return sum(bytes_under(df.sparkSession, f) for f in df.inputFiles())


def to_noop(df: DataFrame) -> None:
    """Run a plan in full without keeping its rows."""
    df.write.format("noop").mode("overwrite").save()
