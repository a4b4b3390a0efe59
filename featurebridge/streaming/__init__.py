"""Structured Streaming forms of discovery, coding and recoding; every run here ends when its input does."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators import recode
from ..sources import load, scratch_path


def event_stream(spark: SparkSession, sf_dir: str, files_at_once: int = 1) -> DataFrame:
    """``events`` as a stream; its times have no zone and are read as UTC, which a watermark needs."""
    schema = load(spark, sf_dir, "events").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_at_once).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def drain(stream: DataFrame, mode: str = "append", path: str | None = None, key: Sequence[str] = ()) -> DataFrame:
    """Run a stream over what is there and return its rows from the files it wrote.

    ``append``: every row once.  ``complete``: the whole result of the last batch.  ``update``: of the rows with equal ``key`` the
    one of the latest batch.  The last two are written batch by batch under its number, and a batch that runs again replaces its
    own rows.
    """
    spark = stream.sparkSession
    path = path or scratch_path(spark, "stream")
    out = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", f"{path}.checkpoint")
    if mode == "append":
        out.format("parquet").option("path", path).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(path)
    out.foreachBatch(lambda rows, k: rows.write.mode("overwrite").parquet(f"{path}/batch={k}")).start().awaitTermination()
    told = spark.read.option("basePath", path).parquet(path)
    columns = [F.col(f"`{c}`") for c in stream.columns]
    if mode == "complete":
        return told.where(F.col("batch") == told.agg(F.max("batch")).first()[0]).select(*columns)
    latest = told.groupBy(*key).agg(F.max_by(F.struct(*columns), "batch").alias("row"))
    return latest.select("row.*")


def running_totals(events: DataFrame) -> DataFrame:
    """(event_id, event_type, place, running): each event's place and running sum within its type, kept as state over batches.

    A custom stateful operator: a type's events of one batch are taken in the order of event_id, after those of earlier batches.
    The state of a type is a count and a sum.
    """

    def advance(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0.0)
        rows = pd.concat(list(parts)).sort_values("event_id", ignore_index=True)
        sums = total + rows["value"].fillna(0.0).cumsum()
        yield pd.DataFrame({"event_id": rows["event_id"], "event_type": key[0], "place": np.arange(n + 1, n + len(rows) + 1), "running": sums.round(3)})
        state.update((n + len(rows), float(sums.iloc[-1]) if len(rows) else total))

    own = events.select("event_id", "event_type", "value").groupBy("event_type")
    return own.applyInPandasWithState(advance, "event_id long, event_type string, place long, running double", "n long, total double", "append", GroupStateTimeout.NoTimeout)


def windowed_counts(events: DataFrame, size: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """(start, event_type, n, total) by event-time window; rows later than ``late`` behind the newest are left out."""
    span = F.window("ts", size, slide) if slide else F.window("ts", size)
    grouped = (events.withWatermark("ts", late) if events.isStreaming else events).groupBy(span.alias("w"), "event_type")
    return grouped.agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total")).select(F.col("w.start").alias("start"), "event_type", "n", "total")


def session_counts(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """(user_id, start, n) by session of a user."""
    rows = events.withWatermark("ts", late) if events.isStreaming else events
    return rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")


def new_values(rows: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Each (col_name, col_val) when it is first seen; the state holds the domains and nothing else."""
    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("col_name"), F.col(c).cast("string").alias("col_val")) for c in cols])).alias("p")
    return rows.select(pairs).select("p.*").where("col_val IS NOT NULL").dropDuplicates(["col_name", "col_val"])


class GrowingMap:
    """A code map that only grows: a batch's new values get the codes after those issued, in the order of a key.

    Codes never change once issued.  A batch that runs again after a failure finds its own codes and adds nothing.  A batch
    without new values writes nothing, and more than MOST_FILES files are brought together.
    """

    MOST_FILES = 64

    def __init__(self, spark: SparkSession, cols: Sequence[str], key: str, path: str | None = None):
        self.spark, self.cols, self.key = spark, list(cols), key
        self.path = path or scratch_path(spark, "growing-map")
        if not self._versions():
            spark.createDataFrame([], recode.MAP_SCHEMA).write.parquet(f"{self.path}/v0")

    def _fs(self, path: str):  # noqa: ANN202
        where = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(self.spark._jsc.hadoopConfiguration()), where

    def _versions(self) -> list[int]:
        """Folders that were written to their end, oldest first; the last one counts."""
        fs, where = self._fs(self.path)
        names = [s.getPath().getName() for s in fs.listStatus(where)] if fs.exists(where) else []
        return sorted(int(n[1:]) for n in names if n[:1] == "v" and n[1:].isdigit() and fs.exists(self._fs(f"{self.path}/{n}/_SUCCESS")[1]))

    def _now(self) -> str:
        return f"{self.path}/v{self._versions()[-1]}"

    def codes(self) -> DataFrame:
        return self.spark.read.schema(recode.MAP_SCHEMA).parquet(self._now())

    def _compact(self) -> None:
        """Many small files become few in a new folder; the old one goes when the new one is whole."""
        fs, where = self._fs(self._now())
        if len(fs.listStatus(where)) <= self.MOST_FILES:
            return
        old = self._versions()
        codes = self.codes()
        codes.coalesce(-(-max(1, codes.count()) // recode.MOST_BROADCAST)).write.mode("overwrite").parquet(f"{self.path}/v{old[-1] + 1}")
        for v in old:
            gone, where = self._fs(f"{self.path}/v{v}")
            gone.delete(where, True)

    def extend(self, batch: DataFrame, batch_id: int = 0) -> None:
        """The work of one micro-batch, for foreachBatch."""
        known = self.codes()
        last = known.groupBy("col_name").agg(F.max("code").alias("last"))
        fresh = recode.domains(batch, self.cols, key=self.key).join(known, ["col_name", "col_val"], "left_anti")
        turn = F.row_number().over(Window.partitionBy("col_name").orderBy("first_key", "col_val"))
        fresh = fresh.join(F.broadcast(last), "col_name", "left").select("col_name", "col_val", (turn + F.coalesce("last", F.lit(0))).cast("long").alias("code"))
        rows = recode.settle(fresh)
        if not rows.isEmpty():
            rows.coalesce(1).write.mode("append").parquet(self._now())
            self._compact()

    def follow(self, stream: DataFrame) -> None:
        run = stream.writeStream.foreachBatch(self.extend).option("checkpointLocation", scratch_path(self.spark, "growing-checkpoint")).trigger(availableNow=True).start()
        run.awaitTermination()


def recode_stream(rows: DataFrame, code_map: DataFrame, cols: Sequence[str], unseen: str = "drop") -> DataFrame:
    """A stream recoded with a static map; the policies for unseen values are those of batch recoding."""
    return recode.apply_codes(rows, code_map, cols, unseen, strategy="broadcast")


def split_late(spark: SparkSession, rows: DataFrame, late: str = "10 minutes") -> tuple[DataFrame, DataFrame]:
    """(on time, late) rows of a batch in arrival order of event_id: late is more than ``late`` behind the newest before it.

    Arrival is one order over the whole batch, so one task sorts it: for micro-batches, not for tables.
    """
    seen = F.max("ts").over(Window.orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1))
    told = rows.withColumn("__late", F.coalesce(F.col("ts") < seen - F.expr(f"INTERVAL {late}"), F.lit(False)))
    return told.where("NOT __late").drop("__late"), told.where("__late").drop("__late")


def paired(left: DataFrame, right: DataFrame, within: str = "10 minutes") -> DataFrame:
    """Stream-stream join: a user's events of two streams no further apart than ``within``; state is bounded by watermarks."""
    a = left.select(F.col("event_id").alias("a_id"), F.col("user_id").alias("a_user"), F.col("ts").alias("a_ts"))
    b = right.select(F.col("event_id").alias("b_id"), F.col("user_id").alias("b_user"), F.col("ts").alias("b_ts"))
    if left.isStreaming:
        a, b = a.withWatermark("a_ts", within), b.withWatermark("b_ts", within)
    near = F.expr(f"b_ts >= a_ts AND b_ts <= a_ts + INTERVAL {within}")
    return a.join(b, (F.col("a_user") == F.col("b_user")) & near).select("a_id", "b_id", "a_user")
