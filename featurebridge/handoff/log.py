"""A message log between producer and learner: at-least-once delivery, replay, removal of repeats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

KEY = ["producer", "seq"]


def write_epoch(dealt: DataFrame, path: str, epoch: int) -> None:
    """Append one attempt of some producers' rows; a restarted producer writes its rows again under a higher epoch."""
    dealt.withColumn("epoch", F.lit(epoch)).write.mode("append").partitionBy("epoch").parquet(path)


def read_once(spark: SparkSession, path: str) -> DataFrame:
    """Each (producer, seq) once, from its latest epoch; rows of one position are equal in all epochs, so any will do."""
    log = spark.read.parquet(path)
    rest = [c for c in log.columns if c not in (*KEY, "epoch")]
    latest = log.groupBy(*KEY).agg(F.max_by(F.struct(*rest), "epoch").alias("row"))
    return latest.select(*KEY, "row.*")


def stream_once(spark: SparkSession, path: str, schema: str, checkpoint: str, out: str, time_col: str | None = None, late: str = "1 hour") -> None:
    """Follow the log as a stream until it is read, without repeats, into Parquet files.

    The state holds the positions seen, one (producer, seq) each.  With ``time_col`` it holds those of the last ``late`` only:
    for an endless log whose restarted producers are no further behind than that.
    """
    log = spark.readStream.schema(schema).parquet(path)
    once = log.dropDuplicates(KEY) if time_col is None else log.withWatermark(time_col, late).dropDuplicatesWithinWatermark(KEY)
    run = once.writeStream.option("checkpointLocation", checkpoint).trigger(availableNow=True).format("parquet").option("path", out).start()
    run.awaitTermination()


def encode_messages(dealt: DataFrame) -> DataFrame:
    """(key, value) as a broker takes them: producer:seq, so that a compacted topic keeps one copy, and the row as JSON."""
    return dealt.select(F.concat_ws(":", *KEY).alias("key"), F.to_json(F.struct("*"), {"ignoreNullFields": "false"}).alias("value"))


def decode_messages(messages: DataFrame, schema: str) -> DataFrame:
    """Rows of ``schema`` out of messages, each key once; works on a stream too, where the state then holds the keys."""
    texts = messages.select(F.col("key").cast("string").alias("key"), F.col("value").cast("string").alias("value"))
    return texts.dropDuplicates(["key"]).select(F.from_json("value", schema).alias("row")).select("row.*")


def send_to_broker(dealt: DataFrame, servers: str, topic: str) -> None:
    """Write rows with producer and seq to a Kafka topic; needs Spark's Kafka connector on the class path."""
    encode_messages(dealt).write.format("kafka").option("kafka.bootstrap.servers", servers).option("topic", topic).save()


def read_from_broker(spark: SparkSession, servers: str, topic: str, schema: str, stream: bool = False) -> DataFrame:
    """The rows of a Kafka topic, each once, from its beginning; needs Spark's Kafka connector on the class path."""
    reader = (spark.readStream if stream else spark.read).format("kafka").option("kafka.bootstrap.servers", servers)
    return decode_messages(reader.option("subscribe", topic).option("startingOffsets", "earliest").load(), schema)
