"""Split planning, dealing and matching as pure functions and relations."""

from __future__ import annotations

import uuid
from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources import scratch_path


def plan_splits(n: int, k: int | None = None, m: int | None = None, addresses: Sequence[str] | None = None) -> list[tuple[int, int, int, str]]:
    """(split, producer, rank, location): m splits (n * k unless m is given) in n groups, one a producer.

    Where n does not divide m, groups differ by one at most, the first ones being larger.  m below n is refused: a producer
    without a consumer could not hand on its rows.
    """
    m = n * (k or 1) if m is None else m
    if n < 1 or m < n:
        raise ValueError("every producer needs a split of its own")
    out, split = [], 0
    for p in range(n):
        for rank in range(m // n + (p < m % n)):
            out.append((split, p, rank, addresses[p] if addresses else f"worker-{p}"))
            split += 1
    return out


def match_local(producers: Mapping[int, str], consumers: Mapping[int, str], sizes: Sequence[int]) -> dict[int, list[int]]:
    """The splits of each producer's group, so many each: first those on its own machine, then whatever is left, in order.

    A producer without a known address takes what is left.
    """
    left, groups = sorted(consumers), {p: [] for p in range(len(sizes))}
    for p in sorted(producers):
        own = [s for s in left if consumers[s] == producers[p]][: sizes[p]]
        groups[p], left = own, [s for s in left if s not in own]
    for p, size in enumerate(sizes):
        more = size - len(groups[p])
        groups[p], left = sorted(groups[p] + left[:more]), left[more:]
    return groups


def split_relation(spark: SparkSession, n: int, k: int | None = None, m: int | None = None) -> DataFrame:
    return spark.createDataFrame(plan_splits(n, k, m), "split int, producer int, rank int, location string")


def split_rows(producers: DataFrame, k: int | None = None, m: int | None = None) -> DataFrame:
    """``plan_splits`` for the producers (producer, location; one row each) of a table, numbered in their order.

    Only these few rows meet in one task, to be numbered.
    """
    if m is None and not k:
        k = 1
    told = producers.select("producer", "location", (F.row_number().over(Window.orderBy("producer")) - 1).alias("p"), F.count(F.lit(1)).over(Window.partitionBy()).alias("n"))
    told = told.withColumn("m", F.lit(m).cast("long") if m is not None else F.col("n") * k)
    each = F.floor(F.col("m") / F.col("n"))
    size = F.when(F.col("m") < F.col("n"), F.raise_error(F.lit("every producer needs a split of its own")).cast("long")).otherwise(each + (F.col("p") < F.col("m") % F.col("n")).cast("long"))
    told = told.select("producer", "location", (F.col("p") * each + F.least("p", F.col("m") % F.col("n"))).alias("first"), F.explode(F.sequence(F.lit(0).cast("long"), size - 1)).alias("rank"))
    return told.select((F.col("first") + F.col("rank")).cast("int").alias("split"), F.col("producer").cast("int").alias("producer"), F.col("rank").cast("int").alias("rank"), "location")


def deal(df: DataFrame, n: int, k: int, producer: Column, order: Sequence[Column]) -> DataFrame:
    """Rows with producer, seq and channel added: a producer deals its rows, in ``order``, to its k channels in turn.

    ``seq`` numbers a producer's rows without a task for each producer: the rows are sorted in ranges over all producers, counted
    range by range, and numbered within their range from where the ranges before it end.  Equal rows share no order of their own.
    """
    spark = df.sparkSession
    ranges = int(spark.conf.get("spark.sql.shuffle.partitions"))
    out = df.withColumn("producer", F.pmod(producer.cast("long"), F.lit(n)))
    part = f"part_{uuid.uuid4().hex}"
    sorted_rows = out.repartitionByRange(ranges, "producer", *order).withColumn(part, F.spark_partition_id())
    path = scratch_path(spark, "dealt")
    sorted_rows.write.partitionBy(part).parquet(path)  # written, so that counting and numbering see the same ranges
    placed = spark.read.schema(sorted_rows.schema).parquet(path)
    counts = placed.groupBy("producer", part).agg(F.count(F.lit(1)).alias("rows"))
    before = F.coalesce(F.sum("rows").over(Window.partitionBy("producer").orderBy(part).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    counts = counts.select(F.col("producer").alias("of_producer"), F.col(part).alias("of_part"), before.alias("before"))  # n * ranges rows
    place = F.row_number().over(Window.partitionBy("producer", part).orderBy(*order)) - 1
    numbered = placed.withColumn("seq", place).join(F.broadcast(counts), (F.col("producer") == F.col("of_producer")) & (F.col(part) == F.col("of_part")))
    numbered = numbered.withColumn("seq", (F.col("seq") + F.col("before")).cast("long")).select(*out.columns, "seq")
    return numbered.withColumn("channel", F.col("producer") * k + F.pmod("seq", F.lit(k)))


def channel_stats(dealt: DataFrame) -> DataFrame:
    """(producer, channels, n_rows, least, most): rows by producer and how even its channels are."""
    each = dealt.groupBy("producer", "channel").agg(F.count(F.lit(1)).alias("n"))
    return each.groupBy("producer").agg(F.count(F.lit(1)).alias("channels"), F.sum("n").alias("n_rows"), F.min("n").alias("least"), F.max("n").alias("most"))


def match(producers: DataFrame, splits: DataFrame) -> DataFrame:
    """(producer, address, split, rank): each producer with its consumers."""
    return producers.join(F.broadcast(splits.select("split", "producer", "rank")), "producer").select("producer", "address", "split", "rank")
