"""Tables, file formats and the shared scratch folder."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
_OWN: dict[str, str] = {}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables; columns and filters are pushed to its Parquet files."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_all(spark: SparkSession, sf_dir: str, tables: tuple[str, ...] = TABLES) -> None:
    """Temporary views of the tables under their own names."""
    for name in tables:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the folder that driver and executors share (``spark.checkpoint.dir``; an own one where that is unset)."""
    shared = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not shared:
        if spark.sparkContext.getConf().get("spark.master", "local").split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        app = spark.sparkContext.applicationId
        if app not in _OWN:
            _OWN[app] = tempfile.mkdtemp(prefix="featurebridge-")
            atexit.register(shutil.rmtree, _OWN[app], ignore_errors=True)
        shared = f"file://{_OWN[app]}"
    return f"{shared.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str = "step") -> DataFrame:
    """Write to the shared folder and read back, so that what follows neither recomputes ``df`` nor depends on one executor."""
    path = scratch_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str | None = None, lower: int = 0, upper: int = 0, parts: int = 1, **properties: str) -> DataFrame:
    """A table or ``(SELECT ...) alias`` of an external SQL engine, whose driver must be on the class path.

    With ``column`` (numeric) it is read in ``parts`` ranges side by side; rows outside ``lower`` to ``upper`` go to the outer ones.
    Filters and columns are pushed to the engine.
    """
    if column is None:
        return spark.read.jdbc(url, table, properties=properties)
    return spark.read.jdbc(url, table, column=column, lowerBound=lower, upperBound=upper, numPartitions=parts, properties=properties)


def write_text_rows(df: DataFrame, path: str, sep: str = ",") -> None:
    """The experiment's storage: delimited text, no header."""
    df.write.mode("overwrite").option("sep", sep).option("nullValue", "\\N").csv(path)


def read_text_rows(spark: SparkSession, path: str, schema: T.StructType | str, sep: str = ",") -> DataFrame:
    """Delimited text with a stated schema; nothing is inferred, so nothing is read twice."""
    return spark.read.schema(schema).option("sep", sep).option("nullValue", "\\N").csv(path)


def write_rows(df: DataFrame, path: str, kind: str = "parquet", partition_by: tuple[str, ...] = (), sort_by: tuple[str, ...] = ()) -> None:
    """Parquet, ORC or JSON, partitioned by columns and sorted within files if asked for."""
    if kind not in ("parquet", "orc", "json"):
        raise ValueError(f"unknown format {kind!r}")
    out = df.sortWithinPartitions(*sort_by) if sort_by else df
    writer = out.write.mode("overwrite")
    (writer.partitionBy(*partition_by) if partition_by else writer).format(kind).save(path)


def read_rows(spark: SparkSession, path: str, kind: str = "parquet", schema: T.StructType | None = None) -> DataFrame:
    reader = spark.read.format(kind)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A managed table bucketed and sorted by a join key: later joins on it need no shuffle of this side."""
    df.repartition(buckets, key).write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def write_libsvm(df: DataFrame, path: str, label: str = "label", features: str = "features") -> None:
    """Sparse text for external learners; ``features`` is an ML vector."""
    df.select(label, features).write.mode("overwrite").format("libsvm").save(path)


def read_libsvm(spark: SparkSession, path: str, width: int) -> DataFrame:
    return spark.read.format("libsvm").option("numFeatures", str(width)).load(path)
