"""A custom sink and source: Arrow files that other learners read without Spark, written side by side and committed together."""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceArrowWriter, DataSourceReader, InputPartition, WriterCommitMessage
from pyspark.sql.types import StructType


@dataclass
class Written(WriterCommitMessage):
    """A task's file and its rows."""

    name: str
    rows: int


def _store(path: str) -> tuple[fs.FileSystem, str]:
    return fs.FileSystem.from_uri(path if "://" in path else path.replace("file:", "file://", 1) if path.startswith("file:") else f"file://{path}")


class ArrowWriter(DataSourceArrowWriter):
    """Each task writes a file of its own; the list that commit writes names those of the attempts that count."""

    def __init__(self, path: str):
        self.path = path

    def write(self, batches: Iterator[pa.RecordBatch]) -> Written:
        store, root = _store(self.path)
        store.create_dir(root)
        name, rows, out = f"part-{uuid.uuid4().hex}.arrow", 0, None
        with store.open_output_stream(f"{root}/{name}") as stream:
            for batch in batches:
                out = out or pa.ipc.new_stream(stream, batch.schema)
                out.write_batch(batch)
                rows += batch.num_rows
            if out:
                out.close()
        return Written(name, rows)

    def commit(self, messages: list[Written | None]) -> None:
        store, root = _store(self.path)
        store.create_dir(root)
        told = {m.name: m.rows for m in messages if m}
        with store.open_output_stream(f"{root}/_files.new") as stream:
            stream.write(json.dumps(told).encode())
        store.move(f"{root}/_files.new", f"{root}/_files")

    def abort(self, messages: list[Written | None]) -> None:
        store, root = _store(self.path)
        for m in messages:
            if m:
                store.delete_file(f"{root}/{m.name}")


class ArrowReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        store, root = _store(self.path)
        with store.open_input_stream(f"{root}/_files") as stream:
            told = json.loads(stream.read())
        return [InputPartition(name) for name, rows in sorted(told.items()) if rows] or [InputPartition(None)]

    def read(self, partition: InputPartition) -> Iterator[pa.RecordBatch]:
        if partition.value is None:
            return
        store, root = _store(self.path)
        with store.open_input_stream(f"{root}/{partition.value}") as stream:
            yield from pa.ipc.open_stream(stream)


class ArrowSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "featurebridge_arrow"

    def schema(self) -> str:
        return self.options["schema"]

    def reader(self, schema: StructType) -> DataSourceReader:
        return ArrowReader(self.options["path"])

    def writer(self, schema: StructType, overwrite: bool) -> DataSourceArrowWriter:
        return ArrowWriter(self.options["path"])


def write_arrow(df: DataFrame, path: str) -> None:
    """``df`` as Arrow stream files under a new ``path`` that all executors share; its schema goes beside them."""
    spark = df.sparkSession
    spark.dataSource.register(ArrowSource)
    df.write.format(ArrowSource.name()).mode("append").option("path", path).save()
    spark.createDataFrame([(", ".join(f"`{c}` {t}" for c, t in df.dtypes),)], "ddl string").coalesce(1).write.text(f"{path}/_schema")


def read_arrow(spark: SparkSession, path: str) -> DataFrame:
    spark.dataSource.register(ArrowSource)
    ddl = spark.read.text(f"{path}/_schema").first()[0]
    return spark.read.format(ArrowSource.name()).option("path", path).option("schema", ddl).load()
