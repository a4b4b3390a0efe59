"""Exact deduplication against a persistent digest index, in DataFrame and SQL functions only.

The index is a Parquet table bucketed and sorted by digest.  A batch is first reduced to one row per digest and id, then to one
per digest (map-side combined, so a text held by a third of all rows never meets in one task); a sort-merge anti-join against
the index keeps the digests not seen before, and those are appended.  The index side is read in bucket order: it is never
shuffled, and decisions come from the rows of the batch's digests alone.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Steps, drop_rows, each_copy, new_path, remove_path


class DigestIndex:
    """Digests of all texts kept so far: (digest, keep_id, group_size), CLUSTERED BY digest SORTED BY digest.

    The number of buckets is kept with the files.  Opening a location that holds an index continues it with that number;
    asking for another one raises.  The table is in the catalog only while it is used.
    """

    def __init__(self, spark: SparkSession, location: str | None = None, buckets: int | None = None):
        self.spark, self.location = spark, location or new_path(spark, "digest-index")
        try:
            held = None if location is None else spark.read.parquet(f"{self.location}/_about").first().buckets
        except AnalysisException:
            held = None
        if held is not None and buckets is not None and held != buckets:
            raise ValueError(f"the index at {self.location} has {held} buckets, not {buckets}")
        self.buckets = held or buckets or max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))
        if held is None:
            spark.range(1).select(F.lit(self.buckets).alias("buckets")).coalesce(1).write.parquet(f"{self.location}/_about")

    @contextmanager
    def table(self) -> Iterator[str]:
        """The name of the bucketed table, for sort-merge joins by digest that end before the block does."""
        name, where = f"digest_index_{uuid.uuid4().hex}", self.location.replace("'", "\\'")
        self.spark.sql(
            f"CREATE TABLE {name} (digest STRING, keep_id BIGINT, group_size BIGINT) USING parquet "
            f"CLUSTERED BY (digest) SORTED BY (digest) INTO {self.buckets} BUCKETS LOCATION '{where}'"
        )
        try:
            yield name
        finally:
            self.spark.sql(f"DROP TABLE IF EXISTS {name}")  # the files are of an external table and stay

    @contextmanager
    def _alone(self) -> Iterator[None]:
        """One writer at a time: a file that only one can create stands while digests are looked up and appended."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.location}/_writing")
        if not path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).createNewFile(path):
            raise RuntimeError(f"another writer appends to the index; if none does, remove {path.toString()}")
        try:
            yield
        finally:
            remove_path(self.spark, path.toString())

    def ingest(self, batch: DataFrame) -> DataFrame:
        """Append the digests of ``batch`` (digest, keep_id, group_size; one row each) that the index lacks.

        Returns the index's rows of the batch's digests, old and new, written to the shared folder.
        """
        told = Steps(self.spark)
        with self._alone(), self.table() as name:
            rows = self.spark.table(name)
            seen = told.write(rows.join(batch.select("digest").hint("merge"), "digest", "left_semi"), "digests-seen")
            fresh = told.write(batch.join(rows.select("digest").hint("merge"), "digest", "left_anti").select("digest", "keep_id", "group_size"), "digests-new")
            fresh.repartition(self.buckets, "digest").write.insertInto(name)
        return seen.unionByName(fresh)

    def rows(self) -> DataFrame:
        """The index read by its files, without buckets."""
        return self.spark.read.schema("digest string, keep_id long, group_size long").parquet(self.location)


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, digest): SHA-256 in hex of the UTF-8 text; a null text counts as empty."""
    return docs.select(F.col(f"`{id_col}`").cast("long").alias("doc_id"), F.sha2(F.coalesce(F.col(f"`{text_col}`"), F.lit("")), 256).alias("digest"))


def _decided(docs: DataFrame, id_col: str, text_col: str, index: DigestIndex | None) -> DataFrame:
    """(digest, doc_id, copies, keep_id, group_size): one row for each id and text of ``docs``, after the index took them in."""
    steps = Steps(docs.sparkSession)
    rows = steps.write(digests(docs, id_col, text_col).groupBy("digest", "doc_id").agg(F.count(F.lit(1)).alias("copies")), "text-digests")
    batch = Steps(docs.sparkSession)
    same = batch.write(rows.groupBy("digest").agg(F.max("doc_id").alias("keep_id"), F.sum("copies").alias("group_size")), "digest-groups")
    told = (index or DigestIndex(docs.sparkSession)).ingest(same)
    batch.drop()
    return rows.join(told, "digest")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", index: DigestIndex | None = None) -> DataFrame:
    """Ingest ``docs`` into ``index`` (a new one by default) and decide for every row whether it stays.

    Returns doc_id, keep_id, group_size, kept, text_sha256, one row for each of ``docs``.  Of equal texts within a batch the
    largest id stays; a text the index held before keeps its earlier id, and ``group_size`` is that of the batch which first
    brought it (taking the same batch in again so gives the same answer).  Null texts equal the empty text.  A null id ranks
    below all ids: it stays only if no row of its text has one.  Of rows that repeat both id and text one is kept at most; rows
    that repeat an id with another text are judged by their own text.  An empty table gives no rows; other columns are ignored,
    whatever their names.
    """
    told = each_copy(_decided(docs, id_col, text_col, index))
    kept = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("copy") == 1)
    return told.select("doc_id", "keep_id", "group_size", kept.alias("kept"), F.col("digest").alias("text_sha256"))


def drop_exact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", index: DigestIndex | None = None) -> DataFrame:
    """``docs`` with one row of each text, decided as in ``exact_dedup``; all columns stay as they are, an empty table empty."""
    told = Steps(docs.sparkSession).write(_decided(docs, id_col, text_col, index), "decided-rows")
    key = F.unhex(F.substring("digest", 1, 32)).alias("key")
    stays = F.col("doc_id").eqNullSafe(F.col("keep_id"))
    return drop_rows(docs, told.where(~stays).select("doc_id", key), told.where(stays & (F.col("copies") > 1)).select("doc_id", key), id_col, text_col)


def op10_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every row of ``documents`` judged by ``exact_dedup`` against a new index; null and repeated values as told there."""
    return exact_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))


OP10_SQL = """
SELECT doc_id,
       max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
       count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents
"""
