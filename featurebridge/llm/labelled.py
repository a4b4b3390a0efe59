"""Bounded samples of labelled texts, and who is held out of them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def remainder(id_col: Column, folds: int) -> Column:
    """CRC-32 of the id's text modulo ``folds``; a null id counts as the empty text."""
    return F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")) % folds


#: Bytes of training texts that reach the driver at most.
MOST_TRAINING_BYTES = 256 << 20


def training_texts(docs: DataFrame, labels: DataFrame, label: str, folds: int, held_out: int, most: int, most_bytes: int = MOST_TRAINING_BYTES) -> DataFrame:
    """doc_id, label (0 or 1), text of at most ``most`` labelled documents outside the held-out fold, one row an id.

    They are those with the smallest hashes of their ids, so a larger table gives another sample of the same size; in that order
    texts are taken while they number at most ``most_bytes`` bytes together, and one that goes beyond is passed over.  Labels
    that are null or not 0 or 1 and null ids are left out; of repeated labels the larger counts, of texts that repeat an id the
    smallest.  The sample side of the joins has ``most`` rows.
    """
    known = labels.select(F.col("doc_id").cast("long").alias("__id"), F.col(label).cast("int").alias("label"))
    known = known.where((remainder(F.col("__id"), folds) != held_out) & F.col("label").isin(0, 1) & F.col("__id").isNotNull())
    known = known.groupBy("__id").agg(F.max("label").alias("label")).withColumn("rank", F.xxhash64("__id")).orderBy("rank", "__id").limit(most)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    sizes = texts.join(F.broadcast(known), F.col("doc_id") == F.col("__id")).groupBy("doc_id", "label", "rank").agg(F.max(F.octet_length("text")).alias("size"))
    taken, total = [], 0
    for r in sorted(sizes.collect(), key=lambda r: (r["rank"], r["doc_id"])):  # ``most`` rows
        if total + r["size"] <= most_bytes:
            taken.append((r["doc_id"], r["label"]))
            total += r["size"]
    taken = docs.sparkSession.createDataFrame(taken, "__id long, label int")
    return texts.join(F.broadcast(taken), F.col("doc_id") == F.col("__id")).groupBy("doc_id", "label").agg(F.min("text").alias("text"))
