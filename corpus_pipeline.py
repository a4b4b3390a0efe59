"""The corpus pipeline: five stages from raw documents to packed sequences, each over all that the one before it kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from featurebridge.llm.common import materialise
from featurebridge.llm.decontaminate import drop_contaminated
from featurebridge.llm.exact_dedup import drop_exact
from featurebridge.llm.jaccard import keep_one
from featurebridge.llm.packing import RESULT, default_vocabulary, pack_documents
from featurebridge.llm.quality import THRESHOLD, keep_quality


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier marks 0 (a score under the operator's THRESHOLD) go.

    Each row is judged by its own text, null as empty, whatever its id; without labels of both classes all rows stay.
    """
    return keep_quality(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), THRESHOLD)


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the row with the largest doc_id stays.

    Null texts equal empty ones; a null id ranks below all others; of rows that repeat id and text one stays.
    """
    return drop_exact(docs)


def near_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by a Jaccard similarity of 0.8 over 5-word shingles the one with the smallest doc_id stays.

    Rows without words or without an id all stay; a row that only shares its id with a copy stays too.
    """
    return keep_one(docs, 5, 80, 100)


def benchmark_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a copy of a benchmark item go.

    Each row is judged by its own text, whatever its id; null and empty texts hold nothing, null and empty items are nowhere.
    """
    return drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """What is left, packed into sequences of at most 2048 tokens; one row a piece.

    Null and empty texts are one end token; rows that repeat are packed each; an empty table gives no rows.
    """
    return pack_documents(docs, default_vocabulary()).select(*RESULT)


STAGES = [
    ("quality classifier", quality_stage),
    ("exact dedup", exact_stage),
    ("n-gram Jaccard join", near_stage),
    ("benchmark decontamination", benchmark_stage),
    ("best-fit packing", packing_stage),
]

#: No SQL can express the trained classifier; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``, every one but the last written to the shared folder before the next reads it.

    The stages keep all columns of ``documents``, whatever their names.
    """
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
