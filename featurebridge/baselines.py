"""The ways of connecting preparation and learner that are compared: staged files, in-engine, streamed; and reuse modes."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from . import handoff, learn, metrics
from .handoff.channels import HandoffSpec
from .operators.transform import TransformSpec, fit
from .plans import pipeline, reuse
from .sources import read_text_rows, scratch_path, write_text_rows


def _input(rows: DataFrame) -> DataFrame:
    """What the learner does first: read its input into memory."""
    rows = handoff.memory(rows)
    rows.count()
    return rows


def staged_files(spark: SparkSession, sql: str, spec: TransformSpec) -> tuple[DataFrame, metrics.Stages]:
    """Query to files, a separate tool encodes files to files, the learner reads files: two hops over shared storage."""
    cost, a, b = metrics.Stages(), scratch_path(spark, "prepared"), scratch_path(spark, "encoded")
    prep = spark.sql(sql)
    cost.run("prep", lambda: write_text_rows(prep, a))
    back = read_text_rows(spark, a, prep.schema)
    made = {}

    def encode() -> None:
        made["df"] = fit(back, spec).apply(back)
        write_text_rows(made["df"], b)

    cost.run("trsfm", encode)
    out = cost.run("input", lambda: _input(read_text_rows(spark, b, made["df"].schema)))
    cost.staged_bytes, cost.hops = metrics.bytes_under(spark, a) + metrics.bytes_under(spark, b), 2
    return out, cost


def in_engine_files(spark: SparkSession, sql: str, spec: TransformSpec) -> tuple[DataFrame, metrics.Stages]:
    """Query and encoding in one plan, handed over by one file write and read."""
    cost, a = metrics.Stages(), scratch_path(spark, "encoded")
    made = {}

    def prepare() -> None:
        made["df"] = pipeline.build(spark, sql, spec).df
        write_text_rows(made["df"], a)

    cost.run("prep+trsfm", prepare)
    out = cost.run("input", lambda: _input(read_text_rows(spark, a, made["df"].schema)))
    cost.staged_bytes, cost.hops = metrics.bytes_under(spark, a), 1
    return out, cost


def streamed(spark: SparkSession, sql: str, spec: TransformSpec, channels: HandoffSpec | None = None, fused: bool = False) -> tuple[DataFrame, metrics.Stages]:
    """Query and encoding in one plan whose rows go over parallel channels to the learner's memory; nothing is staged.

    ``channels`` defaults to the widest shape that fits the free slots.  ``fused`` is the form without a transfer, where the
    learner's job runs the plan itself.
    """
    cost = metrics.Stages()

    def all_of_it() -> DataFrame:
        if fused:
            return _input(handoff.fused(pipeline.build(spark, sql, spec).df))
        return pipeline.build(spark, sql, spec, handoff=channels or HandoffSpec.fitting(spark)).df

    return cost.run("prep+trsfm+input", all_of_it), cost


def reuse_modes(spark: SparkSession, first: str, then: str, spec: TransformSpec, then_spec: TransformSpec | None = None, channels: HandoffSpec | None = None, fused: bool = False) -> dict[str, tuple[DataFrame, metrics.Stages, tuple[str, ...]]]:
    """``then`` without reuse, with the map and with the full result of ``first``; storing is not part of the time.

    In all modes the rows go over channels, as in ``streamed``; with ``fused`` the learner's job runs the plan itself.
    """
    out, then_spec = {}, then_spec or spec
    for mode in ("none", "map", "full"):
        registry, cost = None, metrics.Stages()
        if mode != "none":
            registry = reuse.Registry(spark)
            pipeline.build(spark, first, spec, registry, keep=mode)

        def run(registry: reuse.Registry | None = registry) -> tuple[DataFrame, tuple[str, ...]]:
            p = pipeline.build(spark, then, then_spec, registry, handoff=None if fused else channels or HandoffSpec.fitting(spark))
            return _input(p.df) if fused else p.df, p.steps

        df, steps = cost.run("prep+trsfm+input", run)
        out[mode] = (df, cost, steps)
    return out


def training_run(spark: SparkSession, sql: str, spec: TransformSpec, learner: str = "svm_sgd", **args: object) -> tuple[DataFrame, metrics.Stages]:
    """The learner's whole run on staged rows: reading its input from files into memory, then training."""
    cost, a = metrics.Stages(), scratch_path(spark, "encoded")
    made = pipeline.build(spark, sql, spec).df
    write_text_rows(made, a)
    rows = cost.run("input", lambda: _input(read_text_rows(spark, a, made.schema)))
    out = cost.run("train", lambda: learn.run(learner, rows, **args))
    rows.unpersist()
    return out, cost


#: Bytes of a prepared result that the single-node baseline takes at most: it is one process by definition.
MOST_SINGLE_NODE_BYTES = 1 << 30


def single_node(spark: SparkSession, sql: str, spec: TransformSpec) -> tuple[DataFrame, metrics.Stages]:
    """Baseline: results copied to one machine, encoded there by sequential functions, and copied back.

    The one machine is one task's process, which goes through its copy twice, batch by batch, and holds the domains only; the
    driver gets these.  Recode and dummy coding only.  Results of over MOST_SINGLE_NODE_BYTES are refused.
    """
    import pandas as pd

    if not set(spec.codings.values()) <= {"recode", "dummy"}:
        raise ValueError("the sequential functions recode and dummy code")
    cost, a, copy, coded, b = metrics.Stages(), *(scratch_path(spark, x) for x in ("prepared", "copied", "coded", "encoded"))
    prep = spark.sql(sql)
    cost.run("prep", lambda: write_text_rows(prep, a))
    if (size := metrics.bytes_under(spark, a)) > MOST_SINGLE_NODE_BYTES:
        raise ValueError(f"{size} bytes are too many for one process")
    cost.run("copy", lambda: write_text_rows(read_text_rows(spark, a, prep.schema).coalesce(1), copy))
    rows = read_text_rows(spark, copy, prep.schema).coalesce(1)
    coding = {c: spec.codings[c] for c in rows.columns if c in spec.codings}

    def domains(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen: dict[str, set] = {c: set() for c in coding}
        for batch in batches:
            for c, values in seen.items():
                values.update(batch[c].dropna().unique().tolist())
        yield pd.DataFrame({c: [sorted(values)] for c, values in seen.items()})

    def encode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            out = []
            for c in batch.columns:
                if c not in coding:
                    out.append(batch[c])
                    continue
                codes = pd.Series(index[c].get_indexer(batch[c]) + 1, batch.index, name=c)
                out += [codes.astype("int64")] if coding[c] == "recode" else [(codes == k).astype("int32").rename(f"{c}_{k}") for k in range(1, len(index[c]) + 1)]
            yield pd.concat(out, axis=1)[batch[list(coding)].notna().all(axis=1)]

    index = {}

    def transform() -> DataFrame:
        found = rows.mapInPandas(domains, T.StructType([T.StructField(c, T.ArrayType(rows.schema[c].dataType)) for c in coding])).collect() if coding else []
        index.update({c: pd.Index(sorted({v for r in found for v in r[c]})) for c in coding})
        fields = []
        for f in rows.schema:
            kind = coding.get(f.name)
            fields += [f] if kind is None else [T.StructField(f.name, T.LongType())] if kind == "recode" else [T.StructField(f"{f.name}_{k}", T.IntegerType()) for k in range(1, len(index[f.name]) + 1)]
        made = rows.mapInPandas(encode, T.StructType(fields))
        write_text_rows(made, coded)
        return made

    schema = cost.run("trsfm", transform).schema
    cost.run("copy back", lambda: write_text_rows(read_text_rows(spark, coded, schema), b))
    out = cost.run("input", lambda: _input(read_text_rows(spark, b, schema)))
    cost.staged_bytes, cost.hops = size + metrics.bytes_under(spark, b), 4
    return out, cost
