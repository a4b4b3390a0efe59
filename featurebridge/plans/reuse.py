"""Reuse of transformed results and of code maps: tests, predicate translation, rewriting, and a registry."""

from __future__ import annotations

import json
import time
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.transform import FittedTransform, TransformSpec, from_map
from ..sources import scratch_path
from .implication import Predicate, implies
from .normal_form import PrepQuery


@dataclass(frozen=True)
class FullMatch:
    """Predicates left to apply to the cached result, and which cached column gives each output."""

    residual: tuple[Predicate, ...]
    outputs: tuple[tuple[str, str], ...]


def match_full(new: PrepQuery, old: PrepQuery, allow_stronger: bool = True) -> FullMatch | None:
    """Whether ``new`` is a selection and projection of the cached ``old``.

    Same tables, joins and predicates; outputs among the cached ones; further conjuncts only on cached outputs.  With
    ``allow_stronger`` a cached predicate may instead be implied by one of ``new`` that is then applied as a further conjunct.
    """
    if new.tables != old.tables or new.joins != old.joins:
        return None
    extra = new.conjuncts - old.conjuncts
    if missing := old.conjuncts - new.conjuncts:
        if not allow_stronger or not all(any(implies(p, q) for p in extra) for q in missing):
            return None
    by_source = {e: n for n, e in reversed(old.projection)}
    if any(e not in by_source for _, e in new.projection) or any(p.op == "opaque" or p.column not in by_source for p in extra):
        return None
    return FullMatch(tuple(sorted(extra, key=str)), tuple((n, by_source[e]) for n, e in new.projection))


def match_map(new: PrepQuery, old: PrepQuery, categorical: set[str], mapped: set[str]) -> bool:
    """Whether the code map fitted on ``old`` covers ``new``: its rows are then among the old ones.

    Same tables and joins; each old predicate is implied by a new one; the sources of the ``categorical`` outputs are among
    those the map was fitted on (``mapped`` outputs of ``old``).  Further conjuncts and numeric outputs are free.
    """
    if new.tables != old.tables or new.joins != old.joins:
        return False
    if not all(any(implies(p, q) for p in new.conjuncts) for q in old.conjuncts):
        return False
    return {new.sources[c] for c in categorical} <= {old.sources[c] for c in mapped}


def translate(p: Predicate, column: str, code_map: DataFrame) -> list[int]:
    """The codes of the values of ``column`` that satisfy ``p``, by evaluating it over the map's rows of that column."""
    own = code_map.where(F.col("col_name") == column).withColumn(column, F.col("col_val"))
    return [r[0] for r in own.where(Predicate(f"`{column}`", p.op, p.values).sql()).select("code").collect()]


def _coded_test(column: str, spec: TransformSpec, codes: list[int], have: list[str]):  # noqa: ANN202
    kind = spec.codings.get(column, "recode")
    if kind == "recode":
        return F.col(f"`{column}`").isin(codes)
    if kind == "dummy":
        flags = [F.col(f"`{column}_{i}`") == 1 for i in codes if f"{column}_{i}" in have]
        test = F.lit(False)
        for f in flags:
            test = test | f
        return test
    if kind == "array":
        test = F.lit(False)
        for i in codes:
            test = test | (F.get(F.col(f"`{column}`"), i - 1) == 1)
        return test
    raise ValueError(f"predicates on {kind} coding are not translated")


def rewrite_full(cached: DataFrame, match: FullMatch, old: PrepQuery, spec: TransformSpec, code_map: DataFrame) -> DataFrame:
    """The new query's transformed result out of the cached one; the base tables are not read."""
    out, have = cached, cached.columns
    by_source = {e: n for n, e in reversed(old.projection)}
    for p in match.residual:
        name = by_source[p.column]
        if name in spec.codings:
            out = out.where(_coded_test(name, spec, translate(p, name, code_map), have))
        else:
            out = out.where(Predicate(f"`{name}`", p.op, p.values).sql())
    columns = []
    for new_name, name in match.outputs:
        wide = [c for c in have if c == name or (name in spec.codings and c.startswith(f"{name}_") and c[len(name) + 1 :].lstrip("eph").isdigit())]
        columns += [F.col(f"`{c}`").alias(new_name + c[len(name) :]) for c in wide]
    return out.select(*columns)


class Registry:
    """Cached results and maps under one folder, described by JSON rows; kept on shared storage, so it outlives the session.

    Entries whose base files have changed (names, sizes, times) are passed over and can be dropped.
    """

    def __init__(self, spark: SparkSession, location: str | None = None):
        self.spark, self.location = spark, location or scratch_path(spark, "registry")
        self.hits: list[dict] = []

    def _fs(self, path: str):  # noqa: ANN202
        where = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(self.spark._jsc.hadoopConfiguration()), where

    def fingerprint(self, df: DataFrame) -> str:
        """Name, length and time of every file the query reads."""
        parts = []
        for f in sorted(df.inputFiles()):
            fs, where = self._fs(f)
            status = fs.getFileStatus(where)
            parts.append(f"{f}:{status.getLen()}:{status.getModificationTime()}")
        return self.spark.range(1).select(F.sha2(F.lit("\n".join(parts)), 256)).first()[0]

    def rows(self) -> DataFrame:
        schema = "id string, kind string, query string, spec string, location string, fingerprint string, rows long, created double, pinned boolean"
        now = self._versions()
        return self.spark.read.schema(schema).json(f"{self.location}/entries-{now[-1]}") if now else self.spark.createDataFrame([], schema)

    def _versions(self) -> list[int]:
        """The versions of the list of entries that were written to their end, in order; the last one counts."""
        fs, where = self._fs(self.location)
        names = [s.getPath().getName() for s in fs.listStatus(where)] if fs.exists(where) else []
        found = sorted(int(n[8:]) for n in names if n.startswith("entries-"))
        return [v for v in found if fs.exists(self._fs(f"{self.location}/entries-{v}/_SUCCESS")[1])]

    def _add(self, kind: str, q: PrepQuery, spec: TransformSpec, df: DataFrame, mark: str) -> str:
        key = uuid.uuid4().hex
        path = f"{self.location}/{kind}-{key}"
        df.write.parquet(path)
        n = self.spark.read.parquet(path).count()
        row = [(key, kind, q.json(), spec.json(), path, mark, n, time.time(), False)]
        now = self._versions() or [0]
        self.spark.createDataFrame(row, self.rows().schema).coalesce(1).write.mode("append").json(f"{self.location}/entries-{now[-1]}")
        return key

    def store_full(self, q: PrepQuery, fitted: FittedTransform, result: DataFrame, mark: str) -> str:
        """Keep a transformed result, and its map beside it for the translation of predicates."""
        key = self._add("full", q, fitted.spec, result, mark)
        fitted.code_map.write.parquet(f"{self.location}/full-{key}.map")
        return key

    def store_map(self, q: PrepQuery, fitted: FittedTransform, mark: str) -> str:
        return self._add("map", q, fitted.spec, fitted.code_map, mark)

    def list(self) -> DataFrame:
        return self.rows().select("id", "kind", "rows", "created", "pinned", "location")

    def _rewrite(self, keep: DataFrame) -> None:
        """A new version of the list, whole before the old ones go: whatever fails in between, one of them counts."""
        left, old = keep.collect(), self._versions()
        new = f"{self.location}/entries-{old[-1] + 1 if old else 0}"
        self.spark.createDataFrame(left, keep.schema).coalesce(1).write.mode("overwrite").json(new)
        for v in old:
            fs, where = self._fs(f"{self.location}/entries-{v}")
            fs.delete(where, True)

    def pin(self, key: str) -> None:
        self._rewrite(self.rows().withColumn("pinned", F.col("pinned") | (F.col("id") == key)))

    def drop(self, key: str) -> None:
        """Remove an entry and its files; a pinned one is kept and raises."""
        for r in self.rows().where(F.col("id") == key).collect():
            if r.pinned:
                raise ValueError(f"{key} is pinned")
            for path in (r.location, f"{r.location}.map"):
                fs, where = self._fs(path)
                fs.delete(where, True)
        self._rewrite(self.rows().where(F.col("id") != key))

    def choose(self, q: PrepQuery, spec: TransformSpec, mark: str) -> tuple[str, dict] | None:
        """The best entry for a query: a full result before a map, of each the one with the fewest rows."""
        best = None
        for r in self.rows().where(F.col("fingerprint") == mark).orderBy("rows", "created").collect():
            old, told = PrepQuery.of_json(r.query), json.loads(r.spec)
            old_spec = TransformSpec(**told)
            if r.kind == "full" and (m := match_full(q, old)) is not None:
                by_source = {e: n for n, e in old.projection}
                same = all(old_spec.codings.get(by_source[e]) == spec.codings.get(n) for n, e in q.projection) and old_spec.order == spec.order and old_spec.unseen == spec.unseen
                open_codes = all(old_spec.codings.get(by_source[p.column], "recode") in ("recode", "dummy", "array") for p in m.residual)
                if same and open_codes:
                    return "full", {"id": r.id, "location": r.location, "match": m, "query": old, "spec": old_spec}
            if best is None and r.kind == "map" and old_spec.order == spec.order and match_map(q, old, set(spec.columns), set(old_spec.columns)):
                best = "map", {"id": r.id, "location": r.location, "query": old, "spec": old_spec}
        return best

    def read_map(self, path: str) -> DataFrame:
        return self.spark.read.parquet(path)


def transform_with_map(code_map: DataFrame, q: PrepQuery, old: PrepQuery, spec: TransformSpec) -> FittedTransform:
    """A transform for ``q`` on a map fitted under the column names of ``old``."""
    by_source = {e: n for n, e in reversed(old.projection)}
    names = {by_source[q.sources[c]]: c for c in spec.columns}
    renamed = code_map.where(F.col("col_name").isin(list(names)))
    for a, b in names.items():
        renamed = renamed.withColumn("col_name", F.when(F.col("col_name") == a, F.lit(b)).otherwise(F.col("col_name"))) if a != b else renamed
    return from_map(renamed, spec)
