"""Recoding of categorical columns: domains in one scan, code assignment, lookup of codes."""

from __future__ import annotations

from collections.abc import Iterator, Mapping, Sequence

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources import materialise

MAP_SCHEMA = "col_name string, col_val string, code long"
#: Rows of a code map up to which it becomes a literal of the plan, is collected, and is broadcast.
MOST_LITERAL, MOST_COLLECTED, MOST_BROADCAST = 256, 100_000, 1_000_000


def _text(c: str) -> Column:
    return F.col(f"`{c}`").cast("string")


def domains(df: DataFrame, cols: Sequence[str], how: str = "unpivot", counts: bool = False, nulls: bool = False, key: str | None = None) -> DataFrame:
    """(col_name, col_val) of all distinct values of ``cols``, in one scan that reads only them.

    how: ``unpivot`` (an array of pairs, exploded), ``stack`` (DataFrame.unpivot), ``arrow`` (distinct values of each
    partition, then of all), ``udtf`` (the same as a table function), ``sets`` (one set a column, for small domains).
    ``counts`` adds n, ``key`` adds the smallest value of that column as first_key; ``nulls`` keeps NULL as a value.
    """
    if counts or key is not None:
        how = "unpivot"
    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("col_name"), _text(c).alias("col_val")) for c in cols])).alias("p")
    if how == "unpivot":
        extra = [F.col(f"`{key}`").alias("__key")] if key is not None else []
        long = df.select(pairs, *extra).select("p.*", *(["__key"] if key is not None else []))
        long = long if nulls else long.where("col_val IS NOT NULL")
        if counts or key is not None:
            aggs = ([F.count(F.lit(1)).alias("n")] if counts else []) + ([F.min("__key").alias("first_key")] if key is not None else [])
            return long.groupBy("col_name", "col_val").agg(*aggs)
        return long.distinct()
    narrow = df.select(*[_text(c).alias(c) for c in cols])
    if how == "stack":
        long = narrow.unpivot([], list(cols), "col_name", "col_val")
    elif how == "sets":
        sets = narrow.agg(*[F.collect_set(f"`{c}`").alias(c) for c in cols], *[F.max(F.col(f"`{c}`").isNull()).alias(f"__{c}") for c in cols])
        full = [F.struct(F.lit(c).alias("col_name"), F.when(F.col(f"`__{c}`"), F.array_append(F.col(f"`{c}`"), F.lit(None))).otherwise(F.col(f"`{c}`")).alias("vals")) for c in cols]
        return _wanted(sets.select(F.explode(F.array(*full)).alias("s")).select("s.col_name", F.explode("s.vals").alias("col_val")), nulls)
    elif how == "arrow":
        long = narrow.mapInArrow(_local_domain, "col_name string, col_val string")
    elif how == "udtf":
        from ..functions import register_table_functions

        register_table_functions(df.sparkSession)
        narrow.createOrReplaceTempView("__domain_rows")
        whole = narrow.select(F.to_json(F.struct(*[F.col(f"`{c}`") for c in cols]), {"ignoreNullFields": "false"}).alias("row"))
        whole.createOrReplaceTempView("__domain_rows")
        long = df.sparkSession.sql("SELECT col_name, col_val FROM local_domain(TABLE(__domain_rows))")
    else:
        raise ValueError(f"unknown way {how!r}")
    return _wanted(long, nulls).distinct()


def _wanted(long: DataFrame, nulls: bool) -> DataFrame:
    return long if nulls else long.where("col_val IS NOT NULL")


def _local_domain(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    seen: set[tuple[str, str | None]] = set()
    for batch in batches:
        for name, column in zip(batch.schema.names, batch.columns, strict=True):
            new = [(name, v) for v in pc.unique(column).to_pylist() if (name, v) not in seen]
            seen.update(new)
            if new:
                yield pa.record_batch([pa.array([k for k, _ in new], pa.string()), pa.array([v for _, v in new], pa.string())], names=["col_name", "col_val"])


def cardinalities(code_map: DataFrame) -> dict[str, int]:
    """Distinct values by column: what dummy coding needs of the map, and all of it that the driver gets."""
    return {r[0]: r[1] for r in code_map.groupBy("col_name").agg(F.max("code")).collect()}


def estimate_cardinality(df: DataFrame, cols: Sequence[str], rsd: float = 0.02) -> DataFrame:
    """(col_name, estimate) in one scan by HyperLogLog, to choose a strategy before the map exists."""
    row = df.agg(*[F.approx_count_distinct(f"`{c}`", rsd).alias(c) for c in cols])
    return row.select(F.explode(F.array(*[F.struct(F.lit(c).alias("col_name"), F.col(f"`{c}`").alias("estimate")) for c in cols])).alias("s")).select("s.*")


def dictionary_limits() -> tuple[str, ...]:
    """Why the codes of a file format's dictionary encoding don't serve as recoding codes, and a code map is made instead."""
    return (
        "a reader does not show them: values are decoded before a query sees them",
        "they belong to one column chunk: the same value has other codes in other chunks, and a chunk may fall back to plain values",
        "they need not be consecutive for the rows that a filter leaves, while learners and dummy coding want 1 to K",
    )


def _order_columns(order: str) -> list[Column]:
    by = {"value": [F.col("col_val").asc_nulls_last()], "frequency": [F.col("n").desc(), F.col("col_val").asc_nulls_last()], "first_seen": [F.col("first_key"), F.col("col_val").asc_nulls_last()]}
    if order not in by:
        raise ValueError(f"unknown order {order!r}")
    return by[order]


def assign_codes(found: DataFrame, order: str | Mapping[str, Sequence[str]] = "value", scalable: bool = False) -> DataFrame:
    """(col_name, col_val, code): codes 1..K for each column.

    order: ``value`` (binary string order), ``frequency`` (most frequent first, ties by value; needs n), ``first_seen`` (needs
    first_key), or the values in order by column.  NULL, if it is a value, comes last.  ``scalable`` numbers range partitions
    side by side and adds the counts of those before, where one column's values are too many for one task.
    """
    if isinstance(order, Mapping):
        given = [(c, str(v), k + 1) for c, vs in order.items() for k, v in enumerate(vs)]
        listed = found.sparkSession.createDataFrame(given, MAP_SCHEMA)
        return found.select("col_name", "col_val").join(F.broadcast(listed), ["col_name", "col_val"]).select("col_name", "col_val", "code")
    by = _order_columns(order)
    if scalable:
        return _numbered_by_range(found, by)
    return found.select("col_name", "col_val", F.row_number().over(Window.partitionBy("col_name").orderBy(*by)).cast("long").alias("code"))


def _numbered_by_range(found: DataFrame, by: Sequence[Column]) -> DataFrame:
    """Range partitions are written once with their numbers; the counts before each (one row a partition and column) are joined."""
    dealt = found.repartitionByRange("col_name", *by).withColumn("__part", F.spark_partition_id())
    within = Window.partitionBy("__part", "col_name").orderBy(*by)
    dealt = materialise(dealt.select("col_name", "col_val", "__part", F.row_number().over(within).cast("long").alias("__n")), "numbered")
    before = Window.partitionBy("col_name").orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = dealt.groupBy("col_name", "__part").agg(F.max("__n").alias("__size"))
    starts = sizes.select("col_name", "__part", F.coalesce(F.sum("__size").over(before), F.lit(0)).alias("__before"))
    return dealt.join(F.broadcast(starts), ["col_name", "__part"]).select("col_name", "col_val", (F.col("__n") + F.col("__before")).alias("code"))


def fit_map(df: DataFrame, cols: Sequence[str], order: str | Mapping[str, Sequence[str]] = "value", key: str | None = None, nulls: bool = False, how: str = "unpivot", scalable: bool | None = None) -> DataFrame:
    """Pass 1: the code map, materialised, so that pass 2 does not run pass 1 again for each column.

    Domains of at most MOST_COLLECTED values together are collected once and numbered on the driver; the map is then a local
    relation.  Larger ones are written to the shared folder and numbered side by side (``scalable`` True or False forces the
    way), and the map is a file there.
    """
    if order == "first_seen" and key is None:
        raise ValueError("first_seen order needs a key column")
    found = domains(df, cols, how, counts=order == "frequency", nulls=nulls, key=key if order == "first_seen" else None)
    if scalable is not None or isinstance(order, Mapping):
        return settle(assign_codes(found, order, bool(scalable)))
    _order_columns(order)
    few = found.limit(MOST_COLLECTED + 1).collect()
    if len(few) > MOST_COLLECTED:
        return materialise(assign_codes(materialise(found, "domains"), order, scalable=True), "code-map")
    last = lambda r: (r.col_val is None, (r.col_val or "").encode())
    rank = {"value": last, "frequency": lambda r: (-r.n, last(r)), "first_seen": lambda r: (r.first_key, last(r))}[order]
    rows = [(c, r.col_val, k) for c in dict.fromkeys(cols) for k, r in enumerate(sorted((r for r in few if r.col_name == c), key=rank), 1)]
    return df.sparkSession.createDataFrame(sorted(rows, key=lambda r: (r[0], r[2])), MAP_SCHEMA)


def settle(code_map: DataFrame) -> DataFrame:
    spark = code_map.sparkSession
    few = code_map.limit(MOST_COLLECTED + 1).collect()
    if len(few) <= MOST_COLLECTED:
        return spark.createDataFrame(sorted(((r.col_name, r.col_val, r.code) for r in few), key=lambda r: (r[0], r[2])), MAP_SCHEMA)
    return materialise(code_map, "code-map")


def apply_codes(df: DataFrame, code_map: DataFrame, cols: Sequence[str], unseen: str = "drop", strategy: str = "auto", null_category: bool = False, suffix: str = "") -> DataFrame:
    """Pass 2: each of ``cols`` replaced, in its place, by its code.

    unseen (values and NULLs the map lacks): ``drop`` the row, as an inner join would; ``null``; ``other`` (code 0); ``error``.
    strategy: ``map`` (a literal of the plan), ``broadcast`` (a join a column, the rows unmoved), ``shuffle`` (both sides dealt
    by value, hot values salted), ``auto`` by the map's size.  ``suffix`` keeps the column and adds the code under a new name.
    """
    if unseen not in ("drop", "null", "other", "error"):
        raise ValueError(f"unknown policy {unseen!r}")
    if strategy == "auto":
        size = code_map.limit(MOST_BROADCAST + 1).count()
        strategy = "map" if size <= MOST_LITERAL and not null_category else "broadcast" if size <= MOST_BROADCAST else "shuffle"
    out, codes = df, dict(zip(cols, _new_names(df, len(cols)), strict=True))
    for c in cols:
        if strategy == "map":
            rows = [r for r in code_map.where(F.col("col_name") == c).collect() if r.col_val is not None]
            if len(rows) > MOST_LITERAL:
                raise ValueError(f"{c} has too many values for a literal map")
            out = out.withColumn(codes[c], _literal(rows, c))
        else:
            value = f"{codes[c]}_value"
            own = code_map.where(F.col("col_name") == c).select(F.col("col_val").alias(value), F.col("code").alias(codes[c]))
            same = _text(c).eqNullSafe(F.col(value)) if null_category else _text(c) == F.col(value)
            if strategy == "broadcast":
                out = out.join(F.broadcast(own), same, "left").drop(value)
            elif strategy == "shuffle":
                out = _salted_lookup(out, own, same, codes[c])
            else:
                raise ValueError(f"unknown strategy {strategy!r}")
    keep = []
    for c in df.columns:
        if c not in cols:
            keep.append(F.col(f"`{c}`"))
            continue
        code = F.col(codes[c])
        if unseen == "other":
            code = F.coalesce(code, F.lit(0).cast("long"))
        elif unseen == "error":
            code = F.coalesce(code, F.raise_error(F.concat(F.lit(f"{c}: no code for "), F.coalesce(_text(c), F.lit("NULL")))).cast("long"))
        keep += [F.col(f"`{c}`"), code.alias(c + suffix)] if suffix else [code.alias(c)]
    if unseen == "drop":
        for c in cols:
            out = out.where(F.col(codes[c]).isNotNull())
    return out.select(*keep)


def _literal(rows: list, c: str) -> Column:
    if not rows:
        return F.lit(None).cast("long")
    return F.try_element_at(F.create_map(*[x for r in rows for x in (F.lit(r.col_val), F.lit(r.code))]), _text(c))


SALTS = 16


def _new_names(df: DataFrame, n: int) -> list[str]:
    """Names that no column of ``df`` begins with, the same each time."""
    stem = "__code"
    while any(c.lower().startswith(stem) for c in df.columns):
        stem += "_"
    return [f"{stem}{k}" for k in range(n)]


def _hashable(kind: T.DataType) -> bool:
    if isinstance(kind, T.ArrayType):
        return _hashable(kind.elementType)
    if isinstance(kind, T.StructType):
        return all(_hashable(f.dataType) for f in kind)
    return not isinstance(kind, T.MapType | T.VariantType)


def _salted_lookup(df: DataFrame, own: DataFrame, same: Column, name: str) -> DataFrame:
    """A shuffled lookup in which every value is dealt over SALTS partitions: the map, the smaller side, is repeated for each.

    The salt is a hash of the row's columns that have one, so a task that runs again deals alike; rows that are equal in all of
    them stay together, and only the adaptive planner may split those.
    """
    row = [F.col(f"`{f.name}`") for f in df.schema if _hashable(f.dataType)]
    salt, mine = f"{name}_salt", f"{name}_row_salt"
    wide = own.withColumn(salt, F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)).cast("array<long>")))
    dealt = df.withColumn(mine, F.pmod(F.xxhash64(*row) if row else F.lit(0).cast("long"), F.lit(SALTS)))
    return dealt.join(wide.hint("shuffle_merge"), same & (F.col(mine) == F.col(salt)), "left").drop(f"{name}_value", salt, mine)


def recode(df: DataFrame, cols: Sequence[str], order: str | Mapping[str, Sequence[str]] = "value", key: str | None = None, unseen: str = "drop", strategy: str = "auto") -> DataFrame:
    """Both passes."""
    return apply_codes(df, fit_map(df, cols, order, key), cols, unseen, strategy)


def compact(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Codes made consecutive from 1 again, in their order, after rows have gone; zero and NULL stay."""
    used = domains(df.select(*[F.when(F.col(f"`{c}`") > 0, F.col(f"`{c}`")).alias(c) for c in cols]), cols)
    rank = F.row_number().over(Window.partitionBy("col_name").orderBy(F.col("col_val").cast("long"))).cast("long")
    dense = settle(used.select("col_name", "col_val", rank.alias("code")))
    return apply_codes(df, dense.unionByName(_zeros(df, cols)), cols, unseen="null")


def _zeros(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    return df.sparkSession.createDataFrame([(c, "0", 0) for c in cols], MAP_SCHEMA)


def invert(df: DataFrame, code_map: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Codes back to values, in place; a code the map lacks gives NULL."""
    out, values = df, dict(zip(cols, _new_names(df, len(cols)), strict=True))
    for c in cols:
        code = f"{values[c]}_code"
        own = code_map.where(F.col("col_name") == c).select(F.col("code").alias(code), F.col("col_val").alias(values[c]))
        own = F.broadcast(own) if own.limit(MOST_BROADCAST + 1).count() <= MOST_BROADCAST else own
        out = out.join(own, F.col(f"`{c}`") == F.col(code), "left").drop(code)
    return out.select(*[F.col(values[c]).alias(c) if c in cols else F.col(f"`{c}`") for c in df.columns])


def unseen_values(df: DataFrame, code_map: DataFrame, cols: Sequence[str]) -> DataFrame:
    """(col_name, col_val) of values that the map lacks."""
    return domains(df, cols).join(code_map, ["col_name", "col_val"], "left_anti")


def per_column_distinct(df: DataFrame, cols: Sequence[str]) -> DataFrame:
    """Baseline: one DISTINCT query, and so one scan, a column."""
    parts = [df.select(F.lit(c).alias("col_name"), _text(c).alias("col_val")).where("col_val IS NOT NULL").distinct() for c in cols]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def centralized_recode(df: DataFrame, cols: Sequence[str], key: str) -> DataFrame:
    """Baseline: one task reads all rows in the order of ``key`` and keeps a running map; NULLs stay NULL.

    All rows meet in one task by design; it is here to be compared with, not for use at scale.
    """
    schema = ", ".join(f"`{n}` {'long' if n in cols else t}" for n, t in df.dtypes)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        running: dict[str, dict[str, int]] = {c: {} for c in cols}
        for batch in batches:
            columns = list(batch.columns)
            for k, name in enumerate(batch.schema.names):
                if name in running:
                    own = running[name]
                    columns[k] = pa.array([None if v is None else own.setdefault(str(v), len(own) + 1) for v in columns[k].to_pylist()], pa.int64())
            yield pa.record_batch(columns, names=batch.schema.names)

    return df.coalesce(1).sortWithinPartitions(key).mapInArrow(run, schema)
