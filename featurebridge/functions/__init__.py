"""Table functions, vectorised functions and scalar expressions for preparation queries."""

from __future__ import annotations

import json
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType="col_name string, col_val string")
class LocalDomain:
    """The distinct values of all fields of a partition's rows (JSON objects), sent once at its end."""

    def __init__(self) -> None:
        self.seen: dict = {}

    def eval(self, row) -> None:  # noqa: ANN001
        for name, value in json.loads(row["row"]).items():
            self.seen[name, value] = None

    def terminate(self) -> Iterator[tuple]:
        yield from self.seen


@udtf(returnType="col_name string, col_val string, code long")
class NumberValues:
    """Codes 1..K for rows that come partitioned by column and ordered."""

    def __init__(self) -> None:
        self.code = 0

    def eval(self, row) -> Iterator[tuple]:  # noqa: ANN001
        self.code += 1
        yield row["col_name"], row["col_val"], self.code


@udtf(returnType="code long, flags array<int>")
class DummyCode:
    """A code and its K binaries; a NULL or unknown code sets none."""

    def eval(self, code: int, k: int) -> Iterator[tuple]:
        yield code, [int(i == code) for i in range(1, k + 1)]


def register_table_functions(spark: SparkSession) -> None:
    """local_domain, number_values and dummy_code for SQL."""
    spark.udtf.register("local_domain", LocalDomain)
    spark.udtf.register("number_values", NumberValues)
    spark.udtf.register("dummy_code", DummyCode)


def lookup_function(values: dict[str, int]):
    """A vectorised lookup of codes, to compare with the built-in expressions; unknown values give NULL."""

    @pandas_udf(T.LongType())
    def look(v: pd.Series) -> pd.Series:
        return v.map(values).astype("Int64")

    return look


@pandas_udf(T.ArrayType(T.StringType()))
def domain_of(v: pd.Series) -> list:
    """An aggregate: the sorted distinct values of a group, NULL left out."""
    return sorted(v.dropna().unique().tolist())


def z_score(df: DataFrame, cols: list[str], digits: int = 6) -> DataFrame:
    """Columns centred and scaled by their population deviation, from one aggregate row that is cross-joined; 0 if constant."""
    row = df.agg(*[f(c).alias(f"__{n}_{c}") for c in cols for n, f in (("m", F.avg), ("s", F.stddev_pop))])
    scaled = {c: F.round(F.coalesce((F.col(c) - F.col(f"__m_{c}")) / F.nullif(F.col(f"__s_{c}"), F.lit(0.0)), F.lit(0.0)), digits) for c in cols}
    return df.crossJoin(F.broadcast(row)).withColumns(scaled).select(*df.columns)


def min_max(df: DataFrame, cols: list[str], digits: int = 6) -> DataFrame:
    """Columns scaled to 0..1 the same way; 0 if constant."""
    row = df.agg(*[f(c).alias(f"__{n}_{c}") for c in cols for n, f in (("lo", F.min), ("hi", F.max))])
    scaled = {c: F.round(F.coalesce((F.col(c) - F.col(f"__lo_{c}")) / F.nullif(F.col(f"__hi_{c}") - F.col(f"__lo_{c}"), F.lit(0.0)), F.lit(0.0)), digits) for c in cols}
    return df.crossJoin(F.broadcast(row)).withColumns(scaled).select(*df.columns)


def url_host(url: Column) -> Column:
    """The host of a URL, a category with many values; NULL for what has none."""
    return F.nullif(F.lower(F.regexp_extract(url, r"://([^/?#]*)", 1)), F.lit(""))


def json_field(text: Column, name: str, kind: str = "int") -> Column:
    """A field of a JSON object; NULL where it is missing or not of the kind."""
    return F.get_json_object(text, f"$.{name}").try_cast(kind)
