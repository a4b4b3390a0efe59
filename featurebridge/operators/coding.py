"""Indicator and contrast codings of recoded columns."""

from __future__ import annotations

import re
from collections.abc import Mapping, Sequence

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Levels from which columns would leave generated code; use an array or a vector beyond.
WIDE = 100


def safe_name(column: str, value: str) -> str:
    """A column name from a value: letters, digits and _ only."""
    return f"{column}_{re.sub(r'[^0-9A-Za-z]+', '_', value).strip('_') or 'blank'}"


def level_names(column: str, k: int, values: Sequence[str] | None = None) -> list[str]:
    """column_1..column_K, or names made from the values in code order; names that clash get their code appended."""
    if values is None:
        return [f"{column}_{i}" for i in range(1, k + 1)]
    names = [safe_name(column, v) for v in values]
    return [f"{n}_{i + 1}" if names.count(n) > 1 else n for i, n in enumerate(names)]


def _levels(k: int, drop: str | None) -> list[int]:
    if drop not in (None, "first", "last"):
        raise ValueError(f"unknown level to drop {drop!r}")
    return list(range(2 if drop == "first" else 1, k if drop == "last" else k + 1))


def dummy(df: DataFrame, sizes: Mapping[str, int], form: str = "columns", values: Mapping[str, Sequence[str]] | None = None, drop: str | None = None) -> DataFrame:
    """Each recoded column of ``sizes`` becomes K binaries, code i setting the i-th; other columns stay as they are.

    form: ``columns``, ``array`` (the plan does not depend on K) or ``vector`` (sparse, for wide domains).  ``values`` names
    columns by value; ``drop`` leaves one level out.  A NULL or an unknown code sets no binary.
    """
    out: list[Column] = []
    for c in df.columns:
        if c not in sizes:
            out.append(F.col(f"`{c}`"))
            continue
        code, k = F.coalesce(F.col(f"`{c}`"), F.lit(0)), sizes[c]
        levels = _levels(k, drop)
        if form == "columns":
            names = level_names(c, k, (values or {}).get(c))
            out += [(code == i).cast("int").alias(names[i - 1]) for i in levels]
        elif form == "array":
            ids = F.sequence(F.lit(levels[0]), F.lit(levels[-1])) if levels else F.array().cast("array<int>")
            out.append(_flags(ids, code).alias(c))
        elif form == "vector":
            out.append(_one_hot(code, levels[0] if levels else 1, len(levels)).alias(c))
        else:
            raise ValueError(f"unknown form {form!r}")
    return df.select(*out)


def _flags(ids: Column, code: Column) -> Column:
    return F.transform(ids, lambda i: (i == code).cast("int"))


def _one_hot(code: Column, first: int, width: int) -> Column:
    """A sparse ML vector of at most one 1."""
    from pyspark.ml.functions import array_to_vector

    return array_to_vector(F.transform(F.sequence(F.lit(0), F.lit(max(width - 1, 0))), lambda i: (i + first == code).cast("double")))


def dummy_raw(df: DataFrame, levels: Mapping[str, Sequence[str]]) -> DataFrame:
    """The same binaries straight from raw values, ``levels`` giving them in code order."""
    out: list[Column] = []
    for c in df.columns:
        if c in levels:
            out += [F.coalesce((F.col(f"`{c}`").cast("string") == v).cast("int"), F.lit(0)).alias(n) for v, n in zip(levels[c], level_names(c, len(levels[c])), strict=True)]
        else:
            out.append(F.col(f"`{c}`"))
    return df.select(*out)


def identity_matrix(k: int) -> np.ndarray:
    return np.eye(k)


def effect_matrix(k: int, ref: str = "last") -> np.ndarray:
    """K x (K-1): the identity, with the reference level -1 in every column."""
    rest = np.eye(k - 1)
    low = -np.ones((1, k - 1))
    return np.concatenate([rest, low] if ref == "last" else [low, rest])


def helmert_matrix(k: int) -> np.ndarray:
    """K x (K-1): column j compares level j + 1 with the mean of those before it."""
    m = np.zeros((k, k - 1))
    for j in range(1, k):
        m[:j, j - 1], m[j, j - 1] = -1.0, float(j)
    return m


def polynomial_matrix(k: int) -> np.ndarray:
    """K x (K-1): orthonormal polynomials of equally spaced levels, by QR; the last level is positive in each."""
    x = np.arange(k) - (k - 1) / 2
    q, _ = np.linalg.qr(np.vander(x, k, increasing=True))
    q = q[:, 1:]
    return q * np.where(q[-1] < 0, -1.0, 1.0)


MATRICES = {"dummy": identity_matrix, "effect": effect_matrix, "helmert": helmert_matrix, "polynomial": polynomial_matrix}


def contrast(df: DataFrame, column: str, matrix: np.ndarray, prefix: str | None = None, digits: int = 6) -> DataFrame:
    """The recoded ``column`` replaced by its row of ``matrix``, one double a matrix column, rounded; NULL where no row fits."""
    prefix = prefix or f"{column}_e"
    out: list[Column] = []
    for c in df.columns:
        if c != column:
            out.append(F.col(f"`{c}`"))
            continue
        for j in range(matrix.shape[1]):
            row = F.array(*[F.lit(round(float(v), digits) + 0.0) for v in matrix[:, j]])
            code = F.col(f"`{c}`").cast("int")
            out.append(F.when(code.between(1, matrix.shape[0]), F.try_element_at(row, code)).alias(f"{prefix}{j + 1}"))
    return df.select(*out)


def effect(df: DataFrame, sizes: Mapping[str, int], ref: str = "last") -> DataFrame:
    """Effect coding: K-1 columns a variable, the reference level -1 in all."""
    for c, k in sizes.items():
        df = contrast(df, c, effect_matrix(k, ref))
    return df


def orthogonal(df: DataFrame, sizes: Mapping[str, int], kind: str = "polynomial") -> DataFrame:
    """Orthogonal coding: K-1 columns whose contrasts are orthogonal and sum to 0 (``polynomial`` or ``helmert``)."""
    if kind not in ("polynomial", "helmert"):
        raise ValueError(f"unknown kind {kind!r}")
    for c, k in sizes.items():
        df = contrast(df, c, MATRICES[kind](k), prefix=f"{c}_{'p' if kind == 'polynomial' else 'h'}")
    return df
