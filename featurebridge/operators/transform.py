"""Fitted transforms: pass 1 once, then recoding and coding in one narrow plan."""

from __future__ import annotations

import json
from collections.abc import Mapping
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources import materialise
from . import coding, recode


#: Columns that one categorical column becomes at most.
MOST_COLUMNS = 4096


@dataclass(frozen=True)
class TransformSpec:
    """``codings`` by categorical column: recode, dummy, array, effect, helmert or polynomial.

    prep: how pass 2 gets the prepared rows: ``recompute`` (pass 1 reads but the categorical and join columns), ``persist`` or
    ``checkpoint`` (write them once; for costly joins).
    """

    codings: Mapping[str, str] = field(default_factory=dict)
    order: str = "value"
    key: str | None = None
    unseen: str = "drop"
    prep: str = "recompute"

    def json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @property
    def columns(self) -> list[str]:
        return list(self.codings)


@dataclass
class FittedTransform:
    """A code map and the sizes that the width of the result depends on."""

    spec: TransformSpec
    code_map: DataFrame
    sizes: dict[str, int]

    def recoded(self, df: DataFrame) -> DataFrame:
        return recode.apply_codes(df, self.code_map, [c for c in self.spec.columns if c in df.columns], self.spec.unseen)

    def code(self, df: DataFrame) -> DataFrame:
        """The codings on recoded rows."""
        for kind in ("columns", "array"):
            own = {c: self.sizes.get(c, 0) for c, k in self.spec.codings.items() if k == {"columns": "dummy"}.get(kind, kind) and c in df.columns}
            df = coding.dummy(df, own, form=kind) if own else df
        for c, k in self.spec.codings.items():
            if k in ("effect", "helmert", "polynomial") and c in df.columns:
                df = coding.effect(df, {c: self.sizes[c]}) if k == "effect" else coding.orthogonal(df, {c: self.sizes[c]}, k)
        return df

    def apply(self, df: DataFrame) -> DataFrame:
        return self.code(self.recoded(df))


def check_deterministic(df: DataFrame) -> None:
    """Both passes must see the same rows; raise if the plan says they may not."""
    plan = df._jdf.queryExecution().analyzed()
    if not plan.deterministic() or any(not plan_node.deterministic() for plan_node in _nodes(plan)):
        raise ValueError("the prepared rows are not deterministic: set prep to checkpoint")


def _nodes(plan):  # noqa: ANN001, ANN202
    todo = [plan]
    while todo:
        p = todo.pop()
        yield p
        kids = p.children()
        todo += [kids.apply(i) for i in range(kids.size())]


def prepared(df: DataFrame, spec: TransformSpec) -> DataFrame:
    if spec.prep == "persist":
        return df.persist()
    if spec.prep == "checkpoint":
        return materialise(df, "prepared")
    if spec.prep != "recompute":
        raise ValueError(f"unknown way {spec.prep!r}")
    check_deterministic(df)
    return df


def fit(df: DataFrame, spec: TransformSpec) -> FittedTransform:
    """Pass 1; the map is materialised and its sizes reach the driver.

    A coding that makes a column a value is refused for a domain of over MOST_COLUMNS values; ``array`` coding has no such limit.
    """
    code_map = recode.fit_map(df, spec.columns, spec.order, spec.key)
    sizes = recode.cardinalities(code_map)
    for c, kind in spec.codings.items():
        if kind not in ("recode", "array") and sizes.get(c, 0) > MOST_COLUMNS:
            raise ValueError(f"{kind} coding of {c} would make {sizes[c]} columns; use array")
    return FittedTransform(spec, code_map, sizes)


def from_map(code_map: DataFrame, spec: TransformSpec) -> FittedTransform:
    """A transform on a map that exists: pass 1 falls away."""
    own = code_map.where(F.col("col_name").isin(spec.columns))
    return FittedTransform(spec, own, recode.cardinalities(own))
