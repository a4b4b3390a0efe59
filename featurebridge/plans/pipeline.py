"""The rewriter: a preparation query and the wanted transforms become one plan, with whatever can be reused."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from .. import learn
from ..handoff.channels import HandoffSpec, send
from ..operators import recode
from ..operators.transform import FittedTransform, TransformSpec, fit, prepared
from . import reuse
from .normal_form import NotEligible, extract


@dataclass
class Pipeline:
    """The plan of a transformed result and how it came about."""

    df: DataFrame
    fitted: FittedTransform | None
    steps: tuple[str, ...]
    learned: DataFrame | None = None
    channels: list | None = None

    def explain(self) -> str:
        plan = self.df._jdf.queryExecution().toString()
        return "\n".join(self.steps) + "\n" + plan


def build(spark: SparkSession, sql: str, spec: TransformSpec, registry: reuse.Registry | None = None, keep: str | None = None, compact: bool = False, handoff: HandoffSpec | None = None, learner: str | None = None, args: Mapping[str, object] | None = None) -> Pipeline:
    """Plan ``sql`` with ``spec`` applied to its result, and with what follows it: the hand-off and the learner, if asked for.

    With ``handoff`` the rows go over channels; the result's rows are then the consumers', persisted, and ``channels`` has the
    statistics.  ``learner`` (a registered name) runs with ``args``: launched by the hand-off's coordinator, or on the plan
    itself where there is no hand-off; its result is in ``learned``.

    With a registry, a cached full result is used first, then a cached map, else pass 1 runs.  ``keep`` (full or map) stores
    what was made.  Reused codes may have gaps where the new result lacks values; ``compact`` closes them, for recoded columns.
    """
    base = spark.sql(sql)
    q, mark, steps = None, "", []
    if registry is not None:
        try:
            q, mark = extract(spark, sql), registry.fingerprint(base)
        except NotEligible as why:
            steps.append(f"no reuse: {why}")
    found = registry.choose(q, spec, mark) if q is not None else None
    if found and found[0] == "full":
        old = found[1]
        cached = spark.read.parquet(old["location"])
        out = reuse.rewrite_full(cached, old["match"], old["query"], old["spec"], registry.read_map(old["location"] + ".map"))
        registry.hits.append({"kind": "full", "id": old["id"], "passes_avoided": 2})
        steps.append(f"full result {old['id']}: residual {[p.sql() for p in old['match'].residual]}")
        fitted = None
    else:
        df = prepared(base, spec)
        if found:
            fitted = reuse.transform_with_map(registry.read_map(found[1]["location"]), q, found[1]["query"], spec)
            registry.hits.append({"kind": "map", "id": found[1]["id"], "passes_avoided": 1})
            steps.append(f"code map {found[1]['id']}: pass 1 is skipped")
        else:
            fitted = fit(df, spec)
            steps.append("two passes: the map is fitted on the prepared rows")
        out = fitted.apply(df)
        if keep and q is not None:
            if keep == "full":
                registry.store_full(q, fitted, out, mark)
            else:
                registry.store_map(q, fitted, mark)
            steps.append(f"kept the {keep}")
    if compact:
        own = [c for c, k in spec.codings.items() if k == "recode" and c in out.columns]
        out = recode.compact(out, own) if own else out
        steps.append("codes closed up")
    learned = stats = None
    if learner is not None and learner not in learn.LEARNERS:
        raise KeyError(f"no learner {learner!r}; there are {sorted(learn.LEARNERS)}")
    if handoff is not None:
        out, stats, learned = send(out, handoff, learner, args)
        steps.append(f"handed over: {handoff.n} producers, {handoff.consumers} consumers")
    elif learner is not None:
        learned = learn.run(learner, out, **dict(args or {}))
    if learner is not None:
        steps.append(f"learner {learner}, launched by the {'coordinator' if handoff else 'driver'}")
    return Pipeline(out, fitted, tuple(steps), learned, stats)


def to_sql(sql: str, codes: dict[str, list[str]], dummies: tuple[str, ...] = ()) -> str:
    """The whole transformation as SQL text that stands alone: maps as VALUES, one join a column, dummies as comparisons.

    ``codes`` lists the values of each categorical column in code order; rows with other values are dropped.
    """
    lit = lambda v: "'" + v.replace("'", "''") + "'"
    maps, joins, columns = [], [], []
    for c, values in codes.items():
        rows = ", ".join(f"({lit(v)}, {k + 1})" for k, v in enumerate(values))
        maps.append(f"map_{c}(val, code) AS (SELECT * FROM (VALUES {rows}) AS v(val, code))")
        joins.append(f"JOIN map_{c} ON t.{c} = map_{c}.val")
        if c in dummies:
            columns += [f"CASE WHEN map_{c}.code = {k + 1} THEN 1 ELSE 0 END AS {c}_{k + 1}" for k in range(len(values))]
        else:
            columns.append(f"CAST(map_{c}.code AS BIGINT) AS {c}")
    return f"WITH {', '.join(['t AS (' + sql + ')', *maps])} SELECT {{rest}}{', '.join(columns)} FROM t {' '.join(joins)}"
