"""The worked example, code orders, policies and strategies."""

import pytest
from pyspark.sql import functions as F

from featurebridge.operators import coding, recode
from featurebridge.operators.transform import TransformSpec, fit

ROWS = [(1, 57, "F", 108.00, "Yes"), (2, 40, "M", 57.98, "Yes"), (3, 35, "F", 265.97, "No")]
SCHEMA = "n int, age int, gender string, amount double, abandoned string"
COLS = ["gender", "abandoned"]


@pytest.fixture(scope="module")
def carts(spark):
    return spark.createDataFrame(ROWS, SCHEMA)


def as_map(m):
    return {(r.col_name, r.col_val): r.code for r in m.collect()}


@pytest.mark.parametrize("order", ["first_seen", "frequency", "value"])
def test_worked_example(carts, order):
    got = as_map(recode.fit_map(carts, COLS, order, key="n"))
    yes = 2 if order == "value" else 1
    assert got == {("gender", "F"): 1, ("gender", "M"): 2, ("abandoned", "Yes"): yes, ("abandoned", "No"): 3 - yes}


def test_worked_example_dummy(carts):
    out = fit(carts, TransformSpec({"gender": "dummy", "abandoned": "recode"}, order="first_seen", key="n")).apply(carts)
    assert out.columns == ["n", "age", "gender_1", "gender_2", "amount", "abandoned"]
    assert sorted(map(tuple, out.collect())) == [(1, 57, 1, 0, 108.0, 1), (2, 40, 0, 1, 57.98, 1), (3, 35, 1, 0, 265.97, 2)]


@pytest.mark.parametrize("how", ["unpivot", "stack", "arrow", "udtf", "sets"])
@pytest.mark.parametrize("nulls", [False, True])
def test_domain_variants(spark, how, nulls):
    df = spark.createDataFrame([("a", "x"), (None, "x"), ("b", None), ("a", "it's é")], "p string, q string").repartition(3)
    got = {tuple(r) for r in recode.domains(df, ["p", "q"], how, nulls=nulls).collect()}
    want = {("p", "a"), ("p", "b"), ("q", "x"), ("q", "it's é")}
    assert got == want | ({("p", None), ("q", None)} if nulls else set())


def test_one_name_in_two_columns(spark):
    df = spark.createDataFrame([("F", "O"), ("O", "F"), ("P", "F")], "a string, b string")
    got = as_map(recode.fit_map(df, ["a", "b"]))
    assert got == {("a", "F"): 1, ("a", "O"): 2, ("a", "P"): 3, ("b", "F"): 1, ("b", "O"): 2}


def test_scalable_numbering_equals_the_window(spark):
    df = spark.range(5000).select(F.concat(F.lit("v"), F.col("id")).alias("a"), (F.col("id") % 7).cast("string").alias("b"))
    assert as_map(recode.fit_map(df, ["a", "b"], scalable=True)) == as_map(recode.fit_map(df, ["a", "b"]))


@pytest.mark.parametrize("strategy", ["map", "broadcast", "shuffle"])
@pytest.mark.parametrize("unseen, want", [("drop", [1, 2]), ("null", [1, 2, None, None]), ("other", [1, 2, 0, 0])])
def test_unseen_policies(spark, strategy, unseen, want):
    code_map = spark.createDataFrame([("v", "a", 1), ("v", "b", 2)], recode.MAP_SCHEMA)
    df = spark.createDataFrame([("a",), ("b",), ("z",), (None,)], "v string")
    got = [r.v for r in recode.apply_codes(df, code_map, ["v"], unseen, strategy).collect()]
    assert sorted(got, key=str) == sorted(want, key=str)


def test_unseen_error(spark):
    code_map = spark.createDataFrame([("v", "a", 1)], recode.MAP_SCHEMA)
    with pytest.raises(Exception, match="no code for"):
        recode.apply_codes(spark.createDataFrame([("z",)], "v string"), code_map, ["v"], "error").collect()


def test_null_category_and_round_trip(spark):
    df = spark.createDataFrame([("a",), (None,), ("b",)], "v string")
    m = recode.fit_map(df, ["v"], nulls=True)
    assert as_map(m)["v", None] == 3
    coded = recode.apply_codes(df, m, ["v"], null_category=True, strategy="broadcast")
    assert sorted(r.v for r in coded.collect()) == [1, 2, 3]
    assert sorted((r.v for r in recode.invert(coded, m, ["v"]).collect()), key=str) == sorted(["a", None, "b"], key=str)


def test_compact_and_centralized(spark, carts):
    coded = spark.createDataFrame([(5, 2), (9, 2), (5, 4), (0, None)], "v long, w long")
    got = sorted(map(tuple, recode.compact(coded, ["v", "w"]).collect()), key=str)
    assert got == sorted([(1, 1), (2, 1), (1, 2), (0, None)], key=str)
    one = recode.centralized_recode(carts, COLS, "n")
    two = recode.recode(carts, COLS, "first_seen", "n")
    assert sorted(map(tuple, one.collect())) == sorted(map(tuple, two.collect()))


def test_empty_and_single(spark):
    empty = spark.createDataFrame([], "v string, x int")
    m = recode.fit_map(empty, ["v"])
    assert m.count() == 0 and recode.cardinalities(m) == {}
    assert recode.apply_codes(empty, m, ["v"]).count() == 0
    single = spark.createDataFrame([("only", 1)], "v string, x int")
    assert [tuple(r) for r in fit(single, TransformSpec({"v": "dummy"})).apply(single).collect()] == [(1, 1)]


def test_passes_and_shuffles(spark, sf):
    """Pass 2 reads each table once and moves no prepared row for the codes."""
    from featurebridge import metrics, workloads

    df = workloads.prep(spark, sf, "b")
    made = fit(df, workloads.SVM)
    out = made.apply(df)
    assert metrics.planned_scans(out) == metrics.planned_scans(df) == 2
    assert metrics.exchanges(out) == metrics.exchanges(df)
    plan = recode.domains(df, ["l_returnflag", "l_linestatus"])._jdf.queryExecution().executedPlan().toString()
    assert "l_extendedprice" not in plan and "PushedFilters" in plan


def test_non_deterministic_rows_are_refused(spark):
    from featurebridge.operators.transform import prepared

    df = spark.range(5).select(F.rand().alias("x"), F.lit("a").alias("v"))
    with pytest.raises(ValueError, match="deterministic"):
        prepared(df, TransformSpec({"v": "recode"}))
    assert prepared(df, TransformSpec({"v": "recode"}, prep="checkpoint")).count() == 5


@pytest.mark.parametrize("k", [2, 3, 5, 8])
def test_contrast_matrices(k):
    import numpy as np

    for make in (coding.effect_matrix, coding.helmert_matrix, coding.polynomial_matrix):
        m = make(k)
        assert m.shape == (k, k - 1) and np.allclose(m.sum(axis=0), 0)
    for make in (coding.helmert_matrix, coding.polynomial_matrix):
        g = make(k).T @ make(k)
        assert np.allclose(g, np.diag(np.diag(g)))
    assert np.allclose(coding.effect_matrix(k, "first")[0], -1)


def test_dummy_forms(spark):
    df = spark.createDataFrame([(1, 10), (3, 20), (None, 30)], "c int, x int")
    flags = {r.x: (r.c_1, r.c_2, r.c_3) for r in coding.dummy(df, {"c": 3}).collect()}
    assert flags == {10: (1, 0, 0), 20: (0, 0, 1), 30: (0, 0, 0)}
    assert {r.x: tuple(r.c) for r in coding.dummy(df, {"c": 3}, form="array").collect()} == flags
    assert {r.x: tuple(int(v) for v in r.c.toArray()) for r in coding.dummy(df, {"c": 3}, form="vector").collect()} == flags
    assert coding.dummy(df, {"c": 3}, drop="first").columns == ["c_2", "c_3", "x"]
    assert coding.level_names("c", 3, ["a b", "a-b", "!"]) == ["c_a_b_1", "c_a_b_2", "c_blank"]


def test_names_that_clash(spark):
    """Columns of the names that lookups might use are left alone."""
    df = spark.createDataFrame([("a", "keep", 7, 1), ("b", "this", 8, 2)], "x string, __x string, __code0 int, __salt int")
    for strategy in ("map", "broadcast", "shuffle"):
        got = recode.apply_codes(df, recode.fit_map(df, ["x"]), ["x"], strategy=strategy)
        assert got.columns == df.columns and sorted(map(tuple, got.collect())) == [(1, "keep", 7, 1), (2, "this", 8, 2)]
    back = recode.invert(got, recode.fit_map(df, ["x"]), ["x"])
    assert sorted(map(tuple, back.collect())) == sorted(map(tuple, df.collect()))


def test_rows_with_maps_are_salted(spark):
    df = spark.range(50).select(F.concat(F.lit("v"), F.col("id") % 3).alias("x"), F.create_map(F.lit("k"), "id").alias("m"), "id")
    got = recode.apply_codes(df, recode.fit_map(df, ["x"]), ["x"], strategy="shuffle")
    assert got.count() == 50 and {r.x for r in got.select("x").collect()} == {1, 2, 3}


@pytest.mark.parametrize("order", ["value", "frequency", "first_seen"])
def test_large_domains_are_numbered_side_by_side(spark, monkeypatch, order):
    df = spark.range(400).select("id", F.concat(F.lit("v"), F.pmod(F.xxhash64("id"), F.lit(60))).alias("x"), F.when(F.col("id") % 7 > 0, F.col("id") % 5).alias("y"))
    want = sorted(map(tuple, recode.fit_map(df, ["x", "y"], order, "id", nulls=True).collect()), key=str)
    monkeypatch.setattr(recode, "MOST_COLLECTED", 5)
    assert sorted(map(tuple, recode.fit_map(df, ["x", "y"], order, "id", nulls=True).collect()), key=str) == want
    counted = recode.domains(df, ["x", "y"], counts=order == "frequency", key="id" if order == "first_seen" else None, nulls=True)
    assert sorted(map(tuple, recode.assign_codes(counted, order).collect()), key=str) == want


def test_wide_codings_are_refused(spark, monkeypatch):
    from featurebridge.operators import transform

    monkeypatch.setattr(transform, "MOST_COLUMNS", 3)
    df = spark.range(4).select(F.col("id").cast("string").alias("x"))
    with pytest.raises(ValueError, match="4 columns"):
        transform.fit(df, transform.TransformSpec({"x": "dummy"}))
    assert transform.fit(df, transform.TransformSpec({"x": "array"})).apply(df).count() == 4
