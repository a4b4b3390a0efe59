"""Implication, normal form, conditions of reuse and equality of results."""

import itertools

import pytest

from featurebridge import workloads as w
from featurebridge.operators.transform import TransformSpec
from featurebridge.plans import pipeline, reuse
from featurebridge.plans.implication import Predicate, implies
from featurebridge.plans.normal_form import NotEligible, PrepQuery, extract, query

GRID = range(-1, 5)


def test_implication_is_sound():
    some = [Predicate("x", op, (v,)) for op in ("=", "!=", "<", "<=", ">", ">=") for v in (0, 1, 2, 3)]
    some += [Predicate("x", "in", (0, 2)), Predicate("x", "in", (1,)), Predicate("x", "notnull")]
    fine = [v / 2 for v in range(-4, 12)]
    for p, q in itertools.product(some, some):
        if implies(p, q):
            assert all(q.holds(v) for v in fine if p.holds(v)), (p, q)
    words = ["", "a", "ab", "abc", "b", "ba"]
    texts = [Predicate("s", "like", (v + "%",)) for v in ("a", "ab", "b")] + [Predicate("s", op, (v,)) for op in ("=", "!=", ">=") for v in ("a", "ab", "b")]
    for p, q in itertools.product(texts, texts):
        if implies(p, q):
            assert all(q.holds(v) for v in words if p.holds(v)), (p, q)
    assert implies(Predicate("a", "<", (18,)), Predicate("a", "<=", (20,)))
    assert not implies(Predicate("a", "<=", (20,)), Predicate("a", "<", (18,)))
    assert not implies(Predicate("a", "<", (18,)), Predicate("b", "<=", (20,)))


@pytest.fixture(scope="module")
def tables(spark, sf):
    w.prep(spark, sf, "a")
    return spark


def test_normal_form(tables):
    q = extract(tables, w.PREP["b"])
    assert q.joins == {("lineitem.l_partkey", "part.p_partkey")} and q.conjuncts == {Predicate("part.p_type", "=", ("PROMO",))}
    turned = "SELECT p.p_size, l_returnflag, l_extendedprice, l_linestatus FROM part p JOIN lineitem l ON p.p_partkey = l.l_partkey WHERE 'PROMO' = p.p_type"
    assert extract(tables, turned) == q == extract(tables, q.sql()) == PrepQuery.of_json(q.json())
    more = extract(tables, "SELECT p_size FROM part WHERE p_size BETWEEN 3 AND 9 AND p_brand LIKE 'B%' AND p_type IN ('PROMO', 'X') AND p_size <> 4")
    assert {(p.op, p.values) for p in more.conjuncts} == {(">=", (3,)), ("<=", (9,)), ("like", ("B%",)), ("in", ("PROMO", "X")), ("!=", (4,))}
    year = extract(tables, w.FOLLOW["map_b"])
    assert Predicate("year(lineitem.l_shipdate)", "=", (1998,)) in year.conjuncts
    assert query(["part"], [], [Predicate("part.p_size", "<", (3,))], {"p_size": "part.p_size"}) == extract(tables, "SELECT p_size FROM part WHERE p_size < 3")


@pytest.mark.parametrize("sql", [
    "SELECT count(*) FROM part", "SELECT DISTINCT p_size FROM part", "SELECT p_size FROM part LIMIT 3", "SELECT p_size FROM part WHERE rand() < 0.5",
    "SELECT a.p_size FROM part a JOIN part b ON a.p_partkey = b.p_partkey", "SELECT l_tax FROM lineitem LEFT JOIN part ON l_partkey = p_partkey",
    "SELECT p_size FROM part UNION ALL SELECT p_size FROM part", "SELECT p_size, rand() AS r FROM part",
])
def test_not_eligible(tables, sql):
    with pytest.raises(NotEligible):
        extract(tables, sql)


def test_conditions_of_full_reuse(tables):
    old = extract(tables, w.PREP["b"] + " AND p_size <= 20")
    ok = lambda sql, **k: reuse.match_full(extract(tables, sql), old, **k)
    base = w.PREP["b"]
    assert ok(base + " AND p_size <= 20").residual == ()
    assert ok(base + " AND p_size <= 20 AND l_returnflag = 'R'").residual == (Predicate("lineitem.l_returnflag", "=", ("R",)),)
    assert ok(base + " AND p_size < 18") and not ok(base + " AND p_size < 18", allow_stronger=False)
    for bad in (base, base + " AND p_size <= 21", base + " AND p_size <= 20 AND l_tax > 0", base.replace("PROMO", "ECONOMY") + " AND p_size <= 20",
                base.replace("p_size,", "p_size, l_tax,") + " AND p_size <= 20", base.replace("l_partkey = p_partkey", "l_suppkey = p_partkey") + " AND p_size <= 20",
                base + " AND (p_size <= 20 OR l_tax > 0)", base.replace("FROM lineitem", "FROM orders, lineitem") + " AND p_size <= 20"):
        assert ok(bad) is None, bad


def test_conditions_of_map_reuse(tables):
    old = extract(tables, w.PREP["b"] + " AND p_size <= 20")
    both = {"l_returnflag", "l_linestatus"}
    ok = lambda sql, cats=both, mapped=both: reuse.match_map(extract(tables, sql), old, cats, mapped)
    base = w.PREP["b"]
    assert ok(base + " AND p_size < 18") and ok(base.replace("p_size,", "p_size, l_tax,") + " AND p_size <= 20 AND year(l_shipdate) = 1998")
    assert ok(base + " AND p_size <= 20 AND (l_tax > 0 OR l_tax < 1)")
    assert not ok(base) and not ok(base + " AND p_size <= 21") and not ok(base + " AND (p_size <= 20 OR l_tax > 0)")
    assert not ok(base + " AND p_size <= 20", both, {"l_returnflag"})
    assert not ok(base.replace("FROM lineitem", "FROM orders, lineitem") + " AND p_size <= 20")


@pytest.mark.parametrize("then", ["full_b", "map_b", "stronger_b"])
@pytest.mark.parametrize("kind", ["map", "full"])
def test_reused_results_equal_fresh_ones(tables, sf, then, kind):
    spec = w.SVM if then != "full_b" else TransformSpec({"l_linestatus": "recode"})
    registry = reuse.Registry(tables)
    pipeline.build(tables, w.PREP["b"], w.SVM, registry, keep=kind)
    got, fresh = pipeline.build(tables, w.FOLLOW[then], spec, registry), pipeline.build(tables, w.FOLLOW[then], spec)
    want_hit = kind == "map" or then != "map_b"
    assert [h["kind"] for h in registry.hits] == ([kind] if want_hit else []), got.steps
    assert got.df.columns == fresh.df.columns and got.df.exceptAll(fresh.df).count() == 0 == fresh.df.exceptAll(got.df).count()
    if kind == "full" and want_hit:
        assert not any(f.endswith("lineitem.parquet") for f in got.df.inputFiles())


def test_translated_predicate_on_dummy_codes(tables):
    registry, spec = reuse.Registry(tables), w.SVM
    pipeline.build(tables, w.PREP["b"], spec, registry, keep="full")
    sql = w.PREP["b"] + " AND l_returnflag IN ('A', 'R') AND l_linestatus <> 'O'"
    got, fresh = pipeline.build(tables, sql, spec, registry).df, tables.sql(sql)
    assert len(registry.hits) == 1 and got.count() == fresh.count()
    assert got.where("l_returnflag_2 = 1 OR l_linestatus <> 1").count() == 0


def test_registry(tables):
    registry = reuse.Registry(tables)
    assert registry.list().count() == 0
    pipeline.build(tables, w.PREP["b"], w.SVM, registry, keep="map")
    key = registry.list().first().id
    registry.pin(key)
    with pytest.raises(ValueError):
        registry.drop(key)
    assert registry.choose(extract(tables, w.PREP["b"]), w.SVM, "changed files") is None
    other = reuse.Registry(tables, registry.location)
    assert other.list().count() == 1


def test_compact_closes_gaps(tables, sf):
    registry = reuse.Registry(tables)
    pipeline.build(tables, w.PREP["a"], w.SVM_A, registry, keep="map")
    sql = w.FOLLOW["map_a"]
    wide, dense = (pipeline.build(tables, sql, w.SVM_A, registry, compact=c).df for c in (False, True))
    assert wide.count() == dense.count()
    for c in ("c_mktsegment", "o_orderstatus"):
        codes = sorted(r[0] for r in dense.select(c).distinct().collect())
        assert codes == list(range(1, len(codes) + 1))


def test_registry_survives_a_crash(spark, tables, sf):
    """A rewrite that stops half-way leaves the old list in force; the next one replaces both."""
    registry = reuse.Registry(spark)
    pipeline.build(spark, w.PREP["b"], w.SVM, registry, keep="map")
    key = registry.list().first().id
    fs, where = registry._fs(f"{registry.location}/entries-7/part-0")
    fs.create(where).close()  # begun, never committed
    assert registry.list().count() == 1
    registry.pin(key)
    again = reuse.Registry(spark, registry.location)
    assert again.list().first().pinned
    with pytest.raises(ValueError, match="pinned"):
        again.drop(key)
