"""Relational and scalar operators over the given tables, each as a query beside its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .. import functions as fn
from ..sources import load
from . import recode

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None):  # noqa: ANN201
    """Register a query under the function's name, with its SQL twin."""

    def put(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        QUERIES[f.__name__] = f
        if sql:
            ORACLE_SQL[f.__name__] = sql
        return f

    return put


@query("SELECT o_orderkey AS order_id, o_totalprice * 2 AS doubled, CAST(floor(o_totalprice) AS BIGINT) AS whole, o_orderstatus AS status FROM orders")
def op_project(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders").select(F.col("o_orderkey").alias("order_id"), (F.col("o_totalprice") * 2).alias("doubled"), F.floor("o_totalprice").cast("long").alias("whole"), F.col("o_orderstatus").alias("status"))


@query("SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 200000 AND o_orderstatus IN ('F', 'P') AND o_orderpriority LIKE '%-%'")
def op_filter_conjuncts(spark: SparkSession, d: str) -> DataFrame:
    o = load(spark, d, "orders")
    return o.where(F.col("o_totalprice").between(1000, 200000) & F.col("o_orderstatus").isin("F", "P") & F.col("o_orderpriority").like("%-%")).select("o_orderkey")


@query("SELECT p_partkey FROM part WHERE NOT (p_size < 10 OR p_size >= 40) AND p_type <> 'PROMO' AND p_brand IS NOT NULL")
def op_filter_logic(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part").where(~((F.col("p_size") < 10) | (F.col("p_size") >= 40)) & (F.col("p_type") != "PROMO") & F.col("p_brand").isNotNull()).select("p_partkey")


@query("SELECT o_orderkey FROM orders WHERE nullif(o_orderstatus, 'P') IS NULL")
def op_filter_null(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders").where(F.nullif("o_orderstatus", F.lit("P")).isNull()).select("o_orderkey")


_JOIN = "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_nationkey = 7"


def _joined(spark: SparkSession, d: str, hint: str | None) -> DataFrame:
    c = load(spark, d, "customer").where("c_nationkey = 7")
    o = load(spark, d, "orders")
    return o.join(c.hint(hint) if hint else c, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_mktsegment")


@query(_JOIN)
def op_join_inner(spark: SparkSession, d: str) -> DataFrame:
    return _joined(spark, d, None)


@query(_JOIN)
def op_join_broadcast(spark: SparkSession, d: str) -> DataFrame:
    """Customers of one nation; the table of customers grows, so this is the twin for small tables only."""
    return _joined(spark, d, "broadcast")


@query(_JOIN)
def op_join_shuffle_hash(spark: SparkSession, d: str) -> DataFrame:
    return _joined(spark, d, "shuffle_hash")


@query(_JOIN)
def op_join_merge(spark: SparkSession, d: str) -> DataFrame:
    return _joined(spark, d, "merge")


@query("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_orderstatus = 'P' GROUP BY c_custkey")
def op_join_left(spark: SparkSession, d: str) -> DataFrame:
    o = load(spark, d, "orders").where("o_orderstatus = 'P'").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"))
    return load(spark, d, "customer").join(o, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("n"))


@query("SELECT coalesce(a.k, b.k) AS k, a.n AS n_orders, b.n AS n_parts FROM (SELECT month(o_orderdate) AS k, count(*) AS n FROM orders GROUP BY 1) a FULL JOIN (SELECT p_size AS k, count(*) AS n FROM part GROUP BY 1) b ON a.k = b.k")
def op_join_full(spark: SparkSession, d: str) -> DataFrame:
    a = load(spark, d, "orders").groupBy(F.month("o_orderdate").alias("k")).agg(F.count(F.lit(1)).alias("n_orders"))
    b = load(spark, d, "part").groupBy(F.col("p_size").alias("k")).agg(F.count(F.lit(1)).alias("n_parts"))
    return a.join(b, "k", "full").select(F.col("k").cast("long").alias("k"), "n_orders", "n_parts")


@query("SELECT DISTINCT 'p_brand' AS col_name, p_brand AS col_val FROM part WHERE p_brand NOT IN (SELECT p_brand FROM part WHERE p_size = 1)")
def op_unseen_values(spark: SparkSession, d: str) -> DataFrame:
    part = load(spark, d, "part")
    return recode.unseen_values(part, recode.fit_map(part.where("p_size = 1"), ["p_brand"]), ["p_brand"])


@query("SELECT p_partkey FROM part WHERE p_brand IN (SELECT p_brand FROM part WHERE p_size = 1)")
def op_semi_join(spark: SparkSession, d: str) -> DataFrame:
    part = load(spark, d, "part")
    return part.join(part.where("p_size = 1").select("p_brand"), "p_brand", "left_semi").select("p_partkey")


@query("SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity > 49)")
def op_exists(spark: SparkSession, d: str) -> DataFrame:
    big = load(spark, d, "lineitem").where("l_quantity > 49").select("l_orderkey")
    return load(spark, d, "orders").join(big, F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").select("o_orderkey")


@query("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders)")
def op_scalar_subquery(spark: SparkSession, d: str) -> DataFrame:
    o = load(spark, d, "orders")
    mean = o.agg(F.avg("o_totalprice").alias("mean"))
    return o.join(F.broadcast(mean), F.col("o_totalprice") > F.col("mean")).select("o_orderkey")


@query("SELECT p_partkey, CASE WHEN p_size <= 10 THEN 'small' WHEN p_size <= 30 THEN 'middle' ELSE 'large' END AS bin FROM part")
def op_bin_join(spark: SparkSession, d: str) -> DataFrame:
    """A range join of a number with its bins: three rows of a literal, broadcast."""
    bins = spark.createDataFrame([("small", 0, 10), ("middle", 11, 30), ("large", 31, 1000)], "bin string, low int, high int")
    return load(spark, d, "part").join(F.broadcast(bins), F.col("p_size").between(F.col("low"), F.col("high"))).select("p_partkey", "bin")


@query("SELECT o_orderkey, (SELECT max(event_id) FROM events e WHERE e.user_id = o.o_custkey AND e.ts <= o.o_orderdate) AS event_id FROM orders o")
def op_asof_c(spark: SparkSession, d: str) -> DataFrame:
    """The last event of a customer at or before an order, by one window over both: no join of all pairs.

    Customers are dealt by key; a customer's rows are sorted, not gathered, so a busy one costs a sort of its own.
    """
    e = load(spark, d, "events").select(F.col("user_id").alias("k"), "ts", "event_id", F.lit(None).cast("long").alias("o_orderkey"))
    o = load(spark, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").alias("ts"), F.lit(None).cast("long").alias("event_id"), "o_orderkey")
    w = Window.partitionBy("k").orderBy("ts", F.col("o_orderkey").asc_nulls_first(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(o).withColumn("event_id", F.last("event_id", ignorenulls=True).over(w)).where("o_orderkey IS NOT NULL").select("o_orderkey", "event_id")


@query("SELECT l_returnflag, count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi, round(sum(l_extendedprice), 2) AS total FROM lineitem GROUP BY 1")
def op_value_counts(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.round(F.sum("l_extendedprice"), 2).alias("total"))


@query("SELECT count(DISTINCT l_returnflag) AS flags, count(DISTINCT l_linestatus) AS statuses FROM lineitem")
def op_cardinalities(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").agg(F.count_distinct("l_returnflag").alias("flags"), F.count_distinct("l_linestatus").alias("statuses"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def op_crosstab_cube(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p_type, p_brand, count(*) AS n FROM part GROUP BY ROLLUP (p_type, p_brand)")
def op_rollup(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part").rollup("p_type", "p_brand").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p_type, p_size, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_type), (p_size))")
def op_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    part = load(spark, d, "part")
    return part.groupingSets([["p_type"], ["p_size"]], "p_type", "p_size").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_linestatus, count(*) FILTER (WHERE l_returnflag = 'A') AS \"A\", count(*) FILTER (WHERE l_returnflag = 'N') AS \"N\", count(*) FILTER (WHERE l_returnflag = 'R') AS \"R\" FROM lineitem GROUP BY 1")
def op_pivot(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "lineitem").groupBy("l_linestatus").pivot("l_returnflag", ["A", "N", "R"]).count()


@query("SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS q FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)")
def op_window_ranks(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy("c_mktsegment")
    q = Window.partitionBy("c_nationkey").orderBy(F.col("c_acctbal").desc(), "c_custkey")
    return load(spark, d, "customer").select("c_custkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(q).cast("long").alias("q"))


@query("SELECT k, n, coalesce(sum(n) OVER (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS before, lag(n) OVER (ORDER BY k) AS prev FROM (SELECT l_orderkey % 64 AS k, count(*) AS n FROM lineitem GROUP BY 1)")
def op_prefix_offsets(spark: SparkSession, d: str) -> DataFrame:
    """Counts of 64 buckets and what stands before each: the numbering of range partitions; the window sees 64 rows."""
    n = load(spark, d, "lineitem").groupBy((F.col("l_orderkey") % 64).alias("k")).agg(F.count(F.lit(1)).alias("n"))
    w = Window.orderBy("k")
    return n.select("k", "n", F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"), F.lag("n").over(w).alias("prev"))


@query("SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS last3, first_value(event_type) OVER (PARTITION BY user_id ORDER BY event_id) AS first_type FROM events")
def op_window_frames(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("event_id")
    return load(spark, d, "events").select("event_id", F.round(F.sum("value").over(w.rowsBetween(-2, 0)), 6).alias("last3"), F.first("event_type").over(w).alias("first_type"))


@query("SELECT p_brand, count(*) AS n FROM part GROUP BY 1 ORDER BY n DESC, p_brand LIMIT 5")
def op_topk_values(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part").groupBy("p_brand").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "p_brand").limit(5)


@query("SELECT DISTINCT o_orderstatus AS v FROM orders EXCEPT SELECT DISTINCT l_linestatus FROM lineitem")
def op_domain_diff(spark: SparkSession, d: str) -> DataFrame:
    a, b = load(spark, d, "orders").select(F.col("o_orderstatus").alias("v")), load(spark, d, "lineitem").select(F.col("l_linestatus").alias("v"))
    return a.distinct().exceptAll(b.distinct())


@query("SELECT o_orderstatus AS v FROM orders INTERSECT SELECT l_linestatus FROM lineitem")
def op_domain_shared(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "orders").select(F.col("o_orderstatus").alias("v")).intersect(load(spark, d, "lineitem").select("l_linestatus"))


@query("SELECT c_custkey, 'balance' AS name, c_acctbal AS value FROM customer UNION ALL SELECT c_custkey, 'nation', c_nationkey::DOUBLE FROM customer")
def op_unpivot(spark: SparkSession, d: str) -> DataFrame:
    rows = load(spark, d, "customer").select("c_custkey", F.col("c_acctbal").alias("balance"), F.col("c_nationkey").cast("double").alias("nation"))
    return rows.unpivot("c_custkey", ["balance", "nation"], "name", "value")


@query("SELECT vec_id, unnest(range(64)) AS pos, unnest(embedding)::DOUBLE AS x FROM embeddings")
def op_explode(spark: SparkSession, d: str) -> DataFrame:
    rows = load(spark, d, "embeddings").select("vec_id", F.posexplode("embedding").alias("pos", "x"))
    return rows.select("vec_id", F.col("pos").cast("long").alias("pos"), F.col("x").cast("double").alias("x"))


@query("SELECT c_custkey FROM customer WHERE ('0x' || substr(md5(CAST(c_custkey AS VARCHAR)), 1, 4))::BIGINT < 6554")
def op_hash_sample(spark: SparkSession, d: str) -> DataFrame:
    """A tenth of the customers by a hash of their key: the same ones on every run."""
    return load(spark, d, "customer").where(F.conv(F.substring(F.md5(F.col("c_custkey").cast("string")), 1, 4), 16, 10).cast("long") < 6554).select("c_custkey")


@query("SELECT n_name, r_name FROM nation CROSS JOIN region WHERE n_regionkey <> r_regionkey")
def op_theta_join(spark: SparkSession, d: str) -> DataFrame:
    """Two tables of fixed size."""
    return load(spark, d, "nation").join(F.broadcast(load(spark, d, "region")), F.col("n_regionkey") != F.col("r_regionkey")).select("n_name", "r_name")


@query("SELECT c_custkey, lower(trim(c_mktsegment)) AS seg, substr(c_name, 1, 4) AS head, concat_ws('-', c_mktsegment, c_nationkey) AS both_of, regexp_replace(c_name, '[^0-9A-Za-z]+', '_', 'g') AS safe, len(c_name)::BIGINT AS n FROM customer")
def fn_string(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "customer").select("c_custkey", F.lower(F.trim("c_mktsegment")).alias("seg"), F.substring("c_name", 1, 4).alias("head"), F.concat_ws("-", "c_mktsegment", F.col("c_nationkey").cast("string")).alias("both_of"), F.regexp_replace("c_name", "[^0-9A-Za-z]+", "_").alias("safe"), F.length("c_name").cast("long").alias("n"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(date_trunc('month', o_orderdate) AS DATE) AS month_start, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def fn_date(spark: SparkSession, d: str) -> DataFrame:
    day = F.col("o_orderdate").cast("date")
    return load(spark, d, "orders").select("o_orderkey", F.year(day).cast("long").alias("y"), F.month(day).cast("long").alias("m"), F.trunc(day, "month").alias("month_start"), F.datediff(day, F.lit("1992-01-01").cast("date")).cast("long").alias("days"))


@query("SELECT c_custkey, round(abs(c_acctbal), 1) AS a, round(sqrt(abs(c_acctbal)), 6) AS s, round(ln(1 + abs(c_acctbal)), 6) AS l, c_custkey % 7 AS m FROM customer")
def fn_math(spark: SparkSession, d: str) -> DataFrame:
    x = F.abs("c_acctbal")
    return load(spark, d, "customer").select("c_custkey", F.round(x, 1).alias("a"), F.round(F.sqrt(x), 6).alias("s"), F.round(F.log1p(x), 6).alias("l"), F.pmod("c_custkey", F.lit(7)).alias("m"))


@query("SELECT c_custkey, round((c_acctbal - avg(c_acctbal) OVER ()) / stddev_pop(c_acctbal) OVER (), 6) AS c_acctbal FROM customer")
def fn_z_score(spark: SparkSession, d: str) -> DataFrame:
    return fn.z_score(load(spark, d, "customer").select("c_custkey", "c_acctbal"), ["c_acctbal"])


@query("SELECT p_partkey, round((p_retailprice - min(p_retailprice) OVER ()) / (max(p_retailprice) OVER () - min(p_retailprice) OVER ()), 6) AS p_retailprice FROM part")
def fn_min_max(spark: SparkSession, d: str) -> DataFrame:
    return fn.min_max(load(spark, d, "part").select("p_partkey", "p_retailprice"), ["p_retailprice"])


@query("SELECT o_orderkey, CASE o_orderstatus WHEN 'F' THEN 1 WHEN 'O' THEN 2 ELSE 3 END AS c, coalesce(nullif(o_orderstatus, 'P'), 'none') AS s FROM orders")
def fn_conditional(spark: SparkSession, d: str) -> DataFrame:
    s = F.col("o_orderstatus")
    return load(spark, d, "orders").select("o_orderkey", F.when(s == "F", 1).when(s == "O", 2).otherwise(3).alias("c"), F.coalesce(F.nullif(s, F.lit("P")), F.lit("none")).alias("s"))


@query("SELECT vec_id, len(embedding)::BIGINT AS n, embedding[1]::DOUBLE AS head, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 6) AS norm2, list_transform(embedding[1:3], lambda x: x::DOUBLE * 2) AS twice FROM embeddings")
def fn_array(spark: SparkSession, d: str) -> DataFrame:
    e = F.transform("embedding", lambda x: x.cast("double"))
    norm = F.aggregate(e, F.lit(0.0), lambda a, x: a + x * x)
    return load(spark, d, "embeddings").select("vec_id", F.size("embedding").cast("long").alias("n"), F.element_at(e, 1).alias("head"), F.round(norm, 6).alias("norm2"), F.transform(F.slice(e, 1, 3), lambda x: x * 2).alias("twice"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events")
def fn_json(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "events").select("event_id", fn.json_field(F.col("props"), "k").alias("k"))


@query("SELECT page_id, nullif(lower(regexp_extract(url, '://([^/?#]*)', 1)), '') AS host FROM pages")
def fn_url_host(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "pages").select("page_id", fn.url_host(F.col("url")).alias("host"))


@query("SELECT c_nationkey, list_sort(list(DISTINCT c_mktsegment)) AS segments FROM customer GROUP BY 1")
def udaf_domain(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "customer").groupBy("c_nationkey").agg(fn.domain_of("c_mktsegment").alias("segments"))


@query("SELECT l_orderkey % 4 AS producer, l_returnflag AS flag, CASE l_returnflag WHEN 'A' THEN 1 WHEN 'N' THEN 2 ELSE 3 END::BIGINT AS code FROM lineitem")
def udf_lookup(spark: SparkSession, d: str) -> DataFrame:
    look = fn.lookup_function({"A": 1, "N": 2, "R": 3})
    return load(spark, d, "lineitem").select((F.col("l_orderkey") % 4).alias("producer"), F.col("l_returnflag").alias("flag"), look("l_returnflag").alias("code"))
