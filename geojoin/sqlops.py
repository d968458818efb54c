"""Relational operators on the given tables, with the SQL they are held against: joins, groupings, windows, sets, scalar functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import relational as ops
from .sources.io import load, register


def _sql(text: str, *tables: str):
    """A query whose text both engines read alike."""

    def query(spark: SparkSession, sf: str) -> DataFrame:
        register(spark, sf, tables)
        return spark.sql(text)

    return query, text


def _seconds(c: str):
    """Whole seconds since 1970, rounded half to even as the SQL's cast does; a timestamp without a zone is taken as it stands."""
    return F.expr(f"CAST(rint(CAST(CAST(CAST(CAST({c} AS TIMESTAMP_NTZ) - TIMESTAMP_NTZ '1970-01-01 00:00:00' AS INTERVAL SECOND) AS DECIMAL(18, 6)) AS DOUBLE)) AS BIGINT)")


def _events(spark, sf) -> DataFrame:
    return load(spark, sf, "events").select("event_id", "user_id", "event_type", "value", _seconds("ts").alias("s"))


def asof(spark, sf):
    e = _events(spark, sf)
    a = e.filter("event_id % 2 = 0").select("user_id", "s", "event_id")
    b = e.filter("event_id % 2 = 1").groupBy("user_id", "s").agg(F.max("event_id").alias("prior"))
    return ops.asof_join(a, b, ["user_id"], "s", ["prior"]).select("event_id", "prior").filter("prior IS NOT NULL")


def range_(spark, sf):
    e = _events(spark, sf)
    a = e.select("user_id", F.col("s").alias("x"), F.col("event_id").alias("inner_id"))
    b = e.filter("event_id % 10 = 0").select("user_id", "event_id", F.col("s").alias("lo"), (F.col("s") + 3600).alias("hi"))
    return ops.range_join(a, b, ["user_id"], "x", "lo", "hi").groupBy("event_id").agg(F.count("*").alias("n"))


def theta(spark, sf):
    a = load(spark, sf, "region").select("r_regionkey")
    b = load(spark, sf, "nation").select("n_nationkey", "n_regionkey")
    return ops.theta_join(a, b, F.col("r_regionkey") < F.col("n_regionkey")).groupBy("r_regionkey").agg(F.count("*").alias("n"))


def topk_per_group(spark, sf):
    return ops.topk_per_group(load(spark, sf, "orders"), 2, ["o_custkey"], F.col("o_totalprice").desc(), F.col("o_orderkey")).select("o_custkey", "o_orderkey", "rank")


def range_frame(spark, sf):
    e = _events(spark, sf)
    return ops.range_window(e, ["user_id"], "s", 3600, F.count("*"), "n").select("event_id", "n")


def pivot(spark, sf):
    return ops.pivot(load(spark, sf, "lineitem"), ["l_returnflag"], "l_linestatus", ["F", "O"], F.count("l_orderkey")).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


def salted(spark, sf):
    return ops.salted_aggregate(load(spark, sf, "lineitem").select("l_suppkey", "l_linenumber", "l_orderkey"), ["l_suppkey"], "l_linenumber")


def cross(spark, sf):
    return ops.cross(load(spark, sf, "supplier").select("s_suppkey"), load(spark, sf, "region").select("r_regionkey"))


def limit_offset(spark, sf):
    return ops.page(load(spark, sf, "orders"), 50, 100, F.col("o_totalprice").desc(), F.col("o_orderkey")).select("o_orderkey")


def lateral_topk(spark, sf):
    lines = load(spark, sf, "lineitem").groupBy("l_orderkey", "l_suppkey").agg(F.sum("l_linenumber").alias("n"))
    lines = lines.select("l_orderkey", (F.col("n") * 1_000_000 + F.col("l_suppkey")).alias("score"))
    return ops.lateral_topk(lines, load(spark, sf, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey", 2, "score").select("o_custkey", "l_orderkey", "score")


def unpivot(spark, sf):
    return ops.unpivot(load(spark, sf, "customer").select("c_custkey", F.length("c_name").cast("long").alias("name"), F.length("c_mktsegment").cast("long").alias("segment")), ["c_custkey"], ["name", "segment"], "part", "n")


def weighted_quantile(spark, sf):
    return ops.weighted_quantile(load(spark, sf, "lineitem"), ["l_returnflag"], "l_quantity", "l_linenumber", 0.9)


_TS = "epoch(ts)::BIGINT"
_PAIRS = {
    "ops_semi": _sql("SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)", "orders", "lineitem"),
    "ops_anti": _sql("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)", "orders", "lineitem"),
    "ops_outer": _sql("SELECT coalesce(c_custkey, -1) AS c_custkey, coalesce(o_orderkey, -1) AS o_orderkey FROM (SELECT * FROM customer WHERE c_custkey <= 50) c FULL OUTER JOIN (SELECT * FROM orders WHERE o_orderkey <= 200) o ON c_custkey = o_custkey", "customer", "orders"),
    "ops_scalar_subquery": _sql("SELECT p_partkey FROM part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part)", "part"),
    "ops_cube": _sql("SELECT coalesce(l_returnflag, '*') AS a, coalesce(l_linestatus, '*') AS b, count(*) AS n, round(sum(l_quantity), 4) AS q FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)", "lineitem"),
    "ops_rollup": _sql("SELECT coalesce(o_orderstatus, '*') AS a, coalesce(o_orderpriority, '*') AS b, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)", "orders"),
    "ops_grouping_sets": _sql("SELECT coalesce(l_returnflag, '*') AS a, coalesce(l_linestatus, '*') AS b, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", "lineitem"),
    "ops_rank": _sql("SELECT o_orderkey, rank() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC) AS r, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC) AS d, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS n FROM orders", "orders"),
    "ops_cume_dist": _sql("SELECT o_orderkey, round(cume_dist() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice), 9) AS c, round(percent_rank() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice), 9) AS p FROM orders", "orders"),
    "ops_lag": _sql("SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) IS NULL AS first_one, lead(o_orderkey, 1, -1) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS next_one FROM orders", "orders"),
    "ops_moving_sum": _sql("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS s FROM orders", "orders"),
    "ops_topk": _sql("SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20", "orders"),
    "ops_union": _sql("SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier", "customer", "supplier"),
    "ops_intersect": _sql("SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier", "customer", "supplier"),
    "ops_except": _sql("SELECT n_nationkey AS k FROM nation EXCEPT SELECT s_nationkey FROM supplier WHERE s_suppkey <= 10", "nation", "supplier"),
    "ops_intersect_all": _sql("SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier", "customer", "supplier"),
    "ops_except_all": _sql("SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier", "customer", "supplier"),
    "ops_ntile": _sql("SELECT o_orderkey, CAST(ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS BIGINT) AS t, first_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderkey) AS f, coalesce(nth_value(o_orderkey, 2) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), -1) AS s FROM orders", "orders"),
    "ops_distinct": _sql("SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem", "lineitem"),
    "ops_dispersion": _sql("SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS s, round(var_samp(l_quantity), 6) AS v, round(corr(l_quantity, l_extendedprice), 9) AS c, round(regr_slope(l_extendedprice, l_quantity), 6) AS b FROM lineitem GROUP BY l_returnflag", "lineitem"),
    "ops_filtered_agg": _sql("SELECT l_returnflag, count(*) FILTER (WHERE l_quantity > 25) AS n, count(DISTINCT l_suppkey) AS d, min(l_linenumber) AS lo, max(l_linenumber) AS hi FROM lineitem GROUP BY l_returnflag", "lineitem"),
    "ops_arg_extreme": _sql("SELECT o_custkey, max_by(o_orderkey, o_totalprice) AS k FROM orders GROUP BY o_custkey", "orders"),
    "ops_filters": _sql("SELECT l_orderkey, l_linenumber, l_partkey FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND NOT l_discount > 0.05 AND l_linestatus LIKE 'F%'", "lineitem"),
    "ops_string": _sql("SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substr(p_name, 1, 3) AS s, concat(p_brand, '-', p_type) AS c, replace(p_type, 'M', 'm') AS r, trim(p_name) AS t FROM part", "part"),
    "ops_date": _sql("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS STRING) AS t FROM orders", "orders"),
    "ops_case": _sql("SELECT o_orderkey, CASE WHEN o_orderstatus = 'F' THEN 'done' WHEN o_totalprice > 100000 THEN 'big' ELSE 'open' END AS c, coalesce(nullif(o_orderstatus, 'O'), '-') AS n FROM orders", "orders"),
    "ops_math": _sql("SELECT p_partkey, CAST(floor(p_retailprice) AS BIGINT) AS f, CAST(ceil(p_retailprice) AS BIGINT) AS c, round(sqrt(p_retailprice), 6) AS s, round(ln(p_retailprice), 6) AS l, greatest(p_size, 10) AS g, least(p_size, 10) AS e FROM part", "part"),
}
QUERIES = {k: q for k, (q, _) in _PAIRS.items()}
ORACLES = {k: t for k, (_, t) in _PAIRS.items()}
ORACLES["ops_date"] = ORACLES["ops_date"].replace("AS STRING", "AS VARCHAR")


def array_(spark, sf):
    v = F.col("embedding")
    return load(spark, sf, "embeddings").select("vec_id", F.size(v).alias("n"), F.round(F.aggregate(v, F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 4).alias("norm2"), F.round(F.element_at(v, 1).cast("double"), 6).alias("head"))


def json_(spark, sf):
    return load(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


def bit(spark, sf):
    return load(spark, sf, "orders").groupBy("o_orderstatus").agg(F.bit_or("o_orderkey").alias("o"), F.bit_and("o_orderkey").alias("a"), F.bit_xor("o_orderkey").alias("x"))


def map_(spark, sf):
    n = load(spark, sf, "nation")
    m = n.groupBy("n_regionkey").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("n_nationkey", "n_name")))).alias("m"))
    return m.select("n_regionkey", F.size("m").alias("n"), F.array_min(F.map_keys("m")).alias("lo"), F.array_max(F.map_values("m")).alias("hi"))


def percentile(spark, sf):
    rows = load(spark, sf, "events")
    return rows.groupBy("event_type").agg(F.round(F.percentile("value", 0.9), 6).alias("p90"), F.round(F.percentile("value", 0.5), 6).alias("p50"))


def histogram(spark, sf):
    return ops.histogram(load(spark, sf, "part"), "p_size", 0, 50, 10)


QUERIES |= {
    "ops_asof": asof, "ops_range": range_, "ops_theta": theta, "ops_topk_per_group": topk_per_group, "ops_range_frame": range_frame, "ops_pivot": pivot,
    "ops_salted_agg": salted, "ops_array": array_, "ops_json": json_, "ops_bit": bit, "ops_map": map_, "ops_percentile": percentile, "ops_histogram": histogram,
    "ops_cross": cross, "ops_limit_offset": limit_offset, "ops_lateral_topk": lateral_topk, "ops_unpivot": unpivot, "ops_weighted_quantile": weighted_quantile,
}
ORACLES |= {
    "ops_asof": f"SELECT a.event_id, b.prior FROM (SELECT event_id, user_id, {_TS} AS s FROM events WHERE event_id % 2 = 0) a ASOF JOIN (SELECT user_id, {_TS} AS s, max(event_id) AS prior FROM events WHERE event_id % 2 = 1 GROUP BY ALL) b ON a.user_id = b.user_id AND a.s >= b.s",
    "ops_range": f"SELECT b.event_id, count(*) AS n FROM (SELECT event_id, user_id, {_TS} AS lo FROM events WHERE event_id % 10 = 0) b JOIN (SELECT user_id, {_TS} AS x FROM events) a ON a.user_id = b.user_id AND x >= lo AND x < lo + 3600 GROUP BY b.event_id",
    "ops_theta": "SELECT r_regionkey, count(*) AS n FROM region JOIN nation ON r_regionkey < n_regionkey GROUP BY r_regionkey",
    "ops_topk_per_group": "SELECT o_custkey, o_orderkey, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rank FROM orders) WHERE rank <= 2",
    "ops_range_frame": f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY {_TS} RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events",
    "ops_pivot": "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY l_returnflag",
    "ops_salted_agg": "SELECT l_suppkey, sum(l_linenumber)::BIGINT AS total, count(*) AS n FROM lineitem GROUP BY l_suppkey",
    "ops_array": "SELECT vec_id, len(embedding)::INT AS n, round(list_sum([x::DOUBLE * x::DOUBLE for x in embedding]), 4) AS norm2, round(embedding[1]::DOUBLE, 6) AS head FROM embeddings",
    "ops_json": "SELECT event_id, json_extract_string(props, '$.k')::BIGINT AS k FROM events",
    "ops_bit": "SELECT o_orderstatus, bit_or(o_orderkey) AS o, bit_and(o_orderkey) AS a, bit_xor(o_orderkey) AS x FROM orders GROUP BY o_orderstatus",
    "ops_map": "SELECT n_regionkey, count(*)::INT AS n, min(n_nationkey) AS lo, max(n_name) AS hi FROM nation GROUP BY n_regionkey",
    "ops_percentile": "SELECT event_type, round(quantile_cont(value, 0.9), 6) AS p90, round(quantile_cont(value, 0.5), 6) AS p50 FROM events GROUP BY event_type",
    "ops_cross": "SELECT s_suppkey, r_regionkey FROM supplier, region",
    "ops_limit_offset": "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 50 OFFSET 100",
    "ops_lateral_topk": "SELECT o_custkey, o_orderkey AS l_orderkey, score FROM orders, LATERAL (SELECT (sum(l_linenumber) * 1000000 + l_suppkey)::BIGINT AS score FROM lineitem WHERE l_orderkey = o_orderkey GROUP BY l_suppkey ORDER BY score DESC LIMIT 2)",
    "ops_unpivot": "SELECT c_custkey, unnest(['name', 'segment']) AS part, unnest([length(c_name), length(c_mktsegment)]) AS n FROM customer",
    "ops_weighted_quantile": "SELECT l_returnflag, min(v) FILTER (c >= 0.9::DOUBLE * t) AS l_quantity FROM (SELECT l_returnflag, l_quantity AS v, sum(l_linenumber) OVER (PARTITION BY l_returnflag ORDER BY l_quantity) AS c, sum(l_linenumber) OVER (PARTITION BY l_returnflag) AS t FROM lineitem) GROUP BY l_returnflag",
    "ops_histogram": "SELECT floor(p_size / 5.0)::BIGINT + 1 AS bin, count(*) AS n FROM part GROUP BY ALL",
}
