"""Relational operators that users of samples and weights need, as thin compositions of built-in ones."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BROADCAST_BYTES = 64 << 20


def join(left: DataFrame, right: DataFrame, on: list[str] | Column, how: str = "inner", strategy: str | None = None) -> DataFrame:
    """An equi-join; strategy is broadcast, shuffle_hash or merge, or left to the optimiser. A broadcast is only asked for where the plan's
    own size estimate of the right side is within bounds."""
    if strategy == "broadcast":
        size = int(str(right._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        strategy = "broadcast" if size <= BROADCAST_BYTES else "shuffle_hash"
    return left.join(right.hint(strategy) if strategy else right, on, how)


def semi(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_semi")


def anti(left: DataFrame, right: DataFrame, on) -> DataFrame:
    return left.join(right, on, "left_anti")


def range_join(left: DataFrame, right: DataFrame, key: list[str], x: str, lo: str, hi: str) -> DataFrame:
    """Rows with equal keys and lo <= x < hi."""
    return left.join(right, key).filter((F.col(lo) <= F.col(x)) & (F.col(x) < F.col(hi)))


def asof_join(left: DataFrame, right: DataFrame, key: list[str], on: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the last right row of its key not after it (null if none): one sort of both sides by key."""
    kinds = dict(left.dtypes)
    rest = [c for c in left.columns if c not in key and c != on]
    b = right.select(*key, on, F.lit(0).alias("_side"), F.struct(*values).alias("_hit"), *[F.lit(None).cast(kinds[c]).alias(c) for c in rest])
    a = left.select(*key, on, F.lit(1).alias("_side"), F.lit(None).cast(b.schema["_hit"].dataType).alias("_hit"), *rest)
    back = Window.partitionBy(*key).orderBy(on, "_side").rowsBetween(Window.unboundedPreceding, 0)
    out = b.unionByName(a).withColumn("_hit", F.last("_hit", ignorenulls=True).over(back)).filter("_side = 1")
    return out.select(*key, on, *rest, *[F.col(f"_hit.{c}").alias(c) for c in values])


def theta_join(left: DataFrame, right: DataFrame, cond: Column) -> DataFrame:
    """Any condition, by nested loops: for brute-force references on small tables only."""
    return left.crossJoin(right).filter(cond)


def cross(left: DataFrame, right: DataFrame) -> DataFrame:
    """All pairs, for grids: the right side must be small by the plan's own size estimate, and is broadcast."""
    size = int(str(right._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if size > BROADCAST_BYTES:
        raise ValueError(f"the right side of a cross join may take {BROADCAST_BYTES} bytes, not {size}")
    return left.crossJoin(F.broadcast(right))


def sort(df: DataFrame, *order: Column | str, inside: bool = False) -> DataFrame:
    """A global order by ranges, or with ``inside`` an order of each partition without a shuffle."""
    return df.sortWithinPartitions(*order) if inside else df.orderBy(*order)


def page(df: DataFrame, rows: int, skip: int, *order: Column) -> DataFrame:
    """Rows skip + 1 .. skip + rows of the order; each task keeps no more than these before the last step."""
    return df.orderBy(*order).offset(skip).limit(rows)


def unpivot(df: DataFrame, keys: list[str], cols: list[str], name: str = "name", value: str = "value") -> DataFrame:
    return df.unpivot(keys, cols, name, value)


def weighted_quantile(df: DataFrame, group: list[str], value: str, weight: str, q: float, points: int = 256) -> DataFrame:
    """(group, value): the least value up to which a share q of the group's weight lies; null is a group like any other.

    Weights of equal values are summed first, then those between ``points`` quantiles of all values; only the cell that holds a group's
    answer is put in order, so no task sorts a whole group. Rows whose value or weight is null, or whose weight isn't positive, don't count.
    """
    own = df.filter((F.col(weight) > 0) & F.col(value).isNotNull()).groupBy(*group, value).agg(F.sum(weight).alias("_w"))
    grid = own.agg(F.percentile_approx(value, [(k + 1) / points for k in range(points)], 10_000).alias("x")).first()["x"]  # ``points`` numbers
    marks = F.array(*(F.lit(x) for x in sorted(set(grid or []))))
    own = own.withColumn("_cell", F.size(F.filter(marks, lambda x: x < F.col(value))) if grid else F.lit(0))
    run = lambda w: F.sum("_w").over(w.rowsBetween(Window.unboundedPreceding, 0))
    cells = own.groupBy(*group, "_cell").agg(F.sum("_w").alias("_w"))
    all_ = Window.partitionBy(*group)
    cells = cells.select(*group, "_cell", (run(all_.orderBy("_cell")) - F.col("_w")).alias("_base"), (F.lit(float(q)) * F.sum("_w").over(all_)).alias("_need"), "_w")
    hit = cells.filter(F.col("_base") + F.col("_w") >= F.col("_need")).groupBy(*group).agg(F.min(F.struct("_cell", "_base", "_need")).alias("_hit"))
    same = [F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}")) for c in group] + [F.col("a._cell") == F.col("b._hit._cell")]
    near = own.alias("a").join(hit.alias("b"), same).select(*[F.col(f"a.{c}").alias(c) for c in group], F.col(f"a.{value}").alias(value), "_w", "_hit")
    return near.withColumn("_c", run(all_.orderBy(value)) + F.col("_hit._base")).filter("_c >= _hit._need").groupBy(*group).agg(F.min(value).alias(value))


def topk(df: DataFrame, k: int, *order: Column) -> DataFrame:
    return df.orderBy(*order).limit(k)


def topk_per_group(df: DataFrame, k: int, group: list[str], *order: Column) -> DataFrame:
    """Spark keeps k rows per group and task before it shuffles (a group limit under the rank filter)."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*group).orderBy(*order))).filter(F.col("rank") <= k)


def rank(df: DataFrame, kind: str, group: list[str], *order: Column) -> DataFrame:
    f = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist}[kind]
    return df.withColumn(kind, f().over(Window.partitionBy(*group).orderBy(*order)))


def range_window(df: DataFrame, group: list[str], seconds: str, before: int, agg: Column, name: str) -> DataFrame:
    """An aggregate over the rows of the group at most ``before`` seconds earlier."""
    return df.withColumn(name, agg.over(Window.partitionBy(*group).orderBy(seconds).rangeBetween(-before, 0)))


def aggregate(df: DataFrame, keys: list[str], **aggs: Column) -> DataFrame:
    return df.groupBy(*keys).agg(*(v.alias(k) for k, v in aggs.items()))


def salted_aggregate(df: DataFrame, keys: list[str], value: str, salts: int = 32) -> DataFrame:
    """Sum and count of hot keys in two steps for plans in which partial aggregation can't help (after a join that scatters a key)."""
    part = df.withColumn("_salt", F.pmod(F.xxhash64(*df.columns), F.lit(salts))).groupBy(*keys, "_salt").agg(F.sum(value).alias("s"), F.count("*").alias("n"))
    return part.groupBy(*keys).agg(F.sum("s").alias("total"), F.sum("n").alias("n"))


def histogram(df: DataFrame, col: str, lo: float, hi: float, bins: int) -> DataFrame:
    return df.groupBy(F.width_bucket(F.col(col), F.lit(float(lo)), F.lit(float(hi)), F.lit(bins)).alias("bin")).agg(F.count("*").alias("n"))


def pivot(df: DataFrame, keys: list[str], col: str, values: list, agg: Column) -> DataFrame:
    return df.groupBy(*keys).pivot(col, values).agg(agg)


def percentile(df: DataFrame, col: str, q: float, exact: bool = True) -> DataFrame:
    f = F.percentile(F.col(col), q) if exact else F.percentile_approx(F.col(col), q)
    return df.agg(f.alias("value"))


def sketch(df: DataFrame, col: str, kind: str) -> DataFrame:
    """Distinct counts (hll, theta), quantiles (kll), most frequent values (top) by mergeable sketches; sizes don't grow with the rows."""
    if kind == "theta":
        return df.agg(F.expr(f"theta_sketch_estimate(theta_sketch_agg({col}))").alias("value"))
    if kind == "top":
        return df.agg(F.expr(f"approx_top_k({col}, 10)").alias("t")).select(F.explode("t").alias("t")).select("t.item", F.col("t.count").alias("n"))
    if kind == "hll":
        return df.agg(F.hll_sketch_estimate(F.hll_sketch_agg(col)).alias("value"))
    if kind == "kll":
        return df.agg(F.expr(f"kll_sketch_get_quantile_double(kll_sketch_agg_double({col}), 0.5D)").alias("value"))
    raise ValueError(f"kind is hll, theta, kll or top, not {kind!r}")


def lateral_topk(df: DataFrame, groups: DataFrame, key: str, k: int, order: str) -> DataFrame:
    """For each group the k first rows: what a lateral subquery says, planned as a rank per key."""
    return groups.join(topk_per_group(df, k, [key], F.col(order).desc()), key)
