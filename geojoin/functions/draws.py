"""Draws that depend on a seed and on values only, and weighted picking with replacement.

``uniform01`` is 52 bits of md5, so that the same draw can be made in any SQL engine and neither partitioning nor retries change it;
``mode='fast'`` uses xxhash64. ``pick`` finds for each draw the tuple of its group in whose stretch of cumulative weight it falls.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SCALE = 4503599627370496.0  # 2**52


def uniform01(seed: int, tag: str, *parts: Column | str, mode: str = "md5") -> Column:
    cols = [F.lit(str(seed)), F.lit(tag), *((F.col(p) if isinstance(p, str) else p).cast("string") for p in parts)]
    text = F.concat_ws("|", *cols)
    if mode == "fast":
        return F.shiftrightunsigned(F.xxhash64(text), 12).cast("double") / F.lit(SCALE)
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("long") / F.lit(SCALE)


def cumulative(tuples: DataFrame, group: list[str], order: list[str], w: str = "w") -> DataFrame:
    """Tuples of weight with lo, the share of its group's weight before the tuple; groups are keys, buckets or sites, never whole tables."""
    by = Window.partitionBy(*group)
    before = F.coalesce(F.sum(w).over(by.orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)).cast("double"), F.lit(0.0))
    return tuples.filter(F.col(w) > 0).withColumn("lo", before / F.sum(w).over(by).cast("double"))


def pick(tuples: DataFrame, draws: DataFrame, group: list[str], keep: list[str], plan: str = "asof") -> DataFrame:
    """For each draw (group, u, any columns) the last tuple of its group with lo <= u; draws of absent groups vanish.

    tuples: group columns, lo, keep. Since lo is a share, draws need no totals. ``asof`` sorts tuples and draws of a group together and
    looks back; ``range_join`` compares every draw of a group with every tuple, which is the better plan only where groups are very small.
    """
    rest = [c for c in draws.columns if c not in group and c != "u"]
    if plan == "range_join":
        hi = F.lead("lo").over(Window.partitionBy(*group).orderBy("lo", *keep))
        cells = tuples.withColumn("hi", hi).select(*group, "lo", "hi", *keep)
        inside = (F.col("u") >= F.col("lo")) & (F.col("hi").isNull() | (F.col("u") < F.col("hi")))
        return draws.join(cells, group).filter(inside).drop("lo", "hi", "u")
    if plan != "asof":
        raise ValueError(f"plan is asof or range_join, not {plan!r}")
    kinds = dict(draws.dtypes)
    left = tuples.select(*group, F.col("lo").alias("pos"), F.lit(0).alias("is_draw"), F.struct(*keep).alias("hit"), *[F.lit(None).cast(kinds[c]).alias(c) for c in rest])
    hit = next(f for f in left.schema.fields if f.name == "hit").dataType
    right = draws.select(*group, F.col("u").alias("pos"), F.lit(1).alias("is_draw"), F.lit(None).cast(hit).alias("hit"), *rest)
    back = Window.partitionBy(*group).orderBy("pos", "is_draw").rowsBetween(Window.unboundedPreceding, 0)
    found = left.unionByName(right).withColumn("hit", F.last("hit", ignorenulls=True).over(back)).filter("is_draw = 1 AND hit IS NOT NULL")
    return found.select(*group, *rest, *[F.col(f"hit.{c}").alias(c) for c in keep])
