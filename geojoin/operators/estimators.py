"""Aggregates of the join from a sample of it."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Z = 1.959963984540054


def estimate(sample: DataFrame, size: int, join_size: float | Column, agg: str, col: str | None = None, predicate: Column | str | None = None,
             group_by: list[str] | None = None, q: float = 0.9, z: float = Z) -> DataFrame:
    """est, lo, hi (per group): COUNT and SUM scale by the join's size, AVG is a mean, QUANTILE a percentile with an order-statistic interval.

    ``size`` is the number of draws, of which the sample may have been filtered. Intervals take the weights as given; with sampled
    weights the variance between weight sets comes on top, so repeat over seeds.
    """
    rows = sample.filter(predicate) if predicate is not None else sample
    by = rows.groupBy(*(group_by or []))
    n, s = F.count("*").cast("double"), float(size)
    total = join_size if isinstance(join_size, Column) else F.lit(float(join_size))
    if agg == "count":
        p = n / s
        est, half = total * p, total * z * F.sqrt(p * (1 - p) / s)
    elif agg == "sum":
        x = F.col(col).cast("double")
        mean, square = F.sum(x) / s, F.sum(x * x) / s
        est, half = total * mean, total * z * F.sqrt(F.greatest(square - mean * mean, F.lit(0.0)) / s)
    elif agg == "avg":
        est, half = F.avg(F.col(col).cast("double")), z * F.coalesce(F.stddev_samp(F.col(col).cast("double")), F.lit(0.0)) / F.sqrt(n)
    elif agg == "quantile":
        x = F.col(col).cast("double")
        m = int(s)
        d = z * math.sqrt(q * (1 - q) / max(m, 1))
        return by.agg(F.percentile(x, q).alias("est"), F.percentile(x, max(q - d, 0.0)).alias("lo"), F.percentile(x, min(q + d, 1.0)).alias("hi"))
    else:
        raise ValueError(f"agg is count, sum, avg or quantile, not {agg!r}")
    return by.agg(est.alias("est"), (est - half).alias("lo"), (est + half).alias("hi"))


def linear_fit(sample: DataFrame, y: str, x: str) -> DataFrame:
    """slope, intercept of y on x: a sample of the join is training data like the join itself."""
    return sample.agg(F.regr_slope(y, x).alias("slope"), F.regr_intercept(y, x).alias("intercept"))
