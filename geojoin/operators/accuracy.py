"""How good a sample is: key frequencies, tuples, independence, distributions, aggregate errors."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.stats import chi2_pvalue, intervals_overlap, mean_interval


def chi_square_cells(sample_keys: DataFrame, key_weights: DataFrame, size: int, least: float = 5.0) -> DataFrame:
    """(cell, observed, expected): the sampled count of each key against size * w_k / W; keys expected fewer than ``least`` times are one
    pooled cell, '*'. sample_keys: k of each draw; key_weights: (k, w) of the table the keys are of."""
    total = key_weights.agg(F.sum("w").cast("double").alias("all_w"))  # one row
    expected = key_weights.crossJoin(F.broadcast(total)).select("k", (F.lit(float(size)) * F.col("w").cast("double") / F.col("all_w")).alias("expected"))
    got = sample_keys.groupBy("k").agg(F.count("*").alias("observed"))
    both = expected.join(got, "k", "left").withColumn("observed", F.coalesce("observed", F.lit(0)))
    cell = F.when(F.col("expected") >= least, F.col("k").cast("string")).otherwise(F.lit("*"))
    return both.groupBy(cell.alias("cell")).agg(F.sum("observed").alias("observed"), F.sum("expected").alias("expected"))


def chi_square(cells: DataFrame) -> DataFrame:
    """One row: chi2, df."""
    d = F.col("observed") - F.col("expected")
    return cells.agg(F.sum(d * d / F.col("expected")).alias("chi2"), (F.count("*") - 1).alias("df"))


def p_value(cells: DataFrame) -> float:
    row = chi_square(cells).first()
    return chi2_pvalue(row["chi2"] or 0.0, int(row["df"]))


def tuple_uniformity(sample: DataFrame, joined: DataFrame, ids: list[str], size: int) -> DataFrame:
    """chi2, df over all tuples of the join, each expected equally often; brute force, for small joins."""
    n = joined.agg(F.count("*").alias("n"))
    got = sample.groupBy(*ids).agg(F.count("*").alias("observed"))
    cells = joined.groupBy(*ids).agg(F.count("*").alias("m")).join(got, ids, "left").crossJoin(F.broadcast(n))
    cells = cells.select(F.coalesce("observed", F.lit(0)).alias("observed"), (F.lit(float(size)) * F.col("m") / F.col("n")).alias("expected"))
    return chi_square(cells)


def independence(sample: DataFrame, bit: Column) -> DataFrame:
    """chi2, df of consecutive draws: does a property of one draw tell that of the next? (two-by-two table of pairs)"""
    pairs = sample.select(F.col("draw_id"), bit.cast("int").alias("b"))
    nxt = pairs.select((F.col("draw_id") - 1).alias("draw_id"), F.col("b").alias("c"))
    cells = pairs.join(nxt, "draw_id").groupBy("b", "c").agg(F.count("*").alias("n"))
    return contingency(cells, "b", "c", "n")


def contingency(cells: DataFrame, a: str, b: str, n: str) -> DataFrame:
    """chi2, df of a table of counts."""
    rows, cols = cells.groupBy(a).agg(F.sum(n).alias("ra")), cells.groupBy(b).agg(F.sum(n).alias("rb"))
    grid = rows.crossJoin(cols).join(cells, [a, b], "left").withColumn("o", F.coalesce(F.col(n), F.lit(0)))  # categories, not rows
    total = F.sum("o").over(Window.partitionBy())
    e = F.col("ra") * F.col("rb") / total
    out = grid.withColumn("part", (F.col("o") - e) * (F.col("o") - e) / e)
    return out.agg(F.sum("part").alias("chi2"), ((F.countDistinct(a) - 1) * (F.countDistinct(b) - 1)).alias("df"))


def ks_matrix(cdfs: DataFrame) -> DataFrame:
    """(site_a, site_b, gap): greatest distance of two sites' distributions on their common grid."""
    a = cdfs.select(F.col("site").alias("site_a"), "x", F.col("f").alias("fa"))
    b = cdfs.select(F.col("site").alias("site_b"), "x", F.col("f").alias("fb"))
    return a.join(b, "x").filter("site_a < site_b").groupBy("site_a", "site_b").agg(F.max(F.abs(F.col("fa") - F.col("fb"))).alias("gap"))


def pct_error(estimate: float, truth: float) -> float:
    return 100 * abs(estimate - truth) / abs(truth)


def aggregate_error(estimates: list[float], truth: float) -> tuple[float, float, float]:
    """Mean percent error over runs, with its 95% t-interval."""
    return mean_interval([pct_error(x, truth) for x in estimates])


def ci_overlap(a: list[float], b: list[float]) -> bool:
    """Whether the 95% intervals of two sets of runs overlap."""
    return intervals_overlap(mean_interval(a)[1:], mean_interval(b)[1:])


def join_size_error(estimates: list[float], truth: float) -> dict[str, float]:
    mean = sum(estimates) / len(estimates)
    return {"bias": mean - truth, "relative": sum(abs(x - truth) for x in estimates) / len(estimates) / truth if truth else 0.0}
