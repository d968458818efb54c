"""Sampled weights: each site sends a Poisson sample of its key weights, scaled so that sums stay unbiased.

With constant C a key of weight w is kept with p = w^2 / (w^2 + C) and sent as w / p = w + C / w, so every key's variance is C and an
error bound e is met with C = e^2. Unsent keys count as 0. The filter has no state and shuffles nothing. Count-Min sketches are here as
the rejected alternative: they only overestimate and invent keys.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.draws import uniform01
from ..plans.chain import WEIGHT
from .weights import Policy


def keep_probability(w: Column, c: float | Column) -> Column:
    w, c = w.cast("double"), F.lit(float(c)) if isinstance(c, (int, float)) else c
    return w * w / (w * w + c)


def scaled(w: Column, c: float | Column) -> Column:
    w, c = w.cast("double"), F.lit(float(c)) if isinstance(c, (int, float)) else c
    return (w + c / w).cast(WEIGHT)


def poisson_weights(site_keys: DataFrame, eps: float, seed: int = 42, tag: str = "poisson") -> DataFrame:
    """(site, k, p, w_hat) of the sent keys."""
    if eps < 0:
        raise ValueError("the error bound is not below 0")
    c = eps * eps
    rows = site_keys.withColumn("p", keep_probability(F.col("w"), c))
    return rows.filter(uniform01(seed, tag, "site", "k") < F.col("p")).select("site", "k", "p", scaled(F.col("w"), c).alias("w_hat"))


def poisson_policy(eps: float, seed: int = 42) -> Policy:
    """For ``backward_pass``: site keys as sampled, with w their scaled weight. Tables draw apart; eps 0 changes nothing."""

    def policy(site_keys: DataFrame, i: int) -> DataFrame:
        return poisson_weights(site_keys, eps, seed, f"poisson{i}").select("site", "k", F.col("w_hat").alias("w"))

    return policy


def histogram(site_keys: DataFrame) -> list[tuple[int, float, int]]:
    """(site, w, number of keys): as many rows as there are distinct weights, whatever the number of keys."""
    rows = site_keys.groupBy("site", "w").agg(F.count("*").alias("n")).collect()
    return [(r["site"], float(r["w"]), r["n"]) for r in rows]


def constant_for_size(site_keys: DataFrame, size: float, rounds: int = 200) -> dict[int, float]:
    """For each site the constant at which ``size`` keys are expected to be sent (0 if it has no more than that)."""
    by: dict[int, list[tuple[float, int]]] = {}
    for site, w, n in histogram(site_keys):
        by.setdefault(site, []).append((w, n))
    out = {}
    for site, pairs in by.items():
        expected = lambda c: sum(n * w * w / (w * w + c) for w, n in pairs)  # noqa: E731, B023
        low, high = 0.0, 1.0
        if expected(0.0) <= size:
            out[site] = 0.0
            continue
        while expected(high) > size:
            high *= 2
        for _ in range(rounds):
            mid = (low + high) / 2
            low, high = (mid, high) if expected(mid) > size else (low, mid)
        out[site] = high
    return out


def size_for_error(site_keys: DataFrame, eps: list[float]) -> DataFrame:
    """(site, eps, n_expected, avg_se): expected keys sent for each bound, and the mean standard error that results."""
    errors = F.explode(F.array(*(F.lit(float(e)) for e in eps))).alias("eps")
    rows = site_keys.select("site", "w", errors)
    p = keep_probability(F.col("w"), F.col("eps") * F.col("eps"))
    w = F.col("w").cast("double")
    return rows.groupBy("site", "eps").agg(F.sum(p).alias("n_expected"), F.avg(F.sqrt(w * w * (1 - p) / p)).alias("avg_se"))


def countmin_width(eps: float, delta: float) -> tuple[int, int]:
    """Counters per row and rows of a sketch with relative error eps, missed with probability delta."""
    return math.ceil(math.e / eps), math.ceil(math.log(1 / delta))


def countmin_cells(keys: DataFrame, width: int, depth: int, seed: int = 42) -> DataFrame:
    """(row, col, w): the sketch of (k, w) rows. Sketches of sites with one width add up."""
    return _cells(keys, width, depth, seed).groupBy("row", "col").agg(F.sum("w").cast(WEIGHT).alias("w"))


def _cells(keys: DataFrame, width: int, depth: int, seed: int) -> DataFrame:
    rows = keys.withColumn("row", F.explode(F.sequence(F.lit(0), F.lit(depth - 1))))
    return rows.withColumn("col", F.floor(F.lit(float(width)) * uniform01(seed, "cms", "row", "k")).cast("int"))


def countmin_weights(asked: DataFrame, cells: DataFrame, width: int, depth: int, seed: int = 42) -> DataFrame:
    """(k, w_est) of the asked keys: the least of their counters, never below the truth."""
    at = _cells(asked.select("k").distinct(), width, depth, seed).join(cells, ["row", "col"], "left")
    return at.groupBy("k").agg(F.min(F.coalesce("w", F.lit(0).cast(WEIGHT))).alias("w_est"))
