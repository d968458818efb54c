"""Skewing requests towards fast links within a bound on the distance between value distributions.

What reaches the driver is a grid of cumulative shares: sites times grid points, never rows.
"""

from __future__ import annotations

import random
from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def latency_optimal(size: int, mbps: list[float]) -> list[int]:
    """Draws per site in proportion to bandwidth, whole numbers by largest remainder."""
    exact = [size * b / sum(mbps) for b in mbps]
    out = [int(x) for x in exact]
    for k in sorted(range(len(exact)), key=lambda k: (out[k] - exact[k], k))[: size - sum(out)]:
        out[k] += 1
    return out


def makespan(counts: list[float], mbps: list[float], row_bytes: float = 1.0) -> float:
    """Seconds until the last site has sent its rows."""
    return max((n * row_bytes * 8 / (b * 1e6) for n, b in zip(counts, mbps, strict=True)), default=0.0)


def true_mixture(requests: DataFrame, site_keys: DataFrame) -> DataFrame:
    """(site, theta): the share of the requests (k, n) that falls to each site by the weights alone."""
    total = F.sum("w").over(Window.partitionBy("k")).cast("double")
    near = site_keys.join(requests.select("k"), "k", "left_semi")  # whole keys, so totals stay
    shares = near.withColumn("share", F.col("w").cast("double") / total).join(requests, "k")
    per = shares.groupBy("site").agg(F.sum(F.col("n") * F.col("share")).alias("part"))
    return per.select("site", (F.col("part") / F.sum("part").over(Window.partitionBy())).alias("theta"))  # one row per site


def grid_of(df: DataFrame, col: str, points: int = 64) -> list[float]:
    """Grid points: approximate quantiles of the column, distinct and sorted."""
    qs = [(k + 1) / points for k in range(points)]
    got = df.agg(F.percentile_approx(F.col(col).cast("double"), qs, 10_000).alias("q")).first()["q"]
    return sorted(set(got or []))


def site_cdfs(rows: DataFrame, col: str, grid: list[float], mass: Column | None = None) -> DataFrame:
    """(site, x, f): each site's cumulative share of mass up to the grid points. rows: site, the column, and what ``mass`` needs."""
    m = F.lit(1.0) if mass is None else mass.cast("double")
    points = F.array(*(F.lit(float(x)) for x in grid))
    # the first grid point not below the value: rows are summed per cell before anything moves
    cell = F.size(F.filter(points, lambda x: x < F.col(col).cast("double")))
    cells = rows.groupBy("site", cell.alias("cell")).agg(F.sum(m).alias("m"))
    total = cells.groupBy("site").agg(F.sum("m").alias("total"))
    full = total.select("site", "total", F.posexplode(points).alias("cell", "x")).join(cells, ["site", "cell"], "left")
    run = Window.partitionBy("site").orderBy("cell").rowsBetween(Window.unboundedPreceding, 0)
    return full.select("site", "x", (F.sum(F.coalesce("m", F.lit(0.0))).over(run) / F.col("total")).alias("f"))


def site_cdfs_sketch(rows: DataFrame, col: str, grid: list[float], k: int = 400) -> DataFrame:
    """As ``site_cdfs``, each row counted once, from one quantile sketch per site: what is shuffled is a few kilobytes a task and site."""
    sketches = rows.groupBy("site").agg(F.kll_sketch_agg_double(F.col(col).cast("double"), k).alias("sketch"))
    ranks = (F.struct(F.lit(float(x)).alias("x"), F.kll_sketch_get_rank_double("sketch", F.lit(float(x))).alias("f")) for x in grid)
    return sketches.select("site", F.explode(F.array(*ranks)).alias("p")).select("site", "p.x", "p.f")


def prefetched_mass(buffer: DataFrame, requests: DataFrame, site_keys: DataFrame) -> DataFrame:
    """Draws made ahead whose key is asked for, with ``mass``: the requests for the key over its weight at the site. Draws were made by
    weight, so their masses stand for those of all rows of the asked keys, and no row is read again."""
    held = site_keys.select("site", "k", F.col("w").cast("double").alias("ws"))
    near = buffer.join(requests.select("k", "n"), "k").join(held, ["site", "k"])
    return near.withColumn("mass", F.col("n") / F.col("ws"))


def collect_cdfs(cdfs: DataFrame, sites: int, points: int) -> np.ndarray:
    """sites x points; a site without rows has the zero function."""
    out = np.zeros((sites, points))
    at = {x: k for k, x in enumerate(sorted(r["x"] for r in cdfs.select("x").distinct().collect()))}
    for r in cdfs.collect():
        out[r["site"], at[r["x"]]] = r["f"]
    return out


def cdf_gap(cdfs: np.ndarray, theta: list[float], truth: list[float], metric: str = "ks") -> float:
    """Distance of the mixture by theta from the true one: greatest gap, or total variation of the cells for discrete columns."""
    d = (np.asarray(theta) - np.asarray(truth)) @ cdfs
    if metric == "tv":
        return float(np.abs(np.diff(np.concatenate(([0.0], d)))).sum() / 2)
    return float(np.abs(d).max()) if d.size else 0.0


def max_shift(cdfs: np.ndarray, theta: list[float], truth: list[float], fast: int, slow: int, delta: float) -> float:
    """The largest share that can move from one site to another before the distance exceeds delta at some grid point."""
    g = (np.asarray(theta) - np.asarray(truth)) @ cdfs
    d = cdfs[fast] - cdfs[slow]
    room = np.full(len(d), np.inf)
    up, down = d > 1e-15, d < -1e-15
    room[up] = (delta - g[up]) / d[up]
    room[down] = (delta + g[down]) / -d[down]
    return float(np.clip(room.min(initial=np.inf), 0.0, theta[slow]))


def allocate(size: int, mbps: list[float], cdfs: np.ndarray, truth: list[float], delta: float, steps: int = 200, seed: int = 42, stop_at_balance: bool = True) -> list[float]:
    """Shares of the sites: the latency-optimal ones if they keep the bound, else hill climbing from the true mixture.

    A step moves as much as the bound allows from the slower to the faster of a seeded random pair; with ``stop_at_balance`` not beyond
    the point at which both take equally long. The best shares seen are returned; a number of steps, not a clock, ends the search.
    """
    ideal = [b / sum(mbps) for b in mbps]
    if cdf_gap(cdfs, ideal, truth) <= delta:
        return ideal
    theta, rng = list(truth), random.Random(seed)
    best, best_time = list(theta), makespan([t * size for t in theta], mbps)
    for _ in range(steps if len(mbps) > 1 else 0):
        i, j = rng.sample(range(len(mbps)), 2)
        fast, slow = (i, j) if theta[i] / mbps[i] <= theta[j] / mbps[j] else (j, i)
        if not stop_at_balance:
            fast, slow = (i, j) if mbps[i] >= mbps[j] else (j, i)
        move = max_shift(cdfs, theta, truth, fast, slow, delta)
        if stop_at_balance:
            move = min(move, max(0.0, (theta[slow] * mbps[fast] - theta[fast] * mbps[slow]) / (mbps[fast] + mbps[slow])))
        theta[fast] += move
        theta[slow] -= move
        now = makespan([t * size for t in theta], mbps)
        if now < best_time:
            best, best_time = list(theta), now
    return best


def allocate_reference(size: int, mbps: list[float], cdfs: np.ndarray, truth: list[float], delta: float, steps: int = 40) -> tuple[float, list[float]]:
    """Least makespan on a simplex grid, for four sites at most: what the hill climb is held against."""
    if len(mbps) > 4:
        raise ValueError("the reference is for four sites at most")
    best = (makespan([t * size for t in truth], mbps), list(truth))

    def visit(head: list[int], left: int) -> None:
        nonlocal best
        if len(head) == len(mbps) - 1:
            theta = [x / steps for x in [*head, left]]
            if cdf_gap(cdfs, theta, truth) <= delta + 1e-12:
                best = min(best, (makespan([t * size for t in theta], mbps), theta))
            return
        for x in range(left + 1):
            visit([*head, x], left - x)

    visit([], steps)
    return best


def apply_theta(theta: list[float], truth: list[float], mode: str = "tilt") -> Callable[[DataFrame], DataFrame]:
    """A change of site key weights before the split: ``tilt`` scales each site by theta over truth, ``restrict`` puts theta in their place.

    Only the sites that hold a key can serve it; how often a key is needed never changes.
    """
    if mode not in ("tilt", "restrict"):
        raise ValueError(f"mode is tilt or restrict, not {mode!r}")
    scale = [t / r if r > 0 else 0.0 for t, r in zip(theta, truth, strict=True)] if mode == "tilt" else list(theta)
    at = F.element_at(F.array(*(F.lit(float(x)) for x in scale)), F.col("site") + 1)

    def share(site_keys: DataFrame) -> DataFrame:
        base = F.col("w").cast("double") if mode == "tilt" else F.lit(1.0)
        tilted = site_keys.withColumn("t", base * at)
        none = F.sum("t").over(Window.partitionBy("k")) <= 0  # no site of the key has a share: fall back on its weights
        return tilted.withColumn("w", F.when(none, F.col("w").cast("double")).otherwise(F.col("t"))).filter("w > 0").drop("t")

    return share
