"""Exact weights: how often a row, or a key, occurs in the join with all tables to its right.

Each step is an aggregation pushed below the join: the right neighbour's weights are summed per key before they meet this table, so the
join is never built and what is shuffled is keys and numbers. Weights are DECIMAL(38,12): counts of many-to-many chains outgrow 64 bits,
and decimal sums don't depend on their order.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cuts import cut
from ..plans.chain import WEIGHT, JoinChain

Policy = Callable[[DataFrame, int], DataFrame]  # (site, k, w) of table i -> what its sites send


@dataclass
class WeightSet:
    """chain; per table: rows with w (lazy), site key weights as sent, key weights; and the first table's total."""

    chain: JoinChain
    rows: dict[int, DataFrame] = field(default_factory=dict)
    local: dict[int, DataFrame] = field(default_factory=dict)
    sites: dict[int, DataFrame] = field(default_factory=dict)
    keys: dict[int, DataFrame] = field(default_factory=dict)


def tuple_weights(rows: DataFrame, right: DataFrame | None) -> DataFrame:
    """Rows with w: the right table's key weight of their out-key; rows without a partner vanish. The last table has 1."""
    if right is None:
        return rows.withColumn("w", F.lit(1).cast(WEIGHT))
    return rows.join(right.select(F.col("k").alias("ok"), "w"), "ok")


def key_weights(rows: DataFrame, sites: bool = False) -> DataFrame:
    """(k, w), or (site, k, w), of weighted rows."""
    by = (["site"] if sites else []) + ["k"]
    return rows.withColumnRenamed("ik", "k").groupBy(*by).agg(F.sum("w").cast(WEIGHT).alias("w"))


def merge_sites(site_keys: DataFrame) -> DataFrame:
    """Key weights over all sites: what an orchestrator adds up, here a shuffle by key."""
    return site_keys.groupBy("k").agg(F.sum("w").cast(WEIGHT).alias("w"))


def backward_pass(chain: JoinChain, policy: Policy | None = None, materialise: bool = True, ready: Callable[[WeightSet, int], None] | None = None,
                  last: DataFrame | None = None) -> WeightSet:
    """All weights, from the last table to the first. ``policy`` replaces a table's site key weights by what its sites send; ``ready`` is
    called when a table's weights are there and those of the table on its left are about to be made. ``last``: the last table's exact site
    key weights, if they are there from an earlier pass; its rows weigh 1 by any policy."""
    out, right, n = WeightSet(chain), None, len(chain.links)
    for i in range(n - 1, -1, -1):
        out.rows[i] = tuple_weights(chain.links[i].rows(), right)
        if i == 0:
            break
        local = key_weights(out.rows[i], sites=True) if last is None or i < n - 1 else last
        sent = policy(local, i) if policy else local
        if materialise:  # the draws must see the very weights that were sent, and the plan would double each round
            sent = cut(sent, "site_keys")
        out.local[i], out.sites[i] = local, sent
        right = out.keys[i] = merge_sites(sent)
        if ready:
            ready(out, i)
    return out


def join_size(weights: WeightSet) -> DataFrame:
    """One row, join_size: the exact size of the join, or an unbiased estimate if the weights are sampled."""
    return weights.rows[0].agg(F.coalesce(F.sum("w").cast("double"), F.lit(0.0)).alias("join_size"))


def site_totals(weights: WeightSet) -> DataFrame:
    """(site, w): the first table's total at each site."""
    return weights.rows[0].groupBy("site").agg(F.sum("w").cast(WEIGHT).alias("w"))


def inclusion_gap(weights: WeightSet, i: int) -> DataFrame:
    """One row, max_gap: |site share x local share - w / w_k| over all rows of table i; 0 but for rounding."""
    rows, sites, keys = weights.rows[i].withColumnRenamed("ik", "k"), weights.sites[i], weights.keys[i]
    joined = rows.select("site", "k", "w").join(sites.withColumnRenamed("w", "ws"), ["site", "k"]).join(keys.withColumnRenamed("w", "wk"), "k")
    d = lambda c: F.col(c).cast("double")
    gap = F.abs(d("ws") / d("wk") * (d("w") / d("ws")) - d("w") / d("wk"))
    return joined.agg(F.coalesce(F.max(gap), F.lit(0.0)).alias("max_gap"))
