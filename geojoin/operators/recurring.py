"""Weights that are used again: a cache for repeated queries, deltas for changing tables, synopses per table."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..cuts import shared_folder
from ..functions.draws import uniform01
from ..plans.chain import WEIGHT, JoinChain
from .weights import Policy, WeightSet, backward_pass, tuple_weights


class WeightCache:
    """Site key weights in Parquet by the chain's plan; a later run with the same plan does the forward pass only."""

    def __init__(self, folder: str | None = None) -> None:
        self.folder = folder

    def _path(self, chain: JoinChain, i: int, tag: str) -> str:
        spark = chain.links[0].df.sparkSession
        name = "_".join(f"{x.rows().semanticHash() & 0xFFFFFFFF:08x}" for x in chain.links[i:])
        return f"{self.folder or shared_folder(spark) + '/weight_cache'}/{tag}_{i}_{name}"

    def get_or_build(self, chain: JoinChain, policy: Policy | None = None, tag: str = "exact") -> tuple[WeightSet, bool]:
        """The weights, and whether they were in the cache."""
        spark = chain.links[0].df.sparkSession
        fs = spark._jvm.org.apache.hadoop.fs.Path
        paths = {i: self._path(chain, i, tag) for i in range(1, len(chain.links))}
        there = {i: (q := fs(f"{p}/_SUCCESS")).getFileSystem(spark._jsc.hadoopConfiguration()).exists(q) for i, p in paths.items()}
        hit = all(there.values())
        if not hit:
            built = backward_pass(chain, policy)
            for i, p in paths.items():
                built.sites[i].write.mode("overwrite").parquet(p)
        out, right = WeightSet(chain), None
        for i in range(len(chain.links) - 1, -1, -1):
            out.rows[i] = tuple_weights(chain.links[i].rows(), right)
            if i:
                out.sites[i] = out.local[i] = spark.read.parquet(paths[i])
                right = out.keys[i] = out.sites[i].groupBy("k").agg(F.sum("w").cast(WEIGHT).alias("w"))
        return out, hit


def apply_delta(key_weights: DataFrame, delta: DataFrame) -> DataFrame:
    """Key weights after a signed change (k, w): touched keys are added, keys that come to 0 vanish."""
    both = key_weights.unionByName(delta.select(*key_weights.columns))
    by = [c for c in key_weights.columns if c != "w"]
    return both.groupBy(*by).agg(F.sum("w").cast(WEIGHT).alias("w")).filter("w <> 0")


def key_delta(inserted: DataFrame, deleted: DataFrame, right: DataFrame | None = None) -> DataFrame:
    """(k, w): what rows (ik, ok) that came and went change in a table's key weights."""
    signed = tuple_weights(inserted, right).select("ik", "w").unionByName(tuple_weights(deleted, right).select("ik", (-F.col("w")).cast(WEIGHT).alias("w")))
    return signed.groupBy(F.col("ik").alias("k")).agg(F.sum("w").cast(WEIGHT).alias("w")).filter("w <> 0")


def propagate(delta: DataFrame, left_rows: DataFrame) -> DataFrame:
    """The left neighbour's key delta: only its rows with a touched out-key are read (a semi-join on the keys of the change)."""
    moved = left_rows.join(delta.select(F.col("k").alias("ok"), F.col("w")), "ok")
    return moved.groupBy(F.col("ik").alias("k")).agg(F.sum("w").cast(WEIGHT).alias("w")).filter("w <> 0")


def synopsis(rows: DataFrame, size: int, seed: int = 42, by: list[str] | None = None) -> DataFrame:
    """A maintained sample of a table: the rows with the lowest hashed priority (per group, if asked); merging two keeps the lowest again."""
    ranked = rows.withColumn("priority", uniform01(seed, "synopsis", "rid"))
    if by:
        order = Window.partitionBy(*by).orderBy("priority", "rid")
        return ranked.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= size).drop("rank")
    return ranked.orderBy("priority", "rid").limit(size)
