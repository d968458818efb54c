"""What moves between sites and orchestrator, and how long links take for it.

A ledger is a table of phases: method, step, phase, tbl, site, direction, n_rows, n_bytes, is_wan, seconds. It is made of counts of the
frames that a run has anyway; nothing is moved to be counted. Totals count links between regions only, times count every link.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.chain import JoinChain
from ..sources.placement import REGIONS, Site
from .baselines import bloom_bits
from .collect import SampleResult
from .weights import WeightSet

RECORD = 16  # bytes of a key with its weight
COLUMNS = ["method", "step", "phase", "tbl", "site", "direction", "n_rows", "n_bytes"]


def row_bytes(chain: JoinChain, i: int) -> int:
    """Eight bytes for each key, id and value column of a table: deterministic, and near what the columns hold."""
    x = chain.links[i]
    return 8 * (len(x.in_keys) + len(x.out_keys) + len(x.rid) + len(x.values))


def entry(counts: DataFrame, method: str, step: int, phase: str, tbl: str, direction: str, width: int | Column) -> DataFrame:
    """counts: (site, n_rows)."""
    w = F.lit(width) if isinstance(width, int) else width
    return counts.select(
        F.lit(method).alias("method"), F.lit(step).alias("step"), F.lit(phase).alias("phase"), F.lit(tbl).alias("tbl"), F.col("site").cast("int").alias("site"),
        F.lit(direction).alias("direction"), F.col("n_rows").cast("long").alias("n_rows"), (F.col("n_rows") * w).cast("long").alias("n_bytes"),
    )


def _per_site(df: DataFrame, site: str = "site") -> DataFrame:
    return df.groupBy(F.col(site).alias("site")).agg(F.count("*").alias("n_rows"))


def of_full(chain: JoinChain) -> DataFrame:
    """Every row of every table goes up, all tables in one step."""
    parts = [entry(_per_site(x.rows()), "full", 1, "tables", x.name, "up", row_bytes(chain, i)) for i, x in enumerate(chain.links)]
    return reduce(DataFrame.union, parts)


def of_bloom(chain: JoinChain, reduced: list[DataFrame], fpr: float = 0.01) -> DataFrame:
    """Filters of both key columns of each table go up and merged filters come down, then the survivors go up."""
    parts = []
    for i, x in enumerate(chain.links):
        sides = ["ik"] * bool(i) + ["ok"] * (i < len(chain.links) - 1)
        for side in sides:
            bits = bloom_bits(x.rows().select(side).distinct().count(), fpr)[0]
            sites = x.rows().select("site").distinct().withColumn("n_rows", F.lit(1))
            parts.append(entry(sites, "bloom", 1, "filter_up", x.name, "up", bits // 8 + 1))
            other = chain.links[i - 1 if side == "ik" else i + 1]
            parts.append(entry(other.rows().select("site").distinct().withColumn("n_rows", F.lit(1)), "bloom", 2, "filter_down", other.name, "down", bits // 8 + 1))
        parts.append(entry(_per_site(reduced[i], f"site_{i}"), "bloom", 3, "survivors", x.name, "up", row_bytes(chain, i)))
    return reduce(DataFrame.union, parts)


def of_weights(weights: WeightSet, method: str) -> DataFrame:
    """Site key weights up, merged key weights down to every site that holds the next table, totals of the first table up."""
    chain, n = weights.chain, len(weights.chain.links)
    parts = []
    for step, i in enumerate(range(n - 1, 0, -1)):
        parts.append(entry(_per_site(weights.sites[i]), method, 2 * step + 1, "weights_up", chain.links[i].name, "up", RECORD))
        keys = weights.keys[i].agg(F.count("*").alias("n_rows"))
        holders = chain.links[i - 1].rows().select("site").distinct()
        parts.append(entry(holders.crossJoin(keys), method, 2 * step + 2, "weights_down", chain.links[i - 1].name, "down", RECORD))
    totals = weights.rows[0].select("site").distinct().withColumn("n_rows", F.lit(1))
    parts.append(entry(totals, method, 2 * n, "totals", chain.links[0].name, "up", 8))
    return reduce(DataFrame.union, parts)


def of_sample(result: SampleResult, method: str, served: dict[int, DataFrame] | None = None) -> DataFrame:
    """Drawn rows up, requests down. ``served``: (site, prefetched, served, asked) by table; all prefetched rows were sent, used or not, and
    only what they left open is requested and drawn."""
    chain, n = result.weights.chain, len(result.weights.chain.links)
    parts = []
    for i, x in enumerate(chain.links):
        drawn = _per_site(result.sample, f"site_{i}")
        step = 2 * n + 2 * i + 1
        if served and i in served:
            s = served[i]
            ahead = s.select("site", F.col("prefetched").alias("n_rows"))
            parts.append(entry(ahead, method, 0, "prefetch", x.name, "up", row_bytes(chain, i)))
            drawn = drawn.join(s, "site", "left").select("site", (F.col("n_rows") - F.coalesce("served", F.lit(0))).alias("n_rows"))
            asked = s.select("site", F.col("asked").alias("n_rows"))
        elif i:
            asked = result.sample.groupBy(F.col(f"site_{i}").alias("site")).agg(F.countDistinct(f"rid_{i - 1}").alias("n_rows"))
        if i:
            parts.append(entry(asked, method, step - 1, "requests", x.name, "down", RECORD))
        parts.append(entry(drawn, method, step, "sample", x.name, "up", row_bytes(chain, i)))
    return reduce(DataFrame.union, parts)


def timed(ledger: DataFrame, sites: tuple[Site, ...] = REGIONS) -> DataFrame:
    """The ledger with is_wan and seconds of each entry's link."""
    mbps = F.element_at(F.array(*(F.lit(float(s.mbps)) for s in sites)), F.col("site") + 1)
    home = [s.site for s in sites if s.is_orchestrator]
    return ledger.withColumn("is_wan", ~F.col("site").isin(home) if home else F.lit(True)).withColumn("seconds", F.col("n_bytes") * 8 / (mbps * 1e6))


def latency(timed_ledger: DataFrame) -> DataFrame:
    """(method, seconds): the steps' slowest sites, added up; prefetching (step 0) runs beside the weights and is charged only beyond them."""
    per = timed_ledger.groupBy("method", "step", "site").agg(F.sum("seconds").alias("s")).groupBy("method", "step").agg(F.max("s").alias("s"))
    own, ahead = F.sum(F.when(F.col("step") > 0, F.col("s")).otherwise(0.0)), F.coalesce(F.max(F.when(F.col("step") == 0, F.col("s"))), F.lit(0.0))
    return per.groupBy("method").agg(F.greatest(own, ahead).alias("seconds"))


def traffic(timed_ledger: DataFrame, normalise: str | None = None) -> DataFrame:
    """(method, n_bytes) between regions, or (method, share) of another method's."""
    total = timed_ledger.filter("is_wan").groupBy("method").agg(F.sum("n_bytes").alias("n_bytes"))
    if normalise is None:
        return total
    base = total.filter(F.col("method") == normalise).select(F.col("n_bytes").alias("base"))
    return total.crossJoin(base).select("method", (F.col("n_bytes") / F.col("base")).alias("share"))  # one row on the right


def rollup(ledger: DataFrame) -> DataFrame:
    """Rows and bytes by method, phase and site, with subtotals ('*' and site -1)."""
    out = ledger.rollup("method", "phase", "site").agg(F.sum("n_rows").alias("n_rows"), F.sum("n_bytes").alias("n_bytes"))
    name = lambda c: F.coalesce(c, F.lit("*")).alias(c)
    return out.select(name("method"), name("phase"), F.coalesce("site", F.lit(-1)).alias("site"), "n_rows", "n_bytes")


def with_codec(spark: SparkSession, df: DataFrame, folder: str, codec: str) -> int:
    """Bytes of the rows as Parquet in a codec: the payload that would travel."""
    path = f"{folder}/codec_{codec}"
    df.write.mode("overwrite").option("compression", codec).parquet(path)
    jpath = spark._jvm.org.apache.hadoop.fs.Path(path)
    return int(jpath.getFileSystem(spark._jsc.hadoopConfiguration()).getContentSummary(jpath).getLength())
