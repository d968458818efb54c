"""Dealing rows out over sites, and the links between the sites."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.draws import uniform01

MODES = ("default", "unique_table", "random")


@dataclass(frozen=True)
class Site:
    site: int
    name: str
    mbps: float
    is_orchestrator: bool = False


#: Measured bandwidths to the orchestrator's region.
REGIONS = (Site(0, "local", 2160.0, True), Site(1, "near", 247.0), Site(2, "ocean", 88.0), Site(3, "far", 109.0))
ROW_TAGS = {"customer": "c", "orders": "o", "lineitem": "l", "supplier": "s", "nation": "n", "part": "p", "events": "e", "documents": "d", "labels": "b"}


def spread(mean: float, sd: float) -> list[float]:
    """Bandwidths of four sites with the given mean whose outer two lie two, inner two one standard deviation off it."""
    return [mean - 2 * sd, mean - sd, mean + sd, mean + 2 * sd]


def site_of(name: str, key: str, row: list[str], m: int = 4, overlap: float = 0.5, mode: str = "default", seed: int = 42, home: int = 0) -> Column:
    """The site of a row: a share ``overlap`` of the keys lies on all sites, each other key on one; whole tables with ``unique_table``."""
    if mode not in MODES:
        raise ValueError(f"mode is one of {MODES}, not {mode!r}")
    own = F.floor(F.lit(float(m)) * uniform01(seed, "tuple", F.lit(ROW_TAGS.get(name, name)), *row)).cast("int")
    if mode == "unique_table":
        return F.lit(home % m)
    if mode == "random":
        return own
    single = F.floor(F.lit(float(m)) * uniform01(seed, "home", key)).cast("int")
    return F.when(uniform01(seed, "shared", key) < F.lit(float(overlap)), own).otherwise(single)


def assign(df: DataFrame, name: str, key: str, row: list[str], **how) -> DataFrame:
    """The table with its ``site``; map-only."""
    return df.withColumn("site", site_of(name, key, row, **how))


def materialize(df: DataFrame, path: str) -> DataFrame:
    """One folder per site, so that a site's scan is partition pruning."""
    df.write.partitionBy("site").parquet(path)
    return df.sparkSession.read.parquet(path)
