"""Speculative draws, made while further weights are computed and used when requests come."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.draws import cumulative, pick, uniform01
from .collect import draws_of, pair_by_rank


def budget(mbps: float, seconds: float, row_bytes: float) -> int:
    """Rows that a link carries in the time the next weights take."""
    return int(mbps * 1e6 / 8 * seconds / row_bytes)


def budgets(size: int, mbps: list[float], ahead: float, seconds: float | None = None, row_bytes: float = 64.0) -> list[int]:
    """Rows to draw ahead at each site: ``ahead`` of the sample's size dealt out by bandwidth, so that all links are done together, but no
    more than a link carries in ``seconds``, the time that the next weights take, if that is known."""
    fair = [max(1, int(size * ahead * b / sum(mbps))) for b in mbps]
    return fair if seconds is None else [min(n, budget(b, seconds, row_bytes)) for n, b in zip(fair, mbps, strict=True)]


def speculate(rows: DataFrame, per_site: int | list[int], values: list[str], seed: int = 42, tag: str = "ahead", buckets: int = 16) -> DataFrame:
    """(site, k, seq, ok, rid, values): ``per_site`` draws at each site by weight, buckets within sites as for the first table."""
    rows = rows.withColumnRenamed("ik", "k").withColumn("bucket", F.floor(F.lit(float(buckets)) * uniform01(seed, "bucket", "rid")).cast("int"))
    cells = cumulative(rows.groupBy("site", "bucket").agg(F.sum("w").alias("w")), ["site"], ["bucket"])
    sites = cells.select("site").distinct()
    each = [per_site] if isinstance(per_site, int) else per_site
    asked = draws_of(rows.sparkSession, max(each)).withColumnRenamed("draw_id", "seq").crossJoin(F.broadcast(sites))  # sites: tens of rows
    if len(each) > 1:
        asked = asked.filter(F.col("seq") < F.element_at(F.array(*map(F.lit, each)), F.col("site") + 1))
    asked = pick(cells, asked.withColumn("u", uniform01(seed, f"{tag}_cell", "site", "seq")), ["site"], ["bucket"])
    asked = asked.withColumn("u", uniform01(seed, f"{tag}_row", "site", "seq"))
    hit = pick(cumulative(rows, ["site", "bucket"], ["rid"]), asked, ["site", "bucket"], ["k", "ok", "rid", *values])
    return hit.select("site", "k", "seq", "ok", "rid", *values)


def first(buffer: DataFrame, per_site: list[int]) -> DataFrame:
    """The first ``per_site`` draws of each site: a draw depends on its number only, so these are the draws that so many made ahead would be."""
    return buffer.filter(F.col("seq") < F.element_at(F.array(*map(F.lit, per_site)), F.col("site") + 1))


def serve(placed: DataFrame, buffer: DataFrame, seed: int = 42, values: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """(served, shortfall) of requests (draw_id, site, k, further columns): each buffered draw is used once, in an order that ignores its
    contents. Served requests have seq, ok, rid and the values of their draw."""
    a = placed.withColumn("at", F.struct("site", "k"))
    b = buffer.select(F.struct("site", "k").alias("at"), "seq", "ok", "rid", *(values or []))
    got = pair_by_rank(a, b, "at", uniform01(seed, "pair", "draw_id"), uniform01(seed, "perm", "seq")).drop("at", "rank")
    return got, placed.join(got.select("draw_id"), "draw_id", "left_anti")


def stats(served: DataFrame, buffer: DataFrame) -> DataFrame:
    """(site, prefetched, served, wasted, hit_rate)."""
    b = buffer.groupBy("site").agg(F.count("*").alias("prefetched"))
    s = served.groupBy("site").agg(F.count("*").alias("served"))
    out = b.join(s, "site", "left").withColumn("served", F.coalesce("served", F.lit(0)))
    wasted = (F.col("prefetched") - F.col("served")).alias("wasted")
    return out.select("site", "prefetched", "served", wasted, (F.col("served") / F.col("prefetched")).alias("hit_rate"))


def estimate_bandwidth(ledger: DataFrame) -> DataFrame:
    """(site, mbps): what the prefetch phase moved over the time it took."""
    rows = ledger.filter("phase = 'prefetch' AND seconds > 0")
    return rows.groupBy("site").agg((F.sum("n_bytes") * 8 / F.sum("seconds") / 1e6).alias("mbps"))
