"""Mixing sources to target weights by capped water-filling.

Every source gets a share of the word total by its weight, but at most ``max_epochs`` times its own words; what a cap cuts off is
shared out again by weight. The level of the water has a closed form once sources stand in order of cap over weight, so it is a few
window sums over one row per source. Inside a source every document is taken ``floor(rate)`` times, and those whose seeded draw is
lowest once more, up to the document that brings the source nearest to its target.

The cut between "once more" and "not" is found in two steps (4096 slices of the draw, then the slice in which the target falls), so
that no task sorts a whole source. What comes out is one row per source, and taking is a map-side comparison with it.

Defined results: a null text has size 0; null is a source of its own, after all others; an empty table gives no rows; rows that repeat
an id with the same size share a draw and are taken alike; other columns are carried along by ``repeat`` and ignored elsewhere.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import settle, space_word_count, uniform

SLICES = 4096


def _drawn(docs: DataFrame, seed: int) -> DataFrame:
    return docs.withColumns({"_size": space_word_count(F.col("text")), "_u": uniform(seed, F.col("doc_id"))})


def sizes(docs: DataFrame, seed: int = 11) -> DataFrame:
    """(doc_id, source, size, u) of every document, written once: all later steps read these thin rows."""
    thin = docs.select("doc_id", "source", "text")
    return settle(_drawn(thin, seed).select("doc_id", "source", F.col("_size").alias("size"), F.col("_u").alias("u")), "sizes")


def water_levels(totals: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), max_epochs: float = 3.0) -> DataFrame:
    """Targets of all sources. totals: (source, source_size), one row per source.

    ``weights`` repeat over the sources in code-point order, null last. The windows without a key see one row per source.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    n = F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights)))
    w = F.element_at(F.array(*(F.lit(float(x)) for x in weights)), (n + 1).cast("int"))
    cap = F.col("source_size") * F.lit(float(max_epochs))
    ranked = totals.withColumn("weight", w).withColumn("cap", cap).withColumn("full_at", F.col("cap") / F.col("weight"))
    everything = Window.partitionBy()
    before = Window.orderBy("full_at", F.col("source").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    zero = F.lit(0.0)
    level = (F.sum(F.col("source_size").cast("double")).over(everything) - F.coalesce(F.sum("cap").over(before), zero)) / (
        F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), zero)
    )
    levelled = ranked.withColumn("level", level).withColumn("capped", F.col("level") > F.col("full_at"))
    final = F.max(F.when(~F.col("capped"), F.col("level"))).over(everything)
    return levelled.select("source", "source_size", F.when(F.col("capped"), F.col("cap")).otherwise(F.col("weight") * final).alias("target"))


def mixing_plan(sized: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), max_epochs: float = 3.0) -> DataFrame:
    """One row per source: source, source_size, target, whole (repetitions of every document), last (draw of the last one taken again)."""
    slice_of = F.least(F.floor(F.col("u") * SLICES), F.lit(SLICES - 1)).cast("int")
    sliced = sized.withColumn("slice", slice_of)
    hist = sliced.groupBy("source", "slice").agg(F.sum("size").alias("slice_size"))
    totals = hist.groupBy("source").agg(F.sum("slice_size").alias("source_size"))
    rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    plan = water_levels(totals, weights, max_epochs).withColumn("whole", F.floor(rate).cast("long"))
    plan = plan.withColumn("rest", F.col("target") - F.col("whole") * F.col("source_size"))
    plan = settle(plan, "mix_plan")

    run = Window.partitionBy("source").orderBy("slice").rowsBetween(Window.unboundedPreceding, 0)
    at = hist.withColumn("upto", F.sum("slice_size").over(run)).withColumnRenamed("source", "_s")
    at = at.join(plan.select("source", "rest"), F.col("_s").eqNullSafe(F.col("source")))
    at = at.filter((F.col("upto") >= F.col("rest")) & (F.col("upto") - F.col("slice_size") < F.col("rest")))
    at = at.select(F.col("_s").alias("source"), "slice", "rest", (F.col("upto") - F.col("slice_size")).alias("below"))
    cut = at.select(F.col("source").alias("_s"), F.col("slice").alias("_slice"), "rest", "below")

    inside = sliced.join(cut, F.col("source").eqNullSafe(F.col("_s")) & (F.col("slice") == F.col("_slice")))
    order = Window.partitionBy("source").orderBy("u", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    inside = inside.withColumn("upto", F.col("below") + F.sum("size").over(order))
    taken = inside.filter(F.col("upto") - F.col("size") / 2 <= F.col("rest"))
    last = taken.groupBy("source").agg(F.max(F.struct("u", "doc_id", "size")).alias("last")).withColumnRenamed("source", "_s")
    last = cut.select("_s", (F.col("_slice") / F.lit(float(SLICES))).alias("from_u")).join(
        last.withColumnRenamed("_s", "_t"), F.col("_s").eqNullSafe(F.col("_t")), "left"
    )
    found = plan.join(last.drop("_t"), F.col("source").eqNullSafe(F.col("_s")), "left").drop("_s", "rest")
    return settle(found, "mix_plan")


def _copies(u: str, doc_id: str, size: str):
    """Repetitions of a row, given its source's plan row. Slices below the cut are taken again, those above it are not."""
    own = F.struct(F.col(u).alias("u"), F.col(doc_id).alias("doc_id"), F.col(size).alias("size"))
    again = F.coalesce(F.col(u) < F.col("from_u"), F.lit(False)) | F.coalesce(own <= F.col("last"), F.lit(False))
    return F.col("whole") + again.cast("long")


def mix_table(docs: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), max_epochs: float = 3.0, seed: int = 11) -> DataFrame:
    """(doc_id, source, size, source_size, target, copies, taken) of every document."""
    sized = sizes(docs, seed)
    plan = mixing_plan(sized, weights, max_epochs).withColumnRenamed("source", "_s")
    out = sized.join(plan, F.col("source").eqNullSafe(F.col("_s"))).withColumn("copies", _copies("u", "doc_id", "size"))
    return out.select("doc_id", "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def repeat(docs: DataFrame, weights: tuple[float, ...] = (1.0, 2.0, 3.0), max_epochs: float = 3.0, seed: int = 11) -> DataFrame:
    """The mixed corpus itself: every row of ``docs``, all columns, as often as the mix takes it."""
    plan = mixing_plan(sizes(docs, seed), weights, max_epochs).withColumnRenamed("source", "_s")
    plan = plan.select("_s", "whole", "from_u", "last")
    rows = docs.select(F.struct(*docs.columns).alias("row"))  # so that no name of the documents' can clash
    rows = rows.select("row", F.col("row.doc_id").alias("doc_id"), F.col("row.source").alias("source"), F.col("row.text").alias("text"))
    out = _drawn(rows, seed).join(plan, F.col("source").eqNullSafe(F.col("_s")))
    out = out.withColumn("_copies", _copies("_u", "doc_id", "_size")).filter("_copies > 0")
    return out.select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("_copies")))).select("row.*")
