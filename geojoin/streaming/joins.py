"""Joins of streams: rows that arrive with a table, and rows of two streams that lie close in time. Both work on tables alike."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def with_table(events: DataFrame, table: DataFrame, key: str, table_key: str) -> DataFrame:
    """Events with the table's columns. The table is read again by each micro-batch, so files that replaced the old ones are seen."""
    return events.join(table.withColumnRenamed(table_key, key), key)


def within(first: DataFrame, then: DataFrame, key: str, ts: str, seconds: int, watermark: str = "2 hours") -> DataFrame:
    """Pairs with one key in which the row of ``then`` follows within ``seconds``; its columns get the prefix ``then_``.

    On streams both sides carry a watermark: rows later than that find nothing, and state older than watermark and interval is dropped.
    Rows whose key or time is null pair with nothing.
    """
    a = first.withColumn(ts, F.col(ts).cast("timestamp"))
    b = then.withColumn(ts, F.col(ts).cast("timestamp")).select(*[F.col(c).alias(f"then_{c}") for c in then.columns])
    if first.isStreaming:
        a = a.withWatermark(ts, watermark)
    if then.isStreaming:
        b = b.withWatermark(f"then_{ts}", watermark)
    near = (F.col(f"then_{ts}") >= F.col(ts)) & (F.col(f"then_{ts}") <= F.col(ts) + F.expr(f"INTERVAL {int(seconds)} SECONDS"))
    return a.join(b, (F.col(key) == F.col(f"then_{key}")) & near)
