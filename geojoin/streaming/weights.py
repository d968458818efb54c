"""Key weights kept fresh over a stream of rows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.chain import WEIGHT


def key_weights(events: DataFrame, key: str, ts: str, window: str = "1 hour", slide: str | None = None, session: str | None = None, watermark: str = "2 hours", event_id: str | None = None) -> DataFrame:
    """(start, k, w): rows per key and tumbling, sliding or session window. Rows later than the watermark are dropped; with ``event_id``
    redelivered rows count once. Works on a stream and on a table alike."""
    rows = events.withColumn("_ts", F.col(ts).cast("timestamp"))
    if rows.isStreaming:
        rows = rows.withWatermark("_ts", watermark)
        if event_id:
            rows = rows.dropDuplicatesWithinWatermark([event_id])
    elif event_id:
        rows = rows.dropDuplicates([event_id])
    span = F.session_window("_ts", session) if session else F.window("_ts", window, slide)
    out = rows.groupBy(span.alias("span"), F.col(key).alias("k")).agg(F.count("*").cast(WEIGHT).alias("w"))
    return out.select(F.col("span.start").alias("start"), "k", "w")


def keep_current(events: DataFrame, key: str, path: str, checkpoint: str):
    """A query that keeps total key weights in ``path``: each micro-batch is a delta that is merged into the last version.

    Versions are folders named by batch, written before they are pointed at, so a batch that is run again gives the same version.
    """
    from ..operators.recurring import apply_delta

    def merge(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        delta = batch.groupBy(F.col(key).alias("k")).agg(F.count("*").cast(WEIGHT).alias("w"))
        last = f"{path}/v{number - 1}"
        q = spark._jvm.org.apache.hadoop.fs.Path(f"{last}/_SUCCESS")
        had = q.getFileSystem(spark._jsc.hadoopConfiguration()).exists(q)
        (apply_delta(spark.read.parquet(last), delta) if had else delta).write.mode("overwrite").parquet(f"{path}/v{number}")

    return events.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint).trigger(availableNow=True)
