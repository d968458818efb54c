"""Cutting lineage between the rounds of an iterative plan: Parquet in the folder that the cluster shares."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    sc = spark.sparkContext
    base = sc.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="geojoin_")
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(base)
    return (sc.getCheckpointDir() or base).rstrip("/")


def cut(df: DataFrame, name: str = "cut") -> DataFrame:
    """The same rows, written once; survives the loss of any executor."""
    path = f"{shared_folder(df.sparkSession)}/{name}_{uuid.uuid4().hex[:12]}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
