"""The same operators for SQL users."""

import json

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from .stats import chi2_pvalue


def register(spark: SparkSession) -> None:
    """uniform01(seed, tag, key), poisson_p(w, eps) as SQL expressions, chi2_pvalue as an Arrow function, allocate_sites as a table.

    weighted_quantile(value, weight, q) holds a group in one task's memory; ``relational.weighted_quantile`` does not."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION uniform01(seed STRING, tag STRING, part STRING) RETURNS DOUBLE "
        "RETURN CAST(conv(substr(md5(concat_ws('|', seed, tag, part)), 1, 13), 16, 10) AS BIGINT) / 4503599627370496.0D"
    )
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION poisson_p(w DOUBLE, eps DOUBLE) RETURNS DOUBLE RETURN w * w / (w * w + eps * eps)")

    @F.pandas_udf("double")
    def pvalue(stat: pd.Series, df: pd.Series) -> pd.Series:
        return pd.Series([chi2_pvalue(float(s), int(d)) for s, d in zip(stat, df, strict=True)])

    spark.udf.register("chi2_pvalue", pvalue)

    @F.pandas_udf("double")
    def weighted_quantile(value: pd.Series, weight: pd.Series, q: pd.Series) -> float:
        rows = pd.DataFrame({"v": value, "w": weight}).dropna()
        rows = rows[rows.w > 0].sort_values("v")
        if rows.empty:
            return None
        run = rows.w.cumsum()
        return float(rows.v[run >= float(q.iloc[0]) * run.iloc[-1]].iloc[0])

    spark.udf.register("weighted_quantile", weighted_quantile)

    @F.udtf(returnType="site int, theta double")
    class Allocate:
        def eval(self, size: int, mbps: str, cdfs: str, truth: str, delta: float):
            import numpy as np

            from geojoin.operators.hetero import allocate

            got = allocate(size, json.loads(mbps), np.array(json.loads(cdfs), dtype=float), json.loads(truth), float(delta))
            for k, x in enumerate(got):
                yield k, float(x)

    spark.udtf.register("allocate_sites", Allocate)
