"""Scans and sinks: Parquet with a schema check, other formats with a given schema, streams, views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

TABLES = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, "
    "l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A table's Parquet; columns that the schema names and the files lack are an error, further ones are kept."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if name in TABLES:
        missing = {c.split()[0] for c in TABLES[name].split(", ")} - set(df.columns)
        if missing:
            raise ValueError(f"{name} lacks {sorted(missing)}")
    return df


def read(spark: SparkSession, path: str, fmt: str, schema: str, **options: str) -> DataFrame:
    """CSV, JSON, ORC or Parquet with a given schema: nothing is inferred."""
    return spark.read.schema(schema).options(**options).format(fmt).load(path)


def table(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)


def jdbc(spark: SparkSession, url: str, name: str, column: str, lower: int, upper: int, parts: int, **properties: str) -> DataFrame:
    """A database table in ``parts`` range scans of a numeric column."""
    return spark.read.jdbc(url, name, column=column, lowerBound=lower, upperBound=upper, numPartitions=parts, properties=properties)


def save(df: DataFrame, path: str, partition_by: list[str] | None = None, codec: str = "snappy", mode: str = "errorifexists", fmt: str = "parquet") -> None:
    out = df.write.mode(mode).option("compression", codec).format(fmt)
    (out.partitionBy(*partition_by) if partition_by else out).save(path)


def save_bucketed(df: DataFrame, name: str, keys: list[str], buckets: int, mode: str = "overwrite") -> None:
    """A table whose later joins and aggregations on the keys need no exchange (weights that many queries use)."""
    df.write.mode(mode).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)


def stream(spark: SparkSession, path: str, schema: str, fmt: str = "parquet", **options: str) -> DataFrame:
    return spark.readStream.schema(schema).options(**options).format(fmt).load(path)


def register(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = tuple(TABLES)) -> None:
    for name in names:
        load(spark, sf_dir, name).createOrReplaceTempView(name)
