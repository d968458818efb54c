"""A training corpus from documents in five stages, each over all that the one before it kept."""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geojoin.llm import decontamination, mixing, neardup, quality, token_files
from geojoin.llm.common import bound_batches, settle, shared_dir

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
#: No SQL: the quality verdict and the token ids can't be had in it. tests/llm holds run() against brute force, stage by stage.
ORACLE_SQL = None


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the base check and the likelihood ratio against the labelled good ones."""
    model = quality.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.keep_good(docs, model)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document with the least id of each group of near-duplicates (five words, similarity 0.8)."""
    return neardup.keep_one(docs, percent=80)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents with the words of benchmark windows cut out."""
    out = decontamination.decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), mode="spans")
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of their sources takes them."""
    return mixing.repeat(docs)


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token id shards; returned is what the files hold of each document."""
    from geojoin import _tokenizer_assets

    folder = shared_dir(spark, "tokens")
    token_files.write_shards(docs, folder, _tokenizer_assets.path("word_bpe_49k.json"), end_id=1)
    return token_files.read_back(spark, folder)


def _bounded(stage: Stage) -> Stage:
    @wraps(stage)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        bound_batches(spark)
        return stage(spark, docs, sf_dir)

    return run_stage


STAGES = [
    ("quality rules", _bounded(good_quality)),
    ("MinHash near-dedup", _bounded(one_of_each)),
    ("benchmark decontamination", _bounded(without_benchmark)),
    ("mixing sources to target weights", _bounded(mixed)),
    ("token-ID output", _bounded(tokens)),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = settle(docs, f"stage{k}")
    return docs
