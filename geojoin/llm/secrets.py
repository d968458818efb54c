"""Secret scan with an incremental ledger of blobs, in DataFrame functions alone.

A blob is a text by its content address (SHA-256). The ledger, a Parquet folder partitioned by rule version, holds one row for each blob
that was ever scanned with that version: its spans, or none. The version is made of the rules themselves. ``update`` scans only the (blob, rule version) pairs that the ledger lacks,
whichever documents or older versions of documents they come from; ``findings`` joins the ledger back to all documents.

For every unseen blob one document that holds it is picked from thin (address, id) rows; only those documents' texts are scanned. A
rule's matches and the gaps between them come from one regular expression, and their lengths add up to code-point positions in a window
per blob and rule, so a text with very many matches costs no more than its length.

Defined results: a null text is the empty blob; repeated rows and copies share a blob, are scanned once and all get its spans; documents
without an id are kept; an empty table leaves the ledger as it was; other columns are not read.
"""

from __future__ import annotations

import zlib
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import settle


class Rule(NamedTuple):
    """A kind of secret: its Java pattern, and the least length of a group (0: all); shorter matches are used up and dropped."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1


_ASSIGN = r"""(?i)(?=[pst]|a)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
#: Fixed values. Order is that of kinds at equal starts. Runs of hex digits below 32 never pass, so the pattern leaves them out.
BASE_RULES = (Rule("assign", _ASSIGN, 2, 8), Rule("access", "AKIA[A-Z0-9]+", 0, 16), Rule("hex", "[0-9a-f]{32,}", 0, 32))
MORE_RULES = (
    Rule("pem", r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]+"),
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]{36,}"),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
)
RULES = BASE_RULES + MORE_RULES
_LEDGER = "blob string, spans array<struct<start:int,rank:int,kind:string,end:int>>, rule_version int"


def version_of(rules: tuple[Rule, ...]) -> int:
    """A rule set's version, from its rules: changed rules are another version by themselves."""
    return zlib.crc32(repr([tuple(r) for r in rules]).encode()) & 0x7FFFFFFF


def addresses(docs: DataFrame) -> DataFrame:
    """(doc_id, blob) of every document."""
    return docs.select("doc_id", F.sha2(F.coalesce(F.col("text"), F.lit("")), 256).alias("blob"))


def ledger(spark: SparkSession, path: str) -> DataFrame:
    """What was scanned; an empty table where there is no ledger yet."""
    target = spark._jvm.org.apache.hadoop.fs.Path(path)
    if not target.getFileSystem(spark._jsc.hadoopConfiguration()).exists(target):
        return spark.createDataFrame([], _LEDGER)
    return spark.read.schema(_LEDGER).parquet(path)


def _pieces(text: Column, rule: Rule, rank: int) -> Column:
    """The gaps, matches and checked groups of a rule in a text; null where it doesn't match."""
    p = F.lit(rule.pattern)
    return F.when(
        text.rlike(rule.pattern),
        F.struct(
            F.lit(rank).alias("rank"), F.lit(rule.kind).alias("kind"), F.lit(rule.least).alias("least"), F.split(text, rule.pattern, -1).alias("gaps"),
            F.regexp_extract_all(text, p, F.lit(0)).alias("found"), F.regexp_extract_all(text, p, F.lit(rule.group)).alias("checked"),
        ),
    )


def spans_of(blobs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """(blob, spans) of (blob, text) rows, spans in order of start and kind; a blob that comes twice is counted once."""
    text = F.coalesce(F.col("text"), F.lit(""))
    kind = "struct<rank:int,kind:string,least:int,gaps:array<string>,found:array<string>,checked:array<string>>"
    marker = F.struct(  # so that a blob without a match leaves a row
        F.lit(-1).alias("rank"), F.lit("").alias("kind"), F.lit(0).alias("least"), F.array(F.lit("")).alias("gaps"),
        F.array().cast("array<string>").alias("found"), F.array().cast("array<string>").alias("checked"),
    )
    parts = F.array(marker.cast(kind), *(_pieces(text, r, k).cast(kind) for k, r in enumerate(rules)))
    rows = blobs.select("blob", F.explode(parts).alias("x")).filter("x IS NOT NULL")
    rows = rows.select("blob", "x.rank", "x.kind", "x.least", F.posexplode(F.arrays_zip("x.gaps", "x.found", "x.checked")).alias("i", "y"))
    rows = rows.select(
        "blob", "rank", "kind", "i", F.length("y.gaps").alias("gap"), F.length("y.found").alias("size"), (F.length("y.checked") >= F.col("least")).alias("passes")
    ).dropDuplicates(["blob", "rank", "i"])
    run = Window.partitionBy("blob", "rank").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    end = F.sum(F.col("gap") + F.coalesce(F.col("size"), F.lit(0))).over(run).cast("int")
    rows = rows.withColumn("end", end)
    span = F.when(
        F.col("size").isNotNull() & F.col("passes") & (F.col("rank") >= 0),
        F.struct((F.col("end") - F.col("size")).cast("int").alias("start"), "rank", "kind", "end"),
    )
    return rows.groupBy("blob").agg(F.array_sort(F.collect_list(span)).alias("spans"))


def update(docs: DataFrame, held: DataFrame, path: str, rules: tuple[Rule, ...] = RULES, rule_version: int | None = None) -> DataFrame:
    """Scan what the ledger lacks and add it; returns the ledger's rows of this rule version, each blob once, however often a retried or
    concurrent update added it. held: ``addresses`` of the documents."""
    spark, rule_version = docs.sparkSession, version_of(rules) if rule_version is None else rule_version
    done = ledger(spark, path).filter(F.col("rule_version") == rule_version).select("blob")
    one = held.groupBy("blob").agg(F.min("doc_id").alias("_id")).join(done, "blob", "left_anti").withColumnRenamed("blob", "_blob")
    texts = docs.select("doc_id", "text", F.sha2(F.coalesce(F.col("text"), F.lit("")), 256).alias("blob"))
    new = texts.join(one.hint("shuffle_hash"), (F.col("blob") == F.col("_blob")) & F.col("doc_id").eqNullSafe(F.col("_id")), "left_semi")
    found = spans_of(new.select("blob", "text"), rules).withColumn("rule_version", F.lit(rule_version))
    found.write.mode("append").partitionBy("rule_version").parquet(path)
    return settle(ledger(spark, path).filter(F.col("rule_version") == rule_version).dropDuplicates(["blob"]), "ledger_rows")


def findings(docs: DataFrame, path: str, rules: tuple[Rule, ...] = RULES, rule_version: int | None = None) -> DataFrame:
    """(doc_id, blob, spans) of every document, after the ledger at ``path`` was brought up to date."""
    held = settle(addresses(docs), "addresses")
    rows = update(docs, held, path, rules, rule_version).select(F.col("blob").alias("_blob"), "spans")
    return held.join(rows, F.col("blob") == F.col("_blob"), "left").select("doc_id", "blob", "spans")


def digest(found: DataFrame) -> DataFrame:
    """Counts and digests of the spans, one row for each document."""
    text = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")
    of = lambda kind: F.size(F.filter("spans", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    base = F.filter("spans", lambda s: s["rank"] < len(BASE_RULES))
    return found.select("doc_id", of("assign"), of("access"), of("hex"), F.sha2(text(base), 256).alias("base_sha256"), text(F.col("spans")).alias("spans"))
