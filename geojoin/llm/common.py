"""Helpers shared by the text operators: byte-level word splitting, reliable cuts, Arrow plumbing."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Java regular expression of a white-space separated word.
SPACE_WORD = r"[^\x20\x09-\x0D]+"
#: Java regular expression of a word once A-Z is lower case: digits, a-z and whatever is not ASCII.
PLAIN_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"

_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_PLAIN = bytes(
    b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b >= 128 else 32 for b in range(256)
)


def plain_words(text: bytes) -> list[bytes]:
    """Words of PLAIN_WORD in UTF-8 bytes. One byte table does it: no ASCII byte occurs inside a longer sequence."""
    return text.translate(_PLAIN).split()


def lower_space_words(text: bytes) -> list[bytes]:
    """Words of SPACE_WORD after A-Z became lower case; bytes.split() splits at just these six characters."""
    return text.translate(_LOWER).split()


def lower_ascii(text: bytes) -> bytes:
    return text.translate(_LOWER)


def space_word_count(col: Column) -> Column:
    return F.regexp_count(F.coalesce(col, F.lit("")), F.lit(SPACE_WORD)).cast("long")


def uniform(seed: int, *cols: Column) -> Column:
    """A number in [0, 1) that depends on nothing but the seed and the columns' values (52 bits of md5)."""
    parts = [F.lit(str(seed)), *(F.coalesce(c.cast("string"), F.lit("null")) for c in cols)]
    head = F.substring(F.md5(F.concat_ws("|", *parts)), 1, 13)
    return F.conv(head, 16, 10).cast("long") / F.lit(4503599627370496.0)


def shared_dir(spark: SparkSession, name: str) -> str:
    """A new folder's URI in the folder that the cluster shares; a temporary one only where none is set, as in tests."""
    sc = spark.sparkContext
    base = sc.getCheckpointDir() or spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="shared_")
        sc.setCheckpointDir(base)
    elif not sc.getCheckpointDir():
        sc.setCheckpointDir(base)
    base = sc.getCheckpointDir() or base
    return f"{base.rstrip('/')}/{name}_{uuid.uuid4().hex[:12]}"


def settle(df: DataFrame, name: str = "cut", codec: str = "zstd") -> DataFrame:
    """Write the rows as Parquet in the shared folder and read them back: cuts lineage and outlives any executor."""
    path = shared_dir(df.sparkSession, name)
    df.write.option("compression", codec).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def bound_batches(spark: SparkSession, size: int = 4 << 20) -> None:
    """From here on, Arrow batches of the session hold about ``size`` bytes at most, instead of 64 MB or 10,000 rows: the JVM and a worker hold
    a batch each. It stays set, as frames are planned when they are written; a lower limit of the session's own is kept."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(key).removesuffix("b")
    if not now.isdigit() or int(now) > size:
        spark.conf.set(key, str(size))


def array_texts(col: pa.Array, step: int = 256) -> Iterator[bytes]:
    """A string column as bytes, null as empty; a few rows at a time are copied."""
    if col.type in (pa.string(), pa.large_string()):
        col = col.cast(pa.large_binary() if col.type == pa.large_string() else pa.binary())
    for a in range(0, len(col), step):
        for x in col.slice(a, step).to_pylist():
            yield b"" if x is None else x


def texts(batch: pa.RecordBatch, name: str = "text") -> Iterator[bytes]:
    """A string column of the batch as bytes, null as empty."""
    return array_texts(batch.column(batch.schema.get_field_index(name)))


def tidy(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """The same batch function, which gives freed memory back to the system when a task ends: workers outlive tasks and stages."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import ctypes
        import gc

        try:
            yield from run(batches)
        finally:
            gc.collect()
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except (OSError, AttributeError):
                pass  # not glibc: there is nothing to trim

    return wrapped


def with_fields(schema: T.StructType, fields: list[T.StructField]) -> T.StructType:
    """The schema without columns of the new fields' names, in any case, and then the new fields."""
    new = {f.name.lower() for f in fields}
    return T.StructType([f for f in schema.fields if f.name.lower() not in new] + fields)


def keep_columns(batch: pa.RecordBatch, names: list[str]) -> list[pa.Array]:
    return [batch.column(batch.schema.get_field_index(n)) for n in names]


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def hash_bit(col: str, bits: int) -> Column:
    return F.pmod(F.xxhash64(col), F.lit(1 << bits))


def membership(rows: DataFrame, bit: Column, bits: int) -> np.ndarray:
    """A bit array of ``2**bits`` bits, whatever the input, with the given bits set: a scan drops by it what surely isn't asked for."""
    at = rows.select(bit.alias("h"))
    maps = at.groupBy(F.bitmap_bucket_number(F.col("h") + 1).alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("h") + 1)).alias("m"))
    out = np.zeros((1 << bits) // 8, dtype=np.uint8)
    for r in maps.collect():  # 2**bits / 32768 rows at most
        part, start = np.frombuffer(r["m"], dtype=np.uint8), (r["b"] - 1) * 4096
        out[start : start + len(part)] = part[: len(out) - start]
    return out


def has_bit(array: np.ndarray, h: np.ndarray) -> np.ndarray:
    return (array[h >> 3] >> (h & 7).astype(np.uint8)) & 1 == 1
