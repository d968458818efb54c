"""Token ids as shard files with a minimal perfect hash index from document key to place.

Documents go in key order to range partitions; each partition becomes one shard: a payload file of raw ids (two or four bytes each,
little endian, in document order) and an index file. A manifest (one row per shard, Parquet) names the files of the attempts that
succeeded, so retries and speculative copies leave at most orphans that nothing names. Memory of a writer is its shard's index, never
its payload.

The index is a cascade of bit arrays: a key is placed at the first level where no other key shares its bit, and the number of set bits
before it is its slot - minimal and perfect. A slot holds a 32-bit fingerprint, the first row of the key and the number of its rows, so
a look-up costs a bounded number of reads whatever the shard's size, and a key that is not there is found out by its fingerprint.

Defined results: a null text is encoded as empty (its end id alone); rows that repeat a key are stored all, side by side; rows without
a key come last and are reached by scans only; an empty table gives a manifest without rows; other columns are ignored.
"""

from __future__ import annotations

import json
import os
import struct
import uuid
import zlib
from collections.abc import Iterator
from functools import lru_cache
from typing import Any

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import lower_ascii, texts, tidy

_MAGIC = b"TOKIDX01"
_GAMMA, _LEVELS = 1.5, 24
_MARKS = bytes(b for b in range(0x21, 0x7F) if not chr(b).isalnum())  # ASCII punctuation
MANIFEST = "part int, file string, width int, n_docs long, n_ids long, first_key long, last_key long"


def _mix(keys: np.ndarray, salt: int) -> np.ndarray:
    """A 64-bit finaliser with a salt: one hash function for each level, one for the fingerprints."""
    x = keys.astype(np.uint64) + np.uint64((salt * 0x9E3779B97F4A7C15 + 0x632BE59BD9B4E019) % 2**64)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class PerfectHash:
    """Slots 0..n-1 of n distinct 64-bit keys."""

    def __init__(self, bits: list[np.ndarray], rest: np.ndarray) -> None:
        self.bits, self.rest = bits, rest
        self.before, total = [], 0
        for b in bits:
            counts = np.concatenate(([0], np.cumsum(np.bitwise_count(b).astype(np.int64))))
            self.before.append(counts[:-1] + total)
            total += int(counts[-1])
        self.placed = total

    @classmethod
    def build(cls, keys: np.ndarray) -> PerfectHash:
        bits, left = [], keys.astype(np.uint64)
        for level in range(_LEVELS):
            if not len(left):
                break
            m = max(64, (int(_GAMMA * len(left)) + 63) // 64 * 64)
            at = _mix(left, level) % np.uint64(m)
            alone = np.bincount(at.astype(np.int64), minlength=m) == 1
            bits.append(np.packbits(alone, bitorder="little").view("<u8"))
            left = left[~alone[at.astype(np.int64)]]
        return cls(bits, np.sort(left))

    def slots(self, keys: np.ndarray) -> np.ndarray:
        """A slot for each key; -1 for keys that are surely absent."""
        keys = keys.astype(np.uint64)
        out, open_ = np.full(len(keys), -1, dtype=np.int64), np.arange(len(keys))
        for level, (b, before) in enumerate(zip(self.bits, self.before, strict=True)):
            if not len(open_):
                return out
            at = _mix(keys[open_], level) % np.uint64(len(b) * 64)
            word, bit = (at >> np.uint64(6)).astype(np.int64), at & np.uint64(63)
            held = (b[word] >> bit) & np.uint64(1) == 1
            below = np.bitwise_count(b[word] & ((np.uint64(1) << bit) - np.uint64(1))).astype(np.int64)
            out[open_[held]] = (before[word] + below)[held]
            open_ = open_[~held]
        if len(self.rest) and len(open_):
            p = np.minimum(np.searchsorted(self.rest, keys[open_]), len(self.rest) - 1)
            same = self.rest[p] == keys[open_]
            out[open_[same]] = self.placed + p[same]
        return out


class ShardIndex:
    """What an index file holds: row starts in key order, and the perfect hash with fingerprints, first rows and row counts."""

    def __init__(self, keys: np.ndarray, has_key: np.ndarray, starts: np.ndarray) -> None:
        self.keys, self.has_key, self.starts = keys, has_key, starts
        own = keys[has_key].view(np.uint64)
        distinct, first, count = np.unique(own, return_index=True, return_counts=True)
        self.hash = PerfectHash.build(distinct)
        slot = self.hash.slots(distinct)
        self.prints, self.first, self.count = (np.zeros(len(distinct), dtype=t) for t in ("<u4", "<u4", "<u4"))
        rows = np.flatnonzero(has_key)
        self.prints[slot] = _mix(distinct, 99) >> np.uint64(32)
        self.first[slot], self.count[slot] = rows[first] if len(rows) else 0, count

    def dump(self) -> bytes:
        blocks = [self.keys.astype("<i8"), self.has_key.astype("u1"), self.starts.astype("<u8"), self.prints, self.first, self.count, self.hash.rest.astype("<u8"), *self.hash.bits]
        head = struct.pack(f"<8sI{len(blocks)}Q", _MAGIC, len(blocks), *(b.nbytes for b in blocks))
        return head + b"".join(b.tobytes() for b in blocks)

    @classmethod
    def load(cls, data: bytes) -> ShardIndex:
        magic, n = struct.unpack_from("<8sI", data)
        if magic != _MAGIC:
            raise ValueError("not an index file")
        at, parts = 12 + 8 * n, []
        for k, size in enumerate(struct.unpack_from(f"<{n}Q", data, 12)):
            kind = ["<i8", "u1", "<u8", "<u4", "<u4", "<u4", "<u8"][k] if k < 7 else "<u8"
            parts.append(np.frombuffer(data, dtype=kind, count=size // np.dtype(kind).itemsize, offset=at))
            at += size
        own = cls.__new__(cls)
        own.keys, own.has_key, own.starts, own.prints, own.first, own.count = parts[0], parts[1].astype(bool), *parts[2:6]
        own.hash = PerfectHash(parts[7:], parts[6])
        return own

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """First row and number of rows of each key; 0 rows where the key isn't stored."""
        bits = keys.astype(np.int64).view(np.uint64)
        slot = self.hash.slots(bits)
        there = slot >= 0
        there[there] = self.prints[slot[there]] == (_mix(bits[there], 99) >> np.uint64(32))
        first, count = np.zeros(len(keys), dtype=np.int64), np.zeros(len(keys), dtype=np.int64)
        first[there], count[there] = self.first[slot[there]], self.count[slot[there]]
        return first, count


def open_store(uri: str) -> tuple[pafs.FileSystem, str]:
    """A file system and path of a folder's URI, in whatever store the cluster shares."""
    if uri.startswith("file:") or "://" not in uri:
        return pafs.LocalFileSystem(), "/" + uri.removeprefix("file:").lstrip("/") if uri.startswith("file:") else uri
    return pafs.FileSystem.from_uri(uri)


def splits_into_words(path: str) -> bool:
    """Whether a tokenizer file is of the kind that ``WordEncoder`` can feed word by word: it composes, lower-cases and drops white space,
    cuts runs of letters, single digits and runs of anything else apart, and merges inside these pieces only."""
    with open(path, encoding="utf-8") as f:
        d = json.load(f)
    steps = (d.get("normalizer") or {}).get("normalizers") or []
    cuts = (d.get("pre_tokenizer") or {}).get("pretokenizers") or []
    if [x["type"] for x in steps] != ["NFC", "Replace", "Lowercase"] or [x["type"] for x in cuts] != ["Split", "ByteLevel"]:
        return False
    own, model = cuts[0]["pattern"].get("Regex", ""), d["model"]
    alone = own.startswith("'s|'t|") and own.endswith(r"|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+") and cuts[0]["invert"] and cuts[0]["behavior"] == "Removed"
    bare = not (cuts[1]["add_prefix_space"] or cuts[1]["use_regex"] or d["post_processor"] or d["truncation"] or d["padding"])
    merges = model["type"] == "BPE" and not (model["dropout"] or model["fuse_unk"] or model["byte_fallback"]) and bool(model["end_of_word_suffix"])
    return steps[1]["pattern"] == {"Regex": r"\s+"} and steps[1]["content"] == " " and alone and bare and merges


class WordEncoder:
    """Ids of texts. With a tokenizer that ``splits_into_words``, what stands between blanks is encoded once, in lower case (A-Z), and
    remembered; ASCII punctuation after an ASCII letter or digit is a piece of its own, and words of a-z go straight to the merges. With
    any other tokenizer, and where a special token's string could occur, texts are encoded as a whole.

    Two generations of pieces are remembered: frequent ones move on to the younger, the elder is forgotten when the younger is full.
    Generations change between texts only, so all pieces of a text are in the younger when it is put together, however many there are.
    """

    def __init__(self, path: str, end_id: int | None, remember: int = 250_000) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer, self.remember, self.by_word = Tokenizer.from_file(path), remember, splits_into_words(path)
        self.young: dict[bytes, bytes] = {b"": b""}
        self.old: dict[bytes, bytes] = {}
        self.end = b"" if end_id is None else np.array([end_id], dtype="<u4").tobytes()
        self.special = [x.content.encode() for x in self.tokenizer.get_added_tokens_decoder().values()]
        self.merge = self.tokenizer.model.tokenize
        vocab = self.tokenizer.get_vocab(with_added_tokens=True)
        self.closes = np.zeros(max(vocab.values()) + 1, dtype=bool)
        self.closes[[k for w, k in vocab.items() if w.endswith("</w>")]] = True

    def _encode_pieces(self, pieces: list[bytes]) -> list[bytes]:
        """Ids of each piece. Other words of letters alone are one pre-token each: they go in one call and are told apart by word ends."""
        out: list[bytes | None] = [None] * len(pieces)
        letters, rest = [], []
        for k, p in enumerate(pieces):
            if p.isalpha():  # of bytes: a-z only
                ids = [x.id for x in self.merge(p.decode())]
                out[k] = struct.pack(f"<{len(ids)}I", *ids)
            else:
                (letters if p.decode().isalpha() else rest).append(k)
        ids = np.array(self.tokenizer.encode(b" ".join([pieces[k] for k in letters]).decode(), add_special_tokens=False).ids, dtype="<u4")
        ends = (np.flatnonzero(self.closes[ids]) + 1) * 4
        if len(ends) == len(letters):
            raw, a = ids.tobytes(), 0
            for k, b in zip(letters, ends.tolist(), strict=True):
                out[k] = raw[a:b]
                a = b
        else:
            rest += letters
        if rest:
            got = self.tokenizer.encode_batch_fast([pieces[k].decode() for k in rest], add_special_tokens=False)
            for k, e in zip(rest, got, strict=True):
                out[k] = struct.pack(f"<{len(e.ids)}I", *e.ids)
        return out

    def _learn(self, pieces: set[bytes]) -> None:
        split, new = {}, set()
        for p in pieces:
            had = self.old.get(p)
            if had is not None:
                self.young[p] = had
                continue
            stem = p.rstrip(_MARKS)
            if stem and stem != p and stem[-1:].isalnum():
                split[p] = stem, p[len(stem) :]
                new.update(split[p])
            else:
                new.add(p)
        todo = []
        for p in new:
            had = self.old.get(p)
            if had is not None:
                self.young[p] = had
            elif p not in self.young:
                todo.append(p)
        self.young.update(zip(todo, self._encode_pieces(todo), strict=True))
        self.young.update({p: self.young[stem] + self.young[marks] for p, (stem, marks) in split.items()})

    def encode(self, text: bytes) -> bytes:
        if not self.by_word or any(s in text for s in self.special):
            ids = self.tokenizer.encode(text.decode(), add_special_tokens=False).ids
            return np.array(ids, dtype="<u4").tobytes() + self.end
        if len(self.young) > self.remember:
            self.old, self.young = self.young, {b"": b""}
        pieces = lower_ascii(text).replace(b"\n", b" ").split(b" ")
        found = list(map(self.young.get, pieces))
        if None in found:
            self._learn({p for p, f in zip(pieces, found, strict=True) if f is None})
            found = list(map(self.young.__getitem__, pieces))
        return b"".join(found) + self.end


@lru_cache(maxsize=2)
def _encoder(path: str, end_id: int | None) -> WordEncoder:
    """A worker's encoder, kept with what it remembers for its next tasks."""
    return WordEncoder(path, end_id)


def write_shards(docs: DataFrame, folder: str, tokenizer: str, end_id: int | None = 1, vocab_size: int | None = None) -> DataFrame:
    """Write all documents' ids in key order; returns the manifest, which is also in ``folder``/manifest."""
    from tokenizers import Tokenizer

    width = 2 if (vocab_size or Tokenizer.from_file(tokenizer).get_vocab_size()) <= 1 << 16 else 4
    salt = F.xxhash64("text")  # so that rows of one key can fill several shards
    ordered = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("_salt", salt)
    ordered = ordered.repartitionByRange(F.col("doc_id").asc_nulls_last(), "_salt")
    ordered = ordered.sortWithinPartitions(F.col("doc_id").asc_nulls_last(), "_salt", "text").select("doc_id", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store = encoder = out = None
        keys: list[Any] = []
        sizes: list[int] = []
        name = f"shard-{TaskContext.get().partitionId():06d}-{uuid.uuid4().hex}"
        for batch in batches:
            if not batch.num_rows:
                continue
            if out is None:
                store, path = open_store(folder)
                store.create_dir(path, recursive=True)
                encoder, out = _encoder(tokenizer, end_id), store.open_output_stream(f"{path}/{name}.ids")
            keys += batch.column(0).to_pylist()
            for text in texts(batch):
                ids = encoder.encode(text)
                sizes.append(len(ids) // 4)
                out.write(np.frombuffer(ids, dtype="<u4").astype("<u2") if width == 2 else ids)
        if out is None:
            return
        out.close()
        has = np.array([k is not None for k in keys])
        flat = np.array([0 if k is None else k for k in keys], dtype="<i8")
        starts = np.concatenate(([0], np.cumsum(np.array(sizes, dtype=np.uint64)))).astype("<u8")
        with store.open_output_stream(f"{path}/{name}.idx") as f:
            f.write(ShardIndex(flat, has, starts).dump())
        own = flat[has]
        yield pa.RecordBatch.from_pydict({
            "part": pa.array([TaskContext.get().partitionId()], pa.int32()), "file": [name], "width": pa.array([width], pa.int32()), "n_docs": [len(keys)],
            "n_ids": [int(starts[-1])], "first_key": pa.array([int(own[0]) if len(own) else None], pa.int64()), "last_key": pa.array([int(own[-1]) if len(own) else None], pa.int64()),
        })

    ordered.mapInArrow(tidy(run), MANIFEST).write.parquet(f"{folder}/manifest")
    return manifest(docs.sparkSession, folder)


def manifest(spark: SparkSession, folder: str) -> DataFrame:
    """One row per shard, with the number of ids before it; the window sees as many rows as there are shards."""
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    rows = spark.read.schema(MANIFEST).parquet(f"{folder}/manifest")
    return rows.withColumn("ids_before", F.coalesce(F.sum("n_ids").over(before), F.lit(0)).cast("long"))


def _payload(store: pafs.FileSystem, path: str, file: str, width: int) -> np.ndarray:
    with store.open_input_file(f"{path}/{file}.ids") as f:
        return np.frombuffer(f.read(), dtype=f"<u{width}")


def _placed(index: ShardIndex, file: str) -> np.ndarray:
    """The rows of a shard as the perfect hash places its keys, in key order, then those without a key."""
    own = index.keys[index.has_key]
    keys = own[np.concatenate(([True], own[1:] != own[:-1]))] if len(own) else own
    first, count = index.find(keys)
    rows = np.repeat(first, count) + np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)
    if len(rows) != len(own) or not np.array_equal(index.keys[rows], own):
        raise ValueError(f"the index of {file} doesn't place its keys")
    return np.concatenate((rows, np.flatnonzero(~index.has_key)))


def read_back(spark: SparkSession, folder: str, with_ids: bool = False) -> DataFrame:
    """All documents from the files: doc_id, start, n_tokens, ids_crc32 (and ids). Every key is looked up in its shard's perfect hash, and
    its ids are read at the place found; shards are dealt out one by one."""
    rows = manifest(spark, folder).select("part", "file", "width", "ids_before")
    rows = rows.repartition(max(1, rows.count()))  # as many partitions as shards, which no coalescing merges

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard in batch.to_pylist():
                store, path = open_store(folder)
                with store.open_input_file(f"{path}/{shard['file']}.idx") as f:
                    index = ShardIndex.load(f.read())
                ids = _payload(store, path, shard["file"], shard["width"])
                row, starts = _placed(index, shard["file"]), index.starts.astype(np.int64)
                for a in range(0, len(row), 4096):
                    some = row[a : a + 4096]
                    low, high = starts[some], starts[some + 1]
                    docs = [ids[x:y].astype("<u4") for x, y in zip(low.tolist(), high.tolist(), strict=True)]
                    cols = {
                        "doc_id": pa.array(index.keys[some], mask=~index.has_key[some]), "start": pa.array(low + shard["ids_before"]),
                        "n_tokens": pa.array(high - low), "ids_crc32": pa.array([zlib.crc32(d) for d in docs], pa.int64()),
                    }
                    if with_ids:
                        cols["ids"] = pa.array([d.astype(np.int32) for d in docs], pa.list_(pa.int32()))
                    yield pa.RecordBatch.from_pydict(cols)

    return rows.mapInArrow(tidy(run), "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<int>" * with_ids)


def lookup(spark: SparkSession, folder: str, keys: DataFrame, key: str = "doc_id") -> DataFrame:
    """(key, ids) of every stored row of the asked keys, by index look-up: a key costs one probe in each shard whose range holds it."""
    shards = manifest(spark, folder).select("part", "file", "width", "first_key", "last_key")
    asked = keys.select(F.col(key).cast("long").alias("_k")).filter("_k is not null").distinct()
    routed = asked.join(shards, F.col("_k").between(F.col("first_key"), F.col("last_key")))
    routed = routed.repartition(max(1, shards.count()), "part").sortWithinPartitions("part").select("_k", "file", "width")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, path = open_store(folder)
        at, index, ids = None, None, None
        for batch in batches:
            for k, file, width in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if file != at:
                    with store.open_input_file(f"{path}/{file}.idx") as f:
                        index = ShardIndex.load(f.read())
                    at, ids = file, store.open_input_file(f"{path}/{file}.ids")
                (first,), (count,) = index.find(np.array([k], dtype=np.int64))
                for r in range(first, first + count):
                    a, b = int(index.starts[r]), int(index.starts[r + 1])
                    got = np.frombuffer(ids.read_at((b - a) * width, a * width), dtype=f"<u{width}")
                    yield pa.RecordBatch.from_pydict({key: pa.array([k], pa.int64()), "ids": pa.array([got.astype(np.int32)], pa.list_(pa.int32()))})

    return routed.mapInArrow(tidy(run), f"`{key}` long, ids array<int>")
