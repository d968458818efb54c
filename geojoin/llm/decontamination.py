"""Benchmark decontamination: which words of documents lie in a benchmark window, and removal of those spans or documents.

The windows of the benchmark (``width`` consecutive words of an item; a shorter item is one window) go to every executor as hash sets.
A set holds a block of items with ``block_bytes`` of text at most and is made of flat arrays: the items' words as numbers, and per window
a hash, a place and an item (16 bytes), so that a block costs about six times its text, and the words' dictionary. A task has one block
in memory at a time, whatever their number: it scans a batch of documents block by block. Sets of ``pass_blocks`` blocks are broadcast
together; a benchmark beyond that is scanned in several passes, with the hits so far written in between, so neither what a task holds nor
what lies on an executor's disk grows with the benchmark. Documents are scanned where they lie, with no shuffle: words are numbered by
the set's own vocabulary, only places where a whole window's words are known get a hash, and each hash hit is verified word by word.

Defined results: a null or empty text has no words and no hits; repeated rows are judged alike, each on its own; null items and items
without words have no window; items that share a window all count; an empty benchmark hits nothing; columns of the documents that bear
the name of an output column are replaced, all others are kept.
"""

from __future__ import annotations

import contextlib
import re
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import array_texts, keep_columns, plain_words, settle, tidy, with_fields

_MIX = np.random.default_rng(20240501).integers(1, 2**63, size=4096, dtype=np.uint64) | np.uint64(1)
_WORD = re.compile(rb"[0-9A-Za-z\x80-\xff]+")
_AT_ONCE = 1 << 16


class WindowSet:
    """Windows of a block of items: the words' numbers, and for each window length the sorted hashes with the windows' places and items."""

    def __init__(self, items: list[tuple[object, bytes]], width: int) -> None:
        self.vocab: dict[bytes, int] = {}
        self.names = [str(item) for item, _ in items]
        parts = [np.array([self.vocab.setdefault(w, len(self.vocab) + 1) for w in plain_words(text)], dtype=np.uint32) for _, text in items]
        self.words = np.concatenate([*parts, np.zeros(0, np.uint32)])
        size = np.array([len(x) for x in parts], dtype=np.int64)
        start = np.cumsum(size) - size
        self.by_length: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        for n in np.unique(np.minimum(size[size > 0], width)).tolist():
            own = np.flatnonzero(np.minimum(size, width) == n)
            count = size[own] - n + 1
            item = np.repeat(own, count)
            at = np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + start[item]
            keys = self._hash(self.words, at, n)
            order = np.argsort(keys, kind="stable")
            self.by_length[n] = keys[order], at[order].astype(np.uint32), item[order].astype(np.uint32)

    @staticmethod
    def _hash(ids: np.ndarray, at: np.ndarray, n: int) -> np.ndarray:
        h = np.zeros(len(at), dtype=np.uint64)
        for j in range(n):
            h += ids[at + j].astype(np.uint64) * _MIX[j]
        return h

    def hits(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Which words are hit, and the numbers of the items with a window here."""
        total = len(words)
        ids = np.fromiter(map(self.vocab.get, words, repeat(0)), dtype=np.uint32, count=total)
        unknown = np.concatenate(([0], np.cumsum(ids == 0)))
        delta, found = np.zeros(total + 1, dtype=np.int64), [np.zeros(0, np.uint32)]
        for n, (keys, places, items) in self.by_length.items():
            if n > total:
                continue
            at = np.flatnonzero(unknown[n:] == unknown[:-n])
            h = self._hash(ids, at, n)
            low = np.searchsorted(keys, h)
            hit = keys[np.minimum(low, len(keys) - 1)] == h
            at, low, high = at[hit], low[hit], np.searchsorted(keys, h[hit], side="right")
            for a in range(0, len(at), _AT_ONCE):
                for rows in self._pairs(low[a : a + _AT_ONCE], high[a : a + _AT_ONCE]):
                    which, place = rows
                    p, q, same = at[a + which], places[place].astype(np.int64), np.ones(len(which), dtype=bool)
                    for j in range(n):
                        same &= ids[p + j] == self.words[q + j]
                    np.add.at(delta, p[same], 1)
                    np.add.at(delta, p[same] + n, -1)
                    found.append(np.unique(items[place[same]]))
        return np.cumsum(delta[:-1]) > 0, np.unique(np.concatenate(found))

    @staticmethod
    def _pairs(low: np.ndarray, high: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(index, place) of all places from low to high, a bounded number at a time, however many windows have one hash."""
        more = np.arange(len(low))
        while len(more):
            count = np.minimum(high[more] - low[more], max(1, _AT_ONCE // len(more)))
            which = np.repeat(more, count)
            yield which, np.arange(len(which)) - np.repeat(np.cumsum(count) - count, count) + low[which]
            low = low.copy()
            low[more] += count
            more = more[low[more] < high[more]]


def _runs(mask: np.ndarray) -> list[tuple[int, int]]:
    edge = np.flatnonzero(np.diff(np.concatenate(([0], mask.view(np.int8), [0]))))
    return list(zip(edge[::2].tolist(), edge[1::2].tolist(), strict=True))


def _joined(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Sorted, with those that touch or overlap as one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = out[-1][0], max(b, out[-1][1])
        else:
            out.append((a, b))
    return out


def _search(column: pa.Array, ships: list[Broadcast]) -> tuple[list[int], list[list[tuple[int, int]]], list[list[str]]]:
    """Of each text the number of words, the hit spans and the items; one block is in memory at a time."""
    sizes: list[int] = []
    spans: list[list[tuple[int, int]]] = [[] for _ in range(len(column))]
    items: list[set[str]] = [set() for _ in range(len(column))]
    for ship in ships:
        w, sizes = ship.value, []
        for k, text in enumerate(array_texts(column)):
            words = plain_words(text)
            mask, found = w.hits(words)
            sizes.append(len(words))
            if len(found):
                spans[k] += _runs(mask)
                items[k].update(w.names[x] for x in found.tolist())
        if len(ships) > 1:
            with contextlib.suppress(AttributeError):
                del ship._value  # the worker's copy; it is loaded again for the next batch
    return sizes, [_joined(x) if len(ships) > 1 else x for x in spans], [sorted(x) for x in items]


_FIELDS = [
    T.StructField("n_words", T.LongType()),
    T.StructField("hit_spans", T.ArrayType(T.StructType([T.StructField("start", T.LongType()), T.StructField("end", T.LongType())]))),
    T.StructField("items", T.ArrayType(T.StringType())),
]
_SPANS = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())]))


def _scan(docs: DataFrame, ships: list[Broadcast]) -> DataFrame:
    schema = with_fields(docs.schema, _FIELDS)
    names = [f.name for f in schema.fields][: -len(_FIELDS)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, spans, items = _search(batch.column(batch.schema.get_field_index("text")), ships)
            named = [[{"start": a, "end": b} for a, b in x] for x in spans]
            own = [pa.array(sizes, pa.int64()), pa.array(named, _SPANS), pa.array(items, pa.list_(pa.string()))]
            yield pa.RecordBatch.from_arrays(keep_columns(batch, names) + own, names=names + [f.name for f in _FIELDS])

    return docs.mapInArrow(tidy(run), schema)


def item_blocks(benchmark: DataFrame, block_bytes: int) -> Iterator[list[tuple[object, bytes]]]:
    """The items in blocks whose texts have at most ``block_bytes`` (a single longer item is a block), one block in memory at a time."""
    block, held = [], 0
    for row in benchmark.select("item_id", F.col("text").cast("string").alias("text")).toLocalIterator():
        text = (row["text"] or "").encode()
        if block and held + len(text) > block_bytes:
            yield block
            block, held = [], 0
        block.append((row["item_id"], text))
        held += len(text)
    yield block


def _passes(benchmark: DataFrame, width: int, block_bytes: int, pass_blocks: int) -> Iterator[list[Broadcast]]:
    """Broadcast window sets, ``pass_blocks`` at a time."""
    sc, ships = benchmark.sparkSession.sparkContext, []
    for block in item_blocks(benchmark, block_bytes):
        if len(ships) == pass_blocks:
            yield ships
            ships = []
        ships.append(sc.broadcast(WindowSet(block, width)))
    yield ships


def find_hits(docs: DataFrame, benchmark: DataFrame, width: int = 10, block_bytes: int = 4 << 20, pass_blocks: int = 32) -> DataFrame:
    """The documents with n_words, hit_spans (word positions, end exclusive, merged) and items (ids as strings, sorted)."""
    passes = _passes(benchmark, width, block_bytes, pass_blocks)
    out = _scan(docs, next(passes))
    for ships in passes:  # a further pass adds to what the earlier ones found, row by row
        had = settle(out, "hits")
        more = _scan(had.select(F.struct(*had.columns).alias("_had"), "text"), ships)
        more = more.select("_had.*", F.col("hit_spans").alias("_spans"), F.col("items").alias("_items"))
        spans = _merged(F.array_sort(F.concat("hit_spans", "_spans")))
        out = more.withColumn("hit_spans", spans).withColumn("items", F.array_sort(F.array_union("items", "_items"))).drop("_spans", "_items")
    return out


def _merged(spans):
    """Sorted spans with those that touch or overlap joined."""
    empty = F.slice(spans, 1, 0)

    def add(done, x):
        last = F.element_at(done, -1)
        joined = F.struct(last["start"].alias("start"), F.greatest(last["end"], x["end"]).alias("end"))
        touch = (F.size(done) > 0) & (F.try_element_at(done, F.lit(-1))["end"] >= x["start"])
        return F.when(touch, F.concat(F.slice(done, 1, F.greatest(F.size(done) - 1, F.lit(0))), F.array(joined))).otherwise(F.concat(done, F.array(x)))

    return F.aggregate(spans, empty, add)


def hit_words(spans):
    return F.aggregate(spans, F.lit(0).cast("long"), lambda n, x: n + x["end"] - x["start"])


def _cut(text: bytes, spans: list[tuple[int, int]]) -> str:
    """The text without the words of the spans and what stands between them."""
    at = [m.span() for m in _WORD.finditer(text)]
    out, done = [], 0
    for a, b in spans:
        out.append(text[done : at[a][0]])
        done = at[b - 1][1]
    return b"".join([*out, text[done:]]).decode()


def decontaminate(docs: DataFrame, benchmark: DataFrame, mode: str = "spans", width: int = 10, block_bytes: int = 4 << 20, pass_blocks: int = 32) -> DataFrame:
    """The documents without what the benchmark holds: ``spans`` cuts the hit words out of the texts, ``documents`` drops hit documents.

    Python gets the texts and gives back the changed ones, or verdicts; rows stay where they are.
    """
    if mode not in ("spans", "documents"):
        raise ValueError(f"mode is spans or documents, not {mode!r}")
    names = docs.columns
    passes = _passes(benchmark, width, block_bytes, pass_blocks)
    ships = next(passes)
    if next(passes, None) is None:

        @F.arrow_udf("boolean")
        def clean(column: pa.Array) -> pa.Array:
            return pa.array([not x for x in _search(column, ships)[1]], pa.bool_())

        @F.arrow_udf("string")
        def cut(column: pa.Array) -> pa.Array:
            """Changed texts; null stands for one that stays as it is."""
            spans = _search(column, ships)[1]
            return pa.array([_cut(x, s) if s else None for x, s in zip(array_texts(column), spans, strict=True)], pa.string())

        return docs.filter(clean(F.col("text"))) if mode == "documents" else docs.withColumn("text", F.coalesce(cut(F.col("text")), F.col("text")))
    found = find_hits(docs.select(F.struct(*names).alias("_row"), "text"), benchmark, width, block_bytes, pass_blocks)
    if mode == "documents":
        return found.filter(F.size("hit_spans") == 0).select("_row.*")

    @F.arrow_udf("string")
    def cut_at(column: pa.Array, spans: pa.Array) -> pa.Array:
        both = zip(array_texts(column), spans.to_pylist(), strict=True)
        return pa.array([_cut(x, [(s["start"], s["end"]) for s in own]) if own else None for x, own in both], pa.string())

    text = F.coalesce(cut_at(F.col("text"), F.col("hit_spans")), F.col("text"))
    return found.withColumn("text", text).select(*[F.col("text") if c == "text" else F.col(f"_row.`{c}`") for c in names])
