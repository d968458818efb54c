"""Removal of long repeated byte strings, by a hash-compared suffix sort behind a distributed choice of candidates.

A string of ``length`` bytes that starts at two places has the same least-hashed k-gram (its anchor) at the same offset in both. So each
document is cut into runs: neighbouring windows with one anchor. A run is all its windows and nothing else, so two runs with equal
bytes cover each other whole; this settles copies without looking inside. What is left are runs that share an anchor's k-gram but not
all bytes: edges of repeated passages.

Their bytes are fetched once and sorted as suffixes: a run is split into blocks of neighbouring windows, the strings that all windows of
a block have in common start at its last window, and blocks of one anchor are ordered by a mergesort whose comparisons find the common
extension of two suffixes by binary search over prefix polynomial hashes. Blocks with equal neighbours are looked at window by window;
equality is verified on the bytes. An anchor with more than ``many`` different runs is settled by counting digests of single windows
over the cluster, so no task ever holds an unbounded group.

Defined results: a null or empty text has 0 bytes and nothing removed; texts shorter than ``length`` lose nothing; repeated rows are
copies of each other, so all of their windows are repeated; rows without an id are treated like others; an empty table gives no rows;
other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import has_bit, hash_bit, membership, settle, texts, tidy

CHUNK = 1 << 18
BLOCK = 32
_BITS = 24


@cache
def _tables(size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Random values of bytes, powers of an odd base and of its inverse, modulo 2**64."""
    base = 0x9E3779B97F4A7C15 | 1
    values = np.random.default_rng(401).integers(1, 2**63, size=256, dtype=np.uint64)
    power = lambda b: np.cumprod(np.concatenate((np.ones(1, np.uint64), np.full(size, b, np.uint64))))
    return values, power(np.uint64(base)), power(np.uint64(pow(base, -1, 2**64)))


class PrefixHashes:
    """Polynomial hashes of all substrings of a buffer, each in constant time."""

    def __init__(self, data: np.ndarray) -> None:
        size = 1 << max(16, int(len(data)).bit_length())
        values, power, self.inverse = _tables(size)
        self.prefix = np.concatenate((np.zeros(1, np.uint64), np.cumsum(values[data] * power[: len(data)])))

    def of(self, start: np.ndarray, size: np.ndarray | int) -> np.ndarray:
        return (self.prefix[start + size] - self.prefix[start]) * self.inverse[start]

    def all_of(self, size: int) -> np.ndarray:
        d = self.prefix[size:] - self.prefix[:-size]
        return d * self.inverse[: len(d)]

    def extension(self, a: np.ndarray, b: np.ndarray, limit: np.ndarray) -> np.ndarray:
        """Length of the common start of the suffixes at a and b, ``limit`` at most, by binary search."""
        low, high = np.zeros(len(a), np.int64), limit.astype(np.int64)
        while len(a) and (low < high).any():
            mid = (low + high + 1) >> 1
            same = self.of(a, mid) == self.of(b, mid)
            low, high = np.where(same, mid, low), np.where(same, high, mid - 1)
        return low


def suffix_order(data: np.ndarray, hashes: PrefixHashes, start: np.ndarray, size: np.ndarray, group: np.ndarray) -> np.ndarray:
    """An order of suffixes by group and then by their first ``size`` bytes (equal within a group): a bottom-up mergesort.

    At each level every element of a run finds its rank in the neighbouring run by binary search, all elements at once; a comparison is
    one common extension and one byte.
    """
    order = np.argsort(group, kind="stable")
    g = group[order]
    first = np.flatnonzero(np.concatenate(([True], g[1:] != g[:-1])))
    inside = np.arange(len(g)) - np.repeat(first, np.diff(np.concatenate((first, [len(g)]))))
    begin, end = np.arange(len(g)) - inside, np.repeat(np.concatenate((first[1:], [len(g)])), np.diff(np.concatenate((first, [len(g)]))))
    width, most = 1, int((end - begin).max()) if len(g) else 0
    while width < most:
        run = inside // width
        low = begin + np.where(run % 2 == 0, run + 1, run - 1) * width
        live = np.flatnonzero(low < end)
        low, left = low[live], run[live] % 2 == 0
        high, base = np.minimum(low + width, end[live]), low.copy()
        while (low < high).any():
            mid = (low + high) >> 1
            open_ = low < high
            mine, other = order[live[open_]], order[mid[open_]]
            n = hashes.extension(start[mine], start[other], size[mine])
            full = n >= size[mine]
            last = len(data) - 1
            less = ~full & (data[np.minimum(start[other] + n, last)] < data[np.minimum(start[mine] + n, last)])
            below = less | (full & ~left[open_])  # equal ones keep their order: the left run's come first
            low[open_], high[open_] = np.where(below, mid[open_] + 1, low[open_]), np.where(below, high[open_], mid[open_])
        at = np.arange(len(g))
        at[live] = begin[live] + (run[live] // 2) * 2 * width + (inside[live] - run[live] * width) + (low - base)
        merged = np.empty_like(order)
        merged[at] = order
        order, width = merged, width * 2
    return order


def _sliding_min(v: np.ndarray, w: int) -> np.ndarray:
    n = len(v)
    padded = np.full((n + w - 1) // w * w, np.iinfo(np.uint64).max, np.uint64)
    padded[:n] = v
    rows = padded.reshape(-1, w)
    ahead = np.minimum.accumulate(rows, axis=1).ravel()
    behind = np.minimum.accumulate(rows[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(behind[: n - w + 1], ahead[w - 1 : n])


def runs_of(text: bytes, length: int, gram: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(anchor hash, first window, last window, anchor) of all runs, a chunk of the text at a time."""
    data = np.frombuffer(text, dtype=np.uint8)
    for c in range(0, len(data) - length + 1, CHUNK):
        part = data[c : c + CHUNK + length - 1]
        h = PrefixHashes(part).all_of(gram)
        h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        h ^= h >> np.uint64(29)
        v = (h & ~np.uint64((1 << 20) - 1)) | np.arange(len(h), dtype=np.uint64)
        least = _sliding_min(v, length - gram + 1)
        change = np.flatnonzero(least[1:] != least[:-1]) + 1
        first, last = np.concatenate(([0], change)), np.concatenate((change, [len(least)])) - 1
        at = (least[first] & np.uint64((1 << 20) - 1)).astype(np.int64)
        yield h[at].view(np.int64), first + c, last + c, at + c


def _text_key():
    return F.unhex(F.md5(F.coalesce(F.col("text"), F.lit("")).cast("binary")))


def _prints(docs: DataFrame, length: int, gram: int) -> DataFrame:
    """(doc_id, tkey, n_bytes, sha256, runs) of every document; a run: anchor hash, two halves of its bytes' digest, first and last window."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, hashes = [], []
            cols: list[list] = [[], [], [], [], []]
            for text in texts(batch):
                sizes.append(len(text))
                hashes.append(hashlib.sha256(text).hexdigest())
                parts = list(runs_of(text, length, gram))
                key, first, last = (np.concatenate([p[k] for p in parts]) if parts else np.zeros(0, np.int64) for k in range(3))
                digest = b"".join([hashlib.blake2b(text[a : b + length], digest_size=16).digest() for a, b in zip(first.tolist(), last.tolist(), strict=True)])
                halves = np.frombuffer(digest, dtype="<i8").reshape(-1, 2)
                for c, x in zip(cols, (key, halves[:, 0], halves[:, 1], first.astype(np.int32), last.astype(np.int32)), strict=True):
                    c.append(x)
            kinds = [pa.list_(pa.int64())] * 3 + [pa.list_(pa.int32())] * 2
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(sizes, pa.int64()), pa.array(hashes, pa.string())]
                + [pa.array(c, k) for c, k in zip(cols, kinds, strict=True)],
                names=["doc_id", "tkey", "n_bytes", "sha256", "key", "d1", "d2", "first", "last"],
            )

    schema = "doc_id long, tkey binary, n_bytes long, sha256 string, key array<long>, d1 array<long>, d2 array<long>, first array<int>, last array<int>"
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), _text_key().alias("tkey"), "text").mapInArrow(tidy(run), schema)


def _candidates(prints: DataFrame, repeated: DataFrame, length: int) -> DataFrame:
    """Runs whose anchor's k-gram occurs more than once: (tkey, key, d1, d2, n, first, last, low, high).

    A document's runs with equal bytes are one row, whose n says how many they are: a text of one phrase over and over has a run for each
    time, all in one class. first and last are of the first of them; low and high are the merged byte ranges of all.
    """
    bits = prints.sparkSession.sparkContext.broadcast(membership(repeated, F.shiftrightunsigned("key", 64 - _BITS), _BITS))
    names = ["key", "d1", "d2", "first", "last"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = [batch.column(k) for k in range(1, 6)]
            n = np.diff(lists[0].offsets.to_numpy())
            flat = [c.flatten().to_numpy(zero_copy_only=False) for c in lists]
            keep = np.flatnonzero(has_bit(bits.value, (flat[0].view(np.uint64) >> np.uint64(64 - _BITS)).astype(np.int64)))
            row = np.repeat(np.arange(len(n)), n)[keep]
            key, d1, d2, first, last = (x[keep] for x in flat)
            order = np.lexsort((d2, d1, key, row))  # stable: a class keeps the order of its places
            row, key, d1, d2, first, last = (x[order] for x in (row, key, d1, d2, first, last))
            new = np.ones(len(row), bool)
            new[1:] = (row[1:] != row[:-1]) | (key[1:] != key[:-1]) | (d1[1:] != d1[:-1]) | (d2[1:] != d2[:-1])
            cut = new.copy()
            cut[1:] |= first[1:].astype(np.int64) > last[:-1].astype(np.int64) + length
            at, low = np.flatnonzero(new), np.flatnonzero(cut)
            high = np.concatenate((low[1:], [len(row)])) - 1 if len(row) else low
            offsets = pa.array(np.concatenate((np.searchsorted(low, at), [len(low)])), pa.int32())
            ranges = [pa.ListArray.from_arrays(offsets, pa.array(x, pa.int64())) for x in (first[low].astype(np.int64), last[high].astype(np.int64) + length)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(pa.array(row[at])), *(pa.array(x[at]) for x in (key, d1, d2)), pa.array(np.diff(np.append(at, len(row))), pa.int64()),
                 pa.array(first[at]), pa.array(last[at]), *ranges],
                names=["tkey", "key", "d1", "d2", "n", "first", "last", "low", "high"],
            )

    schema = "tkey binary, key long, d1 long, d2 long, n long, first int, last int, low array<long>, high array<long>"
    made = prints.select("tkey", *names).mapInArrow(tidy(run), schema)
    return made.join(repeated.select("key"), "key", "left_semi")


def _with_texts(docs: DataFrame, wanted: DataFrame, more: list[str]) -> DataFrame:
    """The documents (more, tkey, text) whose text's key is wanted, joined with the wanted rows; only their texts are shuffled."""
    bits = docs.sparkSession.sparkContext.broadcast(membership(wanted, hash_bit("tkey", _BITS), _BITS))
    source = docs.select(*more, "text", _text_key().alias("_tkey")).withColumn("_h", hash_bit("_tkey", _BITS))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(has_bit(bits.value, batch.column(batch.num_columns - 1).to_numpy(zero_copy_only=False))))

    return source.mapInArrow(tidy(run), source.schema).join(wanted, F.col("_tkey") == F.col("tkey")).drop("_tkey", "_h")


def _contexts(docs: DataFrame, classes: DataFrame, length: int) -> DataFrame:
    """(key, d1, d2, n, tkey, first, anchor offset, bytes) of one run of each class."""
    reps = classes.select("rep.tkey", F.struct("key", "d1", "d2", "n", "rep.first", "rep.last").alias("x"))
    reps = settle(reps.groupBy("tkey").agg(F.collect_list("x").alias("xs")), "reps")  # no more for a text than it has runs
    rows = _with_texts(docs, reps, []).select("tkey", "text", F.explode("xs").alias("x"))
    piece = F.substring(F.col("text").cast("binary"), F.col("x.first") + 1, F.col("x.last") - F.col("x.first") + F.lit(length))
    return rows.select("x.key", "x.d1", "x.d2", "x.n", "tkey", "x.first", "x.last", piece.alias("bytes")).dropDuplicates(["key", "d1", "d2"])


def _repeated_windows(pieces: list[bytes], anchors: np.ndarray, groups: np.ndarray, length: int) -> list[np.ndarray]:
    """For each piece the windows that another piece of its group has too. anchors: the anchor's place in each piece."""
    joined = b"".join(pieces)
    data = np.frombuffer(joined, dtype=np.uint8)
    hashes = PrefixHashes(data)
    size = np.array([len(p) for p in pieces])
    origin = np.concatenate(([0], np.cumsum(size)[:-1]))
    windows = size - length + 1
    # blocks are cut at offsets from the anchor, so that equal windows of two pieces are in blocks of one number
    highest, lowest = anchors, anchors - windows + 1
    count = highest // BLOCK - lowest // BLOCK + 1
    owner = np.repeat(np.arange(len(pieces)), count)
    number = lowest[owner] // BLOCK + np.arange(len(owner)) - np.repeat(np.cumsum(count) - count, count)
    # offsets of the block are number * BLOCK .. + BLOCK - 1; what all its windows share runs from its least offset to its greatest one's end
    core = length - BLOCK + 1
    start = anchors[owner] - number * BLOCK
    inside = (start >= 0) & (start + core <= size[owner])
    owner, number, start = owner[inside], number[inside], start[inside]
    _, group = np.unique(np.stack((groups[owner], number)), axis=1, return_inverse=True)
    group = group.ravel()
    place = origin[owner] + start
    order = suffix_order(data, hashes, place, np.full(len(place), core), group)
    a, b = order[:-1], order[1:]
    same = group[a] == group[b]
    equal = np.zeros(len(order), bool)
    equal[1:][same] = hashes.extension(place[a[same]], place[b[same]], np.full(int(same.sum()), core)) >= core
    shared = equal.copy()
    shared[:-1] |= equal[1:]
    some = order[shared]
    out: list[np.ndarray] = [np.zeros(0, np.int64)] * len(pieces)
    if not len(some):
        return out
    # window by window in blocks whose common string another block has
    offset = (number[some] * BLOCK)[:, None] + np.arange(BLOCK)[None, :]
    at = anchors[owner[some]][:, None] - offset
    fits = (at >= 0) & (at < windows[owner[some]][:, None])
    who, w, off = np.broadcast_to(owner[some][:, None], at.shape)[fits], at[fits], offset[fits]
    h = hashes.of(origin[who] + w, length)
    sort = np.lexsort((h, off, groups[who]))
    who, w, off, h = who[sort], w[sort], off[sort], h[sort]
    pair = np.flatnonzero((h[1:] == h[:-1]) & (off[1:] == off[:-1]) & (groups[who[1:]] == groups[who[:-1]]))
    hit = np.zeros(len(who), bool)
    for i in pair.tolist():
        x, y = origin[who[i]] + w[i], origin[who[i + 1]] + w[i + 1]
        if joined[x : x + length] == joined[y : y + length]:
            hit[i] = hit[i + 1] = True
        else:  # two strings with one hash: compare every window of this hash byte by byte
            alike = np.flatnonzero((h == h[i]) & (off == off[i]) & (groups[who] == groups[who[i]]))
            strings = [joined[(s := origin[who[j]] + w[j]) : s + length] for j in alike]
            for j, s in zip(alike.tolist(), strings, strict=True):
                hit[j] = strings.count(s) > 1
    who, w = who[hit], w[hit]
    for k in np.unique(who).tolist():
        out[k] = np.sort(w[who == k])
    return out


def _intervals(windows: np.ndarray, length: int) -> list[tuple[int, int]]:
    """Maximal ranges of bytes covered by windows that start at the given, sorted places."""
    if not len(windows):
        return []
    cut = np.flatnonzero(np.diff(windows) > length) + 1
    lows, highs = windows[np.concatenate(([0], cut))], windows[np.concatenate((cut - 1, [len(windows) - 1]))] + length
    return list(zip(lows.tolist(), highs.tolist(), strict=True))


def _resolve(contexts: DataFrame, length: int, gram: int, batch_bytes: int = 512 << 10) -> DataFrame:
    """(tkey, low, high) of what single runs share with other runs of their anchor."""

    def settle_group(rows: list[tuple]) -> Iterator[tuple[bytes, int, int]]:
        pieces = [r[4] for r in rows]
        anchors = np.array([next(runs_of(p, length, gram))[3][0] for p in pieces])  # a run is a run of its own bytes, too
        _, groups = np.unique(np.array([r[0] for r in rows]), return_inverse=True)
        for r, windows in zip(rows, _repeated_windows(pieces, anchors, groups, length), strict=True):
            if r[1] == 1:
                for a, b in _intervals(windows, length):
                    yield r[2], r[3] + a, r[3] + b

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0

        def flush(rows: list[tuple]) -> pa.RecordBatch:
            got = list(settle_group(rows)) if rows else []
            return pa.RecordBatch.from_arrays(
                [pa.array([x[0] for x in got], pa.binary()), pa.array([x[1] for x in got], pa.int64()), pa.array([x[2] for x in got], pa.int64())],
                names=["tkey", "low", "high"],
            )

        for batch in batches:
            for row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if size >= batch_bytes and row[0] != held[-1][0]:
                    yield flush(held)
                    held, size = [], 0
                held.append(row)
                size += len(row[4])
        yield flush(held)

    rows = contexts.select("key", "n", "tkey", "first", "bytes").repartition("key").sortWithinPartitions("key")
    return rows.mapInArrow(tidy(run), "tkey binary, low long, high long")


def _resolve_many(contexts: DataFrame, length: int) -> DataFrame:
    """As ``_resolve``, for anchors with very many different runs: digests of single windows, counted over the cluster."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for n, tkey, first, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                at = range(len(data) - length + 1)
                digest = [hashlib.blake2b(data[a : a + length], digest_size=16).digest() for a in at]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(digest, pa.binary()), pa.array([tkey] * len(at), pa.binary()), pa.array([n == 1] * len(at)), pa.array([first + a for a in at], pa.int64())],
                    names=["digest", "tkey", "single", "low"],
                )

    rows = contexts.select("n", "tkey", "first", "bytes").mapInArrow(tidy(run), "digest binary, tkey binary, single boolean, low long")
    rows = settle(rows, "windows")
    twice = rows.groupBy("digest").agg(F.count("*").alias("c")).filter("c > 1").select("digest")
    return rows.filter("single").join(twice, "digest", "left_semi").select("tkey", "low", (F.col("low") + length).alias("high"))


def repeated_ranges(docs: DataFrame, prints: DataFrame, length: int, gram: int, many: int = 4000) -> DataFrame:
    """(tkey, ranges): for each text with repeated strings the byte ranges they cover, unmerged and unsorted."""
    runs = prints.select(F.explode(F.arrays_zip("key", "d1", "d2")).alias("r")).select("r.key", "r.d1")
    repeated = settle(runs.groupBy("key").agg(F.count("*").alias("c")).filter("c > 1").select("key"), "anchors")
    found = settle(_candidates(prints, repeated, length), "candidates")
    classes = found.groupBy("key", "d1", "d2").agg(F.sum("n").alias("n"), F.min(F.struct("tkey", "first", "last")).alias("rep"))
    classes = settle(classes, "classes")
    whole = found.join(classes.filter("n > 1").select("key", "d1", "d2"), ["key", "d1", "d2"], "left_semi")
    whole = whole.select("tkey", F.explode(F.arrays_zip("low", "high")).alias("r")).select("tkey", "r.low", "r.high")
    per_key = classes.groupBy("key").agg(F.count("*").alias("k"), F.min("n").alias("least")).filter("k > 1 AND least = 1")
    open_ = settle(_contexts(docs, classes.join(per_key.select("key"), "key", "left_semi"), length), "contexts", codec="none")
    sized = open_.join(per_key.select("key", "k"), "key")
    edges = _resolve(sized.filter(F.col("k") <= many), length, gram)
    hot = sized.filter(F.col("k") > many)
    if not hot.isEmpty():
        edges = edges.union(_resolve_many(hot, length))
    ranges = whole.union(edges).distinct()
    return settle(ranges.groupBy("tkey").agg(F.collect_list(F.struct("low", "high")).alias("ranges")), "ranges")  # per text, by its length


def _merge(ranges: list[dict]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for low, high in sorted((r["low"], r["high"]) for r in ranges):
        if out and low <= out[-1][1]:
            out[-1] = out[-1][0], max(high, out[-1][1])
        else:
            out.append((low, high))
    return out


def remove_repeats(docs: DataFrame, length: int = 400, gram: int = 100, keep_bytes: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256, and with ``keep_bytes`` the remaining bytes, null where all remain)."""
    docs = docs.select("doc_id", "text")
    prints = settle(_prints(docs, length, gram), "prints", codec="none")
    ranges = repeated_ranges(docs, prints, length, gram)
    ids = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cols: list[list] = [[], [], [], [], []]
            for text, own in zip(texts(batch), batch.column(2).to_pylist(), strict=True):
                spans, kept, at = _merge(own), [], 0
                for low, high in spans:
                    kept.append(text[at:low])
                    at = high
                rest = b"".join([*kept, text[at:]])
                for c, x in zip(cols, (len(text), len(text) - len(rest), len(spans), hashlib.sha256(rest).hexdigest(), rest), strict=True):
                    c.append(x)
            kinds = [pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary()][: 4 + keep_bytes]
            arrays = [batch.column(0)] + [pa.array(c, k) for c, k in zip(cols, kinds, strict=False)]
            yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "kept"][: len(arrays)])

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept binary" * keep_bytes
    cut = _with_texts(ids, ranges, ["doc_id"]).select("doc_id", "text", "ranges").mapInArrow(tidy(run), schema)
    none = [F.lit(0).cast("long").alias("n_removed"), F.lit(0).cast("long").alias("n_spans"), F.col("sha256").alias("kept_sha256")]
    rest = prints.join(ranges.select("tkey"), "tkey", "left_anti").select("doc_id", "n_bytes", *none, *[F.lit(None).cast("binary").alias("kept")] * keep_bytes)
    return rest.union(cut)
