"""Quality rules: fixed checks of a text, and hashed n-gram log-likelihood ratios of trusted to raw and of toxic to trusted text.

Words and word pairs of all documents are hashed into ``2**bits`` buckets and counted, once for the whole corpus and once for the
trusted documents (labelled good and not toxic). The two multinomials give every bucket a log-likelihood ratio; a document's score is
the mean over its n-grams, so its length drops out. A quarter of the trusted documents is kept out of the trusted counts; the threshold is
the score that all but ``1 - keep_trusted`` of these reach, a little lower where they are few. It is compared with every document, so the
same tables always give the same verdicts.

That mean doesn't move for a few words. So toxic-labelled and trusted documents give a second ratio, of the shares of documents that hold
an n-gram; a document's toxicity is the sum of its ``HIGHEST`` highest such ratios. What it may reach at most is taken from the held-out
trusted documents in the same way, so a document is kept if neither verdict speaks against it.

The labels are used through a sample of at most ``max_labelled`` rows (lowest hash of the id first), so what is broadcast is bounded;
counts cover every document. Counting is map-side: one row of counts leaves each task.

N-grams that few toxic documents hold, or that are about as common in as many trusted ones, have no toxic ratio: at most
``MOST_GRAMS`` ratios are broadcast, by 64-bit hashes, so that a long text doesn't meet them by chance.

Defined results: a null or empty text has no words, fails the base check and scores 0; repeated rows are judged alike; with no trusted
document the ratio is 0 everywhere and only the base check decides; with no toxic-labelled one toxicity is 0 and decides nothing; columns that bear an output's name are replaced, others are kept.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import array_texts, keep_columns, texts, tidy, with_fields

_M = np.uint64(0x9E3779B97F4A7C15)
_PAIR = np.uint64(0x100000001B3)
_SYMBOLS = b"#*$%&|<>"
HIGHEST = 2
MOST_GRAMS = 1 << 16


class Vocabulary:
    """Numbers of words, the same for equal words of one document; forgets between documents when it has grown large."""

    def __init__(self, remember: int = 150_000) -> None:
        self.remember, self.known, self.codes = remember, {}, np.zeros(1 << 16, dtype=np.uint64)

    def numbers(self, words: list[bytes]) -> np.ndarray:
        if len(self.known) > self.remember:
            self.known.clear()
        found = list(map(self.known.get, words))
        if None in found:
            for w in words:
                if w not in self.known:
                    k = self.known[w] = len(self.known)
                    if k >= len(self.codes):
                        self.codes = np.concatenate((self.codes, np.zeros_like(self.codes)))
                    self.codes[k] = zlib.crc32(w)
            found = list(map(self.known.__getitem__, words))
        return np.array(found, dtype=np.int64)

    def hashes(self, numbers: np.ndarray) -> np.ndarray:
        """Hashes of the words and of the pairs of neighbouring words."""
        w = self.codes[numbers]
        x = np.concatenate((w, w[:-1] * _PAIR + w[1:] + np.uint64(7))) * _M
        x = (x ^ (x >> np.uint64(32))) * _M
        return x ^ (x >> np.uint64(29))

    def buckets(self, numbers: np.ndarray, bits: int) -> np.ndarray:
        """The highest bits of the hashes."""
        return _buckets(self.hashes(numbers), bits)


def _buckets(hashes: np.ndarray, bits: int) -> np.ndarray:
    return (hashes >> np.uint64(64 - bits)).astype(np.int64)


def repeated_words(numbers: np.ndarray) -> int:
    """Words inside windows of three words that are in the text twice or more."""
    if len(numbers) < 4:
        return 0
    if numbers.max() < 1 << 21:
        key = numbers[:-2] << 42 | numbers[1:-1] << 21 | numbers[2:]
        _, at, n = np.unique(key, return_inverse=True, return_counts=True)
    else:
        rows = np.stack((numbers[:-2], numbers[1:-1], numbers[2:]), axis=1)
        _, at, n = np.unique(rows, axis=0, return_inverse=True, return_counts=True)
    twice = n[at.ravel()] > 1
    hit = np.zeros(len(numbers), dtype=bool)
    for j in range(3):
        hit[j : len(hit) - 2 + j] |= twice
    return int(hit.sum())


def base_counts(text: bytes, words: list[bytes], numbers: np.ndarray) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    joined = b"".join(words)
    chars = len(joined) - len(joined.translate(None, bytes(range(0x80)) + bytes(range(0xC0, 0x100))))  # all but continuation bytes
    lines, seen, dup = text.split(b"\n"), set(), 0
    for line in lines:
        if line in seen:
            dup += bool(line.split())
        else:
            seen.add(line)
    return len(words), chars, len(text) - len(text.translate(None, _SYMBOLS)), dup, repeated_words(numbers)


@dataclass
class Model:
    """Log-likelihood ratios of the buckets and the least score of a document that is kept; toxic n-grams and the most toxicity of one."""

    bits: int
    ratio: np.ndarray
    threshold: float
    grams: np.ndarray = field(default_factory=lambda: np.zeros(0, dtype=np.uint64))  # sorted hashes
    weights: np.ndarray = field(default_factory=lambda: np.zeros(0))
    limit: float = np.inf

    def __post_init__(self) -> None:
        self.near = np.zeros(1 << self.bits, dtype=bool)
        self.near[_buckets(self.grams, self.bits)] = True

    def held(self, hashes: np.ndarray, buckets: np.ndarray) -> np.ndarray:
        """Places of the toxic n-grams among the hashes, each once; the buckets say which hashes can be one."""
        some = hashes[self.near[buckets]]
        if not len(some):
            return np.zeros(0, dtype=np.int64)
        at = np.minimum(np.searchsorted(self.grams, some), len(self.grams) - 1)
        return np.unique(at[self.grams[at] == some])

    def toxicity(self, held: np.ndarray) -> float:
        return float(np.sort(self.weights[held])[-HIGHEST:].sum())


def labelled_sample(labels: DataFrame, max_labelled: int) -> tuple[list[int], list[int]]:
    """Ids of the trusted and of the toxic documents among at most ``max_labelled`` labelled ones; one that has both labels is toxic."""
    good = F.max((F.col("quality") == 1) & (F.coalesce(F.col("toxic"), F.lit(0)) == 0)).alias("good")
    one = labels.filter("doc_id IS NOT NULL AND (quality IS NOT NULL OR toxic = 1)").groupBy("doc_id").agg(good, F.max(F.col("toxic") == 1).alias("toxic"))
    rows = one.orderBy(F.xxhash64("doc_id"), "doc_id").limit(max_labelled).collect()
    return [r["doc_id"] for r in rows if r["good"] and not r["toxic"]], [r["doc_id"] for r in rows if r["toxic"]]


def _counts(docs: DataFrame, trusted: set[int], bits: int) -> tuple[np.ndarray, np.ndarray]:
    ship = docs.sparkSession.sparkContext.broadcast(trusted)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab, raw, own = Vocabulary(), np.zeros(1 << bits, dtype=np.int64), np.zeros(1 << bits, dtype=np.int64)
        for batch in batches:
            held, n_held, mine, n_mine = [], 0, [], 0
            for doc_id, text in zip(batch.column(0).to_pylist(), texts(batch), strict=True):
                b = vocab.buckets(vocab.numbers(text.split()), bits)
                held.append(b)
                n_held += len(b)
                if doc_id in ship.value:
                    mine.append(b)
                    n_mine += len(b)
                if n_held > 1 << 21:
                    raw += np.bincount(np.concatenate(held), minlength=1 << bits)
                    held, n_held = [], 0
                if n_mine > 1 << 21:
                    own += np.bincount(np.concatenate(mine), minlength=1 << bits)
                    mine, n_mine = [], 0
            for total, part in ((raw, held), (own, mine)):
                if part:
                    total += np.bincount(np.concatenate(part), minlength=1 << bits)
        if raw.any():
            kind = pa.list_(pa.int64())
            yield pa.RecordBatch.from_pydict({"raw": pa.array([raw], kind), "own": pa.array([own], kind)})

    parts = docs.select("doc_id", "text").mapInArrow(tidy(run), "raw array<long>, own array<long>")
    rows = parts.select(F.posexplode("raw").alias("bucket", "raw"), "own").select("bucket", "raw", F.col("own")[F.col("bucket")].alias("own"))
    out = np.zeros((2, 1 << bits), dtype=np.int64)
    for r in rows.groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("own").alias("own")).collect():  # 2**bits rows, whatever the input
        out[:, r["bucket"]] = r["raw"], r["own"]
    return out[0], out[1]


def _only(docs: DataFrame, ids: list[int]) -> DataFrame:
    rows = docs.sparkSession.createDataFrame([(k,) for k in ids], "_id long")  # at most max_labelled rows
    return docs.select("doc_id", "text").join(F.broadcast(rows), F.col("doc_id") == F.col("_id"), "left_semi")


def _toxic_grams(docs: DataFrame, toxic: list[int], trusted: list[int], least: int = 3, times: int = 4) -> tuple[np.ndarray, np.ndarray, int]:
    """Sorted hashes of n-grams that speak for toxicity, the number of toxic documents with each, and of all toxic documents.

    Every one is in ``least`` toxic documents (or 0.5 % of them), and in more than ``times`` as many as of as many trusted ones.
    """
    none = np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64), 0
    if not toxic:
        return none
    ship = docs.sparkSession.sparkContext.broadcast(set(toxic))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocab, sides, n, size = Vocabulary(), ([], []), [0, 0], 0

        def give() -> pa.RecordBatch:
            parts = [np.unique(np.concatenate(x), return_counts=True) if x else (np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64)) for x in sides]
            (a, na), (b, nb) = parts
            hashes = np.concatenate((a, b)).view(np.int64)
            zeros = [np.zeros(len(x), dtype=np.int64) for x in (a, b)]
            cols = pa.array(hashes), pa.array(np.concatenate((na, zeros[1]))), pa.array(np.concatenate((zeros[0], nb)))
            return pa.RecordBatch.from_arrays(list(cols), names=["h", "toxic", "trusted"])

        for batch in batches:
            for doc_id, text in zip(batch.column(0).to_pylist(), texts(batch), strict=True):
                side = doc_id not in ship.value
                own = np.unique(vocab.hashes(vocab.numbers(text.split())))
                sides[side].append(own)
                n[side] += 1
                size += len(own)
                if size > 1 << 20:
                    yield give()
                    sides, size = ([], []), 0
        yield give()
        yield pa.RecordBatch.from_arrays([pa.array([None], pa.int64()), *(pa.array([k], pa.int64()) for k in n)], names=["h", "toxic", "trusted"])

    parts = _only(docs, [*toxic, *trusted]).mapInArrow(tidy(run), "h long, toxic long, trusted long")
    total = parts.groupBy("h").agg(F.sum("toxic").alias("toxic"), F.sum("trusted").alias("trusted"))
    enough = F.greatest(F.lit(least), F.lit(len(toxic) // 200))
    picked = total.filter(F.col("h").isNull() | ((F.col("toxic") >= enough) & (F.col("toxic") > times * F.col("trusted"))))
    rows = picked.orderBy(F.col("h").isNotNull(), F.col("toxic").desc(), "h").limit(MOST_GRAMS + 1).collect()
    grams = np.array([r["h"] for r in rows[1:]], dtype=np.int64).view(np.uint64)
    order = np.argsort(grams)
    return (grams[order], np.array([r["toxic"] for r in rows[1:]], dtype=np.int64)[order], int(rows[0]["toxic"])) if rows else none


def _trial(docs: DataFrame, held_out: dict[int, bool], model: Model) -> list:
    """(held_out, base_failed, llr, held) of the documents named, at most max_labelled rows; the verdicts' numbers of held-out ones only."""
    ship = docs.sparkSession.sparkContext.broadcast((model, held_out))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (m, out_of), vocab = ship.value, Vocabulary()
        for batch in batches:
            rows = []
            for doc_id, text in zip(batch.column(0).to_pylist(), texts(batch), strict=True):
                words = text.split()
                numbers = vocab.numbers(words)
                hashes = vocab.hashes(numbers)
                at = _buckets(hashes, m.bits)
                out, failed, llr = out_of[doc_id], False, 0.0
                if out:
                    failed, llr = _fails(base_counts(text, words, numbers)), float(m.ratio[at].mean()) if words else 0.0
                rows.append((out, failed, llr, m.held(hashes, at)))
            kinds = pa.bool_(), pa.bool_(), pa.float64(), pa.list_(pa.int64())
            columns = zip(*rows, strict=True) if rows else ([], [], [], [])
            yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(columns, kinds, strict=True)], names=["held_out", "base_failed", "llr", "held"])

    return _only(docs, list(held_out)).mapInArrow(tidy(run), "held_out boolean, base_failed boolean, llr double, held array<long>").collect()


def _fails(base: tuple[int, int, int, int, int]) -> bool:
    return base[0] < 50 or 100 * base[4] > 50 * base[0]


def fit(docs: DataFrame, labels: DataFrame, bits: int = 16, keep_trusted: float = 0.999, max_labelled: int = 20_000) -> Model:
    trusted, toxic = labelled_sample(labels, max_labelled)
    if not trusted:
        return Model(bits, np.zeros(1 << bits), -np.inf)
    held_out = trusted[::4]
    counted = [k for i, k in enumerate(trusted) if i % 4] or trusted
    raw, own = _counts(docs, set(counted), bits)
    if not own.any() or not raw.any():
        return Model(bits, np.zeros(1 << bits), -np.inf)
    raw_p, own_p = ((n + 0.5) / (n.sum() + 0.5 * len(n)) for n in (raw, own))
    grams, in_toxic, n_toxic = _toxic_grams(docs, toxic, counted[: len(toxic)])
    model = Model(bits, np.log(own_p) - np.log(raw_p), -np.inf, grams, np.zeros(len(grams)))
    rows = _trial(docs, {**dict.fromkeys(counted, False), **dict.fromkeys(held_out, True)}, model)
    clean = [r["held"] for r in rows if not r["held_out"]]
    in_clean = np.bincount(np.array([g for held in clean for g in held], dtype=np.int64), minlength=len(grams))
    model.weights = np.maximum(np.log((in_toxic + 0.5) / (n_toxic + 1)) - np.log((in_clean + 0.5) / (len(clean) + 1)), 0.0)
    rows = [r for r in rows if r["held_out"] and not r["base_failed"]]
    if rows:
        model.threshold = _least([r["llr"] for r in rows], keep_trusted)
        model.limit = -_least([-model.toxicity(np.array(r["held"], dtype=np.int64)) for r in rows], keep_trusted)
    return model


def _least(scores: list[float], share: float) -> float:
    """What all but ``1 - share`` of the scores reach, lowered where they are few."""
    scores = sorted(scores)
    low = scores[int((1 - share) * len(scores))]
    return low - (scores[len(scores) // 2] - low) * 5 / len(scores)


_FIELDS = [
    *(T.StructField(n, T.LongType()) for n in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")),
    T.StructField("base_failed", T.BooleanType()), T.StructField("llr", T.DoubleType()), T.StructField("toxicity", T.DoubleType()), T.StructField("kept", T.BooleanType()),
]


def _judge(text: bytes, m: Model, vocab: Vocabulary) -> tuple:
    """The fields of a text, in order of _FIELDS."""
    words = text.split()
    numbers = vocab.numbers(words)
    base = base_counts(text, words, numbers)
    failed, hashes = _fails(base), vocab.hashes(numbers)
    at = _buckets(hashes, m.bits)
    llr = float(m.ratio[at].mean()) if words else 0.0
    toxicity = m.toxicity(m.held(hashes, at))
    return (*base, failed, llr, toxicity, not failed and llr >= m.threshold and toxicity <= m.limit)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """The documents with the base counts, the score and the verdict; map-only."""
    schema = with_fields(docs.schema, _FIELDS)
    names = [f.name for f in schema.fields][: -len(_FIELDS)]
    ship = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, vocab = ship.value, Vocabulary()
        for batch in batches:
            rows = [_judge(text, m, vocab) for text in texts(batch)]
            own = [pa.array(c) for c in zip(*rows, strict=True)] if rows else [pa.array([], k) for k in [pa.int64()] * 5 + [pa.bool_(), pa.float64(), pa.float64(), pa.bool_()]]
            yield pa.RecordBatch.from_arrays(keep_columns(batch, names) + own, names=names + [f.name for f in _FIELDS])

    return docs.mapInArrow(tidy(run), schema)


def keep_good(docs: DataFrame, model: Model) -> DataFrame:
    """The kept documents, all columns as they were: Python gets the texts and gives verdicts back, rows stay where they are."""
    ship = docs.sparkSession.sparkContext.broadcast(model)

    def run(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        m, vocab = ship.value, Vocabulary()
        for column in columns:
            yield pa.array([_judge(text, m, vocab)[-1] for text in array_texts(column)], pa.bool_())

    @F.arrow_udf("boolean")
    def kept(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        yield from tidy(run)(columns)

    return docs.filter(kept(F.col("text")))
