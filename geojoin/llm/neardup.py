"""Near-duplicate groups: circulant MinHash, banding, exact Jaccard verification, connected components.

A document's set is its distinct shingles. Documents with equal sets are one node, named by a 16-byte digest of the set, so copies are
never expanded into pairs. A node's signature comes from two permutations of a fixed universe: the first scatters the shingles, the
second, shifted circularly by k, gives coordinate k; no coordinate has hash functions of its own. Rows of coordinates form bands, equal
bands form buckets.

Inside buckets no pairs are emitted at large. First each bucket's least node is compared with the others (a star). What is linked forms
components; then only nodes of one bucket in different components are still open. Two open nodes that share a shingle which few open
nodes have (a rare one) meet through it, if it is among the first of either, rarest first: prefix filtering, whose pairs grow with the
number of rare shingles and not with the square of a group. Two that share no rare shingle are similar only if few of their shingles are
rare, so that counting these rules most nodes out, however large their group; what is left meets a few hubs of its bucket (first those
with the fewest rare shingles, then members of its smallest components), turn by turn with four times as many, while components merge and shingles of fewer open nodes become rare. So every candidate pair is inside a component
already, ruled out by a count, or verified: grouping loses no link that banding finds. Every verification intersects the two full sets;
their members are 64-bit hashes of the shingles' words, so that a pair's similarity is off by one shingle with probability n * n / 2**64.

Defined results: a null text or one without words has an empty set and is its own group; fewer words than a shingle form one shingle;
repeated rows and copies get one group; rows without an id are grouped too (a group's name is its least id, null if it has none) and are
kept only where the group has no id at all; an empty table gives no rows; other columns are ignored. ``keep_one`` keeps one row of a group.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import cache, reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import array_texts, has_bit, hash_bit, lower_space_words, membership, settle, texts, tidy

_MIX = np.random.default_rng(71).integers(1, 2**63, size=16, dtype=np.uint64) | np.uint64(1)
#: A shingle is rare if so many open nodes have it at most.
RARE = 8
#: So many links between components are merged in one task.
FEW = 200_000
#: Hubs of a bucket in the first turn; four times as many in every further one.
HUBS = 4
#: Turns whose hubs are the nodes with the fewest rare shingles; later ones take members of the smallest components.
CENTRAL = 2


def _finish(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


def shingles(text: bytes, words_in: int = 5) -> np.ndarray:
    """The distinct shingles of a text as sorted 64-bit numbers."""
    words = lower_space_words(text)
    if not words:
        return np.zeros(0, dtype=np.uint64)
    w = np.fromiter(map(xxhash.xxh3_64_intdigest, words), dtype=np.uint64, count=len(words))
    if len(w) < words_in:
        return _finish((w * _MIX[: len(w)]).sum(dtype=np.uint64, keepdims=True) + np.uint64(len(w)))
    n = len(w) - words_in + 1
    total = np.zeros(n, dtype=np.uint64)
    for j in range(words_in):
        total += w[j : j + n] * _MIX[j]
    return np.unique(_finish(total))


def _digest(items: np.ndarray) -> bytes | None:
    """The name of a set; none for an empty one."""
    return hashlib.blake2b(items.tobytes(), digest_size=16).digest() if len(items) else None


@cache
def _permutations(seed: int, bits: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(seed)
    first = rng.permutation(1 << bits).astype(np.int32)
    second = rng.permutation(1 << bits).astype(np.int32)
    return first, np.concatenate((second, second))


def signature(items: np.ndarray, coordinates: int, seed: int = 5, bits: int = 20) -> np.ndarray:
    """Least value of the shifted second permutation over the scattered items, for each shift."""
    first, second = _permutations(seed, bits)
    at = np.unique(first[(items >> np.uint64(64 - bits)).astype(np.int64)])
    out = np.empty(coordinates, dtype=np.int32)
    step = max(1, (1 << 18) // len(at))
    for k in range(0, coordinates, step):
        shift = (1 << bits) - np.arange(k, min(k + step, coordinates), dtype=np.int32)
        out[k : k + len(shift)] = second[at[None, :] + shift[:, None]].min(axis=1)
    return out


def band_keys(sig: np.ndarray, rows: int) -> np.ndarray:
    """A 64-bit key of each band, different for equal values in different bands."""
    parts = sig.reshape(-1, rows).astype(np.uint64)
    total = (parts * _MIX[8 : 8 + rows]).sum(axis=1, dtype=np.uint64) + np.arange(1, len(parts) + 1, dtype=np.uint64) * _MIX[0]
    return _finish(_finish(total)).view(np.int64)


def digests(docs: DataFrame, words_in: int, bands: int, rows: int, seed: int) -> DataFrame:
    """(doc_id, n, node, keys) of every document; node is null for an empty set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n, node, keys = [], [], []
            for text in texts(batch):
                s = shingles(text, words_in)
                n.append(len(s))
                node.append(_digest(s))
                keys.append(band_keys(signature(s, bands * rows, seed), rows) if len(s) else None)
            own = [batch.column(0), pa.array(n, pa.int64()), pa.array(node, pa.binary()), pa.array(keys, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(own, names=["doc_id", "n", "node", "keys"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(tidy(run), "doc_id long, n long, node binary, keys array<long>")


def full_sets(docs: DataFrame, one: DataFrame, words_in: int, filter_bits: int = 24) -> DataFrame:
    """(node, set) of the wanted (node, doc_id), one row each; the texts are read again where they lie and never shuffled."""
    one = settle(one, "wanted")
    bits = docs.sparkSession.sparkContext.broadcast(membership(one, hash_bit("doc_id", filter_bits), filter_bits))
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("h", hash_bit("doc_id", filter_bits))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            h = batch.column(2).to_numpy(zero_copy_only=False)
            some = batch.filter(pa.array(has_bit(bits.value, h)))
            node, sets = [], []
            for text in texts(some):
                s = shingles(text, words_in)
                node.append(_digest(s))
                sets.append(s.view(np.int64))
            own = [some.column(0), pa.array(node, pa.binary()), pa.array(sets, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(own, names=["doc_id", "node", "set"])

    made = source.mapInArrow(tidy(run), "doc_id long, node binary, set array<long>").withColumnsRenamed({"doc_id": "_id", "node": "_node"})
    both = made.join(one, (F.col("_node") == F.col("node")) & F.col("_id").eqNullSafe(F.col("doc_id")))
    return settle(both.select("node", "set").dropDuplicates(["node"]), "sets", codec="none")


def verify(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets have 100 * intersection >= percent * union."""
    left = sets.select(F.col("node").alias("a"), F.col("set").alias("sa"))
    right = sets.select(F.col("node").alias("b"), F.col("set").alias("sb"))
    rows = pairs.select("a", "b").join(right, "b").join(left, "a").select("a", "b", "sa", "sb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            both = [(c.values.to_numpy(zero_copy_only=False).view(np.uint64), c.offsets.to_numpy()) for c in (batch.column(2), batch.column(3))]
            for k in range(batch.num_rows):
                u, v = (values[at[k] : at[k + 1]] for values, at in both)
                if len(u) > len(v):
                    u, v = v, u
                common = int((v[np.minimum(np.searchsorted(v, u), len(v) - 1)] == u).sum())
                keep.append(100 * common >= percent * (len(u) + len(v) - common))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return rows.mapInArrow(tidy(run), "a binary, b binary")


def _merged(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(v, m) of all nodes in the links (a, b) of one task: union by least name, with halved paths."""
    up: dict[bytes, bytes] = {}

    def top(x: bytes) -> bytes:
        while (y := up.setdefault(x, x)) != x:
            up[x] = x = up[y]
        return x

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = top(a), top(b)
            up[max(a, b)] = min(a, b)
    names = list(up)
    for k in range(0, len(names), 10_000):
        part = names[k : k + 10_000]
        yield pa.RecordBatch.from_arrays([pa.array(part, pa.binary()), pa.array(map(top, part), pa.binary())], names=["v", "m"])


def components(links: DataFrame, rounds: int = 60, few: int = FEW) -> DataFrame:
    """(node, root) of all nodes in links (a, b): each round a node takes its least neighbour's name, then equal names are merged. Once ``few``
    links are left between different names, one task merges these."""
    edges = settle(links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).filter("a <> b").distinct(), "edges")
    roots = None
    for _ in range(rounds):
        left = edges.count()
        if left <= few:
            last = settle(edges.coalesce(1).mapInArrow(tidy(_merged), "v binary, m binary"), "merged").withColumnsRenamed({"v": "node", "m": "root"})
            if roots is None:
                return last
            last = last.select(F.col("node").alias("root"), F.col("root").alias("_last"))
            return settle(roots.join(last, "root", "left").select("node", F.coalesce("_last", "root").alias("root")), "roots") if left else roots
        if roots is None:
            roots = settle(edges.select(F.col("a").alias("node")).union(edges.select("b")).distinct().withColumn("root", F.col("node")), "roots")
        both = edges.union(edges.select("b", "a"))
        step = settle(both.groupBy(F.col("a").alias("v")).agg(F.min("b").alias("m")).select("v", F.least("v", "m").alias("m")), "step")
        jump = step.select(F.col("v").alias("m"), F.col("m").alias("mm"))
        step = settle(step.join(jump, "m", "left").select("v", F.coalesce("mm", "m").alias("m")), "step")
        to = lambda c: step.select(F.col("v").alias(c), F.col("m").alias(f"new_{c}"))
        moved = roots.join(to("root"), "root", "left").select("node", F.coalesce("new_root", "root").alias("root"))
        edges = edges.join(to("a"), "a").join(to("b"), "b").select(F.least("new_a", "new_b").alias("a"), F.greatest("new_a", "new_b").alias("b"))
        roots, edges = settle(moved, "roots"), settle(edges.filter("a <> b").distinct(), "edges")
    raise RuntimeError("components didn't settle")


def _open(rows: DataFrame, roots: DataFrame) -> DataFrame:
    """The rows (key, node, n, root) of buckets that hold more than one component."""
    named = rows.select("key", "node", "n").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    mixed = named.groupBy("key").agg(F.min("root").alias("_low"), F.max("root").alias("_high")).filter("_low <> _high").select("key")
    return named.join(mixed, "key", "left_semi").select("key", "node", "n", "root")


def _profiles(open_: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(node, n, root, keys, own, lead) of the open nodes: how many of a node's shingles are rare, that is in ``RARE`` open nodes at most, and
    those of its first ``n - least overlap + 1`` shingles, rarest first, that are rare and not its alone; ``keys`` are its open buckets."""
    nodes = settle(open_.groupBy("node", "n", "root").agg(F.collect_list("key").alias("keys")), "open_nodes")
    tokens = nodes.select("node").join(sets, "node").select("node", F.explode("set").alias("t"))
    rare = settle(tokens.groupBy("t").agg(F.count("*").alias("c")).filter(F.col("c") <= RARE), "rare")
    first = F.col("n") - F.ceil(F.col("n") * F.lit(percent) / 100) + 1
    held = tokens.join(rare, "t").groupBy("node").agg(F.array_sort(F.collect_list(F.struct("c", "t"))).alias("x"))  # by a set's size at most
    lead = F.transform(F.filter(F.slice("x", F.lit(1), F.greatest(first, F.lit(1)).cast("int")), lambda y: y["c"] > 1), lambda y: y["t"])
    out = nodes.join(held, "node", "left").select("node", "n", "root", "keys", F.coalesce(F.size("x"), F.lit(0)).alias("own"), F.coalesce(lead, F.array().cast("array<long>")).alias("lead"))
    return settle(out.withColumn("own", F.greatest("own", F.lit(0))), "profiles")


def _by_rare(profiles: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) of different components that lead with a common rare shingle: at most RARE * (RARE - 1) / 2 for each shingle."""
    who = profiles.select(F.explode("lead").alias("t"), F.struct("node", "n", "root").alias("x")).groupBy("t").agg(F.array_sort(F.collect_list("x")).alias("xs"))
    near = lambda x, y: (100 * F.least(x["n"], y["n"]) >= percent * F.greatest(x["n"], y["n"])) & (x["root"] != y["root"])
    pairs = F.flatten(F.transform("xs", lambda x: F.transform(F.filter("xs", lambda y: (x["node"] < y["node"]) & near(x, y)), lambda y: F.struct(x["node"].alias("a"), y["node"].alias("b")))))
    return who.filter(F.size("xs") > 1).select(F.explode(pairs).alias("p")).select("p.a", "p.b").distinct()


def _by_hub(rows: DataFrame, hubs: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) of buckets' hubs with other nodes there that share no rare shingle and could be similar all the same.

    rows: (key, node, n, root, own, keys); hubs: those of them that are hubs. A pair is made in one bucket, the least of those in which it
    would be.
    """
    x, y = rows.alias("x"), hubs.withColumn("keys", F.collect_list("key").over(Window.partitionBy("node"))).alias("y")
    u, v = (lambda c: F.col(f"x.{c}")), (lambda c: F.col(f"y.{c}"))
    fits = 100 * F.least(u("n") - u("own"), v("n") - v("own")) >= percent * F.greatest(u("n") + v("own"), v("n") + u("own"))
    once = F.array_min(F.array_intersect("x.keys", "y.keys")) == u("key")
    both = x.join(y, (u("key") == v("key")) & (u("root") != v("root")) & fits & once)
    return both.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct()


def _components(docs: DataFrame, percent: int, words_in: int, bands: int, rows: int, seed: int) -> tuple[DataFrame, DataFrame]:
    """(doc_id, n, node) of every document, and (node, first_id, root) of every node."""
    thin = settle(digests(docs, words_in, bands, rows, seed), "digests")
    nodes = thin.filter("node IS NOT NULL").groupBy("node").agg(F.min("n").alias("n"), F.min("doc_id").alias("first_id"), F.min_by("keys", "n").alias("keys"))
    nodes = settle(nodes, "nodes")

    entries = nodes.select("node", "n", F.explode("keys").alias("key"))
    bucket = Window.partitionBy("key")  # one shuffle of the entries, where counting and joining would take two
    full = entries.select("*", F.count("*").over(bucket).alias("c"), F.min(F.struct("node", "n")).over(bucket).alias("hub")).filter("c > 1")
    members = settle(full.drop("c"), "members")
    near = lambda x, y: 100 * F.least(x, y) >= percent * F.greatest(x, y)  # noqa: E731  no set of another size can be so similar
    star = members.filter((F.col("node") != F.col("hub.node")) & near(F.col("n"), F.col("hub.n")))
    tested = settle(star.select(F.col("hub.node").alias("a"), F.col("node").alias("b")).distinct(), "pairs")
    sets = full_sets(docs, nodes.join(members.select("node").distinct(), "node", "left_semi").select("node", F.col("first_id").alias("doc_id")), words_in)
    links = settle(verify(tested, sets, percent), "links")
    roots = components(links)

    open_, found, turn = settle(_open(members, roots), "open"), [links], 0
    while not open_.isEmpty():
        profiles = _profiles(open_, sets, percent)
        kept = profiles.drop("lead").filter(100 * (F.col("n") - F.col("own")) >= percent * F.col("n"))
        left = settle(kept.select("*", F.explode("keys").alias("key")), "left")
        if turn < CENTRAL:
            sized, order = left, [F.col("own") / F.col("n"), "node"]
        else:  # a bucket ends with one component left
            sized = left.join(left.groupBy("key", "root").agg(F.count("*").alias("size")), ["key", "root"])
            order = ["size", F.col("own") / F.col("n"), "node"]
        rank = F.row_number().over(Window.partitionBy("key").orderBy(*order))
        hubs = settle(sized.withColumn("rank", rank).filter(F.col("rank") <= HUBS * 4**turn).select(*left.columns), "hubs")
        pairs = _by_rare(profiles, percent).union(_by_hub(left, hubs, percent)).distinct()
        pairs = settle(pairs.join(tested, ["a", "b"], "left_anti"), "pairs")
        if not pairs.isEmpty():
            found.append(settle(verify(pairs, sets, percent), "links"))
            tested = settle(tested.union(pairs), "tested")
            roots = components(reduce(DataFrame.union, found))
        open_, turn = settle(_open(left.join(hubs, ["key", "node"], "left_anti"), roots), "open"), turn + 1
    return thin, settle(nodes.join(roots, "node", "left").select("node", "first_id", F.coalesce("root", "node").alias("root")), "named")


def groups(docs: DataFrame, percent: int = 85, words_in: int = 5, bands: int = 30, rows: int = 5, seed: int = 5) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of every document."""
    thin, named = _components(docs, percent, words_in, bands, rows, seed)
    names = named.groupBy("root").agg(F.min("first_id").alias("component_id"))
    by_node = settle(named.join(names, "root").select("node", "component_id"), "groups")
    held = thin.filter("node IS NOT NULL").select("doc_id", "n", "node").join(by_node, "node", "left").select("doc_id", "n", "component_id")
    out = held.union(thin.filter("node IS NULL").select("doc_id", "n", "doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def keep_one(docs: DataFrame, percent: int = 85, words_in: int = 5, bands: int = 30, rows: int = 5, seed: int = 5) -> DataFrame:
    """One row of each group, all columns: the one with the least id (none last); rows without words all stay.

    Rows are told apart by id and set, so rows that share an id, or have none, are judged by their own texts. Python sees ids' hashes and
    the texts that may have to go; only those texts are shuffled.
    """
    thin, named = _components(docs, percent, words_in, bands, rows, seed)
    each = settle(thin.filter("node IS NOT NULL").select("doc_id", "node").join(named.select("node", "root"), "node"), "each")
    best = each.groupBy("root").agg(F.min(F.struct(F.isnull("doc_id").alias("none"), "doc_id", "node")).alias("best"), F.count("*").alias("c")).filter("c > 1")
    best = settle(best.select("root", F.col("best.doc_id").alias("best_id"), F.col("best.node").alias("best_node")), "best")
    first = F.col("doc_id").eqNullSafe(F.col("best_id")) & (F.col("node") == F.col("best_node"))
    act = each.join(best, "root").select(F.col("doc_id").alias("_aid"), F.col("node").alias("_anode"), first.alias("_one"))
    act = settle(act.groupBy("_aid", "_anode").agg(F.max("_one").alias("_one"), F.count("*").alias("m")).filter("NOT _one OR m > 1").drop("m"), "act")
    if act.isEmpty():
        return docs
    bits = docs.sparkSession.sparkContext.broadcast(membership(act, hash_bit("_aid", 24), 24))

    @F.arrow_udf("boolean")
    def asked(h: pa.Array) -> pa.Array:
        return pa.array(has_bit(bits.value, h.to_numpy(zero_copy_only=False)))

    @F.arrow_udf("binary")
    def node_of(column: pa.Array) -> pa.Array:
        return pa.array([_digest(shingles(text, words_in)) for text in array_texts(column)], pa.binary())

    names = docs.columns
    flagged = docs.withColumn("_id", F.col("doc_id").cast("long")).withColumn("_may", asked(hash_bit("_id", 24)))
    may = flagged.filter("_may").withColumn("_node", node_of(F.col("text")))
    same = F.col("_id").eqNullSafe(F.col("_aid")) & (F.col("_node") == F.col("_anode"))
    out = flagged.filter("NOT _may").select(*names).union(may.join(act.select("_aid", "_anode"), same, "left_anti").select(*names))
    once = act.filter("_one")
    if not once.isEmpty():  # rows that repeat an id and its words
        out = out.union(may.join(once, same).dropDuplicates(["_id", "_node"]).select(*names))
    return out
