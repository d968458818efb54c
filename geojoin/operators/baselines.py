"""What the samplers are compared with: the full join, the Bloom-filtered join, plain samplers, samples of the inputs."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.draws import uniform01
from ..plans.chain import JoinChain, Link


def _rows(link: Link, i: int) -> DataFrame:
    return link.rows().withColumnsRenamed({"ik": f"ik_{i}", "ok": f"ok_{i}", "rid": f"rid_{i}", "site": f"site_{i}"})


def _ordered(chain: JoinChain, out: DataFrame) -> DataFrame:
    out = out.select(*chain.columns(), *[f"rid_{i}" for i in range(len(chain.links))])
    for cond in chain.after:
        out = out.filter(cond)
    return out


def _chain(tables: list[DataFrame], chain: JoinChain) -> DataFrame:
    out = tables[0]
    for i, t in enumerate(tables[1:], 1):
        out = out.join(t, F.col(f"ok_{i - 1}") == F.col(f"ik_{i}"))
    return _ordered(chain, out)


#: A key's rows of a broadcast side lie in arrays of so many; a task makes about so many rows of a join that multiplies
#: its input, unless that were more than MOST_TASKS tasks.
ARRAY_ROWS, TASK_ROWS, MOST_TASKS = 4096, 1 << 25, 10_000


def join_sizes(rows: list[float], keys: list[tuple[float, float]]) -> dict[tuple[int, int], float]:
    """Rows of the joins of tables i..j of a chain, estimated as if keys were equally frequent; arguments as for ``join_order``."""
    size = {(i, i): n for i, n in enumerate(rows)}
    for i in range(len(rows)):
        for j in range(i + 1, len(rows)):
            size[i, j] = size[i, j - 1] * rows[j] / max(1.0, *keys[j - 1])
    return size


def join_order(rows: list[float], keys: list[tuple[float, float]]) -> dict[tuple[int, int], int]:
    """For tables i..j of a chain the last table of the left side of their last join, so that the joins' inputs have the fewest rows in all.

    rows: of the tables; keys: distinct keys on both sides of each of the joins.
    """
    n = len(rows)
    size, cost, at = join_sizes(rows, keys), {(i, i): 0.0 for i in range(n)}, {}
    for width in range(1, n):
        for i in range(n - width):
            j = i + width
            total = {s: cost[i, s] + cost[s + 1, j] + size[i, s] + size[s + 1, j] for s in range(i, j)}
            at[i, j] = min(total, key=total.get)
            cost[i, j] = total[at[i, j]]
    return at


def _by_key(few: DataFrame, key: str, columns: list[str], array_rows: int) -> DataFrame:
    """(key, _rows): columns of a small side's rows as arrays, several for a key of more than ``array_rows``."""
    at = F.row_number().over(Window.partitionBy(key).orderBy(*(c for c in columns if c.startswith("rid_"))))
    return few.select(key, F.struct(*columns).alias("_row"), F.floor((at - 1) / array_rows).alias("_part")).groupBy(key, "_part").agg(F.collect_list("_row").alias("_rows")).drop("_part")


def full_join(chain: JoinChain, small: int = 250_000, array_rows: int = ARRAY_ROWS, task_rows: int = TASK_ROWS) -> DataFrame:
    """Every table moved whole and joined; the size of the result is the product in the worst case.

    The joins' order follows row and key counts, one pass over the key columns: of a chain with a join of many to many in its middle both
    sides are joined first, so that no rows are shuffled which that join has multiplied. A side of ``small`` rows at most is broadcast; where
    it makes eight or more of a row, it is broadcast as arrays by key, which are cheaper to walk for every row than the matches of a hash table.
    """
    tables, n = [_rows(x, i) for i, x in enumerate(chain.links)], len(chain.links)
    if n < 3:
        return _chain(tables, chain)
    sides = lambda i: [F.approx_count_distinct(f"{s}_{i}").alias(s) for s in ("ik", "ok")]
    counts = reduce(DataFrame.union, [t.agg(F.lit(i).alias("i"), F.count("*").alias("n"), *sides(i)) for i, t in enumerate(tables)])
    c = sorted(counts.collect())  # one row per table
    rows = [float(r["n"]) for r in c]
    keys = [(float(a["ok"]), float(b["ik"])) for a, b in zip(c, c[1:])]
    at, size, spark = join_order(rows, keys), join_sizes(rows, keys), chain.links[0].df.sparkSession
    spread = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism)

    def multiplied(large: DataFrame, few: DataFrame, i: int, j: int, s: int) -> DataFrame:
        """Tables i..j, the few on one side of s as arrays; the large side is dealt out anew, since files may make few tasks."""
        inner, outer = f"ok_{s}", f"ik_{s + 1}"
        key, other = (inner, outer) if inner in few.columns else (outer, inner)
        large = large.repartition(max(spread, min(math.ceil(size[i, j] / task_rows), MOST_TASKS)))
        needed = {*chain.columns(), *(f"rid_{x}" for x in range(n)), f"ik_{i}", f"ok_{j}"}  # by the result and by further joins
        arrays = _by_key(few, key, [x for x in few.columns if x in needed], array_rows)
        return large.join(F.broadcast(arrays), F.col(other) == F.col(key)).select(*(x for x in large.columns if x in needed), F.inline("_rows"))

    def joined(i: int, j: int) -> tuple[DataFrame, int | None]:
        """Tables i..j, and their number of rows if they are few."""
        if i == j:
            return tables[i], c[i]["n"] if c[i]["n"] <= small else None
        s = at[i, j]
        (left, few_left), (right, few_right) = joined(i, s), joined(s + 1, j)
        on = F.col(f"ok_{s}") == F.col(f"ik_{s + 1}")
        many = 8 * max(keys[s])
        if few_left is not None and (few_right is None or few_left <= few_right):
            out = multiplied(right, left, i, j, s) if few_left >= many else F.broadcast(left).join(right, on)
        elif few_right is not None:
            out = multiplied(left, right, i, j, s) if few_right >= many else left.join(F.broadcast(right), on)
        else:
            out = left.join(right, on)
        if (i, j) == (0, n - 1) or few_left is None or few_right is None:
            return out, None
        few = out.limit(small + 1).count()
        return out, few if few <= small else None

    return _ordered(chain, joined(0, n - 1)[0])


def bloom_bits(n: int, fpr: float) -> tuple[int, int]:
    """Bits and hash functions of a filter for n keys."""
    bits = max(64, math.ceil(-n * math.log(fpr) / math.log(2) ** 2))
    return bits, max(1, round(bits / max(n, 1) * math.log(2)))


def _positions(keys: DataFrame, col: str, bits: int, k: int) -> DataFrame:
    """The keys with p, each of their k positions; the two hashes are columns below the generator, which would make them again for every position."""
    key = F.col(col)
    half = lambda tag: F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(tag), key.cast("string"))), 1, 13), 16, 10).cast("long")  # noqa: E731  as the draws: plain SQL can say it
    a, b = F.pmod(half("a"), F.lit(bits)), F.pmod(half("b"), F.lit(bits - 1)) + 1
    at = F.array(*(F.pmod(F.col("_a") + F.col("_b") * F.lit(j), F.lit(bits)) for j in range(k)))
    return keys.select(col, a.alias("_a"), b.alias("_b")).select(col, F.explode(at).alias("p"))


def bloom_filter(keys: DataFrame, col: str, bits: int, k: int) -> DataFrame:
    """(word, m): the set positions of the keys, 32768 to a bitmap; a table, so that filters of any size stay distributed."""
    at = _positions(keys, col, bits, k).select("p")
    return at.groupBy(F.floor(F.col("p") / 32768).alias("word")).agg(F.bitmap_construct_agg(F.pmod(F.col("p"), F.lit(32768))).alias("m"))


def bloom_probe(rows: DataFrame, col: str, filt: DataFrame, bits: int, k: int) -> DataFrame:
    """The rows whose key may be in the filter: all of its k positions are looked up, none is missed that is set."""
    n = math.ceil(bits / 32768)
    keys = rows.select(F.col(col).alias("_k")).distinct()
    probe = _positions(keys, "_k", bits, k).withColumn("word", F.floor(F.col("p") / 32768))
    filt = F.broadcast(filt) if n <= 256 else filt  # a map is 4 KB: 1 MB at most is broadcast
    at = F.pmod(F.col("p"), F.lit(32768)).cast("int")
    byte = F.conv(F.hex(F.substring(F.col("m"), F.floor(at / 8).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    hits = probe.join(filt, "word").filter(F.getbit(byte, at % 8) == 1)
    passed = hits.groupBy("_k").agg(F.count("*").alias("c")).filter(F.col("c") >= k).select("_k")
    return rows.join(passed, F.col(col) == F.col("_k"), "left_semi")


def bloom_reduce(chain: JoinChain, fpr: float = 0.01) -> list[DataFrame]:
    """The tables' rows that pass the filters of their neighbours' keys."""
    out = []
    links = chain.links
    made: dict[tuple[int, str], tuple[DataFrame, int, int]] = {}

    def filt(i: int, side: str) -> tuple[DataFrame, int, int]:
        if (i, side) not in made:
            keys = links[i].rows().select(side).distinct()
            bits, k = bloom_bits(keys.count(), fpr)
            made[i, side] = bloom_filter(keys, side, bits, k), bits, k
        return made[i, side]

    for i, x in enumerate(links):
        rows = _rows(x, i)
        if i:
            rows = bloom_probe(rows, f"ik_{i}", *filt(i - 1, "ok"))
        if i < len(links) - 1:
            rows = bloom_probe(rows, f"ok_{i}", *filt(i + 1, "ik"))
        out.append(rows)
    return out


def bloom_join(chain: JoinChain, fpr: float = 0.01) -> DataFrame:
    """The full join of what passes the filters; false positives cost traffic, never rows."""
    return _chain(bloom_reduce(chain, fpr), chain)


def semijoin_reduce(chain: JoinChain) -> list[DataFrame]:
    """The rows of each table that are in the join, exactly: once forward, once backward."""
    tables = [_rows(x, i) for i, x in enumerate(chain.links)]
    for i in range(1, len(tables)):
        tables[i] = tables[i].join(tables[i - 1].select(F.col(f"ok_{i - 1}").alias("_k")).distinct(), F.col(f"ik_{i}") == F.col("_k"), "left_semi")
    for i in range(len(tables) - 2, -1, -1):
        tables[i] = tables[i].join(tables[i + 1].select(F.col(f"ik_{i + 1}").alias("_k")).distinct(), F.col(f"ok_{i}") == F.col("_k"), "left_semi")
    return tables


def row_sample(df: DataFrame, fraction: float, seed: int, ids: list[str], replace: bool = False) -> DataFrame:
    """Rows of a join kept with a probability, by their ids so that partitioning doesn't matter; with replacement Spark's own sampler."""
    if replace:
        return df.sample(withReplacement=True, fraction=fraction, seed=seed)
    return df.filter(uniform01(seed, "rows", *ids) < F.lit(fraction))


def fixed_size(df: DataFrame, size: int, seed: int, ids: list[str]) -> DataFrame:
    """A sample of exactly ``size`` rows (all, if there are fewer), without replacement: a top-k of draws, no global sort."""
    return df.orderBy(uniform01(seed, "rows", *ids), *ids).limit(size)


def sample_then_join(chain: JoinChain, fractions: list[float], seed: int) -> DataFrame:
    """The negative control: tables are sampled alone and joined; independent tables, but not uniform, and often empty."""
    tables = [_rows(x, i).filter(uniform01(seed, f"table{i}", f"rid_{i}") < F.lit(f)) for i, (x, f) in enumerate(zip(chain.links, fractions, strict=True))]
    return _chain(tables, chain)
