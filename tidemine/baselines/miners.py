"""The baselines. Each returns a Mined: large sets with exact counts (but for sampling) and what it took."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemine.functions.kernel import Itemset, joined, maximal_subsets
from tidemine.functions.schedule import PPB, to_ppb
from tidemine.functions.storage import stored
from tidemine.operators.counting import count_items, count_pairs, count_sets
from tidemine.operators.firstpass import spread
from tidemine.operators.lattice import SEPARATOR
from tidemine.operators.secondpass import FREQUENT_SCHEMA


@dataclass(frozen=True)
class Mined:
    frequent: DataFrame
    n: int
    scans: float
    itemsets_allocated: int
    by_level: tuple[int, ...] = ()


def _frame(spark, counts: dict[Itemset, int], n: int) -> DataFrame:
    return spark.createDataFrame([(SEPARATOR.join(v), len(v), c, c / n) for v, c in sorted(counts.items())], FREQUENT_SCHEMA)


def least_count(sigma: float | Fraction, n: int) -> int:
    return -(-to_ppb(sigma) * n // PPB)


def candidates(large: Iterable[Itemset]) -> list[Itemset]:
    """Sets with one item more, all of whose maximal subsets are large."""
    own = set(large)
    return [v for v, _, _ in joined(own) if all(w in own for w in maximal_subsets(v))]


#: Candidate pairs beyond which their counts come from the transactions; all are allocated by the method all the same.
LISTED_PAIRS = 200_000


def levelwise(baskets: DataFrame, sigma: float | Fraction, max_size: int | None = None) -> Mined:
    """One scan for each size: candidates come from the large sets of the size before.

    All candidates count as allocated. Where the pairs are too many for a list, only those that occur are really counted,
    so that the method can be run, and what it would allocate told, beyond its own limits.
    """
    n = baskets.count()
    least = least_count(sigma, n)
    items = {(r["item"],): r["n"] for r in count_items(baskets).toLocalIterator()}
    level = {v: c for v, c in items.items() if c >= least}
    found, allocated, by_level = dict(level), len(items), [len(items)]
    while level and (max_size is None or len(by_level) < max_size):
        every = len(level) * (len(level) - 1) // 2
        if len(by_level) == 1 and every > LISTED_PAIRS:
            by_level.append(every)
            level = {(r["a"], r["b"]): r["n"] for r in count_pairs(baskets, [v[0] for v in level]).where(F.col("n") >= least).toLocalIterator()}
        else:
            wanted = candidates(level)
            if not wanted:
                break
            by_level.append(len(wanted))
            level = {v: c for v, c in count_sets(baskets, wanted).items() if c >= least}
        allocated += by_level[-1]
        found.update(level)
    return Mined(_frame(baskets.sparkSession, found, max(n, 1)), n, float(len(by_level)), allocated, tuple(by_level))


def interleaved(baskets: DataFrame, sigma: float | Fraction, block_size: int | None = None, max_size: int | None = None) -> Mined:
    """Candidates start at the block after all their subsets have come to look large, and are final once they have seen every block, wrapping around.

    All candidates count as allocated. Once the pairs are too many for a list, those that start from then on are counted from the
    transactions and held by the executors, block by block like the others; those that look large come to the driver.
    """
    n = baskets.count()
    spark = baskets.sparkSession
    if not n:
        return Mined(_frame(spark, {}, 1), 0, 0.0, 0)
    least = least_count(sigma, n)
    block_size = block_size or max(1, round(0.15 * n))
    blocks = -(-n // block_size)
    # set: count, blocks seen
    open_: dict[Itemset, list[int]] = {}
    done: dict[Itemset, int] = {}
    looks: set[Itemset] = set()
    items: dict[Itemset, int] = {}
    since: dict[str, int] = {}  # how many blocks had been read when an item came to look large
    unlisted: DataFrame | None = None  # (a, b, n) of the pairs that are not in a list
    pairs: dict[Itemset, int] = {}  # those of them that look large
    many, first_unlisted, last_unlisted = 0, None, -blocks
    read, at, gone, first_round = 0, 0, 0, True
    while first_round or open_ or gone < last_unlisted + blocks:
        low, high = at * block_size + 1, min((at + 1) * block_size, n)
        rows = spread(baskets, low, high)
        read += high - low + 1
        if first_round:  # items are counted from the start, as they turn up
            for r in count_items(rows).toLocalIterator():
                items[(r["item"],)] = items.get((r["item"],), 0) + r["n"]
        if open_:
            for v, c in count_sets(rows, list(open_)).items():
                open_[v][0] += c
                open_[v][1] += 1
        if first_unlisted is not None and gone < last_unlisted + blocks:
            counted = _started(count_pairs(rows, sorted(since)), since, max(first_unlisted, gone - blocks + 1))
            unlisted = stored(counted if unlisted is None else unlisted.unionByName(counted).groupBy("a", "b").agg(F.sum("n").alias("n")))
            pairs = {(r["a"], r["b"]): r["n"] for r in unlisted.where(F.col("n") >= least).toLocalIterator()}
        gone += 1
        looks.update(v for v, c in items.items() if c >= least)
        looks.update(v for v, (c, _) in open_.items() if c >= least)
        looks.update(pairs)
        for v in [v for v, (_, seen) in open_.items() if seen == blocks]:
            done[v] = open_.pop(v)[0]
        fresh = [v[0] for v in looks if len(v) == 1 and v[0] not in since]
        before = len(since) * (len(since) - 1) // 2
        since.update((x, gone) for x in fresh)
        every = len(since) * (len(since) - 1) // 2
        if every > LISTED_PAIRS and every > before and (max_size is None or max_size > 1):
            first_unlisted = gone if first_unlisted is None else first_unlisted
            last_unlisted = gone
            many += every - before
        for v in candidates_anew(looks, open_, done, max_size, 1 if first_unlisted is None else 2):
            open_[v] = [0, 0]
        at += 1
        if at == blocks:
            at, first_round = 0, False
    found = {v: c for v, c in (items | done | pairs).items() if c >= least}
    return Mined(_frame(spark, found, n), n, read / n, len(items) + len(done) + many)


def _started(counted: DataFrame, since: dict[str, int], first: int) -> DataFrame:
    """Of the counted pairs (a, b, n) those that started at block ``first`` or later: when the later of the two items came to look large."""
    own = counted.sparkSession.createDataFrame(list(since.items()), "item string, since int")
    one, other = (own.select(F.col("item").alias(x), F.col("since").alias(f"since_{x}")) for x in "ab")
    return counted.join(one, "a").join(other, "b").where(F.greatest("since_a", "since_b") >= first).select("a", "b", "n")


def candidates_anew(looks: set[Itemset], open_: dict, done: dict, max_size: int | None, least_size: int = 1) -> list[Itemset]:
    """New sets with one item more than those that look large and have ``least_size`` items at least."""
    by: dict[int, set[Itemset]] = {}
    for v in looks:
        by.setdefault(len(v), set()).add(v)
    return [v for size, own in by.items() if size >= least_size and (max_size is None or size < max_size) for v, _, _ in joined(own) if v not in open_ and v not in done and all(w in own for w in maximal_subsets(v))]


def bruteforce(baskets: DataFrame, max_size: int = 30) -> DataFrame:
    """(itemset, size, n_true) of every set that occurs, up to ``max_size`` items; for small inputs."""
    rows = baskets.select(F.array_distinct("items").alias("items")).where(F.size("items") > 0)
    masks = F.sequence(F.lit(1), F.expr("cast(shiftleft(1, size(items)) as int) - 1"))
    own = rows.select("items", F.explode(masks).alias("m")).where(F.bit_count("m") <= max_size)
    sets = own.select(F.expr("filter(items, (x, j) -> (shiftright(m, j) & 1) = 1)").alias("v"))
    return sets.groupBy(F.array_join("v", SEPARATOR).alias("itemset"), F.size("v").alias("size")).agg(F.count("*").alias("n_true"))


def builtin_tree(baskets: DataFrame, sigma: float) -> Mined:
    """Spark's own pattern-growth miner."""
    from pyspark.ml.fpm import FPGrowth

    n = baskets.count()
    # A threshold a little lower, then the exact test: its own is in floating point.
    found = FPGrowth(itemsCol="items", minSupport=max(0.0, sigma - 1e-9)).fit(baskets.select("items")).freqItemsets
    out = found.select(F.array_join(F.array_sort("items"), SEPARATOR).alias("itemset"), F.size("items").alias("size"), F.col("freq").alias("support_count"), (F.col("freq") / n).alias("support")).where(F.col("support_count") >= least_count(sigma, n))
    return Mined(out, n, 2.0, 0)


def sampling(baskets: DataFrame, sigma: float, fraction: float, seed: int = 0, max_size: int | None = None) -> Mined:
    """The level-wise answer on a sample drawn by a hash of the index: supports that hold with some probability only."""
    place = F.conv(F.substring(F.md5(F.concat(F.col("tx_index").cast("string"), F.lit(f"-{seed}"))), 1, 8), 16, 10).cast("bigint")
    drawn = baskets.where(place % 1_000_000 < int(fraction * 1_000_000))
    m = levelwise(drawn, sigma, max_size)
    return Mined(m.frequent, m.n, fraction * m.scans, m.itemsets_allocated, m.by_level)


def rescan(baskets: DataFrame, thresholds: list[float], max_size: int | None = None) -> list[Mined]:
    """What a user of an offline miner does until the threshold suits."""
    return [levelwise(baskets, s, max_size) for s in thresholds]
