"""Occurrences of many itemsets in baskets, with the itemsets broadcast in batches or joined."""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemine.functions.kernel import Itemset, MaskWalk, pairs_within

#: Itemsets, or items, that one counting job broadcasts; more are counted in several jobs, or by a join.
BROADCAST_SETS = 500_000
#: Different pairs that a task holds before it sends their counts on.
HELD_PAIRS = 1_000_000


class ArrowWalk(MaskWalk):
    """MaskWalk over an Arrow array of lists, for sets of these items alone."""

    def __init__(self, lists: pa.Array, own: pa.Array):
        words = lists.flatten().dictionary_encode()
        self.n = len(lists)
        self.items, self.stack = {}, []
        known = pc.fill_null(pc.index_in(words.dictionary.cast(pa.string()), own), -1).to_numpy(zero_copy_only=False).astype(np.int64)
        codes = known[words.indices.to_numpy(zero_copy_only=False)] if len(words) else known[:0]
        rows = np.repeat(np.arange(self.n), pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False))
        held = codes >= 0
        codes, rows = codes[held], rows[held]
        order = np.argsort(codes, kind="stable")
        self.rows, cuts = rows[order], np.append(0, np.cumsum(np.bincount(codes, minlength=len(own))))
        self.cuts = {x: (a, b) for x, a, b in zip(own.to_pylist(), cuts[:-1].tolist(), cuts[1:].tolist(), strict=True) if a < b}

    def item(self, x: str) -> int:
        if (m := self.items.get(x)) is None:
            begin, end = self.cuts.get(x, (0, 0))
            bits = np.zeros(self.n, np.uint8)
            bits[self.rows[begin:end]] = 1
            m = self.items[x] = int.from_bytes(np.packbits(bits, bitorder="little").tobytes(), "little")
        return m


def _runs(numbers: np.ndarray) -> Iterator[tuple[int, int, int]]:
    """(number, begin, end) of each run of equal numbers."""
    if len(numbers):
        cuts = [0, *(np.flatnonzero(numbers[1:] != numbers[:-1]) + 1).tolist(), len(numbers)]
        yield from ((int(numbers[a]), a, b) for a, b in zip(cuts, cuts[1:], strict=False))


def _transactions(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[list[int], list[list[str]]]]:
    for b in batches:
        if b.num_rows:
            yield b["tx_index"].to_pylist(), b["items"].to_pylist()


def count_sets(baskets: DataFrame, sets: Sequence[Itemset]) -> dict[Itemset, int]:
    """Occurrences of each set. What comes back is one number for each set, combined by task and then by set."""
    out: dict[Itemset, int] = {}
    spark = baskets.sparkSession
    ordered = sorted(sets)
    for begin in range(0, len(ordered), BROADCAST_SETS):
        part = ordered[begin : begin + BROADCAST_SETS]
        shared = spark.sparkContext.broadcast(part)

        def kernel(batches, shared=shared):
            totals = [0] * len(shared.value)
            for _, transactions in _transactions(batches):
                walk = MaskWalk(transactions)
                for k, v in enumerate(shared.value):
                    totals[k] += walk.mask(v).bit_count()
            hit = [k for k, c in enumerate(totals) if c]
            yield pa.RecordBatch.from_arrays([pa.array(hit, pa.int64()), pa.array([totals[k] for k in hit], pa.int64())], ["k", "n"])

        rows = baskets.select("tx_index", "items").mapInArrow(kernel, "k bigint, n bigint").groupBy("k").agg(F.sum("n").alias("n"))
        out.update((v, 0) for v in part)
        out.update((part[r["k"]], r["n"]) for r in rows.toLocalIterator())
        shared.unpersist()
    return out


def count_pairs(baskets: DataFrame, items: Sequence[str]) -> DataFrame:
    """(a, b, n) of the pairs of these items that occur in a transaction together, a before b.

    Pairs come from the transactions, so those that never occur cost nothing. Partial sums leave each task; too many
    items for a broadcast are found by a join.
    """
    spark = baskets.sparkSession
    rows = baskets.select("items")
    if len(items) > BROADCAST_SETS:
        own = spark.createDataFrame([(x,) for x in items], "item string")
        tall = baskets.select("tx_index", F.explode("items").alias("item")).join(own.hint("merge"), "item", "left_semi")
        rows = tall.groupBy("tx_index").agg(F.array_sort(F.collect_list("item")).alias("items")).select("items")
    shared = spark.sparkContext.broadcast(frozenset(items) if len(items) <= BROADCAST_SETS else None)

    def kernel(batches):
        held = None

        def told():
            return pa.RecordBatch.from_arrays([pa.array([v[0] for v in held], pa.string()), pa.array([v[1] for v in held], pa.string()), pa.array(list(held.values()), pa.int64())], ["a", "b", "n"])

        for b in batches:
            transactions = b["items"].to_pylist()
            fit = shared.value if shared.value is not None else {x for t in transactions for x in t}
            found = pairs_within(transactions, fit)
            if held is None:
                held = found
            else:
                held.update(found)
            if len(held) > HELD_PAIRS:
                yield told()
                held = None
        if held:
            yield told()

    return rows.mapInArrow(kernel, "a string, b string, n bigint").groupBy("a", "b").agg(F.sum("n").alias("n"))


def count_before(baskets: DataFrame, sets: Sequence[Itemset], until: Sequence[Sequence[int]]) -> list[int]:
    """Occurrences of each set in the transactions before its bound: ``until[k][s]`` for set k in segment s of ``baskets`` (column ``segment``).

    ``sets`` must be sorted. What is broadcast at once is bounded: more sets are counted in several jobs.
    """
    most = max(1, BROADCAST_SETS // max(1, len(until[0]) if until else 1))
    if len(sets) > most:
        return [c for k in range(0, len(sets), most) for c in count_before(baskets, sets[k : k + most], until[k : k + most])]
    shared = baskets.sparkSession.sparkContext.broadcast((list(sets), [list(u) for u in until]))

    def kernel(batches):
        own, bounds = shared.value
        totals = [0] * len(own)
        asked = pa.array(sorted({x for v in own for x in v}), pa.string())
        for b in batches:
            segments, index, items = b["segment"].to_numpy(), b["tx_index"].to_numpy(), b["items"]
            order = np.lexsort((index, segments))
            if (order[1:] < order[:-1]).any():
                segments, index, items = segments[order], index[order], items.take(pa.array(order))
            for s, begin, end in _runs(segments):
                walk, at = ArrowWalk(items.slice(begin, end - begin), asked), index[begin:end]
                for k, v in enumerate(own):
                    bound = bounds[k][s]
                    if bound <= at[0]:
                        continue
                    mask = walk.mask(v)
                    if mask and bound <= at[-1]:
                        mask &= (1 << int(np.searchsorted(at, bound))) - 1
                    totals[k] += mask.bit_count()
        hit = [k for k, c in enumerate(totals) if c]
        yield pa.RecordBatch.from_arrays([pa.array(hit, pa.int64()), pa.array([totals[k] for k in hit], pa.int64())], ["k", "n"])

    rows = baskets.select("tx_index", "segment", "items").mapInArrow(kernel, "k bigint, n bigint").groupBy("k").agg(F.sum("n").alias("n"))
    out = [0] * len(sets)
    for r in rows.toLocalIterator():
        out[r["k"]] = r["n"]
    shared.unpersist()
    return out


def count_items(baskets: DataFrame) -> DataFrame:
    """(item, n)."""
    return baskets.select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n"))


def count_by_join(baskets: DataFrame, candidates: DataFrame) -> DataFrame:
    """(itemset, n) of candidates that are a DataFrame (itemset, items): a tall join, for more candidates than can be broadcast."""
    wanted = candidates.select("itemset", F.size("items").alias("size"), F.explode("items").alias("item"))
    rows = baskets.select("tx_index", F.explode("items").alias("item")).join(wanted, "item").groupBy("itemset", "tx_index").agg(F.count("*").alias("m"), F.max("size").alias("size"))
    return rows.where("m = size").groupBy("itemset").agg(F.count("*").alias("n"))


def count_by_segment(baskets: DataFrame, sets: Sequence[Itemset], segments: int) -> dict[Itemset, list[int]]:
    """Occurrences of each set in each segment of ``baskets`` (column ``segment``)."""
    most = max(1, BROADCAST_SETS // segments)
    if len(sets) > most:
        return {v: c for k in range(0, len(sets), most) for v, c in count_by_segment(baskets, sets[k : k + most], segments).items()}
    ordered = sorted(sets)
    shared = baskets.sparkSession.sparkContext.broadcast(ordered)

    def kernel(batches):
        totals: dict[tuple[int, int], int] = {}
        asked = pa.array(sorted({x for v in shared.value for x in v}), pa.string())
        for b in batches:
            for s, begin, end in _runs(b["segment"].to_numpy()):
                walk = ArrowWalk(b["items"].slice(begin, end - begin), asked)
                for k, v in enumerate(shared.value):
                    if c := walk.mask(v).bit_count():
                        totals[k, s] = totals.get((k, s), 0) + c
        hit = list(totals)
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in hit], pa.int64()), pa.array([s for _, s in hit], pa.int64()), pa.array([totals[h] for h in hit], pa.int64())], ["k", "s", "n"])

    out = {v: [0] * segments for v in ordered}
    for r in baskets.select("segment", "items").mapInArrow(kernel, "k bigint, s bigint, n bigint").groupBy("k", "s").agg(F.sum("n").alias("n")).toLocalIterator():
        out[ordered[r["k"]]][r["s"]] = r["n"]
    shared.unpersist()
    return out
