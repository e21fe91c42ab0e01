"""The first pass of exact mode in parts that run side by side, with the lattice that one task would build.

A part begins with a guess of the lattice before it: sets held after the head of the sequence go on as if never pruned, and some
transactions before the part are gone through as well. What a part does depends on nothing but the sets it begins with, how large each
can be at most, and its items' counts. So if the part before ends with just those, it is right (see ``right``); if not, it runs again.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterable, Iterator, Mapping
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from itertools import accumulate

import pyarrow as pa
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemine.functions.columns import ColumnState
from tidemine.functions.kernel import Itemset, maximal_subsets
from tidemine.functions.schedule import PPB, Schedule, prune_period
from tidemine.functions.storage import stored
from tidemine.operators.counting import count_by_segment
from tidemine.operators.firstpass import in_order, led
from tidemine.operators.lattice import SCHEMA, SEPARATOR

#: Prunes within a part that make it worth a task of its own.
PART_PRUNES = 10

#: Of each set of two items or more: seen, entered_at, missed_max.
Sets = dict[Itemset, tuple[int, int, int]]


@dataclass(frozen=True)
class Part:
    """What a part began and ended with; the larger sets held before its prunes, how many entered, how far above the threshold those held throughout stayed, and the most levels."""

    begun: Sets
    ended: Sets
    tops: list[tuple[int, int]]
    allocated: int
    lows: dict[Itemset, int]
    deepest: int


def part_ends(n: int, period: int, parts: int) -> list[int]:
    """Where the head, a tenth of a part, and the parts end: at prunes, but for the last."""
    head = -(-n // (10 * parts * period)) * period
    length = -(-(n - head) // (parts * period)) * period
    return [head, *range(head + length, n, length), n]


def part_count(n: int, schedule: Schedule, most: int) -> int:
    """Parts worth running side by side; 1 if the threshold changes, as the period of prunes then does."""
    return 1 if len(schedule.runs) > 1 else max(1, min(most, n // (PART_PRUNES * prune_period(schedule.runs[0][1]))))


def run_part(batches: Iterable[pa.RecordBatch], schedule: Schedule, max_size: int | None, start: int, begin: int, end: int, singles: Mapping[str, int] | None, sets: Sets) -> Part:
    """The transactions from start + 1 to end, those up to ``begin`` as a warm-up. Without ``singles`` all items count, from none."""
    state = ColumnState(schedule, max_size=max_size)
    if singles is not None:
        state.resume(start, singles, sets)
    held = lambda: {v: tuple(numbers) for v, *numbers in state.rows(2)}
    begun, before = dict(sets), 0
    state.forget()
    for _ in led(batches, state, at=(begin, end)):
        if state.i == begin:
            begun, before = held(), state.allocated
            state.forget()
    new = int((state.levels[0].entered > begin).sum())
    return Part(begun, held(), state.tops, state.allocated - before - new, state.lows(begin), state.deepest)


def right(part: Part, truth: Sets) -> bool:
    """Whether a part that begins with ``truth`` does the same.

    The sets must be the same, and as large at most, but for those that stay so far above the threshold, one way and the other, that they are large
    throughout and never are what bounds a set that enters: its bound then comes from the thresholds alone.
    """
    if part.begun.keys() != truth.keys():
        return False
    far = (part.deepest + 1) * PPB
    for v, (seen, _, missed) in part.begun.items():
        if (more := truth[v][0] + truth[v][2] - seen - missed) and part.lows.get(v, 0) + min(0, more * PPB) < far:
            return False
    return True


def _closed(sets: Sets) -> Sets:
    out: Sets = {}
    for v in sorted(sets, key=len):
        if len(v) == 2 or all(w in out for w in maximal_subsets(v)):
            out[v] = sets[v]
    return out


def carried(part: Part, begin: int, truth: Sets) -> Sets:
    """What a part ends with that begins with ``truth``: exact if it began with the same sets, as large at most; else a guess."""
    out = dict(part.ended)
    for v, (seen, entered, _) in part.ended.items():
        if entered <= begin and v in truth:
            out[v] = (seen - part.begun[v][0] + truth[v][0], *truth[v][1:])
    return out


def relay(ends: list[int], starts: list[int], guess: Callable[[int], Sets], head: Part, run_all: Callable[[list[tuple[int, int, int, int, Sets]]], list[Part]]) -> tuple[list[Part], Sets, int]:
    """The parts after the head, what the last ends with, and how many were run again.

    ``run_all`` runs parts (number, start, begin, end, sets at the start) side by side.
    """
    last = len(ends) - 1
    tasks = [(s, starts[s], ends[s - 1], ends[s], head.ended if s == 1 else guess(s)) for s in range(1, last + 1)]
    parts = dict(zip(range(1, last + 1), run_all(tasks), strict=True))
    again = 0
    while True:
        truth, wrong = head.ended, []
        for s in range(1, last + 1):
            if not right(parts[s], truth):
                wrong.append((s, ends[s - 1], ends[s - 1], ends[s], _closed(truth)))
            truth = carried(parts[s], ends[s - 1], truth)
        if not wrong:
            return [parts[s] for s in range(1, last + 1)], truth, again
        again += len(wrong)
        parts.update(zip([t[0] for t in wrong], run_all(wrong), strict=True))  # the first of them begins with what is true


def run_relay(baskets: DataFrame, schedule: Schedule, n: int, max_size: int | None, parts: int) -> tuple[DataFrame, int, int, int]:
    """The lattice of exact mode, the most itemsets held at once, all that were ever held, and the transactions that parts went through. ``baskets`` should be stored by tx_index.

    Items are counted by Spark, and a part gets those alone that can be large in it: their number is bounded by what a transaction holds, whatever n is.
    """
    spark, ppb = baskets.sparkSession, schedule.runs[0][1]
    period = prune_period(ppb)
    ends = part_ends(n, period, parts)
    last = len(ends) - 1
    starts = [0, ends[0], *(max(ends[0], b - ends[0]) for b in ends[1:-1])]
    edges = sorted({*ends, *starts[1:]})
    cell = sum((F.col("tx_index") > e).cast("int") for e in edges[:-1])
    went = []

    def run_all(tasks: list[tuple[int, int, int, int, Sets]], everything: bool = False) -> list[Part]:
        def one(task: tuple[int, int, int, int, Sets]) -> Part:
            _, start, begin, end, sets = task
            singles = None
            if not everything:
                a, e = edges.index(start), edges.index(end)
                singles = {x: c[a] for x, c in counts.items() if c[e] * PPB >= ppb * start}
            shared = spark.sparkContext.broadcast((singles, sets))

            def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                part = run_part(batches, schedule, max_size, start, begin, end, *shared.value)
                yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(part)], pa.binary())], ["part"])

            went.append(end - start)
            rows = in_order(baskets.where(F.col("tx_index").between(start + 1, end))).mapInArrow(kernel, "part binary").collect()
            shared.unpersist()
            return pickle.loads(rows[0]["part"])

        with ThreadPoolExecutor(len(tasks)) as beside:
            return [f.result() for f in [beside.submit(inheritable_thread_target(spark)(one), t) for t in tasks]]

    with ThreadPoolExecutor(1) as beside:
        first = beside.submit(inheritable_thread_target(spark)(lambda: run_all([(0, 0, 0, ends[0], {})], True)[0]))
        by_cell = stored(baskets.select("tx_index", F.explode("items").alias("itemset"), cell.alias("cell")).groupBy("itemset", "cell").agg(F.count("*").alias("n"), F.min("tx_index").alias("first")))
        items = stored(by_cell.groupBy("itemset").agg(F.sum("n").alias("seen"), F.min("first").alias("entered_at")))
        often = items.where((F.col("seen") * PPB >= ppb * ends[0])).select("itemset")
        counts: dict[str, list[int]] = {}
        for r in by_cell.join(often, "itemset", "left_semi").toLocalIterator():
            counts.setdefault(r["itemset"], [0] * len(edges))[r["cell"]] = r["n"]
        counts = {x: list(accumulate(c)) for x, c in counts.items()}
        entries = sorted((r["at"], r["n"]) for r in items.groupBy(F.expr(f"(entered_at - 1) div {period}").alias("at")).agg(F.count("*").alias("n")).collect())
        head = first.result()
    known = sorted(v for v in head.ended)
    later = count_by_segment(baskets.where(F.col("tx_index") > ends[0]).withColumn("segment", cell), known, len(edges)) if known else {}
    sums = {v: list(accumulate(c)) for v, c in later.items()}

    def guess(s: int) -> Sets:
        at = edges.index(starts[s])
        moved = {v: (seen + sums[v][at], entered, missed) for v, (seen, entered, missed) in head.ended.items()}
        return _closed({v: x for v, x in moved.items() if (x[0] + x[2]) * PPB >= ppb * starts[s]})

    done, sets, _ = relay(ends, starts, guess, head, run_all)
    single = dict(entries)
    so_far = list(accumulate(single.get(k, 0) for k in range((n - 1) // period + 1)))
    top = {(i - 1) // period: larger for part in (head, *done) for i, larger in part.tops}  # sets leave at prunes only, so the last of a period is its most
    peak = max(so_far[k] + larger for k, larger in top.items())
    allocated = so_far[-1] + sum(part.allocated for part in (head, *done))
    zero, total = F.lit(0).cast("bigint"), F.lit(n).cast("bigint")
    lattice = items.select("itemset", F.array("itemset").alias("items"), F.lit(1).alias("size"), "seen", "entered_at", zero.alias("missed_max"), total.alias("n_tx"))
    if sets:
        lattice = lattice.unionByName(spark.createDataFrame([(SEPARATOR.join(v), list(v), len(v), *x, n) for v, x in sorted(sets.items())], SCHEMA))
    return lattice, peak, allocated, sum(went)
