"""The first pass: a lattice with support intervals, in one of three modes.

exact: one transaction at a time, in one task; the yardstick, and what a keyed stream runs per key. Long sequences go in parts side by side (see relay).
block: block by block; the lattice is on the driver, counting is distributed.
segment: contiguous segments in parallel, each in blocks; their bounds are added up.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.storagelevel import StorageLevel

from tidemine.functions.columns import ColumnState
from tidemine.functions.kernel import BlockState, Itemset, LatticeState, maximal_subsets
from tidemine.functions.schedule import PPB, Schedule, constant
from tidemine.functions.storage import stored
from tidemine.operators.baskets import segment as with_segment
from tidemine.operators.counting import BROADCAST_SETS, count_items, count_pairs, count_sets
from tidemine.operators.lattice import SCHEMA, SEPARATOR

#: Itemsets that may be on the driver or broadcast at once.
MAX_LATTICE = 2_000_000
#: Different items beyond which block mode begins again and leaves those to the executors that can't fit in any block.
DRIVER_ITEMS = 500_000
TRACE_SCHEMA = SCHEMA + ", at_tx bigint, itemsets_peak bigint, itemsets_allocated bigint"


@dataclass(frozen=True)
class FirstPass:
    """A lattice and what it took: itemsets held at once (``peak``) and in all (``allocated``), candidates included; the transactions read from the table, and those that all jobs went through, a held block's again for each job."""

    lattice: DataFrame
    n: int
    peak: int
    allocated: int
    transactions_read: int
    rows_counted: int
    complete_above: dict[int, float]


def _arrow(rows: list[tuple[Itemset, int, int, int]], n: int, *more: int) -> pa.RecordBatch:
    names = [c.split()[0] for c in (TRACE_SCHEMA if more else SCHEMA).split(", ")]
    columns = [
        pa.array([SEPARATOR.join(v) for v, *_ in rows], pa.string()), pa.array([list(v) for v, *_ in rows], pa.list_(pa.string())), pa.array([len(v) for v, *_ in rows], pa.int32()),
        *(pa.array([r[k] for r in rows], pa.int64()) for k in (1, 2, 3)), pa.array([n] * len(rows), pa.int64()), *(pa.array([m] * len(rows), pa.int64()) for m in more),
    ]
    return pa.RecordBatch.from_arrays(columns, names)


def in_order(baskets: DataFrame) -> DataFrame:
    return baskets.select("tx_index", "items").repartition(1).sortWithinPartitions("tx_index")


def states(batches: Iterator[pa.RecordBatch], schedule: Schedule, snapshot_every: int | None = None, at: tuple[int, ...] = (), **options) -> Iterator[ColumnState | LatticeState]:
    """The state of exact mode at each snapshot and at the end; in arrays, where the options are those that arrays know."""
    told = 0
    if options.get("cascade") or callable(options.get("prune")):
        state = LatticeState(schedule, **options)
        for b in batches:
            for items in b["items"].to_pylist():
                state.step(items)
                if (snapshot_every and state.i % snapshot_every == 0) or state.i in at:
                    told = state.i
                    yield state
    else:
        state = ColumnState(schedule, **{k: v for k, v in options.items() if k != "cascade"})
        for _ in led(batches, state, snapshot_every, at):
            told = state.i
            yield state
    if state.i and told != state.i:
        yield state


def led(batches: Iterator[pa.RecordBatch], state: ColumnState, snapshot_every: int | None = None, at: tuple[int, ...] = ()) -> Iterator[ColumnState]:
    """Leads a state through transactions, and gives it at each snapshot."""
    marks = sorted(at)
    for b in batches:
        ends, codes = state.coded(b["items"])
        done = 0
        while done < len(ends):
            stop = min(state.until(), state.i + len(ends) - done, *(m for m in marks if m > state.i))
            if snapshot_every:
                stop = min(stop, (state.i // snapshot_every + 1) * snapshot_every)
            more, begin = done + stop - state.i, int(ends[done - 1]) if done else 0
            state.stretch(ends[done:more] - begin, codes[begin : int(ends[more - 1])])
            done = more
            if (snapshot_every and state.i % snapshot_every == 0) or state.i in at:
                yield state


def trace(baskets: DataFrame, schedule: Schedule, snapshot_every: int | None = None, at: tuple[int, ...] = (), **options) -> DataFrame:
    """Exact mode with snapshots: the lattice after every ``snapshot_every`` transactions, after those in ``at``, and at the end.

    Rows have at_tx and, as of then, the most itemsets held at once and all that were allocated. ``options``
    are those of LatticeState.
    """

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for state in states(batches, schedule, snapshot_every, at, **options):
            yield _arrow(list(state.rows()), state.i, state.i, state.peak, state.allocated)

    return in_order(baskets).mapInArrow(kernel, TRACE_SCHEMA)


def turnover(baskets: DataFrame, schedule: Schedule, every: int, **options) -> DataFrame:
    """(at_tx, replaced, size, churn) of exact mode after every ``every`` transactions and at the end: sets that were not there at the snapshot before.

    Sets leave at prunes only, so with a prune at every snapshot those are the sets that entered since. No lattice leaves the task.
    """

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before = 0
        for state in states(batches, schedule, every, prune_every=every, **options):
            if before:
                new, size = state.entered_after(before), len(state)
                yield pa.RecordBatch.from_arrays([pa.array([state.i], pa.int64()), pa.array([new], pa.int64()), pa.array([size], pa.int64()), pa.array([new / size], pa.float64())], ["at_tx", "replaced", "size", "churn"])
            before = state.i

    return in_order(baskets).mapInArrow(kernel, "at_tx bigint, replaced bigint, size bigint, churn double")


def to_df(spark: SparkSession, state: BlockState | LatticeState, n: int) -> DataFrame:
    """The lattice of a state on the driver."""
    rows = list(state.rows())
    return spark.createDataFrame(pa.Table.from_batches([_arrow(rows, n)]).to_pandas(), SCHEMA) if rows else spark.createDataFrame([], SCHEMA)


class TooManyItems(Exception):
    """What had been read when a block scan was given up."""

    def __init__(self, read: int, counted: int):
        self.read, self.counted = read, counted


def _guard(size: int) -> None:
    if size > MAX_LATTICE:
        raise MemoryError(f"the lattice has {size} itemsets, more than {MAX_LATTICE}: raise the threshold, or set max_size")


def block_counts(rows: DataFrame, n: int, read: list[int], rare: DataFrame | None = None) -> tuple[dict[str, int], object, object]:
    """What a block state asks of a block's rows; each job that reads them adds n to ``read``."""

    def items() -> dict[str, int]:
        read.append(n)
        own = count_items(rows)
        own = own if rare is None else own.join(rare, own["item"] == rare["itemset"], "left_anti")
        counts = {r["item"]: r["n"] for r in own.toLocalIterator()}
        _guard(len(counts))
        return counts

    def count(wanted: list[Itemset]) -> dict[Itemset, int]:
        _guard(len(wanted))
        read.append(n * -(-len(wanted) // BROADCAST_SETS))
        return count_sets(rows, wanted)

    def pairs(fit: list[str], least: int) -> tuple[dict[Itemset, int], int]:
        read.append(n)
        sums = count_pairs(rows, fit).persist(StorageLevel.MEMORY_AND_DISK)
        counted = sums.count()
        found = {(r["a"], r["b"]): r["n"] for r in sums.where(F.col("n") >= least).toLocalIterator()}
        sums.unpersist()
        return found, counted

    return items(), count, pairs


#: Transactions of a block that are worth a task of their own.
TASK_ROWS = 5_000


def spread(baskets: DataFrame, first: int, last: int) -> DataFrame:
    """The transactions from ``first`` to ``last``, dealt over all cores: the table is stored in their order, so that they lie in one or two of its files, and would be counted by as many tasks."""
    tasks = max(1, min(baskets.sparkSession.sparkContext.defaultParallelism, (last - first + 1) // TASK_ROWS))
    return baskets.where(F.col("tx_index").between(first, last)).repartition(tasks, "tx_index")


def rare_items(baskets: DataFrame, schedule: Schedule, n: int, block_size: int) -> DataFrame:
    """As a lattice, the items that can't fit in any block, because all their occurrences are too few for the first."""
    first = min(block_size, n)
    least = min(ppb for _, ppb in schedule.runs) * first
    begin = F.expr(f"(tx_index - 1) div {block_size} * {block_size} + 1")
    every = stored(baskets.select("tx_index", F.explode("items").alias("itemset")).groupBy("itemset").agg(F.count("*").alias("seen"), F.min(begin).alias("entered_at")))
    zero = F.lit(0).cast("bigint")
    return every.where(F.col("seen") * PPB < least).select("itemset", F.array("itemset").alias("items"), F.lit(1).alias("size"), "seen", "entered_at", zero.alias("missed_max"), F.lit(n).cast("bigint").alias("n_tx"))


def run_blocks(baskets: DataFrame, schedule: Schedule, n: int, block_size: int, cascade: bool = True, max_size: int | None = None, on_block=None, rare: DataFrame | None = None) -> tuple[BlockState, int]:
    """Block mode, and the transactions that all jobs went through. Each block is read once and held by the executors for its few counting jobs; the table should be stored by tx_index.

    ``on_block`` is called with the state after each block: rules and intervals while the scan goes on. The items in ``rare`` are left out;
    without it, TooManyItems is raised beyond DRIVER_ITEMS.
    """
    state, read = BlockState(schedule, cascade, max_size), []
    left = {} if rare is None else {r["entered_at"]: r["n"] for r in rare.groupBy("entered_at").agg(F.count("*").alias("n")).collect()}
    for first in range(1, n + 1, block_size):
        last = min(first + block_size - 1, n)
        rows = spread(baskets, first, last).persist(StorageLevel.MEMORY_AND_DISK)
        state.elsewhere += left.get(first, 0)
        state.allocated += left.get(first, 0)
        try:
            try:
                asked = block_counts(rows, last - first + 1, read, rare)
            except MemoryError:
                if rare is not None:
                    raise
                raise TooManyItems(last, sum(read)) from None
            state.advance(last - first + 1, *asked)
            if rare is None and sum(len(v) == 1 for v in state.sets) > DRIVER_ITEMS:
                raise TooManyItems(last, sum(read))
        finally:
            rows.unpersist()
        _guard(len(state.sets))
        if on_block:
            on_block(state)
    return state, sum(read)


def run_segments(baskets: DataFrame, schedule: Schedule, n: int, segments: int, block_size: int, cascade: bool = True, max_size: int | None = None) -> DataFrame:
    """(segment, itemset, items, size, seen, entered_at, missed_max) of each segment's own lattice, entered_at over the whole sequence, with its peak and allocated.

    A segment's rows stream through its task in order; only its lattice and one block are held.
    """
    rows = with_segment(baskets.select("tx_index", "items"), n, segments).repartition(segments, "segment").sortWithinPartitions("segment", "tx_index")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, state, held = None, None, []

        def result() -> pa.RecordBatch:
            state.step(held)
            part = _arrow([(v, s, e + state.offset, m) for v, s, e, m in state.rows()], n)
            own = [pa.array([x] * part.num_rows, t) for x, t in ((at, pa.int32()), (state.peak, pa.int64()), (state.allocated, pa.int64()))]
            return pa.RecordBatch.from_arrays([*own, *part.columns], ["segment", "peak", "allocated", *part.schema.names])

        for b in batches:
            for s, i, items in zip(b["segment"].to_pylist(), b["tx_index"].to_pylist(), b["items"].to_pylist(), strict=True):
                if s != at:
                    if state:
                        yield result()
                    at, held = s, []
                    state = BlockState(schedule, cascade, max_size, offset=i - 1)
                if len(held) == block_size:
                    state.step(held)
                    held = []
                held.append(items)
        if state:
            yield result()

    return rows.mapInArrow(kernel, "segment int, peak bigint, allocated bigint, " + SCHEMA)


def segment_costs(local: DataFrame) -> tuple[int, int]:
    """Itemsets held at once, if all segments run at the same time, and in all."""
    top = local.groupBy("segment").agg(F.max("peak").alias("peak"), F.max("allocated").alias("allocated")).agg(F.sum("peak"), F.sum("allocated")).first()
    return top[0] or 0, top[1] or 0


def segment_starts(n: int, segments: int) -> list[int]:
    """The first transaction of each segment, and n + 1."""
    return [-(-s * n // segments) + 1 for s in range(segments)] + [n + 1]


def merge_segments(local: DataFrame, schedule: Schedule, n: int, segments: int, block_size: int, cascade: bool = True) -> DataFrame:
    """One lattice from the segments' lattices: seen and upper bounds are sums over the segments.

    Where a set is not in a segment's lattice it occurs there no more often than any of its subsets can,
    and no more often than the segment's thresholds allow; not at all if the segment lacks an item. Joins
    and sums by itemset, nothing of it on the driver.
    """
    spark = local.sparkSession
    starts = segment_starts(n, segments)
    spans = [(s, _shifted(schedule, starts[s], starts[s + 1] - 1).ceiling_sum(starts[s + 1] - starts[s]) // PPB) for s in range(segments) if starts[s + 1] > starts[s]]
    held = local.select("segment", "itemset", "seen", (F.col("seen") + F.col("missed_max")).alias("high"))
    keys = local.groupBy("itemset").agg(F.first("items").alias("items"), F.first("size").alias("size"))
    parts = F.when(F.col("size") > 2, F.transform(F.sequence(F.lit(0), F.col("size") - 1), lambda k: F.array_join(F.filter("items", lambda x, j: j != k), SEPARATOR))).otherwise(F.array().cast("array<string>"))
    below = keys.where("size > 1").select("itemset", "size", F.explode(F.array_union(F.col("items"), parts)).alias("part")).withColumn("single", (~F.contains("part", F.lit(SEPARATOR))).cast("int"))
    met = below.join(held.select("segment", F.col("itemset").alias("part"), F.col("high").alias("part_high")), "part")
    least = met.groupBy("itemset", "size", "segment").agg(F.min("part_high").alias("least"), F.sum("single").alias("singles")).where("singles = size")
    allowed = least.join(F.broadcast(spark.createDataFrame(spans, "segment int, span bigint")), "segment")  # a row for each segment
    extra = F.lit(0) if cascade else (F.col("size") - 1) * block_size
    other = allowed.join(held.select("itemset", "segment"), ["itemset", "segment"], "left_anti").select("itemset", F.lit(0).cast("bigint").alias("seen"), F.least("least", F.col("span") + extra).alias("high"))
    sums = held.select("itemset", "seen", "high").unionByName(other).groupBy("itemset").agg(F.sum("seen").alias("seen"), F.sum("high").alias("high"))
    return sums.join(keys, "itemset").select("itemset", "items", "size", "seen", F.when(F.col("seen") == F.col("high"), 1).otherwise(n).cast("bigint").alias("entered_at"), (F.col("high") - F.col("seen")).alias("missed_max"), F.lit(n).cast("bigint").alias("n_tx"))


def _shifted(schedule: Schedule, first: int, last: int) -> Schedule:
    """The part of a schedule from ``first`` on, counted from 1."""
    runs = [(1, schedule.at(first))] + [(b - first + 1, ppb) for b, ppb in schedule.runs if first < b <= last]
    return Schedule(tuple(runs))


def least_block(sigma_ppb: int) -> int:
    """Transactions in a block, with cascade, below which nearly everything that occurs at all would enter."""
    return -(-10 * PPB // sigma_ppb)


def default_block(need: int, n: int) -> int:
    """Transactions in a block: enough for the threshold, and no more than some sixteen blocks however long the sequence.

    Short blocks cost more in jobs than in counting, so below 50,000 transactions a block is a quarter of the sequence, or 10,000.
    """
    return max(need, min(50_000, max(10_000, -(-n // 4))), -(-n // 16))


def run(baskets: DataFrame, schedule: Schedule | float, mode: str = "exact", cascade: bool | None = None, block_size: int | None = None, segments: int = 8, max_size: int | None = None, prune="period", n: int | None = None, on_block=None) -> FirstPass:
    """The first pass in one of the modes. ``cascade`` is off in exact mode and on in the others unless said.

    Blocks with cascade must be long enough (see least_block), unless ``max_size`` bounds what may enter.
    """
    from tidemine.operators import relay

    schedule = schedule if isinstance(schedule, Schedule) else constant(schedule)
    spark = baskets.sparkSession
    n = baskets.count() if n is None else n
    cascade = (mode != "exact") if cascade is None else cascade
    lowest = min(p for _, p in schedule.runs)
    need = least_block(lowest)
    block_size = block_size or default_block(need, n)
    if cascade and max_size is None and min(block_size if mode != "exact" else 1, n) < min(need, n):
        raise ValueError(f"with cascade a block needs {need} transactions at this threshold, or max_size must be set")
    sizes = range(1, (max_size or 10) + 1)
    above = {k: float(schedule.guaranteed_threshold_for_size(max(n, 1), k, mode, cascade, block_size if mode != "exact" else 1, segments)) for k in sizes}
    if mode == "exact" and prune == "period" and not cascade and (parts := relay.part_count(n, schedule, spark.sparkContext.defaultParallelism)) > 1:
        lattice, peak, allocated, counted = relay.run_relay(baskets, schedule, n, max_size, parts)
        return FirstPass(lattice, n, peak, allocated, n, counted, above)
    if mode == "exact":
        rows = stored(trace(baskets, schedule, cascade=cascade, prune=prune, max_size=max_size))
        top = rows.agg(F.max("itemsets_peak"), F.max("itemsets_allocated")).first()
        return FirstPass(rows.select(*[c.split()[0] for c in SCHEMA.split(", ")]), n, top[0] or 0, top[1] or 0, n, n, above)
    if mode == "block":
        try:
            state, read = run_blocks(baskets, schedule, n, block_size, cascade, max_size, on_block)
            return FirstPass(to_df(spark, state, n), n, state.peak, state.allocated, n, read, above)
        except TooManyItems as given_up:  # all items are counted by the executors, and the scan begins anew; on_block hears of its blocks again
            rare = rare_items(baskets, schedule, n, block_size)
            state, read = run_blocks(baskets, schedule, n, block_size, cascade, max_size, on_block, rare)
            lattice = to_df(spark, state, n).unionByName(rare)
            return FirstPass(lattice, n, state.peak, state.allocated, given_up.read + 2 * n, given_up.counted + n + read, above)
    if mode == "segment":
        segments = max(1, min(segments, n // min(need, n) if cascade and n else segments))
        local = stored(run_segments(baskets, schedule, n, segments, block_size, cascade, max_size))
        return FirstPass(merge_segments(local, schedule, n, segments, block_size, cascade), n, *segment_costs(local), n, n, above)
    raise ValueError(f"no such mode: {mode}")
