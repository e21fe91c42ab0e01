"""The two-pass miner: a first pass that keeps intervals, and a second that settles them if need be."""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemine.functions.schedule import PPB, Schedule, constant, slack_controller
from tidemine.functions.storage import stored
from tidemine.operators import firstpass, secondpass
from tidemine.operators.lattice import certainly_large, potentially_large


#: Transactions up to which exact mode's second pass goes through them in order, in one task; longer sequences are counted by all.
REPLAYED = 50_000


@dataclass(frozen=True)
class Run:
    """The large sets, with the lattice behind them and what the run took: ``scans`` are the transactions read from the table by both passes, ``counted`` those that all jobs went through, by n."""

    frequent: DataFrame
    lattice: DataFrame
    n: int
    scans: float
    counted: float
    itemsets_peak: int
    itemsets_allocated: int
    complete_above: dict[int, float]


def _lowered(user: Schedule, lower: Fraction) -> Schedule:
    return Schedule(tuple((b, max(1, int((Fraction(p, PPB) - lower) * PPB))) for b, p in user.runs))


def mine(baskets: DataFrame, schedule: Schedule | float, mode: str = "block", second_pass: str = "always", max_width: float | None = None, complete: bool = True, cascade: bool | None = None, block_size: int | None = None, segments: int = 8, waves: int = 1, max_size: int | None = None, slack: Fraction | None = None, forward_prune: bool = False, on_block=None) -> Run:
    """All large sets by the last threshold of the schedule.

    ``complete`` makes sure that none is missing: with cascade the lattice is complete as it is; without it,
    in exact mode, a threshold lower by the size term is supplied to the first pass, for larger sets again if any are as large as that term
    allows for. With ``slack``, such as 9/10, that part of the user's threshold is supplied instead until the guarantee has come down to the user's: nothing is missing
    above ``complete_above``. ``second_pass`` is "always", "never" (supports are lower bounds, and only certain sets are returned) or "auto": only if an interval is
    wider than ``max_width``. ``forward_prune`` lets the second pass drop sets before it reaches their entry. ``on_block`` is called with the state after each block.
    """
    user = schedule if isinstance(schedule, Schedule) else constant(schedule)
    threshold = Fraction(user.runs[-1][1], PPB)
    baskets = stored(baskets.select("tx_index", "items"))
    n = baskets.count()
    cascades = (mode != "exact") if cascade is None else cascade
    options = {"second_pass": second_pass, "max_width": max_width, "waves": waves, "forward_prune": forward_prune}
    once = lambda supplied: _once(baskets, n, supplied, threshold, mode, cascades, block_size, segments, max_size, on_block, **options)
    if slack is not None and n:
        runs = [(r.from_tx, r.supplied_ppb) for r in slack_controller(user, n, slack, max_size or 10)]
        return once(Schedule(tuple(runs)))
    if not complete or cascades or not n:
        return once(user)
    longest = max_size or baskets.agg(F.max(F.size("items"))).first()[0] or 1
    largest = min(10, longest)
    while True:  # complete up to ``largest`` items: if no large set has as many, none has more
        run = once(_lowered(user, Fraction(largest - 1, n)))
        if largest >= longest or not run.frequent.where(F.col("size") >= largest).limit(1).count():
            return run
        largest = min(2 * largest, longest)


def _once(baskets: DataFrame, n: int, supplied: Schedule, threshold: Fraction, mode: str, cascades: bool, block_size: int | None, segments: int, max_size: int | None, on_block, second_pass: str, max_width: float | None, waves: int, forward_prune: bool) -> Run:
    local = None
    if mode == "segment" and n:
        need = firstpass.least_block(min(p for _, p in supplied.runs))
        segments = max(1, min(segments, n // min(need, n)))
        block_size = block_size or firstpass.default_block(need, -(-n // segments))
        local = stored(firstpass.run_segments(baskets, supplied, n, segments, block_size, cascades, max_size))
        first = firstpass.FirstPass(firstpass.merge_segments(local, supplied, n, segments, block_size, cascades), n, *firstpass.segment_costs(local), n, n, {})
    else:
        first = firstpass.run(baskets, supplied, mode, cascades, block_size, segments, max_size, n=n, on_block=on_block)
    above = first.complete_above or {k: float(supplied.guaranteed_threshold_for_size(max(n, 1), k, mode, cascades, block_size or 1, segments)) for k in range(1, 11)}
    lattice = stored(first.lattice) if mode != "exact" else first.lattice
    again = second_pass == "always"
    if second_pass == "auto":
        large = lattice.where(F.col("size") > 0) if max_width is None else potentially_large(lattice, threshold)
        widest = large.agg(F.max(F.col("missed_max") / F.col("n_tx"))).first()[0] or 0.0
        again = widest > (max_width or 0.0)
    read, counted = first.transactions_read / max(n, 1), first.rows_counted / max(n, 1)
    if not again:
        sure = certainly_large(lattice, threshold).select("itemset", "size", F.col("seen").alias("support_count"), (F.col("seen") / F.col("n_tx")).alias("support"))
        return Run(sure, lattice, n, read, counted, first.peak, first.allocated, above)
    if mode == "exact" and (forward_prune or n <= REPLAYED):
        second = secondpass.replay(lattice, baskets, threshold, forward_prune=forward_prune, schedule=supplied)
    else:
        second = secondpass.distributed(lattice, baskets, threshold, waves, local, segments if local is not None else 1, forward_prune)
    more = second.transactions_read / max(n, 1)
    return Run(second.frequent, lattice, n, read + more, counted + more, first.peak, first.allocated, above)


def report(run: Run) -> DataFrame:
    """One row: n, scans, transactions that all jobs went through by n, the most itemsets held at once, all that were allocated, and above which support single items are complete."""
    spark = run.lattice.sparkSession
    return spark.createDataFrame([(run.n, run.scans, run.counted, run.itemsets_peak, run.itemsets_allocated, run.complete_above.get(1, 0.0))], "n bigint, scans double, counted double, itemsets_peak bigint, itemsets_allocated bigint, complete_above double")


