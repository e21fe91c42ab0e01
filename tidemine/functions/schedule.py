"""Support thresholds by transaction, their ceiling, and the guarantee that follows.

Thresholds are whole parts per billion, so that every comparison of a count with a threshold
times an index is exact. A schedule is a list of runs: (first transaction, threshold).
"""

from __future__ import annotations

import math
from bisect import bisect_right
from dataclasses import dataclass
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

PPB = 10**9
SCHEMA = "from_tx bigint, sigma_ppb bigint"


def to_ppb(sigma: float | Fraction) -> int:
    ppb = round(Fraction(str(sigma)) * PPB if isinstance(sigma, float) else Fraction(sigma) * PPB)
    if not 0 < ppb <= PPB:
        raise ValueError("a support threshold must be above 0 and at most 1")
    return ppb


class CeilingSum:
    """Sum over 1..m of the largest threshold from each transaction on up to m, kept up as thresholds come.

    The stack holds falling values; a new threshold takes up all smaller ones at the end.
    """

    def __init__(self) -> None:
        self.runs: list[list[int]] = []  # value, number of transactions
        self.total = 0

    def push(self, ppb: int, repeat: int = 1) -> None:
        count = repeat
        self.total += ppb * repeat
        while self.runs and self.runs[-1][0] <= ppb:
            value, n = self.runs.pop()
            self.total += (ppb - value) * n
            count += n
        self.runs.append([ppb, count])

    def floor(self) -> int:
        return self.total // PPB


@dataclass(frozen=True)
class Schedule:
    runs: tuple[tuple[int, int], ...]

    def __post_init__(self) -> None:
        starts = [r[0] for r in self.runs]
        if not starts or starts[0] != 1 or any(b <= a for a, b in zip(starts, starts[1:], strict=False)):
            raise ValueError("runs must begin at transaction 1 and follow each other")
        if any(not 0 < r[1] <= PPB for r in self.runs):
            raise ValueError("a support threshold must be above 0 and at most 1")

    def at(self, i: int) -> int:
        """The threshold in force at transaction i."""
        return self.runs[bisect_right(self.runs, (i, PPB + 1)) - 1][1]

    def upto(self, n: int) -> list[tuple[int, int]]:
        """(threshold, number of transactions) of each run within the first n."""
        ends = [r[0] for r in self.runs[1:]] + [n + 1]
        return [(ppb, min(end, n + 1) - begin) for (begin, ppb), end in zip(self.runs, ends, strict=True) if begin <= n]

    def ceiling_sum(self, n: int) -> int:
        """S_n in parts per billion."""
        s = CeilingSum()
        for ppb, count in self.upto(n):
            s.push(ppb, count)
        return s.total

    def ceiling(self, n: int) -> list[tuple[int, int, int]]:
        """(from, to, value) of the least falling sequence above the schedule up to n."""
        s, out, begin = CeilingSum(), [], 1
        for ppb, count in self.upto(n):
            s.push(ppb, count)
        for value, count in s.runs:
            out.append((begin, begin + count - 1, value))
            begin += count
        return out

    def running_average(self, n: int) -> Fraction:
        return Fraction(self.ceiling_sum(n), n * PPB)

    def guaranteed_threshold(self, n: int, largest: int) -> Fraction:
        """Above it the lattice has everything, if no large set has more than ``largest`` items."""
        return self.running_average(n) + Fraction(largest + 1, n)

    def guaranteed_threshold_for_size(self, n: int, size: int, mode: str = "exact", cascade: bool = False, block: int = 1, segments: int = 1) -> Fraction:
        """Above it the lattice has every set of that size; each mode has a price of its own, none with cascade."""
        extra = {"exact": size - 1, "block": (size - 1) * block, "segment": (size - 1) * block * segments}[mode]
        return self.running_average(n) + (Fraction(0) if cascade else Fraction(extra, n))

    def to_df(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame([list(r) for r in self.runs], SCHEMA)


def constant(sigma: float | Fraction) -> Schedule:
    return Schedule(((1, to_ppb(sigma)),))


def steps(pairs: list[tuple[int, float | Fraction]]) -> Schedule:
    return Schedule(tuple((i, to_ppb(s)) for i, s in pairs))


def attach(baskets: DataFrame, schedule: DataFrame) -> DataFrame:
    """``baskets`` with the threshold in force, by a range join with the run table, which is small by nature."""
    ends = schedule.withColumn("to_tx", F.coalesce(F.lead("from_tx").over(Window.orderBy("from_tx")), F.lit(2**62)))
    b, s = baskets.alias("b"), F.broadcast(ends).alias("s")
    return b.join(s, (F.col("b.tx_index") >= F.col("s.from_tx")) & (F.col("b.tx_index") < F.col("s.to_tx"))).select("b.*", "s.sigma_ppb")


def ceiling_df(schedule: DataFrame, n: int) -> DataFrame:
    """(from_tx, to_tx, sigma_ppb, ceil_ppb) of every run that begins within the first n transactions."""
    runs = schedule.where(F.col("from_tx") <= n)
    onward = Window.orderBy("from_tx").rowsBetween(Window.currentRow, Window.unboundedFollowing)
    to_tx = F.coalesce(F.lead("from_tx").over(Window.orderBy("from_tx")) - 1, F.lit(n))
    return runs.select("from_tx", to_tx.cast("bigint").alias("to_tx"), "sigma_ppb", F.max("sigma_ppb").over(onward).alias("ceil_ppb"))


def crossing_index(past_sum: int, past: int, supplied: int, goal: int, extra: int = 0) -> int:
    """The first n > ``past`` at which (past_sum + (n - past) * supplied + extra * PPB) / n is at most ``goal``; supplied must be below it."""
    if supplied >= goal:
        raise ValueError("the supplied threshold must be below the goal")
    need = past_sum - past * supplied + extra * PPB
    return max(past + 1, -(-need // (goal - supplied)))


@dataclass(frozen=True)
class SlackRun:
    from_tx: int
    user_ppb: int
    supplied_ppb: int


def slack_controller(user: Schedule, n: int, slack: Fraction = Fraction(9, 10), largest: int = 10, include_size_term: bool = True) -> list[SlackRun]:
    """The thresholds to supply to the first pass so that its guarantee gets down to the user's.

    From each change on, slack times the user's threshold is supplied until the guarantee
    is met, then the threshold itself, until the next change; once met it stays met.
    """
    extra = largest + 1 if include_size_term else 0
    out: list[SlackRun] = []
    ceiling = CeilingSum()
    starts = [r[0] for r in user.runs]
    for (begin, goal), end in zip(user.runs, [*starts[1:], n + 1], strict=True):
        if begin > n:
            break
        end = min(end, n + 1)
        past = begin - 1
        met = past > 0 and ceiling.total + extra * PPB <= goal * past
        if met:
            out.append(SlackRun(begin, goal, goal))
            ceiling.push(goal, end - begin)
            continue
        low = int(goal * slack)
        # Earlier thresholds below the one supplied now are lifted to it.
        now = CeilingSum()
        for value, count in ceiling.runs:
            now.push(max(value, low), count)
        at = crossing_index(now.total, past, low, goal, extra)
        out.append(SlackRun(begin, goal, low))
        ceiling.push(low, min(at, end - 1) - past)
        if at < end - 1:
            out.append(SlackRun(at + 1, goal, goal))
            ceiling.push(goal, end - 1 - at)
    return out


def prune_period(ppb: int) -> int:
    return max(math.ceil(Fraction(PPB, ppb)), 500)
