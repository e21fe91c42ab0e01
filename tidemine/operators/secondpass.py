"""The second pass: exact supports for the sets that may be large."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from fractions import Fraction

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tidemine.functions.kernel import Itemset, ReplayState, maximal_subsets
from tidemine.functions.schedule import PPB, Schedule, to_ppb
from tidemine.functions.storage import stored
from tidemine.operators.counting import BROADCAST_SETS, count_before
from tidemine.operators.firstpass import _guard, in_order
from tidemine.operators.lattice import SEPARATOR, potentially_large

FREQUENT_SCHEMA = "itemset string, size int, support_count bigint, support double"


@dataclass(frozen=True)
class SecondPass:
    """The large sets with exact supports, and how many transactions were read again."""

    frequent: DataFrame
    transactions_read: int


def drop_trivially_small(lattice: DataFrame, threshold: float | Fraction) -> DataFrame:
    """Without the sets whose upper bound is below the threshold, single items included."""
    return potentially_large(lattice, threshold)


def stop_index(lattice: DataFrame, early_exact: bool = True) -> int:
    """The last transaction that has to be read again; 0 if none. With ``early_exact`` sets of which nothing was missed need none."""
    own = lattice.where("missed_max > 0") if early_exact else lattice
    last = own.agg(F.max("entered_at")).first()[0] or 0
    return max(0, last - 1) if early_exact else last


def _frequent(rows: list[tuple[Itemset, int]], n: int, spark) -> DataFrame:
    return spark.createDataFrame([(SEPARATOR.join(v), len(v), c, c / n) for v, c in rows], FREQUENT_SCHEMA)


def replay(lattice: DataFrame, baskets: DataFrame, threshold: float | Fraction, early_exact: bool = True, forward_prune: bool = False, schedule: Schedule | None = None) -> SecondPass:
    """Exact mode: the beginning of the sequence again in order, until every set is settled; sets are dropped after each batch.

    With ``forward_prune`` a set goes as soon as what may follow before its entry can't make it large: no more than
    the transactions that are left, and, given the ``schedule`` of the first pass, no more in all than a set that was not in the lattice can have had.
    """
    spark, ppb = lattice.sparkSession, to_ppb(threshold)
    left = drop_trivially_small(lattice, threshold)
    stop = stop_index(left, early_exact) + (1 if early_exact else 0)
    sets = {tuple(r["items"]): [r["seen"], r["entered_at"], r["missed_max"], r["n_tx"]] for r in left.toLocalIterator()}
    if not sets:
        return SecondPass(spark.createDataFrame([], FREQUENT_SCHEMA), 0)
    n = next(iter(sets.values()))[3]
    shared = spark.sparkContext.broadcast({v: s[:3] for v, s in sets.items()})

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        state = ReplayState({v: list(s) for v, s in shared.value.items()}, n, ppb, early_exact, forward_prune, schedule)
        for b in batches:
            if state.finished:
                break
            state.steps(b["items"].to_pylist())
        rows = sorted((v, s[0]) for v, s in state.sets.items())
        yield pa.RecordBatch.from_arrays([pa.array([SEPARATOR.join(v) for v, _ in rows], pa.string()), pa.array([len(v) for v, _ in rows], pa.int32()), pa.array([c for _, c in rows], pa.int64()), pa.array([c / n for _, c in rows], pa.float64())], ["itemset", "size", "support_count", "support"])

    return SecondPass(stored(in_order(baskets.where(F.col("tx_index") <= stop)).mapInArrow(kernel, FREQUENT_SCHEMA)), min(stop, n))


def _settled(state: dict[Itemset, list[int]], open_: set[Itemset], enough: int) -> None:
    """Caps open sets by their exact subsets, and drops what has become small with its supersets."""
    for v in sorted(open_, key=len):
        cap = min((sum(state[w][:2]) for w in maximal_subsets(v) if w in state), default=None)
        if cap is not None and sum(state[v][:2]) > cap:
            state[v][1] = cap - state[v][0]
    gone = {v for v, s in state.items() if (s[0] + s[1]) * PPB < enough}
    for v in sorted(state, key=len):
        if v in gone or (len(v) > 1 and any(w not in state or w in gone for w in maximal_subsets(v))):
            gone.add(v)
    for v in gone:
        state.pop(v)
        open_.discard(v)


def distributed(lattice: DataFrame, baskets: DataFrame, threshold: float | Fraction, waves: int = 1, local: DataFrame | None = None, segments: int = 1, forward_prune: bool = False) -> SecondPass:
    """The same supports, counted in parallel over ranges of transactions, with drops between them.

    With ``forward_prune`` no more is taken to be missing than the transactions that are left before a set's entry.

    With ``local``, the lattices of segments, each set is counted in every segment up to its entry there, and in all of a
    segment that does not have it.
    """
    from tidemine.operators.baskets import segment as with_segment
    from tidemine.operators.firstpass import segment_starts

    spark, ppb = lattice.sparkSession, to_ppb(threshold)
    rows = list(drop_trivially_small(lattice, threshold).toLocalIterator())
    _guard(len(rows))
    if not rows:
        return SecondPass(spark.createDataFrame([], FREQUENT_SCHEMA), 0)
    n = rows[0]["n_tx"]
    state = {tuple(r["items"]): [r["seen"], r["missed_max"]] for r in rows}
    entered = {tuple(r["items"]): [r["entered_at"]] for r in rows}
    open_ = {v for v, s in state.items() if s[1] > 0}
    read = 0
    if local is None:
        table, starts = baskets.withColumn("segment", F.lit(0)), [1, n + 1]
    else:
        table, starts = with_segment(baskets, n, segments), segment_starts(n, segments)
        entered = {v: [starts[s + 1] for s in range(segments)] for v in open_}
        for r in local.join(spark.createDataFrame([(SEPARATOR.join(v),) for v in open_], "itemset string"), "itemset", "left_semi").toLocalIterator() if len(open_) <= BROADCAST_SETS and open_ else local.toLocalIterator() if open_ else ():
            if (v := tuple(r["items"])) in open_:
                entered[v][r["segment"]] = r["entered_at"]
    stop = max((max(entered[v]) for v in open_), default=1)
    edges = sorted({1 + (stop - 1) * w // waves for w in range(waves + 1)})
    for begin, end in zip(edges, edges[1:], strict=False):
        own = sorted(open_)
        if not own:
            break
        part = table.where(F.col("tx_index").between(begin, end - 1))
        read += (end - begin) * -(-len(own) // max(1, BROADCAST_SETS // len(starts)))
        for v, c in zip(own, count_before(part, own, [entered[v] for v in own]), strict=True):
            state[v][0] += c
            state[v][1] = max(0, state[v][1] - c)
            if max(entered[v]) <= end:
                state[v][1] = 0
                open_.discard(v)
            elif forward_prune:
                state[v][1] = min(state[v][1], sum(max(0, u - max(end, b)) for u, b in zip(entered[v], starts, strict=False)))
        _settled(state, open_, ppb * n)
    _settled(state, open_, ppb * n)
    return SecondPass(_frequent(sorted((v, s[0]) for v, s in state.items()), n, spark), read)
