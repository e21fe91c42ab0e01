import random

import pyarrow as pa
import pytest

from tidemine.functions import columns
from tidemine.functions.kernel import LatticeState
from tidemine.functions.schedule import Schedule
from tidemine.operators.firstpass import states


def batches(rows, size):
    return [pa.RecordBatch.from_arrays([pa.array([list(r) for r in rows[k : k + size]], pa.list_(pa.string()))], ["items"]) for k in range(0, len(rows), size)]


@pytest.mark.parametrize("most", [60, 4_000_000])
def test_arrays_hold_the_lattice_of_the_steps(monkeypatch, most):
    monkeypatch.setattr(columns, "MOST_ROWS", most)
    rnd = random.Random(9)
    for case in range(60):
        items = "abcdefghijkl"[: rnd.randint(3, 12)]
        odds = [rnd.random() ** 2 for _ in items]
        rows = [tuple(x for x, p in zip(items, odds, strict=True) if rnd.random() < p)[:5] for _ in range(rnd.randint(1, 300))]
        starts = sorted({1, *(rnd.randint(2, 200) for _ in range(rnd.randint(0, 3)))})
        schedule = Schedule(tuple((b, rnd.choice([2, 20, 50, 100, 250, 600, 1000]) * 10**6) for b in starts))
        options = {"prune_every": rnd.choice([None, 1, 3, 20, 70]), "prune": rnd.choice(["period", "period", "never"]), "max_size": rnd.choice([None, None, 2])}
        at, every = (rnd.randint(1, 300), rnd.randint(1, 300)), rnd.choice([None, 7, 50])
        told = [(s.i, s.peak, s.allocated, {v: list(x) for v, *x in s.rows()}) for s in states(batches(rows, rnd.choice([1, 9, 500])), schedule, every, at, **options)]
        want, steps = [], LatticeState(schedule, **options)
        for t in rows:
            steps.step(t)
            if steps.i in at or (every and steps.i % every == 0) or steps.i == len(rows):
                want.append((steps.i, steps.peak, steps.allocated, {v: list(x) for v, x in steps.sets.items()}))
        assert told == want, case


def test_the_replay_of_batches_is_that_of_steps():
    from tidemine.functions.kernel import ReplayState

    rnd = random.Random(10)
    for _ in range(100):
        rows = [tuple(x for x in "abcdef" if rnd.random() < 0.5) for _ in range(rnd.randint(1, 80))]
        ppb, forward, size = rnd.choice([100, 200, 300]) * 10**6, rnd.random() < 0.5, rnd.choice([1, 7, 100])
        first = LatticeState(Schedule(((1, ppb),)), prune_every=rnd.choice([5, 500]))
        for t in rows:
            first.step(t)
        one, many = (ReplayState({v: list(x) for v, x in first.sets.items()}, len(rows), ppb, forward_prune=forward, schedule=first.schedule) for _ in range(2))
        for t in rows:
            if not one.finished:
                one.step(t)
        for k in range(0, len(rows), size):
            if not many.finished:
                many.steps(rows[k : k + size])
        assert {v: x[0] for v, x in one.sets.items()} == {v: x[0] for v, x in many.sets.items()}


def test_turnover_is_the_churn_of_the_lattices(spark):
    from tidemine.functions.schedule import constant
    from tidemine.operators import firstpass, measures

    rnd = random.Random(11)
    rows = spark.createDataFrame([(i, [x for x in "abcdefghij" if rnd.random() < 0.3]) for i in range(1, 238)], "tx_index bigint, items array<string>")
    want = measures.churn(firstpass.trace(rows, constant(0.05), snapshot_every=20, prune_every=20))
    got = firstpass.turnover(rows, constant(0.05), 20)
    assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    assert got.where("replaced > 0").count() > 1
