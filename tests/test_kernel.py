import itertools
import random

import pytest

from tidemine.functions.kernel import BlockState, LatticeState, ReplayState
from tidemine.functions.schedule import PPB, Schedule, constant, steps

EXAMPLE = [("a", "b"), ("a", "b", "c"), ("b", "c")]


def run(schedule, rows, **options):
    state = LatticeState(schedule, **options)
    for items in rows:
        state.step(items)
    return state


def numbers(state):
    return {"".join(v): (m, e, s) for v, s, e, m in state.rows()}


def test_worked_example():
    s = steps([(1, 0.3), (2, 0.9), (3, 0.5)])
    assert numbers(run(s, EXAMPLE[:1])) == {"a": (0, 1, 1), "b": (0, 1, 1)}
    assert numbers(run(s, EXAMPLE[:2])) == {"a": (0, 1, 2), "b": (0, 1, 2), "c": (0, 2, 1), "ab": (1, 2, 1)}
    assert numbers(run(s, EXAMPLE)) == {"a": (0, 1, 2), "b": (0, 1, 3), "c": (0, 2, 2), "ab": (1, 2, 1), "bc": (1, 3, 1)}


def test_worked_example_with_the_higher_threshold():
    state = run(steps([(1, 0.3), (2, 0.9), (3, 0.7)]), EXAMPLE, prune_every=1)
    assert set(numbers(state)) == {"a", "b", "c"}


def test_worked_example_with_cascade():
    state = run(steps([(1, 0.3), (2, 0.9), (3, 0.5)]), EXAMPLE, cascade=True)
    assert numbers(state)["ab"] == (0, 1, 2)


@pytest.mark.parametrize(("sigma", "result"), [(0.5, {"a": 2, "b": 3, "c": 2, "ab": 2, "bc": 2}), (0.7, {"b": 3})])
@pytest.mark.parametrize("early", [True, False])
def test_second_pass_of_the_example(sigma, result, early):
    state = run(steps([(1, 0.3), (2, 0.9), (3, 0.5)]), EXAMPLE)
    replay = ReplayState({v: [s, e, m] for v, s, e, m in state.rows()}, 3, int(sigma * PPB), early_exact=early)
    for items in EXAMPLE:
        if not replay.finished:
            replay.step(items)
    assert {"".join(v): s[0] for v, s in replay.sets.items()} == result


def test_counting_after_the_entry_would_count_twice():
    """The rescan counts before a set's entry; what comes after it is in its number already."""
    state = run(steps([(1, 0.3), (2, 0.9), (3, 0.5)]), EXAMPLE)
    seen, entered, _ = state.sets[("a", "b")]
    later = sum(i > entered and {"a", "b"} <= set(t) for i, t in enumerate(EXAMPLE, 1))
    earlier = sum(i < entered and {"a", "b"} <= set(t) for i, t in enumerate(EXAMPLE, 1))
    assert seen + earlier == 2 and seen + later != 2


def random_case(rnd):
    items = "abcdefg"[: rnd.randint(3, 6)]
    rows = [tuple(sorted(rnd.sample(items, rnd.randint(0, len(items))))) for _ in range(rnd.randint(0, 40))]
    starts = sorted({1, *(rnd.randint(1, 40) for _ in range(2))})
    return items, rows, Schedule(tuple((b, rnd.choice([50, 100, 250, 400, 600, 900, 1000]) * 10**6) for b in starts))


def occurrences(rows, v):
    return sum(set(v) <= set(t) for t in rows)


@pytest.mark.parametrize("cascade", [False, True])
def test_intervals_closure_and_guarantee_at_every_prefix(cascade):
    rnd = random.Random(5)
    for _ in range(60):
        items, rows, schedule = random_case(rnd)
        state = LatticeState(schedule, cascade=cascade, prune_every=rnd.choice([1, 3, 500]))
        for i, t in enumerate(rows, 1):
            state.step(t)
            for v, seen, _, missed in state.rows():
                assert seen <= occurrences(rows[:i], v) <= seen + missed
                assert all(w in state.sets for k in range(1, len(v)) for w in itertools.combinations(v, k))
            total = schedule.ceiling_sum(i)
            for k in range(1, len(items) + 1):
                for v in itertools.combinations(items, k):
                    n = occurrences(rows[:i], v)
                    if n and n * PPB > total + (0 if cascade else (k - 1) * PPB):
                        assert v in state.sets


@pytest.mark.parametrize("cascade", [False, True])
def test_blocks_keep_the_same_promises(cascade):
    rnd = random.Random(6)
    for _ in range(60):
        items, rows, schedule = random_case(rnd)
        if len(schedule.runs) > 1:
            schedule = Schedule(schedule.runs[:1])
        size = rnd.randint(1, 10)
        state = BlockState(schedule, cascade)
        for begin in range(0, len(rows), size):
            state.step(rows[begin : begin + size])
            upto = rows[: begin + size]
            for v, seen, _, missed in state.rows():
                assert seen <= occurrences(upto, v) <= seen + missed
            total = schedule.ceiling_sum(len(upto))
            for k in range(1, len(items) + 1):
                for v in itertools.combinations(items, k):
                    n = occurrences(upto, v)
                    if n and n * PPB > total + (0 if cascade else (k - 1) * size * PPB):
                        assert v in state.sets


def test_blocks_of_one_are_the_exact_mode():
    rnd = random.Random(7)
    for _ in range(40):
        _, rows, schedule = random_case(rnd)
        rows = [r for r in rows if r]
        exact, block = LatticeState(schedule, prune_every=1), BlockState(schedule, cascade=False)
        for t in rows:
            exact.step(t)
            block.step([t])
        assert exact.sets == block.sets


@pytest.mark.parametrize("forward", [False, True])
def test_second_pass_is_exact(forward):
    rnd = random.Random(8)
    for _ in range(60):
        items, rows, schedule = random_case(rnd)
        if not rows:
            continue
        n, ppb = len(rows), schedule.at(len(rows))
        state = run(schedule, rows)
        replay = ReplayState({v: [s, e, m] for v, s, e, m in state.rows()}, n, ppb, forward_prune=forward)
        for t in rows:
            if not replay.finished:
                replay.step(t)
        got = {v: s[0] for v, s in replay.sets.items() if s[0] * PPB >= ppb * n}
        want = {v: occurrences(rows, v) for v in state.sets if occurrences(rows, v) * PPB >= ppb * n}
        assert got == want


def test_max_size_and_custom_prune():
    rows = [("a", "b", "c")] * 10
    assert max(len(v) for v in run(constant(0.5), rows, max_size=2).sets) == 2
    state = run(constant(0.5), rows, prune=lambda s: [v for v in s.sets if len(v) == 2 and "a" in v])
    assert {v for v in state.sets if len(v) > 1} <= {("b", "c")}
