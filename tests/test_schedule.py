import random
from fractions import Fraction

import pytest

from tidemine.functions import schedule as S


def naive_sum(values):
    return sum(max(values[j:]) for j in range(len(values)))


def test_ceiling_sum_matches_its_definition():
    rnd = random.Random(1)
    for _ in range(200):
        values = [rnd.randint(1, 9) for _ in range(rnd.randint(1, 20))]
        c = S.CeilingSum()
        for k, v in enumerate(values, 1):
            c.push(v)
            assert c.total == naive_sum(values[:k])


def test_runs_are_the_same_as_single_pushes():
    s = S.steps([(1, 0.3), (4, 0.9), (7, 0.5)])
    for n in range(1, 12):
        values = [s.at(i) for i in range(1, n + 1)]
        assert s.ceiling_sum(n) == naive_sum(values)
        spread = [v for b, e, v in s.ceiling(n) for _ in range(b, e + 1)]
        assert spread == [max(values[j:]) for j in range(n)]


def test_example_sums():
    s = S.steps([(1, 0.3), (2, 0.9), (3, 0.5)])
    assert [s.ceiling_sum(n) for n in (1, 2, 3)] == [300_000_000, 1_800_000_000, 2_300_000_000]


def test_thresholds_are_validated():
    for bad in (0, -1, 1.5):
        with pytest.raises(ValueError):
            S.constant(bad)


def test_crossing_indexes():
    assert S.crossing_index(0, 0, 6_750_000, 7_500_000, 11) == 14_667
    past = 9_999 * 12_500_000
    assert S.crossing_index(past, 9_999, 9_000_000, 10_000_000) == 34_997
    assert S.crossing_index(past, 9_999, 9_000_000, 10_000_000, 11) == 45_997


def test_slack_controller_latches():
    runs = S.slack_controller(S.constant(Fraction(3, 400)), 20_000)
    assert [(r.from_tx, r.supplied_ppb) for r in runs] == [(1, 6_750_000), (14_668, 7_500_000)]
    changing = S.steps([(1, Fraction(3, 400)), (5000, Fraction(1, 80)), (10000, Fraction(1, 100))])
    runs = S.slack_controller(changing, 60_000)
    assert [(r.from_tx, r.supplied_ppb) for r in runs] == [(1, 6_750_000), (5000, 12_500_000), (10000, 9_000_000), (45_998, 10_000_000)]


def test_guarantee_while_converging():
    s = S.constant(Fraction(27, 4000))
    assert float(s.guaranteed_threshold(4999, 10)) == pytest.approx(0.00675 + 11 / 4999)


def test_prune_period():
    assert S.prune_period(S.to_ppb(0.001)) == 1000
    assert S.prune_period(S.to_ppb(0.5)) == 500
