import random

import pytest

from tidemine.functions.schedule import constant
from tidemine.functions.storage import stored
from tidemine.operators import firstpass, relay
from tidemine.plans import miner


def sequence(rnd, n):
    """Items whose odds wander, so that sets come, go and stay at the threshold; one comes late, and there are empty transactions."""
    odds = {x: rnd.choice([0.9, 0.5, 0.32, 0.3, 0.28, 0.1, 0.01]) for x in "abcdefgh"}
    for i in range(1, n + 1):
        if i % 700 == 0:
            odds[rnd.choice("abcdefgh")] = rnd.choice([0.9, 0.5, 0.32, 0.3, 0.28, 0.1, 0.01])
        own = [x for x in "abcdefgh" if rnd.random() < odds[x]]
        yield i, [*own, "late"] if i > n // 2 and i % 3 else own, f"x{rnd.randint(1, 3 * n)}"


@pytest.mark.parametrize(("seed", "max_size"), [(1, None), (2, None), (3, 2)])
def test_parts_side_by_side_end_with_the_lattice_of_one_task(spark, seed, max_size):
    rnd = random.Random(seed)
    rows = [(i, sorted([*own, rare])) for i, own, rare in sequence(rnd, 8_321)]
    baskets = stored(spark.createDataFrame(rows, "tx_index bigint, items array<string>").repartition(3))
    one = firstpass.trace(baskets, constant(0.1), max_size=max_size).collect()
    lattice, peak, allocated, counted = relay.run_relay(baskets, constant(0.1), len(rows), max_size, 4)
    numbers = lambda own: {(r["itemset"], tuple(r["items"]), r["size"], r["seen"], r["entered_at"], r["missed_max"], r["n_tx"]) for r in own}
    assert numbers(lattice.collect()) == numbers(one)
    assert (peak, allocated) == (one[0]["itemsets_peak"], one[0]["itemsets_allocated"])
    assert counted >= len(rows)


def test_a_wrong_guess_is_found_and_its_part_runs_again(spark):
    rnd = random.Random(4)
    import pyarrow as pa

    rows = [own for _, own, _ in sequence(rnd, 6_000)]
    schedule, ends = constant(0.1), relay.part_ends(6_000, 500, 4)
    assert ends == [500, 2000, 3500, 5000, 6000]
    singles = lambda a: {x: sum(x in t for t in rows[:a]) for x in [*"abcdefgh", "late"]}

    def run(task, everything=False):
        _, start, begin, end, sets = task
        batch = pa.RecordBatch.from_arrays([pa.array(rows[start:end], pa.list_(pa.string()))], ["items"])
        return relay.run_part([batch], schedule, None, start, begin, end, None if everything else singles(start), sets)

    head = run((0, 0, 0, ends[0], {}), True)
    want = run((0, 0, 0, 6_000, {}), True)
    done, sets, again = relay.relay(ends, [0, *ends[:-1]], lambda s: {}, head, lambda tasks: [run(t) for t in tasks])
    assert sets == want.ended and again >= 3
    assert sum(p.allocated for p in (head, *done)) == want.allocated
    assert {i: k for p in (head, *done) for i, k in p.tops if i % 500 == 0} == {i: k for i, k in want.tops if i % 500 == 0}


def test_the_miner_takes_parts_and_counts_beside(spark, monkeypatch):
    rows = [(i, own) for i, own, _ in sequence(random.Random(5), 11_000)]
    baskets = stored(spark.createDataFrame(rows, "tx_index bigint, items array<string>").repartition(3))
    answer = lambda: {(r.itemset, r.support_count) for r in miner.mine(baskets, 0.1, "exact").frequent.collect()}
    monkeypatch.setattr(relay, "PART_PRUNES", 10**9)
    want = answer()
    monkeypatch.setattr(relay, "PART_PRUNES", 5)
    monkeypatch.setattr(miner, "REPLAYED", 1_000)
    taken, real = [], relay.run_relay
    monkeypatch.setattr(relay, "run_relay", lambda *given: taken.append(given[-1]) or real(*given))
    assert answer() == want and taken and taken[0] > 1


def test_a_set_far_above_the_threshold_may_be_guessed_wrong(spark):
    """Its numbers go on from the truth and nothing runs again; near the threshold they matter."""
    import pyarrow as pa

    rows = [[x for k, x in enumerate("abcd") if i % (k + 2)] for i in range(4_000)]
    schedule = constant(0.1)
    run = lambda start, end, singles, sets: relay.run_part([pa.RecordBatch.from_arrays([pa.array(rows[start:end], pa.list_(pa.string()))], ["items"])], schedule, None, start, start, end, singles, sets)
    head, want = run(0, 2_000, None, {}), run(0, 4_000, None, {})
    singles = {x: sum(x in t for t in rows[:2_000]) for x in "abcd"}
    assert ("a", "b") in head.ended
    for off, fits in ((-40, True), (25, True), (-head.ended["a", "b"][0] - head.ended["a", "b"][2] + 205, False)):
        seen, entered, missed = head.ended["a", "b"]
        part = run(2_000, 4_000, singles, head.ended | {("a", "b"): (seen + off, entered + 3, missed)})
        assert relay.right(part, head.ended) is fits
        if fits:
            assert relay.carried(part, 2_000, head.ended) == want.ended


def test_counts_before_bounds_are_those_of_each_transaction(spark):
    from tidemine.operators.counting import count_before, count_by_segment

    rnd = random.Random(6)
    rows = [(i, rnd.randint(0, 2), [x for x in "abcd" if rnd.random() < 0.5]) for i in range(1, 500)]
    rnd.shuffle(rows)
    baskets = spark.createDataFrame(rows, "tx_index bigint, segment int, items array<string>").repartition(3)
    sets = [("a",), ("a", "b"), ("a", "b", "c"), ("b", "d"), ("z",)]
    until = [[rnd.randint(0, 520) for _ in range(3)] for _ in sets]
    assert count_before(baskets, sets, until) == [sum(i < u[s] and {*v} <= {*own} for i, s, own in rows) for v, u in zip(sets, until, strict=True)]
    assert count_by_segment(baskets, sets, 3) == {v: [sum(s == k and {*v} <= {*own} for _, s, own in rows) for k in range(3)] for v in sets}


def test_the_sets_of_one_file_are_made_once_and_over_all_cores(spark):
    from pyspark.sql import functions as F

    from tidemine.operators import baskets

    made = spark.sparkContext.accumulator(0)

    @F.udf("array<string>")
    def words(text):
        made.add(1)
        return text.split()

    one = spark.createDataFrame([(i, f"b a w{i}") for i in range(40)], "id int, text string").coalesce(1)
    assert baskets.dealt(one).rdd.getNumPartitions() == spark.sparkContext.defaultParallelism
    rows = baskets.from_array(one.withColumn("tokens", words("text")), "tokens", ["id"], ["id"]).orderBy("tx_index").collect()
    assert [r["items"] for r in rows] == [["a", "b", f"w{i}"] for i in range(40)]
    assert made.value == 40
