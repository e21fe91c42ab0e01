import pytest

from tidemine.baselines import miners
from tidemine.operators import baskets as B
from tidemine.operators import firstpass, lattice, measures, rules
from tidemine.plans.miner import mine, report
from tidemine.sources.workloads import WORKLOADS
from tidemine.functions.schedule import constant
from tidemine.functions.storage import stored


def answer(df):
    return {(r.itemset, r.support_count) for r in df.collect()}


@pytest.fixture(scope="module")
def w6(spark, sf):
    return stored(WORKLOADS["w6"](spark, sf))


def test_all_miners_agree(w6):
    s = 0.05
    want = answer(miners.levelwise(w6, s).frequent)
    n = w6.count()
    brute = {(r.itemset, r.n_true) for r in miners.bruteforce(w6, 5).collect() if r.n_true >= miners.least_count(s, n)}
    assert want == brute
    assert answer(miners.interleaved(w6, s).frequent) == want
    assert answer(miners.builtin_tree(w6, s).frequent) == want
    for mode in ("exact", "block", "segment"):
        run = mine(w6, s, mode, segments=2, waves=2)
        assert answer(run.frequent) == want
        assert 1 <= run.scans <= 2
        assert report(run).first().n == n


def test_lattice_is_closed_covers_and_bounds_the_truth(w6):
    truth = miners.bruteforce(w6, 5)
    for mode in ("exact", "block", "segment"):
        first = firstpass.run(w6, 0.05, mode, segments=2)
        v = stored(first.lattice)
        assert lattice.is_closed(v)
        assert measures.violations(v, truth).count() == 0
        assert lattice.covers(v, miners.levelwise(w6, 0.06).frequent)


def test_rules_with_bounds_hold_the_exact_rules(w6):
    exact = {(r.antecedent, r.consequent): r.confidence for r in rules.from_frequent(mine(w6, 0.05).frequent, 0.0).collect()}
    v = firstpass.run(w6, 0.05, "exact").lattice
    found = {(r.antecedent, r.consequent): r for r in rules.from_lattice(v, 0.05, 0.0).collect()}
    for k, c in exact.items():
        assert found[k].confidence_lo - 1e-12 <= c <= found[k].confidence_hi + 1e-12


def test_dense_index_and_edges(spark):
    df = spark.createDataFrame([(i % 7, i, "x" if i % 3 else None) for i in range(100)], "g int, k int, item string")
    rows = B.dense_index(df, ["g", "k"]).orderBy("tx_index").collect()
    assert [r.tx_index for r in rows] == list(range(1, 101))
    assert [(r.g, r.k) for r in rows] == sorted((r.g, r.k) for r in rows)
    sets = B.from_rows(df, ["k"], "item", ["k"])
    assert sets.count() == sum(i % 3 > 0 for i in range(100))
    assert B.from_rows(df, ["k"], "item", ["k"], keep_empty=True).count() == 100


def test_empty_input(spark):
    empty = spark.createDataFrame([], "tx_index bigint, items array<string>")
    for mode in ("exact", "block"):
        assert mine(empty, 0.1, mode).frequent.count() == 0
    assert miners.levelwise(empty, 0.1).frequent.count() == 0


def test_too_short_blocks_are_refused(w6):
    with pytest.raises(ValueError):
        firstpass.run(w6, 0.05, "block", block_size=10)


def test_snapshots(w6):
    rows = stored(firstpass.trace(w6, constant(0.05), snapshot_every=100))
    big = mine(w6, 0.05).frequent
    recall = [r.recall for r in measures.recall_by_prefix(rows, big).orderBy("at_tx").collect()]
    assert recall[-1] == 1.0
    assert measures.churn(rows).count() == len(recall) - 1
    assert 0 <= measures.width(rows).first().mean_width < 1


def test_blocks_grow_with_the_sequence():
    from tidemine.operators.firstpass import default_block

    sizes = [default_block(1_000, n) for n in (0, 15_000, 150_000, 500_000, 10**10)]
    assert sizes == [10_000, 10_000, 37_500, 50_000, 625_000_000]
    assert default_block(70_000, 150_000) == 70_000


def test_a_block_of_one_file_is_dealt_over_the_cores(spark, monkeypatch):
    one = spark.range(1, 20_001, 1, 1).selectExpr("id as tx_index", "array('a', case when id % 2 = 0 then 'b' else 'c' end) as items")
    met, real = [], firstpass.block_counts
    monkeypatch.setattr(firstpass, "block_counts", lambda rows, *more: (met.append((rows.rdd.getNumPartitions(), rows.count())), real(rows, *more))[1])
    state, _ = firstpass.run_blocks(one, constant(0.1), 20_000, 10_000)
    assert met == [(min(2, spark.sparkContext.defaultParallelism), 10_000)] * 2
    assert {v: numbers[0] for v, *numbers in state.rows()} == {("a",): 20_000, ("b",): 10_000, ("c",): 10_000, ("a", "b"): 10_000, ("a", "c"): 10_000}


def test_interleaved_with_pairs_beyond_a_list_is_interleaved(spark, monkeypatch):
    """Items come to look large at different blocks, and there are large triples: counts, scans and allocations are those of listed pairs."""
    import random

    rnd = random.Random(8)
    rows = [(i, sorted({f"x{rnd.randint(0, 30)}" for _ in range(6)} | ({"a", "b", "c", "d"} if i % 4 == 0 or i > 700 else set()))) for i in range(1, 1_001)]
    baskets = stored(spark.createDataFrame(rows, "tx_index bigint, items array<string>").repartition(3))
    told = lambda m: (answer(m.frequent), m.scans, m.itemsets_allocated)
    want = told(miners.interleaved(baskets, 0.15))
    assert want[0] == answer(miners.levelwise(baskets, 0.15).frequent) and any(v.count("|") == 3 for v, _ in want[0])
    monkeypatch.setattr(miners, "LISTED_PAIRS", 100)
    assert told(miners.interleaved(baskets, 0.15)) == want


def test_the_comparison_has_every_miner_at_every_threshold(spark, sf, monkeypatch):
    from types import SimpleNamespace

    from tidemine.plans import miner
    from tidemine.queries import queries

    told = SimpleNamespace(scans=1.0, counted=1.0, itemsets_peak=1, itemsets_allocated=1)
    monkeypatch.setattr(miner, "mine", lambda baskets, s, mode: told)
    for name in ("levelwise", "interleaved"):
        monkeypatch.setattr(miners, name, lambda baskets, s: told)
    of = {}
    for r in queries()["comparison"](spark, sf).collect():
        of.setdefault((r.workload, r.threshold), set()).add(r.miner)
    assert len(of) == 5 and all(own == {"exact", "block", "segment", "level-wise", "interleaved"} for own in of.values())
