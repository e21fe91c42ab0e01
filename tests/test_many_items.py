from tidemine.functions.kernel import MaskWalk
from tidemine.operators import firstpass
from tidemine.plans.miner import mine


def test_only_items_asked_for_have_masks():
    walk = MaskWalk([(f"rare{i}", "a", "b") if i % 3 else (f"rare{i}", "b") for i in range(1000)])
    assert walk.mask(("a", "b")).bit_count() == 666
    assert set(walk.items) == {"a", "b"}


def test_items_too_rare_for_any_block_stay_with_the_executors(spark, monkeypatch):
    rows = [(i, sorted([f"rare{i // 2}", "b", *(["a"] if i % 3 else []), *(["late"] if i > 300 else [])])) for i in range(1, 401)]
    baskets = spark.createDataFrame(rows, "tx_index bigint, items array<string>")
    every = mine(baskets, 0.2, "block", block_size=100)
    told = []
    monkeypatch.setattr(firstpass, "DRIVER_ITEMS", 20)
    few = mine(baskets, 0.2, "block", block_size=100, on_block=lambda state: told.append(len(state.sets)))
    answers = [sorted((r.itemset, r.support_count) for r in x.frequent.collect()) for x in (every, few)]
    lattices = [sorted((r.itemset, r.seen, r.entered_at, r.missed_max) for r in x.lattice.collect()) for x in (every, few)]
    assert answers[0] == answers[1] and lattices[0] == lattices[1] and len(lattices[0]) > 200
    assert (every.itemsets_peak, every.itemsets_allocated) == (few.itemsets_peak, few.itemsets_allocated)
    assert min(told) < 20 and told[-1] < 20 and few.scans > every.scans


def test_a_stream_s_answer_is_not_in_memory_of_the_driver(spark, sf):
    from tidemine.queries import queries

    df = queries()["stream_windows_session"](spark, sf)
    assert df.inputFiles() and all(f.endswith(".parquet") for f in df.inputFiles())
