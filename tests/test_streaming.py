from tidemine.functions.kernel import BlockState
from tidemine.functions.schedule import to_ppb
from tidemine.functions.storage import shared_path
from tidemine.streaming import online


def test_batches_are_blocks_and_thresholds_are_logged(spark):
    control, state = shared_path(spark, "c"), shared_path(spark, "s")
    rows = [("a", "b"), ("a", "b", "c"), ("b", "c"), ("a", "c"), ("a", "b")] * 20
    first, second = rows[:60], rows[60:]
    online.set_threshold(spark, control, 0.2)
    online.process_batch(spark.createDataFrame([(list(r),) for r in first], "items array<string>"), 0, control, state, max_size=3)
    online.set_threshold(spark, control, 0.4)
    for _ in range(2):  # a batch that runs again overwrites its own result
        online.process_batch(spark.createDataFrame([(list(r),) for r in second], "items array<string>"), 1, control, state, max_size=3)
    schedule = online.latest_schedule(spark, state)
    assert schedule.runs == ((1, to_ppb(0.2)), (61, to_ppb(0.4)))
    want = BlockState(schedule, max_size=3)
    want.step(first)
    want.step(second)
    got = {tuple(r["items"]): [r.seen, r.entered_at, r.missed_max] for r in online.latest_lattice(spark, state).collect()}
    assert got == want.sets
    assert online.latest_rules(spark, state, 0.2, 0.1).count() > 0


def test_keyed_streams(spark):
    from datetime import datetime

    path = shared_path(spark, "k")
    data = spark.createDataFrame([(k, datetime(2024, 1, 1, 0, i), ["a", "b"]) for k in ("x", "y") for i in range(5)], "key string, tx_time timestamp, items array<string>")
    data.write.parquet(path)
    stream = online.keyed_first_pass(spark.readStream.schema(data.schema).parquet(path), "key", 0.3)
    rows = online.run_to_end(spark, stream, "keyed", shared_path(spark, "k2"), "update").collect()
    assert {(r.key, r.itemset, r.seen) for r in rows} >= {("x", "a", 5), ("y", "a|b", 4)}
