"""Mining a stream: windows become transactions, micro-batches become blocks of the first pass.

The lattice after each micro-batch is written under its batch number, so a batch that is run again
overwrites its own result. The threshold may be changed at any time through a control folder;
it takes effect at the next block and is logged for its batch before anything is counted, so that a batch that is run again takes the threshold of its first run.
"""

from __future__ import annotations

import json
import time
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from tidemine.functions.kernel import BlockState, LatticeState
from tidemine.functions.schedule import CeilingSum, Schedule, to_ppb
from tidemine.operators import rules
from tidemine.operators.firstpass import block_counts, least_block
from tidemine.operators.lattice import SCHEMA, SEPARATOR

CONTROL_SCHEMA = "at double, sigma_ppb bigint"
STATE_SCHEMA = SCHEMA + ", batch_id bigint"
#: Items of a transaction whose power set may enter at once.
SAFE_ITEMS = 12
#: Batches whose lattices are kept.
KEPT_BATCHES = 10
META_SCHEMA = "batch_id bigint, n_tx bigint, sigma_ppb bigint, runs string, schedule string, peak bigint"


def sessions(events: DataFrame, user_col: str, time_col: str, item_col: str, window: str = "1 day", watermark: str = "1 hour", slide: str | None = None, gap: str | None = None) -> DataFrame:
    """A transaction (tx_time, tx_id, items) for each user's window, or session if ``gap`` is given, once it is closed.

    Events later than the watermark are dropped by then; Spark counts them.
    """
    over = F.session_window(time_col, gap) if gap else F.window(time_col, window, slide) if slide else F.window(time_col, window)
    sets = events.withWatermark(time_col, watermark).groupBy(over.alias("w"), F.col(user_col).alias("user")).agg(F.array_sort(F.collect_set(F.col(item_col).cast("string"))).alias("items"))
    return sets.select(F.col("w.start").alias("tx_time"), F.concat_ws("-", F.col("user").cast("string"), F.date_format("w.start", "yyyy-MM-dd HH:mm:ss")).alias("tx_id"), "items")


def set_threshold(spark: SparkSession, control_dir: str, sigma: float) -> None:
    """Appends a threshold; the newest one is in force from the next block on."""
    spark.createDataFrame([(time.time(), to_ppb(sigma))], CONTROL_SCHEMA).coalesce(1).write.mode("append").parquet(control_dir)


def threshold(spark: SparkSession, control_dir: str) -> int:
    return spark.read.schema(CONTROL_SCHEMA).parquet(control_dir).agg(F.max_by("sigma_ppb", "at")).first()[0]


def _batch_dir(state_dir: str, name: str) -> str:
    return f"{state_dir}/{name}"


def _before(spark: SparkSession, state_dir: str, batch_id: int):
    """What the newest batch before ``batch_id`` left, or None."""
    from pyspark.errors import AnalysisException

    try:
        rows = spark.read.schema(META_SCHEMA).parquet(_batch_dir(state_dir, "meta")).where(F.col("batch_id") < batch_id).orderBy(F.desc("batch_id")).limit(1).collect()
    except AnalysisException as e:
        if "PATH_NOT_FOUND" in str(e):
            return None
        raise
    return rows[0] if rows else None


def _threshold_of(spark: SparkSession, control_dir: str, state_dir: str, batch_id: int) -> int:
    """The threshold of a batch: the newest when it first ran, logged before anything else, so that a batch that is run again takes the same."""
    log = _batch_dir(state_dir, f"log/{batch_id}")
    path = spark._jvm.org.apache.hadoop.fs.Path(f"{log}/_SUCCESS")
    if not path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).exists(path):
        spark.createDataFrame([(threshold(spark, control_dir),)], "sigma_ppb bigint").coalesce(1).write.mode("overwrite").parquet(log)
    return spark.read.schema("sigma_ppb bigint").parquet(log).first()[0]


def _forget(spark: SparkSession, state_dir: str, batch_id: int) -> None:
    """Deletes the lattice of a batch that no run can need again; what it took stays in the log."""
    path = spark._jvm.org.apache.hadoop.fs.Path(_batch_dir(state_dir, f"lattice/batch_id={batch_id}"))
    path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


def late_rows(query: StreamingQuery) -> int:
    """Events that came after the watermark had passed them and were dropped, over the batches that the query remembers."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)


def _overwrite(df: DataFrame, path: str) -> None:
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("batch_id").parquet(path)


def process_batch(baskets: DataFrame, batch_id: int, control_dir: str, state_dir: str, max_size: int | None = None, cascade: bool = True) -> None:
    """One micro-batch (items, tx_id and an order in ``tx_time``) as a block of the first pass."""
    spark = baskets.sparkSession
    rows = baskets.select("items").withColumn("tx_index", F.monotonically_increasing_id()).persist()
    n, longest = rows.agg(F.count("*"), F.max(F.size("items"))).first()
    if n:
        last = _before(spark, state_dir, batch_id)
        ppb = _threshold_of(spark, control_dir, state_dir, batch_id)
        start = last["n_tx"] if last else 0
        if cascade and max_size is None and longest > SAFE_ITEMS and start + n < least_block(ppb):
            raise ValueError(f"with cascade the first {least_block(ppb)} transactions must come in one batch, or max_size must be set: a transaction has {longest} items")
        runs = json.loads(last["schedule"]) if last else []
        if not runs or runs[-1][1] != ppb:
            runs.append([start + 1, ppb])
        past = CeilingSum()
        for value, count in json.loads(last["runs"]) if last else []:
            past.push(value, count)
        state = BlockState(Schedule(tuple((b, p) for b, p in runs)), cascade, max_size, past=past)
        state.i = state.longest = start  # no block was longer than all that came
        if last:
            held = spark.read.schema(STATE_SCHEMA).parquet(_batch_dir(state_dir, "lattice")).where(F.col("batch_id") == last["batch_id"])
            state.sets = {tuple(r["items"]): [r["seen"], r["entered_at"], r["missed_max"]] for r in held.toLocalIterator()}
            state.peak = last["peak"]
        state.advance(n, *block_counts(rows, n, []))
        lattice = [(SEPARATOR.join(v), list(v), len(v), s, e, m, state.i, batch_id) for v, s, e, m in state.rows()]
        _overwrite(spark.createDataFrame(lattice, STATE_SCHEMA), _batch_dir(state_dir, "lattice"))
        meta = [(batch_id, state.i, ppb, json.dumps(state.past.runs), json.dumps(runs), state.peak)]
        _overwrite(spark.createDataFrame(meta, META_SCHEMA), _batch_dir(state_dir, "meta"))
        _forget(spark, state_dir, batch_id - KEPT_BATCHES)
    rows.unpersist()


def first_pass(stream: DataFrame, control_dir: str, state_dir: str, checkpoint: str, max_size: int | None = None, cascade: bool = True, available_now: bool = True) -> StreamingQuery:
    """Runs the first pass on a stream of transactions."""
    writer = stream.writeStream.foreachBatch(lambda df, batch_id: process_batch(df, batch_id, control_dir, state_dir, max_size, cascade)).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def latest_lattice(spark: SparkSession, state_dir: str) -> DataFrame:
    last = _before(spark, state_dir, 2**62)
    rows = spark.read.schema(STATE_SCHEMA).parquet(_batch_dir(state_dir, "lattice"))
    return rows.where(F.col("batch_id") == (last["batch_id"] if last else -1)).drop("batch_id")


def latest_schedule(spark: SparkSession, state_dir: str) -> Schedule:
    """The thresholds as they came into force."""
    return Schedule(tuple((b, p) for b, p in json.loads(_before(spark, state_dir, 2**62)["schedule"])))


def latest_rules(spark: SparkSession, state_dir: str, min_support: float, min_confidence: float, recent: float | None = None) -> DataFrame:
    """Rules with bounds from the newest lattice: what a user sees while the stream goes on."""
    return rules.from_lattice(latest_lattice(spark, state_dir), min_support, min_confidence, recent)


def finish(spark: SparkSession, state_dir: str, stored_baskets: DataFrame, sigma: float):
    """Exact supports, if the stream's transactions were stored too (tx_index in the order they came)."""
    from tidemine.operators.secondpass import distributed

    return distributed(latest_lattice(spark, state_dir), stored_baskets, sigma)


def keyed_first_pass(stream: DataFrame, key_col: str, sigma: float, max_size: int | None = None) -> DataFrame:
    """One exact lattice per key (rows: key, ``items`` and an order ``tx_time``), updated with every micro-batch; each key's own lattice is its state."""
    schedule = Schedule(((1, to_ppb(sigma)),))

    def update(key, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        own = LatticeState(schedule, max_size=max_size)
        if state.exists:
            i, runs, sets = state.get
            own.i = i
            for value, count in json.loads(runs):
                own.past.push(value, count)
            for v, numbers in json.loads(sets):
                own.sets[tuple(v)] = numbers
                if len(v) > 1:
                    own.extensions.setdefault(tuple(v[:-1]), set()).add(v[-1])
        for items in pd.concat(list(frames)).sort_values("tx_time", kind="stable")["items"]:
            own.step(sorted(items))
        state.update((own.i, json.dumps(own.past.runs), json.dumps([[list(v), n] for v, n in own.sets.items()])))
        rows = [(str(key[0]), SEPARATOR.join(v), s, e, m, own.i) for v, s, e, m in own.rows()]
        yield pd.DataFrame(rows, columns=["key", "itemset", "seen", "entered_at", "missed_max", "n_tx"])

    return stream.groupBy(key_col).applyInPandasWithState(update, "key string, itemset string, seen bigint, entered_at bigint, missed_max bigint, n_tx bigint", "i bigint, runs string, sets string", "update", "NoTimeout")


def run_to_end(spark: SparkSession, df: DataFrame, name: str, checkpoint: str, mode: str = "append", on_start: Callable[[StreamingQuery], None] | None = None) -> DataFrame:
    """Everything a stream has now, through an in-memory table; for tests and small results."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    if on_start:
        on_start(q)
    q.awaitTermination()
    return spark.table(name)


def complete_to_files(spark: SparkSession, df: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """All rows of a stream's aggregate over everything it has now, written by the executors; nothing of it is on the driver."""
    last: list[int] = []

    def write(rows: DataFrame, batch_id: int) -> None:
        rows.write.mode("overwrite").parquet(f"{path}/{batch_id}")
        last.append(batch_id)

    df.writeStream.foreachBatch(write).outputMode("complete").option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{path}/{last[-1]}") if last else spark.createDataFrame([], df.schema)
