"""What the experiments measure: cost, recall, interval width, churn."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemine.functions.schedule import PPB, Schedule
from tidemine.operators.lattice import likely_large
from tidemine.plans.miner import Run


def scans(run: Run) -> float:
    return run.scans


def itemsets_allocated(run: Run) -> tuple[int, int]:
    """The most at once, and all together."""
    return run.itemsets_peak, run.itemsets_allocated


def memory_ratio(baseline: int, own: int) -> float:
    return baseline / own if own else float("inf")


def candidate_pairs(singles: int | Column) -> int | Column:
    """Pairs that the level-wise baseline allocates for so many large items."""
    return singles * (singles - 1) // 2 if isinstance(singles, int) else F.floor(singles * (singles - 1) / 2)


def recall_by_prefix(snapshots: DataFrame, frequent: DataFrame) -> DataFrame:
    """(at_tx, recall): share of the final large sets that each snapshot's lattice has."""
    total = frequent.agg(F.count("*").alias("total"))
    hits = snapshots.join(frequent.select("itemset"), "itemset", "left_semi").groupBy("at_tx").agg(F.count("*").alias("hits"))
    every = snapshots.select("at_tx").distinct()
    return every.join(hits, "at_tx", "left").join(F.broadcast(total)).select("at_tx", (F.coalesce("hits", F.lit(0)) / F.col("total")).alias("recall"))  # total is one row


def recall_filtered(snapshots: DataFrame, frequent: DataFrame, recent: float = 0.15) -> DataFrame:
    """(at_tx, recall, size_share) after sets that entered recently are left out."""
    kept = likely_large(snapshots, recent)
    sizes = snapshots.groupBy("at_tx").agg(F.count("*").alias("full"))
    left = kept.groupBy("at_tx").agg(F.count("*").alias("left"))
    share = sizes.join(left, "at_tx", "left").select("at_tx", (F.coalesce("left", F.lit(0)) / F.col("full")).alias("size_share"))
    return share.join(recall_by_prefix(kept, frequent), "at_tx", "left").select("at_tx", F.coalesce("recall", F.lit(0.0)).alias("recall"), "size_share")


def width(lattice: DataFrame, by: list[str] | None = None, exact: bool = True) -> DataFrame:
    """Mean and median of the intervals' width."""
    w = F.col("missed_max") / F.col("n_tx")
    median = F.percentile(w, F.lit(0.5)) if exact else F.percentile_approx(w, F.lit(0.5), F.lit(10_000))
    return lattice.groupBy(*(by or [])).agg(F.avg(w).alias("mean_width"), median.alias("median_width"))


def width_below(lattice: DataFrame, limit: float, by: list[str] | None = None) -> DataFrame:
    return lattice.groupBy(*(by or [])).agg(F.avg(F.when(F.col("missed_max") / F.col("n_tx") < limit, 1.0).otherwise(0.0)).alias("share_below"))


def churn(snapshots: DataFrame) -> DataFrame:
    """(at_tx, replaced, size, churn): sets of each snapshot that were not in the one before."""
    order = snapshots.select("at_tx").distinct().withColumn("before", F.lag("at_tx").over(Window.orderBy("at_tx")))  # one row per snapshot
    own = snapshots.select("at_tx", "itemset").join(F.broadcast(order.where("before is not null")), "at_tx")
    past = snapshots.select(F.col("at_tx").alias("before"), "itemset", F.lit(1).alias("was"))
    both = own.join(past, ["before", "itemset"], "left")
    return both.groupBy("at_tx").agg(F.sum(F.when(F.col("was").isNull(), 1).otherwise(0)).alias("replaced"), F.count("*").alias("size")).withColumn("churn", F.col("replaced") / F.col("size"))


def eventually_small(snapshots: DataFrame, frequent: DataFrame) -> DataFrame:
    """(at_tx, share_small): share of each snapshot's sets that are not large in the end."""
    rows = snapshots.join(frequent.select("itemset", F.lit(1).alias("large")), "itemset", "left")
    return rows.groupBy("at_tx").agg(F.avg(F.when(F.col("large").isNull(), 1.0).otherwise(0.0)).alias("share_small"))


def large_by_size(frequent: DataFrame) -> DataFrame:
    return frequent.groupBy("size").agg(F.count("*").alias("n_large"))


def guarantee_trajectory(schedule: Schedule, at: list[int], largest: int) -> list[tuple[int, float, float]]:
    """(n, running average of the ceiling, guaranteed threshold)."""
    return [(n, schedule.ceiling_sum(n) / (n * PPB), float(schedule.guaranteed_threshold(n, largest))) for n in at]


def violations(lattice: DataFrame, exact: DataFrame) -> DataFrame:
    """Sets whose true count, in ``exact`` (itemset, n_true), is outside their interval; none if all is well."""
    return lattice.join(exact, "itemset").where((F.col("n_true") < F.col("seen")) | (F.col("n_true") > F.col("seen") + F.col("missed_max")))


def sharpness(lattice: DataFrame, exact: DataFrame) -> DataFrame:
    """Share of sets whose upper bound is the truth."""
    return lattice.join(exact, "itemset").agg(F.avg(F.when(F.col("n_true") == F.col("seen") + F.col("missed_max"), 1.0).otherwise(0.0)).alias("share_sharp"))
