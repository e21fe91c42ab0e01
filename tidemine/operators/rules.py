"""Association rules, from exact supports or from a lattice that is still being built."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidemine.operators.lattice import SEPARATOR, likely_large


def splits(sets: DataFrame) -> DataFrame:
    """``sets`` (itemset, ...) once for each way to part the items into two sides, both non-empty: antecedent and consequent."""
    own = sets.withColumn("_items", F.split("itemset", f"\\{SEPARATOR}")).where(F.size("_items") > 1)
    own = own.withColumn("_m", F.explode(F.sequence(F.lit(1), F.expr("cast(shiftleft(1, size(_items)) as int) - 2"))))
    side = "array_join(filter(_items, (x, j) -> (shiftright(_m, j) & 1) = {}), '" + SEPARATOR + "')"
    return own.withColumn("antecedent", F.expr(side.format(1))).withColumn("consequent", F.expr(side.format(0))).drop("_items", "_m")


def from_frequent(frequent: DataFrame, min_confidence: float) -> DataFrame:
    """All rules whose confidence reaches ``min_confidence``. Every subset of a large set is large, so each antecedent's support is there."""
    whole = splits(frequent.select("itemset", F.col("support_count").alias("n_both"), "support"))
    sides = frequent.select(F.col("itemset").alias("antecedent"), F.col("support_count").alias("n_antecedent"))
    rules = whole.join(sides, "antecedent").withColumn("confidence", F.col("n_both") / F.col("n_antecedent"))
    return rules.where(F.col("confidence") >= min_confidence).select("antecedent", "consequent", F.col("n_both").alias("support_count"), "support", "confidence")


def from_lattice(lattice: DataFrame, min_support: float, min_confidence: float, recent: float | None = None) -> DataFrame:
    """Rules with bounds on support and confidence while the scan goes on.

    status: certain if both lower bounds pass, possible if both upper bounds do; others are left out. With
    ``recent`` sets that entered in that last part of what was read make no rules.
    """
    own = likely_large(lattice, recent) if recent is not None else lattice
    n = F.col("n_tx")
    own = own.select("itemset", F.col("seen").alias("lo"), (F.col("seen") + F.col("missed_max")).alias("hi"), n)
    whole = splits(own)
    sides = own.select(F.col("itemset").alias("antecedent"), F.col("lo").alias("a_lo"), F.col("hi").alias("a_hi"))
    both = whole.join(sides, "antecedent").select(
        "antecedent", "consequent", (F.col("lo") / n).alias("support_lo"), (F.col("hi") / n).alias("support_hi"),
        F.coalesce(F.col("lo") / F.nullif(F.col("a_hi"), F.lit(0)), F.lit(0.0)).alias("confidence_lo"),
        F.when(F.col("a_lo") == 0, 1.0).otherwise(F.least(F.lit(1.0), F.col("hi") / F.nullif(F.col("a_lo"), F.lit(0)))).alias("confidence_hi"),
    )
    return refilter(both, min_support, min_confidence)


def status(min_support: float, min_confidence: float) -> Column:
    certain = (F.col("support_lo") >= min_support) & (F.col("confidence_lo") >= min_confidence)
    possible = (F.col("support_hi") >= min_support) & (F.col("confidence_hi") >= min_confidence)
    return F.when(certain, "certain").when(possible, "possible")


def refilter(rules: DataFrame, min_support: float, min_confidence: float) -> DataFrame:
    """The same rules under other thresholds, without reading anything again."""
    return rules.withColumn("status", status(min_support, min_confidence)).where(F.col("status").isNotNull())
