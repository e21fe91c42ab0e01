"""Lattices with support intervals as DataFrames."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from tidemine.functions.schedule import PPB, to_ppb

SCHEMA = "itemset string, items array<string>, size int, seen bigint, entered_at bigint, missed_max bigint, n_tx bigint"
SEPARATOR = "|"


def bounds(lattice: DataFrame) -> DataFrame:
    """With min_support and max_support, for display; tests use the whole numbers."""
    n = F.col("n_tx")
    return lattice.withColumn("min_support", F.col("seen") / n).withColumn("max_support", (F.col("seen") + F.col("missed_max")) / n)


def _wide(c: Column) -> Column:
    return c.cast("decimal(20,0)")


def at_least(count: Column, sigma: float | Fraction, n: Column) -> Column:
    """count / n >= sigma, in whole numbers wide enough for any table."""
    return _wide(count) * F.lit(PPB).cast("decimal(10,0)") >= F.lit(to_ppb(sigma)).cast("decimal(10,0)") * _wide(n)


def potentially_large(lattice: DataFrame, sigma: float | Fraction) -> DataFrame:
    return lattice.where(at_least(F.col("seen") + F.col("missed_max"), sigma, F.col("n_tx")))


def certainly_large(lattice: DataFrame, sigma: float | Fraction) -> DataFrame:
    return lattice.where(at_least(F.col("seen"), sigma, F.col("n_tx")))


def likely_large(lattice: DataFrame, recent: float = 0.15) -> DataFrame:
    """Without the sets that entered in the last part of what was read: those are likely small."""
    return lattice.where(F.col("entered_at") < F.floor((1 - F.lit(recent).cast("decimal(10,6)")) * F.col("n_tx")))


def maximal_subsets(lattice: DataFrame) -> DataFrame:
    """(itemset, subset) for every set of two items or more and each of its subsets with one item less."""
    parts = F.transform(F.sequence(F.lit(0), F.col("size") - 1), lambda k: F.array_join(F.filter("items", lambda x, j: j != k), SEPARATOR))
    return lattice.where("size > 1").select("itemset", F.explode(parts).alias("subset"))


def not_closed(lattice: DataFrame) -> DataFrame:
    """Subsets that are missing; none if the lattice is closed."""
    return maximal_subsets(lattice).join(lattice.select(F.col("itemset").alias("subset")), "subset", "left_anti")


def is_closed(lattice: DataFrame) -> bool:
    return not not_closed(lattice).limit(1).count()


def not_covered(lattice: DataFrame, frequent: DataFrame) -> DataFrame:
    return frequent.join(lattice.select("itemset"), "itemset", "left_anti")


def covers(lattice: DataFrame, frequent: DataFrame) -> bool:
    return not not_covered(lattice, frequent).limit(1).count()


def containing(lattice: DataFrame, wanted: list[str]) -> DataFrame:
    """The sets that hold all these items."""
    return lattice.where(F.size(F.array_intersect("items", F.array(*map(F.lit, wanted)))) == len(set(wanted)))
