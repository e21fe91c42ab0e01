"""The experiments' transactions, from the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemine.operators.baskets import from_array, from_attributes, from_rows
from tidemine.sources.tables import load

TOKEN_LENGTH = 4


def _lines(spark: SparkSession, d: str, columns: list[str]) -> DataFrame:
    orders = load(spark, d, "orders", ["o_orderkey", "o_orderdate", "o_custkey"])
    return load(spark, d, "lineitem", ["l_orderkey", *columns]).join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def w1(spark: SparkSession, d: str) -> DataFrame:
    """Brands in an order."""
    rows = _lines(spark, d, ["l_partkey"]).join(load(spark, d, "part", ["p_partkey", "p_brand"]), F.col("l_partkey") == F.col("p_partkey"))
    return from_rows(rows, ["l_orderkey"], "p_brand", ["o_orderdate", "o_orderkey"])


def w2(spark: SparkSession, d: str) -> DataFrame:
    """Nations that an order's parts come from."""
    rows = _lines(spark, d, ["l_suppkey"]).join(load(spark, d, "supplier", ["s_suppkey", "s_nationkey"]), F.col("l_suppkey") == F.col("s_suppkey"))
    return from_rows(rows, ["l_orderkey"], "s_nationkey", ["o_orderdate", "o_orderkey"])


def _periods(df: DataFrame) -> DataFrame:
    return df.withColumn("period", F.expr("(year(o_orderdate) - 1995) div 2"))


def w3(spark: SparkSession, d: str) -> DataFrame:
    """Part names that a customer bought in two years."""
    rows = _periods(_lines(spark, d, ["l_partkey"])).join(load(spark, d, "part", ["p_partkey", "p_name"]), F.col("l_partkey") == F.col("p_partkey"))
    return from_rows(rows, ["o_custkey", "period"], "p_name", ["period", "o_custkey"])


def w4(spark: SparkSession, d: str) -> DataFrame:
    """Parts that a customer bought in two years: many items."""
    return from_rows(_periods(_lines(spark, d, ["l_partkey"])), ["o_custkey", "period"], "l_partkey", ["period", "o_custkey"])


def w5(spark: SparkSession, d: str) -> DataFrame:
    """Attributes of an order line."""
    part = load(spark, d, "part", ["p_partkey", "p_type"])
    rows = load(spark, d, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_returnflag", "l_linestatus", "l_discount", "l_tax", "l_shipdate"]).join(part, F.col("l_partkey") == F.col("p_partkey"))
    items = {"rf": F.col("l_returnflag"), "ls": F.col("l_linestatus"), "disc": F.round(F.col("l_discount") * 100).cast("int"), "tax": F.round(F.col("l_tax") * 100).cast("int"), "yr": F.year("l_shipdate"), "ty": F.col("p_type")}
    return from_attributes(rows, items, ["l_orderkey", "l_linenumber"], ["l_shipdate", "l_orderkey", "l_linenumber"])


def w6(spark: SparkSession, d: str) -> DataFrame:
    """Kinds of events of a user's day."""
    rows = load(spark, d, "events", ["user_id", "ts", "event_type"]).withColumn("day", F.to_date("ts"))
    return from_rows(rows, ["user_id", "day"], "event_type", ["day", "user_id"])


def all_tokens(text: Column) -> Column:
    """The distinct longer words of a text, in a-z only."""
    words = F.filter(F.split(F.lower(text), "[^a-z]+"), lambda w: F.length(w) >= TOKEN_LENGTH)
    return F.array_distinct(words)


def w7(spark: SparkSession, d: str) -> DataFrame:
    """All words of a document."""
    return from_array(load(spark, d, "documents", ["doc_id", "text"]).withColumn("tokens", all_tokens(F.col("text"))), "tokens", ["doc_id"], ["doc_id"])


def w8(spark: SparkSession, d: str) -> DataFrame:
    """All words of a conversation."""
    turns = load(spark, d, "conversations", ["conv_id", "turn", "text"]).groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "text"))).alias("turns"))
    text = F.array_join(F.transform("turns", lambda t: t["text"]), " ")
    return from_array(turns.select("conv_id", all_tokens(text).alias("tokens")), "tokens", ["conv_id"], ["conv_id"])


WORKLOADS: dict[str, Callable[[SparkSession, str], DataFrame]] = {"w1": w1, "w2": w2, "w3": w3, "w4": w4, "w5": w5, "w6": w6, "w7": w7, "w8": w8}
#: Thresholds at which the large sets at sf0.01 are known.
THRESHOLDS = {"w1": 0.01, "w2": 0.01, "w3": 0.05, "w4": 0.008, "w5": 0.05, "w6": 0.02, "w7": 0.2, "w8": 0.3}
