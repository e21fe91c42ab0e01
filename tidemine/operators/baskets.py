"""Transactions: sets of items in a dense order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tidemine.functions.storage import stored
from tidemine.sources.tables import require


def dense_index(df: DataFrame, order_cols: list[str], index: str = "tx_index") -> DataFrame:
    """``df`` with a gap-free 1-based index by ``order_cols``, stored in that order.

    Rows are range-partitioned and sorted, numbered within their partition, and moved by the
    rows of the partitions before: only one number per partition meets in one place. The order
    columns must tell all rows apart for the index to be the same every time.
    """
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = stored(df.repartitionByRange(n, *order_cols).sortWithinPartitions(*order_cols).withColumn("_place", F.monotonically_increasing_id()))
    part, row = F.shiftright("_place", 33), F.col("_place").bitwiseAND((1 << 33) - 1)
    sizes = placed.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    before = sizes.select("_part", (F.sum("_n").over(Window.orderBy("_part")) - F.col("_n")).alias("_before"))
    return placed.join(F.broadcast(before), part == F.col("_part")).withColumn(index, row + F.col("_before") + 1).drop("_place", "_part", "_before")


def dealt(df: DataFrame) -> DataFrame:
    """``df`` over all cores, if it lies in fewer files or parts of them."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def _items(column: Column | str) -> Column:
    return F.array_sort(F.array_distinct(F.filter(column, lambda x: x.isNotNull())))


def _finished(sets: DataFrame, order_cols: list[str], keep_empty: bool, max_items: int | None) -> DataFrame:
    sets = stored(sets)  # a range partitioning draws its sample from all rows first, which would make the sets twice
    if not keep_empty:
        sets = sets.where(F.size("items") > 0)
    if max_items:
        sets = sets.withColumn("items", F.slice("items", 1, max_items))
    return dense_index(sets, order_cols).select("tx_index", "tx_id", "items")


def from_rows(df: DataFrame, tx_cols: list[str], item_col: str, order_cols: list[str], keep_empty: bool = False, max_items: int | None = None) -> DataFrame:
    """One set per transaction of a table with a row per item; null items vanish, repeated ones count once."""
    require(df, [*tx_cols, item_col, *order_cols])
    lead = [F.min(c).alias(f"_o{k}") for k, c in enumerate(order_cols)]
    sets = df.groupBy(*tx_cols).agg(F.array_sort(F.collect_set(F.col(item_col).cast("string"))).alias("items"), *lead)
    sets = sets.select(F.concat_ws("-", *(F.col(c).cast("string") for c in tx_cols)).alias("tx_id"), "items", *(f"_o{k}" for k in range(len(order_cols))))
    return _finished(sets, [*(f"_o{k}" for k in range(len(order_cols))), "tx_id"], keep_empty, max_items)


def from_array(df: DataFrame, tokens_col: str, tx_cols: list[str], order_cols: list[str], keep_empty: bool = False, max_items: int | None = None) -> DataFrame:
    """One set per row, of an array column."""
    require(df, [tokens_col, *tx_cols, *order_cols])
    sets = dealt(df).select(F.concat_ws("-", *(F.col(c).cast("string") for c in tx_cols)).alias("tx_id"), _items(F.col(tokens_col).cast("array<string>")).alias("items"), *(F.col(c).alias(f"_o{k}") for k, c in enumerate(order_cols)))
    return _finished(sets, [*(f"_o{k}" for k in range(len(order_cols))), "tx_id"], keep_empty, max_items)


def attribute_items(columns: dict[str, Column]) -> Column:
    """``name=value`` items of a row."""
    return F.array(*(F.concat(F.lit(f"{name}="), value.cast("string")) for name, value in columns.items()))


def from_attributes(df: DataFrame, columns: dict[str, Column], tx_cols: list[str], order_cols: list[str], keep_empty: bool = False) -> DataFrame:
    """One set per transaction, of the attributes of all its rows."""
    rows = df.withColumn("_item", F.explode(attribute_items(columns)))
    return from_rows(rows, tx_cols, "_item", order_cols, keep_empty)


def prefix(baskets: DataFrame, k: int) -> DataFrame:
    """The first k transactions."""
    return baskets.where(F.col("tx_index") <= k)


def segment(baskets: DataFrame, n: int, parts: int) -> DataFrame:
    """With the number, from 0, of one of ``parts`` runs of transactions of nearly equal length."""
    return baskets.withColumn("segment", F.expr(f"cast(((tx_index - 1) * {parts}) div {n} as int)"))


def block(baskets: DataFrame, size: int) -> DataFrame:
    return baskets.withColumn("block", F.expr(f"(tx_index - 1) div {size}"))


def tall(baskets: DataFrame) -> DataFrame:
    return baskets.select("tx_index", F.explode("items").alias("item"))


def dictionary(baskets: DataFrame) -> DataFrame:
    """(item, code): a dense number for each item, by its text."""
    return dense_index(tall(baskets).select("item").distinct(), ["item"], "code")


def encode(baskets: DataFrame, codes: DataFrame) -> DataFrame:
    """Item arrays as numbers, in the order of the numbers."""
    rows = tall(baskets).join(codes, "item")
    return rows.groupBy("tx_index").agg(F.array_sort(F.collect_list("code")).alias("codes"))


def decode(encoded: DataFrame, codes: DataFrame) -> DataFrame:
    rows = encoded.select("tx_index", F.explode("codes").alias("code")).join(codes, "code")
    return rows.groupBy("tx_index").agg(F.array_sort(F.collect_list("item")).alias("items"))


def stats(baskets: DataFrame) -> DataFrame:
    """n, distinct items, mean and largest size."""
    n = baskets.agg(F.count("*").alias("n"), F.avg(F.size("items")).alias("mean_size"), F.max(F.size("items")).cast("bigint").alias("max_size"))
    items = tall(baskets).select("item").distinct().agg(F.count("*").alias("n_items"))
    return n.crossJoin(F.broadcast(items)).select("n", "n_items", "mean_size", "max_size")  # one row each
