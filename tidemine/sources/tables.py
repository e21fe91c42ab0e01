"""Tables, basket files, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def require(df: DataFrame, columns: list[str]) -> None:
    if missing := [c for c in columns if c not in df.columns]:
        raise ValueError(f"columns that are not there: {missing}")


def baskets_from_text(spark: SparkSession, path: str, separator: str = " ") -> DataFrame:
    """One transaction per line, items parted by ``separator``; the file name and place in it are the order."""
    lines = spark.read.text(path).withColumn("_file", F.col("_metadata.file_path")).withColumn("_at", F.monotonically_increasing_id())
    return lines.select("_file", "_at", F.filter(F.split("value", separator), lambda x: x != "").alias("tokens"))


def write_lattice(lattice: DataFrame, path: str) -> None:
    """Parquet, partitioned by size, so that drill-down by size prunes folders."""
    lattice.write.mode("overwrite").partitionBy("size").parquet(path)


def write_rules(rules: DataFrame, path: str, fmt: str = "json") -> None:
    rules.write.mode("overwrite").format(fmt).option("header", True).save(path)
