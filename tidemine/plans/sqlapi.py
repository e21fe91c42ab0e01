"""Mining from SQL: table functions, subset functions, and views."""

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from tidemine.functions.kernel import LatticeState
from tidemine.functions.schedule import constant
from tidemine.operators.lattice import SEPARATOR


@udtf(returnType="subset string, rest string")
class ProperSubsets:
    """The non-empty proper subsets of an itemset, each with what is left."""

    def eval(self, itemset: str) -> Iterator[tuple[str, str]]:
        items = itemset.split(SEPARATOR)
        for m in range(1, 2 ** len(items) - 1):
            yield tuple(SEPARATOR.join(x for j, x in enumerate(items) if (m >> j & 1) == side) for side in (1, 0))


@udtf(returnType="itemset string, seen bigint, entered_at bigint, missed_max bigint, n_tx bigint")
class MineItemsets:
    """The first pass over a table argument with a column ``items``, in the order it is given; one lattice for each partition.

    Sets of all sizes, or up to ``max_size`` items if it is given.
    """

    def __init__(self) -> None:
        self.state = None

    def eval(self, row, sigma: float, max_size: int | None = None) -> None:
        if self.state is None:
            self.state = LatticeState(constant(float(sigma)), max_size=max_size)
        self.state.step(sorted(set(row["items"])))

    def terminate(self) -> Iterator[tuple[str, int, int, int, int]]:
        if self.state:
            for v, seen, entered, missed in self.state.rows():
                yield SEPARATOR.join(v), seen, entered, missed, self.state.i


@pandas_udf("boolean")
def is_subset(part: pd.Series, whole: pd.Series) -> pd.Series:
    """Whether one array of items is within another; for SQL users, the engine itself uses array_except."""
    return pd.Series([set(a).issubset(b) for a, b in zip(part, whole, strict=True)], dtype=bool)


def register(spark: SparkSession) -> None:
    spark.udtf.register("proper_subsets", ProperSubsets)
    spark.udtf.register("mine_itemsets", MineItemsets)
    spark.udf.register("is_subset", is_subset)


def views(baskets: DataFrame | None = None, lattice: DataFrame | None = None, rules: DataFrame | None = None) -> None:
    for name, df in (("baskets", baskets), ("lattice", lattice), ("rules", rules)):
        if df is not None:
            df.createOrReplaceTempView(name)


def contains_all(items: str, wanted: list[str]):
    return F.size(F.array_intersect(F.col(items), F.array(*map(F.lit, wanted)))) == len(set(wanted))
