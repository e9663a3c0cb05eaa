"""Functions on itemsets for the DataFrame and SQL surfaces."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


def contains_all(items: Column, wanted: list[str]) -> Column:
    return F.size(F.array_intersect(items, F.lit(wanted))) == len(set(wanted))


def contains_any(items: Column, wanted: list[str]) -> Column:
    return F.arrays_overlap(items, F.lit(wanted))


def contains_none(items: Column, wanted: list[str]) -> Column:
    return ~F.arrays_overlap(items, F.lit(wanted))


@pandas_udf(T.StringType())
def itemset_key(items: pd.Series) -> pd.Series:
    """Names sorted and joined by ``|``."""
    return items.map(lambda x: "|".join(sorted(x)))


@pandas_udf(T.DoubleType())
def dist2(n_kept: pd.Series, size_kept: pd.Series, n_base: pd.Series, size_base: pd.Series) -> float:
    """D2 as a grouped aggregate over the items of a count table."""
    gap = n_kept / size_kept - n_base / size_base
    return float((gap * gap).sum())


@udtf(returnType=T.StructType([T.StructField("itemset", T.StringType()), T.StructField("k", T.IntegerType())]))
class ItemsetsOf:
    """All subsets of a basket up to a size."""

    def eval(self, items: list[str], most: int):
        for k in range(1, most + 1):
            for c in combinations(sorted(items), k):
                yield "|".join(c), k


@udtf(returnType=T.StructType([T.StructField("part", T.StringType()), T.StructField("rest", T.StringType())]))
class Subsets:
    """All splits of an itemset into two parts that are not empty."""

    def eval(self, items: list[str]):
        names = sorted(items)
        for k in range(1, len(names)):
            for c in combinations(names, k):
                yield "|".join(c), "|".join(x for x in names if x not in c)


def register(spark: SparkSession) -> None:
    """Make the functions usable from SQL."""
    spark.udf.register("itemset_key", itemset_key)
    spark.udf.register("dist2", dist2)
    spark.udtf.register("itemsets_of", ItemsetsOf)
    spark.udtf.register("subsets_of", Subsets)
