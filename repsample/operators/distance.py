"""The four distances between a kept and a base sample, as DataFrame aggregations of count tables.

A count table is (item, n) with a size beside it; the domain is that of the base sample.  The
results are single rows with whole-number parts where there are such.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from repsample.operators.supports import least


def gaps(kept: DataFrame, kept_size: int, base: DataFrame, base_size: int) -> DataFrame:
    """(item, n_kept, n_base, gap): supports' differences over the items of the base sample."""
    left = base.select("item", F.col("n").alias("n_base"))
    both = left.join(kept.select("item", F.col("n").alias("n_kept")), "item", "left").na.fill(0, ["n_kept"])
    return both.withColumn("gap", F.col("n_kept") / F.lit(float(max(kept_size, 1))) - F.col("n_base") / F.lit(float(max(base_size, 1))))


def d1(kept: DataFrame, kept_size: int, base: DataFrame, base_size: int, p: float | str) -> DataFrame:
    """(num, den, d1): symmetric difference of the frequent single items over their number; 0 where there are none."""
    a = F.coalesce(F.col("n_kept") >= least(p, kept_size), F.lit(False)) if kept_size else F.lit(False)
    b = F.col("n_base") >= least(p, base_size)
    row = gaps(kept, kept_size, base, base_size).agg(F.count_if(a != b).alias("num"), (F.count_if(a) + F.count_if(b)).alias("den"))
    return row.withColumn("d1", F.round(F.when(F.col("den") == 0, 0.0).otherwise(F.col("num") / F.col("den")), 9))


def d2(kept: DataFrame, kept_size: int, base: DataFrame, base_size: int) -> DataFrame:
    return gaps(kept, kept_size, base, base_size).agg(F.round(F.sum(F.col("gap") * F.col("gap")), 9).alias("d2"))


def d3(kept: DataFrame, kept_size: int, base: DataFrame, base_size: int) -> DataFrame:
    return gaps(kept, kept_size, base, base_size).agg(F.round(F.sum(F.abs("gap")), 9).alias("d3"))


def d4(kept: DataFrame, kept_size: int, base: DataFrame, base_size: int) -> DataFrame:
    return gaps(kept, kept_size, base, base_size).agg(F.round(F.max(F.abs("gap")), 9).alias("d4"))


def dq(kept: DataFrame, kept_size: int, base: DataFrame, base_size: int, q: float) -> DataFrame:
    """The sum of the gaps' q-th powers."""
    return gaps(kept, kept_size, base, base_size).agg(F.round(F.sum(F.pow(F.abs("gap"), F.lit(q))), 9).alias("dq"))


def d2_where(kept: DataFrame, kept_size: int, base: DataFrame, base_size: int, which: Column) -> DataFrame:
    """D2 over the items that a condition on ``n_base`` names, for instance the frequent ones."""
    return gaps(kept, kept_size, base, base_size).where(which).agg(F.round(F.sum(F.col("gap") * F.col("gap")), 9).alias("d2"))


def compared(kept: DataFrame, kept_size: int, base: DataFrame, base_size: int) -> DataFrame:
    """(d4, root_d2, d3, ok): the order that the norms must have."""
    row = gaps(kept, kept_size, base, base_size).agg(F.max(F.abs("gap")).alias("a"), F.sqrt(F.sum(F.col("gap") * F.col("gap"))).alias("b"), F.sum(F.abs("gap")).alias("c"))
    return row.select(F.round("a", 9).alias("d4"), F.round("b", 9).alias("root_d2"), F.round("c", 9).alias("d3"), ((F.col("a") <= F.col("b") + 1e-12) & (F.col("b") <= F.col("c") + 1e-12)).alias("ok"))
