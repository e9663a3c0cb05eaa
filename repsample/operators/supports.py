"""Single-item supports, the item dictionary, and encoded baskets."""

from __future__ import annotations

from decimal import Decimal
from fractions import Fraction

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from repsample.operators.draw import range_ranked
from repsample.sources.tables import stored

#: Dictionaries up to so many items are broadcast; larger ones are joined by shuffle.
BROADCAST_ITEMS = 1_000_000
#: A reducer's task holds a few numbers for each item of the base sample; more items raise an error.
MAX_ITEMS = 1 << 27


def exact(p: float | str | Decimal | Fraction) -> Fraction:
    """A support threshold as the fraction that its decimal form says."""
    return p if isinstance(p, Fraction) else Fraction(str(p))


def least(p: float | str | Fraction, size: int, strict: bool = False) -> int:
    """The smallest count that is frequent: ``n >= ceil(p * size)``, or ``n > p * size`` where strict."""
    q = exact(p)
    up = -((-q.numerator * size) // q.denominator)
    return up + 1 if strict and up * q.denominator == q.numerator * size else up


def item_supports(pairs: DataFrame) -> DataFrame:
    """(item, n) of distinct (tid, item) pairs: one partial and one final hash aggregation."""
    return pairs.groupBy("item").agg(F.count(F.lit(1)).alias("n"))


def supports_with_size(pairs: DataFrame, size: int) -> DataFrame:
    return item_supports(pairs).withColumn("size", F.lit(size).cast("bigint")).withColumn("support", F.col("n") / F.col("size"))


def dictionary(pairs: DataFrame) -> DataFrame:
    """(item_id, item, n): item ids are dense ranks by name, counted in one task up to ``BROADCAST_ITEMS``
    items and range by range beyond."""
    items = stored(item_supports(pairs), "supports")
    if items.count() <= BROADCAST_ITEMS:
        ranked = items.withColumn("rank", F.row_number().over(Window.orderBy("item")) - 1)
    else:
        ranked = range_ranked(items, "item")
    return ranked.select(F.col("rank").cast("int").alias("item_id"), "item", "n")


def encoded(pairs: DataFrame, items: DataFrame, n_items: int, by: tuple[str, ...] = ("tid",)) -> DataFrame:
    """Basket rows (by..., items array<int> sorted)."""
    side = items.select("item", "item_id")
    side = F.broadcast(side) if n_items <= BROADCAST_ITEMS else side
    return pairs.join(side, "item").groupBy(*by).agg(F.sort_array(F.collect_list("item_id")).alias("items"))


def counts_array(items: DataFrame) -> np.ndarray:
    """Counts by item id, on the driver: one number for each item of the base sample."""
    n_items = items.count()
    if n_items > MAX_ITEMS:
        raise ValueError(f"{n_items} items, over {MAX_ITEMS}: drop rare items first")
    rows = items.select("item_id", "n").toPandas()
    out = np.zeros(len(rows), np.int64)
    out[rows["item_id"].to_numpy()] = rows["n"].to_numpy()
    return out


def length_bias(kept: DataFrame, base: DataFrame) -> DataFrame:
    """Total pairs and baskets of two pair tables: their mean lengths differ by the bias."""
    one = lambda df, name: df.groupBy("tid").count().agg(F.count(F.lit(1)).alias(f"{name}_baskets"), F.sum("count").alias(f"{name}_items"))
    both = one(kept, "kept").join(F.broadcast(one(base, "base")))  # one row each
    return both.withColumn("length_bias", F.round(F.col("kept_items") / F.col("kept_baskets") - F.col("base_items") / F.col("base_baskets"), 9))
