"""Sets of masked baskets: found without a look at every set, and never sent to the driver."""

from collections import Counter
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from repsample.operators import mine


@pytest.mark.parametrize("least", [1, 2, 9])
@pytest.mark.parametrize("most", [None, 2, 4])
def test_sets_are_those_of_brute_force(least, most):
    rng = np.random.default_rng(5)
    rows = (rng.random((14, 9)) < 0.55) | (np.arange(9) == 3)  # one item is in all baskets
    masks, n = np.unique((rows << np.arange(9)).sum(axis=1), return_counts=True)
    n = n + (np.arange(len(n)) % 3)
    held = Counter()
    for m, many in zip(masks.tolist(), n.tolist(), strict=True):
        items = [b for b in range(9) if m >> b & 1]
        for k in range(2, (most or 9) + 1):
            for s in combinations(items, k):
                held[sum(1 << b for b in s)] += many
    found = [(x, c) for group, c in mine.frequent_masks(masks, n, list(range(9)), least, most) for x in group.tolist()]
    assert len(found) == len(dict(found))
    assert dict(found) == {s: c for s, c in held.items() if c >= least}


def test_sets_of_one_long_basket_stay_off_the_driver(spark, monkeypatch):
    names = [f"item{i:02}" for i in range(18)]
    masks = spark.range(1).select(F.col("id").alias("tid"), F.lit((1 << 18) - 1).cast("bigint").alias("mask"))
    given, table = [], mine._table
    monkeypatch.setattr(mine, "_table", lambda s, rows: given.append(len(rows)) or table(s, rows))
    found = mine.mine_masks(masks, names, 1)
    assert given == [18]  # of all sets the driver holds the single items
    assert found.count() == (1 << 18) - 1
    last = found.orderBy(F.desc("k"), "itemset").first()
    assert last["itemset"] == "|".join(names) and last["items"] == names and last["k"] == 18 and last["n"] == 1
