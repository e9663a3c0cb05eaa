"""Grids over few items hold a number for each basket, with the records that pairs give."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from repsample.operators import mine
from repsample.operators.reduce import _of_masks
from repsample.plans import experiments
from repsample.sources import baskets

TOLD = 15  # fields before the seconds


@pytest.mark.parametrize("rare", [False, True])
def test_masks_give_the_records_of_pairs(spark, tiny, monkeypatch, rare):
    pairs = baskets.order_brand(spark, tiny)
    if rare:  # an item that no base sample holds
        last = pairs.agg(F.max("tid")).first()[0]
        pairs = pairs.unionByName(spark.createDataFrame([(last + k, "Aaa") for k in (1,)], "tid bigint, item string"))

    def records():
        grid = experiments.Grid(spark, "order_brand", pairs, "0.02")
        of = (("trim", "d1", "fixed"), ("grow", "d2", "min_distance"), ("trim", "d4", "min_distance"))
        found = [grid.reduced(r, d, 0.05, 7, stop, granularity="addition")[:TOLD] for r, d, stop in of]
        return grid, [*found, grid.srs(0.1, 7)[:TOLD]], sorted(map(str, grid.truth.collect()))

    grid, found, truth = records()
    assert grid.built is None and grid.masks is not None
    monkeypatch.setattr(mine, "MASK_ITEMS", 0)
    other, wanted, true = records()
    assert other.built is not None and found == wanted and truth == true


def test_mining_masks(spark, tiny, monkeypatch):
    pairs = baskets.order_brand(spark, tiny)
    names = sorted(r[0] for r in pairs.select("item").distinct().collect())
    masks = mine.item_masks(pairs, names)
    rows = lambda df: sorted(map(str, df.collect()))
    for least, most in ((3, None), (3, 1), (10**6, None), (8, 2)):
        assert rows(mine.mine_masks(masks, names, least, most)) == rows(mine.mine_levelwise(pairs, least, most))
    monkeypatch.setattr(mine, "TASK_KINDS", 0)
    assert rows(mine.mine_masks(masks, names, 3)) == rows(mine.mine_levelwise(pairs, 3))


def test_masks_are_taken_apart(monkeypatch):
    monkeypatch.setattr("repsample.operators.reduce.MASKS", 2)
    lengths, items = _of_masks(np.array([5, 0, 1 << 61, 3, 2], np.int64))
    assert lengths.tolist() == [2, 0, 1, 2, 1] and items.tolist() == [0, 2, 61, 0, 1, 1]
