"""Min-distance reductions of several sizes are made as one, with the traces that each would give alone."""

from fractions import Fraction

import numpy as np
import pytest

from repsample.operators import kernel, reduce
from repsample.plans import experiments, pipelines
from repsample.sources import baskets


def _kernel(dist: str, rows: int = 700, items: int = 9) -> kernel.Kernel:
    x = np.random.default_rng(3).random((rows, items)) < np.linspace(0.15, 0.6, items)
    indices = np.nonzero(x)[1].astype(np.int16)
    return kernel.Kernel(np.concatenate([[0], np.cumsum(x.sum(axis=1))]), indices, x.sum(axis=0), rows, dist, Fraction("0.3"))


@pytest.mark.parametrize("dist", kernel.DISTANCES)
@pytest.mark.parametrize("k", [1, 10, None])
def test_sizes_share_one_reduction(dist, k):
    sizes = [70, 130, 200, 700]
    first, after = kernel.trim_each(_kernel(dist), 700, sizes, k)
    grown, kept = kernel.grow_each(_kernel(dist), 700, sizes, k)
    for n, own, many in zip(sizes, after, kept, strict=True):
        _, alone = kernel.trim(_kernel(dist), 700, n, k, "min_distance")
        for name in ("pos", "stage", "group", "size", "evals"):
            assert getattr(first, name)[: 700 - n] + getattr(own, name) == getattr(alone, name)
        chosen, alone = kernel.grow(_kernel(dist), 700, n, k, "min_distance", "addition")
        assert grown.pos[:many] == chosen.tolist() and grown.evals[:many] == alone.evals[:many]


def test_dense_passes_on_are_the_others(monkeypatch):
    run = lambda k: kernel.trim(_kernel("d1"), 700, 90, k, "min_distance", 5, True)
    dense = [run(k) for k in (1, 10, None)]
    monkeypatch.setattr(kernel, "DENSE_ITEMS", 0)
    for k, (live, trace) in zip((1, 10, None), dense, strict=True):
        other, held = run(k)
        assert live.tolist() == other.tolist() and trace == held


@pytest.mark.parametrize("reducer", ["trim", "grow"])
@pytest.mark.parametrize("dist", ["d1", "d2"])
def test_grids_share_them(spark, tiny, monkeypatch, reducer, dist):
    grid = experiments.Grid(spark, "order_brand", baskets.order_brand(spark, tiny), "0.02", 2)
    made = []
    monkeypatch.setattr(experiments, "reduced_trace", lambda *a: made.append("one") or reduce.reduced_trace(*a))
    monkeypatch.setattr(pipelines, "reduced_trace", lambda *a: made.append("one") or reduce.reduced_trace(*a))
    monkeypatch.setattr(experiments, "traces_of_each", lambda *a: made.append("all") or reduce.traces_of_each(*a))
    told = ("algo", "final_ratio", "n_kept", "n_d", "n_s", "n_missing", "n_false", "accuracy", "dist_evals")
    run = lambda at_once: sorted(map(tuple, experiments.accuracy_vs_ratio(grid, [7], "min_distance", (0.05, 0.1, 0.15), (), [(reducer, dist)], "addition", at_once).select(*told).collect()))
    shared = run(4)
    assert made == ["all"] and len(shared) == 3
    assert run(1) == shared and made == ["all", "one", "one", "one"]
