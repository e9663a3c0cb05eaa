"""Ratios of a grid share one reduction, with the records that each would give alone."""

from repsample.operators import reduce
from repsample.plans import experiments
from repsample.sources import baskets


def test_ratios_share_one_reduction(spark, tiny, monkeypatch):
    grid = experiments.Grid(spark, "order_brand", baskets.order_brand(spark, tiny), "0.02", 2)
    made = []
    monkeypatch.setattr(experiments, "reduced_trace", lambda *a: made.append(a[2:4]) or reduce.reduced_trace(*a))
    ratios, reducers = (0.05, 0.15), (("trim", "d1"), ("grow", "d2"))
    told = ("algo", "final_ratio", "n_kept", "n_d", "n_s", "n_missing", "n_false", "accuracy", "dist_evals")
    run = lambda at_once: sorted(map(tuple, experiments.accuracy_vs_ratio(grid, [7], ratios=ratios, srs_ratios=(), reducers=reducers, at_once=at_once).select(*told).collect()))
    shared = run(4)
    assert sorted(made) == sorted((r, d) for r, d in reducers)
    assert len(shared) == 4 and run(1) == shared and len(made) == 2
