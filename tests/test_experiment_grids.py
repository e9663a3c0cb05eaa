"""The registered experiments ask for the whole grids; runs are told and not made."""

import pytest

from repsample import catalog, catalog_methods
from repsample.plans import experiments


class Told:
    def __init__(self, spark, *_):
        self.spark = spark

    def row(self, algo, k, ratio, seed):
        return ("w", algo, "", "", k, 0.3, float(ratio), int(seed), 1, 1, 1, 0, 0, seed / 100, 0, 0.0, 0.0, 0.0)

    def reduced(self, reducer, dist, ratio, seed, stop="fixed", k=10, granularity="pass", miner="levelwise"):
        return self.row(f"{reducer}_{dist}", k or 0, ratio, seed)

    def srs(self, ratio, seed):
        return self.row("srs", 0, ratio, seed)

    def verify(self, ratio, seed, p_low=None):
        return self.row("verify", 0, ratio, seed)


@pytest.fixture
def runs(spark, tiny, monkeypatch):
    monkeypatch.setattr(experiments, "Grid", Told)
    return lambda name: catalog.queries()[name](spark, tiny).collect()


@pytest.mark.parametrize("name", ["exp_accuracy_fixed", "exp_accuracy_mindist", "exp_retail_like"])
def test_all_ratios_and_draws(runs, name):
    found = {(r["algo"], r["final_ratio"], r["seed"]) for r in runs(name)}
    of = lambda algo, ratios: {(algo, x, s) for x in ratios for s in catalog_methods.DRAWS}
    assert found == of("srs", (0.05, 0.075, 0.10, 0.125, 0.15, 0.20, 0.30)).union(*(of(f"{r}_{d}", (0.05, 0.075, 0.10, 0.125, 0.15)) for r in ("trim", "grow") for d in ("d1", "d2")))


def test_all_group_sizes_and_miners(runs):
    assert {r["k"] for r in runs("exp_group_size")} == {1, 2, 5, 10, 20, 50, 0}
    found = runs("exp_miners")
    assert {r["algo"].split("+")[1] for r in found} == {"levelwise", "tree", "vertical", "dynamic", "maximal"}
    assert all(r["accuracy_sd"] == pytest.approx(0.01) for r in found)


def test_synthetic_is_as_large_as_published(runs, monkeypatch):
    asked = []
    monkeypatch.setattr(catalog_methods.synth, "baskets", lambda s, *a: asked.append(a))
    assert len(runs("exp_synthetic")) == 5 * len(catalog_methods.DRAWS) and asked[0][0] == 100_000
