"""The experiment grid: accuracy and time against sampling ratio, and the ablations around it.

Draws, true sets and base samples are made once and shared by all runs of a grid; results are
small run records, one for each run."""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence
from concurrent.futures import ThreadPoolExecutor
from functools import partial, reduce
from threading import Lock

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repsample.operators.baselines import mine_exact, sample_pairs, size_of, verify_mine
from repsample.operators.draw import draw_exact
from repsample.operators.measures import PhaseTimer, accuracy, time_at_accuracy
from repsample.operators import mine
from repsample.operators.mine import maximal
from repsample.operators.supports import least
from repsample.operators.reduce import reduced_trace, trace_of, traces_of_each
from repsample.plans.pipelines import base_sample, mask_base, masked, mine_by, reduce_and_mine, reduce_and_mine_masks
from repsample.sources.tables import stored

#: The grid's fixed values.
BASE, GROUP = 0.30, 10
RATIOS = (0.05, 0.075, 0.10, 0.125, 0.15)
SRS_RATIOS = (*RATIOS, 0.20, 0.30)
RECORD = "workload string, algo string, dist string, stop string, k int, base_ratio double, final_ratio double, seed int, n_kept bigint, n_d bigint, n_s bigint, n_missing bigint, n_false bigint, accuracy double, dist_evals bigint, draw_s double, reduce_s double, mine_s double"


def _record(spark, rows) -> DataFrame:
    return spark.createDataFrame(rows, RECORD)


#: Runs side by side where their times are not asked for: each is many small jobs.
AT_ONCE = 8


def _together(calls: list[Callable[[], tuple]], at_once: int = AT_ONCE) -> list[tuple]:
    with ThreadPoolExecutor(at_once) as pool:
        return list(pool.map(lambda call: call(), calls))


class Grid:
    """One workload at one support: the population, its true sets, and runs against them.

    A population of up to ``mine.MASK_ITEMS`` different items is written with a number for each
    basket, its items as bits, and level-wise runs go on those; other runs build its pairs."""

    def __init__(self, spark: SparkSession, name: str, pairs: DataFrame, p: float | str, max_k: int | None = None) -> None:
        self.spark, self.name, self.p, self.max_k = spark, name, p, max_k
        self.unbuilt, self.built = pairs, None
        self.lock = Lock()
        #: All items, sorted, and the population as (tid, mask), where the items are few.
        self.names, self.masks = masked(pairs, name)
        self.size = size_of(self.pairs) if self.masks is None else self.masks.count()
        self.truth = stored(mine_exact(self.pairs, p, max_k) if self.masks is None else mine.mine_masks(self.masks, self.names, least(p, self.size), max_k), f"{name}-truth")
        self.bases: dict[int, tuple] = {}
        self.traces: dict[tuple, tuple[list[DataFrame], Lock]] = {}
        #: Ratios whose fixed-size reductions are made as one.
        self.among: tuple[float, ...] = ()
        self.pair_bases: dict[int, tuple] = {}

    @property
    def pairs(self) -> DataFrame:
        """The population's (tid, item) pairs, written when they are first asked for."""
        with self.lock:
            if self.built is None:
                self.built = stored(self.unbuilt, f"{self.name}-pairs")
            return self.built

    def base(self, seed: int):
        """The base sample, with its pairs or None."""
        if self.masks is None:
            return self.base_of_pairs(seed)
        with self.lock:
            if seed not in self.bases:
                base, names = mask_base(self.masks, self.names, math.floor(BASE * self.size + 1e-9), seed)
                self.bases[seed] = base, None, names
            return self.bases[seed]

    def base_of_pairs(self, seed: int):
        pairs = self.pairs
        with self.lock:
            if seed not in self.pair_bases:
                self.pair_bases[seed] = base_sample(pairs, math.floor(BASE * self.size + 1e-9), seed)
            return self.pair_bases[seed]

    def _row(self, algo, dist, stop, k, ratio, seed, kept, found, evals, seconds, truth=None):
        a = accuracy(self.truth if truth is None else truth, found).first()
        return (self.name, algo, dist, stop, k, BASE, float(ratio), int(seed), int(kept), a["n_d"], a["n_s"], a["n_missing"], a["n_false"], a["accuracy"], int(evals), *(float(seconds.get(x, 0.0)) for x in ("draw", "reduce", "mine")))

    def kept(self, ratio: float) -> int:
        return max(1, math.floor(ratio * self.size + 1e-9))

    def begun(self, reducer: str, dist: str, ratio: float, seed: int, k: int | None) -> DataFrame:
        """The trace of a fixed-size reduction, as the beginning of the one that goes furthest among the ratios, made once."""
        with self.lock:
            own = self.traces.setdefault((reducer, dist, seed, k, self.among), ([], Lock()))
        base, n = self.base(seed)[0], self.kept(ratio)
        with own[1]:
            if not own[0]:
                furthest = (min if reducer == "trim" else max)(self.kept(x) for x in self.among)
                own[0].append(stored(reduced_trace(base, furthest, reducer, dist, k, self.p if dist == "d1" else None), "shared-trace"))
        return own[0][0].where(F.col("ord") <= (base.size - n if reducer == "trim" else n))

    def stopped(self, reducer: str, dist: str, ratio: float, seed: int, k: int | None) -> DataFrame:
        """The trace of a reduction that stops at the least distance, among those of all ratios, made once."""
        with self.lock:
            own = self.traces.setdefault((reducer, dist, seed, k, self.among, "min_distance"), ([], Lock()))
        base = self.base(seed)[0]
        with own[1]:
            if not own[0]:
                own[0].append(stored(traces_of_each(base, [self.kept(x) for x in self.among], reducer, dist, k, self.p if dist == "d1" else None), "shared-traces"))
        return trace_of(own[0][0], self.kept(ratio), base.size, reducer)

    def reduced(self, reducer: str, dist: str, ratio: float, seed: int, stop: str = "fixed", k: int | None = GROUP, granularity: str = "pass", miner: str = "levelwise"):
        traced = None
        if ratio in self.among and stop == "fixed":
            traced = self.begun(reducer, dist, ratio, seed, k)
        elif ratio in self.among and (reducer == "trim" or granularity == "addition"):
            traced = self.stopped(reducer, dist, ratio, seed, k)
        if self.masks is not None and miner == "levelwise":
            base, _, names = self.base(seed)
            done = reduce_and_mine_masks(base, names, self.p, self.kept(ratio), reducer, dist, k, stop, granularity, self.max_k, traced)
        else:
            done = reduce_and_mine(self.pairs, self.p, base=BASE, final=ratio, reducer=reducer, dist=dist, k=k, stop=stop, granularity=granularity, seed=seed, max_k=self.max_k, population=self.size, prepared=self.base_of_pairs(seed), miner=miner, traced=traced)
        truth = maximal(self.truth) if miner == "maximal" else None  # like is held against like
        return self._row(f"{reducer}_{dist}", dist, stop, k or 0, ratio, seed, done.size, done.frequent, done.dist_evals, done.seconds, truth)

    def srs(self, ratio: float, seed: int):
        timer = PhaseTimer()
        n = math.floor(ratio * self.size + 1e-9)
        population = self.pairs if self.masks is None else self.masks
        with timer.phase("draw"):
            own = stored(sample_pairs(population, draw_exact(population, n, seed)), "srs-pairs")
        with timer.phase("mine"):
            found = mine_by("levelwise", own, least(self.p, n), self.max_k) if self.masks is None else mine.mine_masks(own, self.names, least(self.p, n), self.max_k)
            found = stored(found, "srs-found")
        return self._row("srs", "", "", 0, ratio, seed, n, found, 0, timer.seconds)

    def verify(self, ratio: float, seed: int, p_low: float | str | None = None):
        timer = PhaseTimer()
        with timer.phase("mine"):
            found, _ = verify_mine(self.pairs, ratio, self.p, seed, p_low, max_k=self.max_k)
            found = stored(found, "verified")
        return self._row("verify", "", "", 0, ratio, seed, math.floor(ratio * self.size + 1e-9), found, 0, timer.seconds)


REDUCERS = (("trim", "d1"), ("trim", "d2"), ("grow", "d1"), ("grow", "d2"))


def accuracy_vs_ratio(grid: Grid, seeds: Sequence[int], stop: str = "fixed", ratios: Sequence[float] = RATIOS, srs_ratios: Sequence[float] = SRS_RATIOS, reducers: Sequence[tuple[str, str]] = REDUCERS, granularity: str = "pass", at_once: int = AT_ONCE) -> DataFrame:
    grid.among = tuple(ratios) if at_once > 1 else ()  # not where times are asked for
    calls = [partial(grid.reduced, r, d, x, s, stop, granularity=granularity) for x in ratios for s in seeds for r, d in reducers]
    calls += [partial(grid.srs, x, s) for s in seeds for x in srs_ratios]
    return _record(grid.spark, _together(calls, at_once))


def time_vs_ratio(grid: Grid, seeds: Sequence[int], **options) -> DataFrame:
    """(algo, final_ratio, accuracy, draw_s, reduce_s, mine_s, seconds): means over the draws, one run at a time."""
    grid.srs(0.05, seeds[0])  # warm
    runs = accuracy_vs_ratio(grid, seeds, at_once=1, **options)
    parts = ("accuracy", "draw_s", "reduce_s", "mine_s")
    return runs.groupBy("algo", "final_ratio").agg(*(F.avg(c).alias(c) for c in parts)).withColumn("seconds", F.col("draw_s") + F.col("reduce_s") + F.col("mine_s"))


def accuracy_vs_time(times: DataFrame, wanted: Sequence[float]) -> DataFrame:
    """(wanted, algo, seconds): the time at which each method's curve reaches an accuracy."""
    curve = times.select("algo", "accuracy", "seconds")
    return reduce(DataFrame.unionByName, [time_at_accuracy(curve, x).withColumn("wanted", F.lit(float(x))) for x in wanted])


def stops_compared(grid: Grid, seeds: Sequence[int], ratios: Sequence[float] = RATIOS) -> DataFrame:
    """(algo, final_ratio, seed, then of both stopping rules how many rows stay and the accuracy)."""
    of = lambda stop, name: accuracy_vs_ratio(grid, seeds, stop, ratios, (), granularity="addition").select("algo", "final_ratio", "seed", F.col("n_kept").alias(f"kept_{name}"), F.col("accuracy").alias(f"accuracy_{name}"))
    return of("fixed", "fixed").join(of("min_distance", "mindist"), ["algo", "final_ratio", "seed"])


def versus_verify(grid: Grid, seeds: Sequence[int], ratio: float = 0.05, p_low: float | str | None = None) -> DataFrame:
    return _record(grid.spark, _together([call for s in seeds for call in (partial(grid.verify, ratio, s, p_low), partial(grid.reduced, "grow", "d2", ratio, s), partial(grid.srs, ratio, s))]))


def miss_false_table(grid: Grid, seeds: Sequence[int]) -> DataFrame:
    calls = [partial(grid.reduced, r, d, 0.05, s) for s in seeds for r, d in REDUCERS]
    return _record(grid.spark, _together(calls + [partial(grid.srs, x, s) for s in seeds for x in (0.05, 0.20)]))


def sweep_k(grid: Grid, seeds: Sequence[int], ks: Sequence[int | None] = (1, 2, 5, 10, 20, 50, None), ratio: float = 0.05) -> DataFrame:
    return _record(grid.spark, _together([partial(grid.reduced, "trim", "d2", ratio, s, k=k) for s in seeds for k in ks]))


def sweep_distance(grid: Grid, seeds: Sequence[int], ratio: float = 0.05) -> DataFrame:
    return _record(grid.spark, _together([partial(grid.reduced, r, d, ratio, s) for s in seeds for r in ("trim", "grow") for d in ("d1", "d2", "d3", "d4")]))


def sweep_miners(grid: Grid, seeds: Sequence[int], ratio: float = 0.05, miners: Sequence[str] = ("levelwise", "tree", "vertical", "dynamic", "maximal"), reducers: Sequence[str] = ("trim", "grow")) -> DataFrame:
    def run(reducer: str, miner: str, seed: int) -> tuple:
        row = list(grid.reduced(reducer, "d2", ratio, seed, miner=miner))
        row[1] = f"{reducer}_d2+{miner}"
        return tuple(row)

    return _record(grid.spark, _together([partial(run, r, m, s) for s in seeds for r in reducers for m in miners]))
