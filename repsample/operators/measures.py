"""Accuracy and cost measures of a result against the ground truth."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _met(truth: DataFrame, found: DataFrame, *keep: str) -> DataFrame:
    a = truth.select("itemset", *keep, F.lit(True).alias("in_d"))
    b = found.select("itemset", *keep, F.lit(True).alias("in_s"))
    return a.join(b, ["itemset", *keep], "full_outer").select(*keep, F.coalesce("in_d", F.lit(False)).alias("in_d"), F.coalesce("in_s", F.lit(False)).alias("in_s"))


def _counts():
    d, s = F.col("in_d"), F.col("in_s")
    return F.count_if(d).alias("n_d"), F.count_if(s).alias("n_s"), F.count_if(d & ~s).alias("n_missing"), F.count_if(~d & s).alias("n_false")


def _accuracy():
    both = F.col("n_d") + F.col("n_s")
    return F.round(F.when(both == 0, 1.0).otherwise(1 - (F.col("n_missing") + F.col("n_false")) / both), 9).alias("accuracy")


def accuracy(truth: DataFrame, found: DataFrame) -> DataFrame:
    """(n_d, n_s, n_missing, n_false, accuracy): one less the normalised symmetric difference; 1 where both are empty."""
    return _met(truth, found).agg(*_counts()).select("*", _accuracy())


def accuracy_by_k(truth: DataFrame, found: DataFrame) -> DataFrame:
    return _met(truth, found, "k").groupBy("k").agg(*_counts()).select("*", _accuracy())


def miss_false(truth: DataFrame, found: DataFrame) -> DataFrame:
    """(n_missing, n_false, missed_share, false_share): shares of the true sets."""
    n = F.greatest(F.col("n_d"), F.lit(1))
    return _met(truth, found).agg(*_counts()).select("n_missing", "n_false", F.round(F.col("n_missing") / n, 9).alias("missed_share"), F.round(F.col("n_false") / n, 9).alias("false_share"))


def summarize_runs(runs: DataFrame) -> DataFrame:
    """Means, deviations and 95 % half-widths of run records by algorithm and ratio."""
    n = F.count(F.lit(1))
    return runs.groupBy("algo", "final_ratio").agg(n.alias("runs"), F.round(F.avg("accuracy"), 9).alias("accuracy"), F.round(F.coalesce(F.stddev_samp("accuracy"), F.lit(0.0)), 9).alias("accuracy_sd"), F.round(1.96 * F.coalesce(F.stddev_samp("accuracy"), F.lit(0.0)) / F.sqrt(n), 9).alias("accuracy_ci"))


def time_at_accuracy(curve: DataFrame, wanted: float) -> DataFrame:
    """(algo, seconds): by straight lines between the points of each (algo, accuracy, seconds) curve."""
    w = Window.partitionBy("algo").orderBy("accuracy")
    step = curve.withColumn("a0", F.lag("accuracy").over(w)).withColumn("t0", F.lag("seconds").over(w))
    inside = step.where((F.col("accuracy") >= wanted) & (F.col("a0") < wanted))
    return inside.select("algo", (F.col("t0") + (F.lit(wanted) - F.col("a0")) / (F.col("accuracy") - F.col("a0")) * (F.col("seconds") - F.col("t0"))).alias("seconds"))


def scan_stats(df: DataFrame) -> dict[str, int]:
    """Files and bytes that a plan's scans read."""
    plan = df._jdf.queryExecution().optimizedPlan()
    return {"files": len(df.inputFiles()), "plan_bytes": int(str(plan.stats().sizeInBytes()))}


class PhaseTimer:
    """Seconds by phase; an action must run inside its phase."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    @contextmanager
    def phase(self, name: str):
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began


def evaluations(m: int, n: int, k: int | None, reducer: str) -> int:
    """How many candidates a fixed-size reducer looks at, counted by its rule."""
    total, live, size = 0, m, m if reducer == "trim" else 0
    while (size > n) if reducer == "trim" else (size < n):
        step = min(k or live, live)
        left, gone = live, 0
        while left > 0 and size != n:
            total += min(step, left)
            left -= step
            gone += 1
            size += -1 if reducer == "trim" else 1
        live -= gone
    return total
