"""A basket generator after the published description of such data: transactions are filled from
weighted potentially frequent patterns that share items with their predecessors and are corrupted
by dropping items."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession


def patterns(items: int, count: int, avg_len: float, seed: int, shared: float = 0.5) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """(patterns, weights, how much each is corrupted); a fixed-size driver-side table."""
    rng = np.random.default_rng(seed)
    out: list[np.ndarray] = []
    for i in range(count):
        n = min(max(1, rng.poisson(avg_len - 1) + 1), items)
        old = out[-1] if i else np.zeros(0, np.int64)
        take = min(len(old), n, int(round(min(1.0, rng.exponential(shared)) * n)))
        head = rng.permutation(old)[:take]
        fresh = np.setdiff1d(rng.permutation(items)[: n + take], head)[: n - take]
        out.append(np.unique(np.concatenate([head, fresh])))
    weights = rng.exponential(1.0, count)
    return out, weights / weights.sum(), np.clip(rng.normal(0.5, 0.1**0.5, count), 0, 1)


def baskets(spark: SparkSession, n: int, items: int = 1000, count: int = 2000, avg_len: float = 10, avg_pattern: float = 4, seed: int = 7, partitions: int = 8) -> DataFrame:
    """(tid, item) of n transactions, made where they are needed; a row depends on its id only."""
    shared = spark.sparkContext.broadcast(patterns(items, count, avg_pattern, seed))

    def fill(tid: int) -> list[int]:
        sets, weights, loss = shared.value
        rng = np.random.default_rng([seed, tid])
        want, held = max(1, rng.poisson(avg_len)), set()
        for j in rng.choice(len(sets), 4 * want, p=weights):
            part = sets[j]
            while len(part) > 1 and rng.random() < loss[j]:
                part = np.delete(part, rng.integers(len(part)))
            if len(held) + len(part) > want and held and rng.random() < 0.5:
                break
            held.update(part.tolist())
            if len(held) >= want:
                break
        return sorted(held)

    def run(batches):
        for b in batches:
            made = [(t, f"i{x:04d}") for t in b["id"].tolist() for x in fill(t)]
            yield pd.DataFrame(made, columns=["tid", "item"])

    return spark.range(0, n, 1, partitions).mapInPandas(run, "tid bigint, item string")


def stats(pairs: DataFrame) -> dict[str, float]:
    from pyspark.sql import functions as F

    row = pairs.groupBy("tid").count().agg(F.count(F.lit(1)).alias("n"), F.avg("count").alias("mean"), F.max("count").alias("longest")).first()
    return {"baskets": row["n"], "mean_length": row["mean"], "longest": row["longest"], "items": pairs.select("item").distinct().count()}
