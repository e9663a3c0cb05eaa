"""End to end: draw, count single items, reduce, mine, derive rules."""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repsample.operators import mine
from repsample.operators.baselines import sample_pairs, size_of
from repsample.operators.draw import cutoff, draw_counted, draw_key
from repsample.operators.measures import PhaseTimer
from repsample.operators.reduce import Base, kept_tids, reduced_trace, shard_count
from repsample.operators.supports import dictionary, encoded, least
from repsample.sources import baskets
from repsample.sources.tables import stored


@dataclass(frozen=True)
class Result:
    frequent: DataFrame
    rules: DataFrame | None
    kept: DataFrame
    size: int
    seconds: dict[str, float]
    dist_evals: int


def drawn_pairs(source: baskets.Source, ratio: float, seed: int) -> tuple[DataFrame, int, int]:
    """(pairs, how many baskets, how many in the population) of an exact draw, built from the drawn ids only.

    The ids are read once and written; the draw is a predicate on the id, below the basket build."""
    keys = stored(source.keys(), "keys")
    population = keys.count()
    m = math.floor(ratio * population + 1e-9)
    cut = cutoff(keys, m, seed)
    return stored(source.build(lambda tid: draw_key(seed, tid) <= cut), "drawn-pairs"), m, population


def _encoded_base(own: DataFrame, order: DataFrame, m: int) -> tuple[Base, DataFrame]:
    own = stored(own.join(order, "tid"), "base-pairs")
    items = dictionary(own)  # over written supports
    rows = stored(encoded(own, items, items.count(), ("tid", "pos")), "baskets")
    return Base(rows, items, m), own


def base_sample(pairs: DataFrame, m: int, seed: int) -> tuple[Base, DataFrame]:
    """The base sample of m baskets of a built population, encoded and written, and its (tid, item) pairs.

    Only the ids are ranked; the basket shuffle moves the sample and not the population."""
    drawn, size = draw_counted(pairs, m, seed)
    return _encoded_base(pairs, stored(drawn, "draw"), size)


def masked(pairs: DataFrame, name: str) -> tuple[list[str], DataFrame | None]:
    """All items of the pairs, sorted, and the written (tid, mask) of their baskets; None where the items are over ``mine.MASK_ITEMS``."""
    names = [r[0] for r in pairs.select("item").distinct().limit(mine.MASK_ITEMS + 1).collect()]
    if len(names) > mine.MASK_ITEMS or None in names:
        return [], None
    names.sort()
    return names, stored(mine.item_masks(pairs, names), f"{name}-masks")


def mask_base(masks: DataFrame, names: list[str], m: int, seed: int) -> tuple[Base, list[str]]:
    """The base sample of m baskets of a population of masks, with masks, and its items."""
    spark = masks.sparkSession
    drawn, size = draw_counted(masks, m, seed)
    rows = stored(masks.join(drawn, "tid").select("tid", "pos", "mask"), "base-masks")
    n = mine.mask_counts(rows, names)
    own = [i for i, c in enumerate(n) if c]  # items that the base sample lacks have no id
    if len(own) < len(n):
        bits = (F.call_function("shiftleft", F.call_function("shiftright", F.col("mask"), F.lit(i)).bitwiseAND(F.lit(1)), F.lit(at)) for at, i in enumerate(own))
        coded = reduce(lambda a, b: a.bitwiseOR(b), bits, F.lit(0).cast("bigint"))
        rows = stored(rows.select("tid", "pos", coded.alias("mask")), "base-coded")
    items = spark.createDataFrame([(at, names[i], n[i]) for at, i in enumerate(own)], "item_id int, item string, n bigint")
    return Base(rows, items, size), [names[i] for i in own]


def base_of(source: baskets.Source, ratio: float, seed: int) -> tuple[Base, DataFrame, int]:
    """The same of a population that is not built: only drawn baskets ever are.  Also its size."""
    own, m, population = drawn_pairs(source, ratio, seed)
    drawn, size = draw_counted(own, m, seed)
    return *_encoded_base(own, stored(drawn, "draw"), size), population


def srs_of(source: baskets.Source, ratio: float, p: float | str, seed: int, max_k: int | None = None) -> DataFrame:
    """Level-wise mining of a plain random sample that is drawn below the basket build."""
    own, m, _ = drawn_pairs(source, ratio, seed)
    return mine.mine_levelwise(own, least(p, m), max_k)


def reduce_and_mine(pairs: DataFrame | baskets.Source, p: float | str, confidence: float | str | None = None, base: float = 0.30, final: float = 0.05, reducer: str = "trim", dist: str = "d2", k: int | None = 10, stop: str = "fixed", granularity: str = "pass", miner: str = "levelwise", seed: int = 7, shards: int = 1, max_k: int | None = None, population: int | None = None, prepared: tuple[Base, DataFrame] | None = None, traced: DataFrame | None = None) -> Result:
    """The whole method.  Ratios are of the population; the same support holds on the kept sample.
    ``traced`` is this reduction's trace, where it is known."""
    timer = PhaseTimer()
    with timer.phase("draw"):
        if isinstance(pairs, baskets.Source):
            ready, own, n_all = base_of(pairs, base, seed)
        else:
            n_all = population or size_of(pairs)
            ready, own = prepared or base_sample(pairs, math.floor(base * n_all + 1e-9), seed)
    n = max(1, math.floor(final * n_all + 1e-9))
    with timer.phase("reduce"):
        trace = traced if traced is not None else stored(reduced_trace(ready, n, reducer, dist, k, p if dist == "d1" else None, stop, granularity, shard_count(n, shards)), "trace")
        evals = trace.groupBy("shard").agg(F.max("dist_evals").alias("e")).agg(F.sum("e")).first()[0] or 0
        kept = stored(kept_tids(ready, trace, reducer), "kept")
        size = kept.count()
    with timer.phase("mine"):
        rows = sample_pairs(own.select("tid", "item"), kept)
        found = mine_by(miner, rows, least(p, size), max_k)
        found = stored(found, "frequent")
    rules = mine.rules(found, size, confidence) if confidence is not None else None
    return Result(found, rules, kept, size, timer.seconds, int(evals))


def reduce_and_mine_masks(base: Base, names: list[str], p: float | str, n: int, reducer: str, dist: str, k: int | None, stop: str, granularity: str, max_k: int | None = None, traced: DataFrame | None = None) -> Result:
    """Reduction and level-wise mining of a base sample that holds masks; names are its items in the order of their ids."""
    timer = PhaseTimer()
    with timer.phase("reduce"):
        trace = traced if traced is not None else stored(reduced_trace(base, n, reducer, dist, k, p if dist == "d1" else None, stop, granularity), "trace")
        evals = trace.agg(F.max("dist_evals")).first()[0] or 0
        kept = stored(base.baskets.join(trace.select("tid"), "tid", "left_anti" if reducer == "trim" else "left_semi").select("tid", "mask"), "kept")
        size = kept.count()
    with timer.phase("mine"):
        found = stored(mine.mine_masks(kept, names, least(p, size), max_k), "frequent")
    return Result(found, None, kept.select("tid"), size, timer.seconds, int(evals))


def mine_by(miner: str, rows: DataFrame, enough: int, max_k: int | None = None) -> DataFrame:
    if miner in ("levelwise", "tree"):
        return mine.MINERS[miner](rows, enough, max_k)
    found = mine.MINERS[miner](rows, enough)
    return found.where(F.col("k") <= max_k) if max_k else found


def budgeted(pairs: DataFrame | baskets.Source, p: float | str, seconds: float, trial: float = 0.01, **options) -> Result:
    """A run whose kept sample is as large as the time allows: mining time is taken to grow with the
    sample, from a trial run."""
    first = reduce_and_mine(pairs, p, final=trial, **options)
    fixed = first.seconds["draw"] + first.seconds["reduce"]
    rate = max(first.seconds["mine"], 1e-6) / trial
    final = min(options.get("base", 0.30), max(trial, (seconds - fixed) / rate))
    return reduce_and_mine(pairs, p, final=final, **options) if final > trial else first
