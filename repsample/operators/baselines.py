"""What the reducers are compared with, and older ideas of samples and outliers."""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repsample.operators import mine
from repsample.operators.draw import draw_exact, draw_ratio, range_ranked
from repsample.operators.supports import exact, least
from repsample.sources.tables import stored


def size_of(pairs: DataFrame) -> int:
    return pairs.select("tid").distinct().count()


def mine_exact(pairs: DataFrame, p: float | str, max_k: int | None = None) -> DataFrame:
    """All frequent sets of the population: the ground truth."""
    return mine.mine_levelwise(pairs, least(p, size_of(pairs)), max_k)


def sample_pairs(pairs: DataFrame, tids: DataFrame) -> DataFrame:
    return pairs.join(tids.select("tid"), "tid", "left_semi")


def srs_mine(pairs: DataFrame, ratio: float, p: float | str, seed: int, max_k: int | None = None) -> DataFrame:
    """Level-wise mining of a plain random sample at the same support."""
    drawn = stored(draw_ratio(pairs, ratio, seed), "srs-draw")
    return mine.mine_levelwise(stored(sample_pairs(pairs, drawn), "srs-pairs"), least(p, drawn.count()), max_k)


def lowered(p: float | str, m: int, delta: float = 1e-3) -> float:
    """The support at which a sample of m rows is mined so that a set of support p is missed with
    probability delta at most; never under half of p."""
    q = float(exact(p))
    return max(q - math.sqrt(math.log(1 / delta) / (2 * m)), q / 2)


def negative_border(frequent: set[tuple[str, ...]], items: set[str], max_k: int | None = None) -> list[tuple[str, ...]]:
    """Minimal sets that are not frequent though all their subsets are: missing single items, and
    the candidates of every level that are not frequent."""
    out = [(x,) for x in items if (x,) not in frequent]
    by_size: dict[int, set[tuple[str, ...]]] = {}
    for s in frequent:
        by_size.setdefault(len(s), set()).add(s)
    for k, level in by_size.items():
        if max_k is None or k < max_k:
            out += [c for c in mine.next_level(level) if c not in frequent]
    return sorted(out)


def verify_mine(pairs: DataFrame, ratio: float, p: float | str, seed: int, p_low: float | str | None = None, delta: float = 1e-3, max_k: int | None = None, second_pass: bool = False) -> tuple[DataFrame, DataFrame]:
    """(frequent sets, border failures): mine a sample at a lowered support, then count its sets and
    their negative border in one scan of the population.

    Single items are counted by hash aggregation and only frequent ones reach the driver; sets of
    two items or more are counted over the items that they hold.  A border set that is frequent in
    the population may have frequent supersets that were never counted; with ``second_pass``
    candidates grow from the failures until none is left, so the result is exact."""
    spark = pairs.sparkSession
    size = size_of(pairs)
    drawn = stored(draw_ratio(pairs, ratio, seed), "verify-draw")
    m = drawn.count()
    low = lowered(p, m, delta) if p_low is None else p_low
    found = {tuple(r["items"]) for r in mine.mine_levelwise(sample_pairs(pairs, drawn), max(1, least(f"{float(low):.12f}", m)), max_k).select("items").collect()}
    enough = least(p, size)
    good = {(r["item"],): r["n"] for r in mine.frequent_singles(pairs, enough).collect()}
    known: set[tuple[str, ...]] = set(good)

    def count(sets: list[tuple[str, ...]]) -> None:
        known.update(sets)
        names = spark.createDataFrame([(x,) for x in sorted({x for s in sets for x in s})], "item string")
        baskets = mine.frequent_baskets(pairs, names)
        good.update((s, n) for s, n in mine.count_sets(baskets, sets).items() if n >= enough)

    wanted = sorted({s for s in found if len(s) > 1} | set(negative_border(found, set(), max_k)))
    if wanted:
        count(wanted)
    failures = {s: n for s, n in good.items() if s not in found}
    while second_pass:
        levels: dict[int, set[tuple[str, ...]]] = {}
        for s in good:
            levels.setdefault(len(s), set()).add(s)
        fresh = [c for k, level in levels.items() if max_k is None or k < max_k for c in mine.next_level(level) if c not in known]
        if not fresh:
            break
        count(fresh)
    return mine._table(spark, sorted(good.items())), mine._table(spark, sorted(failures.items()))


def progressive_mine(pairs: DataFrame, schedule: Sequence[int], p: float | str, seed: int, accept: Callable[[DataFrame], bool], max_k: int | None = None) -> list[tuple[int, int]]:
    """(size, sets found) of each step: samples of one keyed order grow until the user accepts."""
    trace = []
    for m in schedule:
        found = mine.mine_levelwise(sample_pairs(pairs, draw_exact(pairs, m, seed)), least(p, m), max_k)
        trace.append((m, found.count()))
        if accept(found):
            break
    return trace


def dynamic_sample(pairs: DataFrame, step: int, p: float | str, seed: int, tol: float = 0.05, max_k: int | None = None) -> list[tuple[int, float]]:
    """(size, change) until two results in a row differ by no more than tol (as 1 - accuracy), or the whole population is mined."""
    size, before, out = size_of(pairs), None, []
    for k in range(1, -(-size // step) + 1):
        m = min(step * k, size)
        now = {r[0] for r in mine.mine_levelwise(sample_pairs(pairs, draw_exact(pairs, m, seed)), least(p, m), max_k).select("itemset").collect()}
        if before is not None:
            change = len(now ^ before) / max(len(now) + len(before), 1)
            out.append((m, change))
            if change <= tol or m == size:
                break
        before = now
    return out


def trimmed_mean(df: DataFrame, col: str, alpha: float) -> DataFrame:
    """(n_kept, trimmed_mean): the mean without the alpha shares at both ends, by rank.

    Ranks come from counts of distinct values, range by range, so no task sorts everything."""
    values = df.where(F.col(col).isNotNull()).groupBy(F.col(col).cast("double").alias("v")).agg(F.count(F.lit(1)).alias("n"))
    ranked = range_ranked(values, "v", "n").withColumn("lo", F.col("rank")).withColumn("hi", F.col("rank") + F.col("n"))
    size = F.broadcast(ranked.agg(F.max("hi").alias("size")))  # one row
    cut = ranked.join(size).withColumn("cut", F.floor(F.col("size") * alpha + 1e-9))
    use = F.greatest(F.lit(0), F.least("hi", F.col("size") - F.col("cut")) - F.greatest("lo", F.col("cut")))
    return cut.agg(F.sum(use).cast("bigint").alias("n_kept"), F.round(F.sum(use * F.col("v")) / F.sum(use), 6).alias("trimmed_mean"))


def mean_outliers(df: DataFrame, key: str, col: str, bound: float) -> DataFrame:
    """(key, col) of rows farther from the mean than so many standard deviations."""
    one = df.agg(F.avg(col).alias("mean"), F.stddev_samp(col).alias("sd"))
    return df.join(F.broadcast(one)).where(F.abs(F.col(col) - F.col("mean")) > bound * F.col("sd")).select(key, col)


def median_outliers(df: DataFrame, key: str, col: str, bound: float) -> DataFrame:
    """(key, col) of rows farther from the median than so many median absolute deviations."""
    middle = df.agg(F.percentile(col, F.lit(0.5)).alias("med"))
    spread = df.join(F.broadcast(middle)).agg(F.percentile(F.abs(F.col(col) - F.col("med")), F.lit(0.5)).alias("mad"))
    return df.join(F.broadcast(middle)).join(F.broadcast(spread)).where(F.abs(F.col(col) - F.col("med")) > bound * F.col("mad")).select(key, col)


def robust_location(df: DataFrame, col: str, c: float = 1.345, rounds: int = 12) -> float:
    """A location estimate with bounded influence: means of rows weighted down beyond c spreads."""
    mid, spread = df.agg(F.percentile(col, F.lit(0.5)).alias("a"), F.percentile(col, F.lit(0.75)).alias("b")).first()
    scale = max(abs(spread - mid) / 0.6745, 1e-12)
    for _ in range(rounds):
        w = F.least(F.lit(1.0), c * scale / F.greatest(F.abs(F.col(col) - mid), F.lit(1e-12)))
        then = df.agg((F.sum(w * F.col(col)) / F.sum(w)).alias("x")).first()[0]
        if abs(then - mid) < 1e-9 * scale:
            return float(then)
        mid = then
    return float(mid)
