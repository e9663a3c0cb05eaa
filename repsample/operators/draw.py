"""Draws of transaction ids.  A draw ranks ids by a keyed hash, so it needs no state, is the same on
any partitioning, and draws of growing size are nested.

An exact draw of any size costs one scan: a histogram over hash prefixes (at most ``16 ** PREFIX``
rows reach the driver) tells the prefix in which the m-th id falls; whole prefixes before it are a
plain filter, and only ids inside that one prefix are ranked.
"""

from __future__ import annotations

import math
from bisect import bisect_left
from collections.abc import Mapping, Sequence
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from repsample.sources.tables import stored

PREFIX = 4


def draw_key(seed: int, tid: str | Column = "tid") -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.col(tid).cast("string") if isinstance(tid, str) else tid.cast("string")))


def keyed(keys: DataFrame, seed: int) -> DataFrame:
    """Distinct (tid, h, prefix)."""
    return keys.select("tid").distinct().withColumn("h", draw_key(seed)).withColumn("prefix", F.substring("h", 1, PREFIX))


def _histogram(rows: DataFrame) -> list[tuple[str, int]]:
    found = rows.groupBy("prefix").count().toArrow()  # at most 16 ** PREFIX rows
    return sorted(zip(found["prefix"].to_pylist(), found["count"].to_pylist(), strict=True))


def draw_exact(keys: DataFrame, m: int, seed: int) -> DataFrame:
    """(tid, pos): a simple random sample without replacement of exactly m ids; pos is the rank by key from 0."""
    return draw_counted(keys, m, seed)[0]


def draw_counted(keys: DataFrame, m: int, seed: int) -> tuple[DataFrame, int]:
    """An exact draw, and how many ids it has: fewer than m where there are no more."""
    rows = keyed(keys, seed)
    counts = _histogram(rows)
    return _first(rows, counts, m), max(0, min(m, sum(n for _, n in counts)))


def _first(rows: DataFrame, counts: list[tuple[str, int]], m: int) -> DataFrame:
    """(tid, pos) of the m keyed rows of smallest key, from the histogram of their prefixes."""
    ends = list(accumulate(n for _, n in counts))
    if not counts or m <= 0:
        return rows.where(F.lit(False)).select("tid", F.lit(0).cast("bigint").alias("pos"))
    last = min(bisect_left(ends, m), len(counts) - 1)
    offsets = rows.sparkSession.createDataFrame(pa.table({"prefix": [p for p, _ in counts[: last + 1]], "before": [0, *ends[:last]]}))
    w = Window.partitionBy("prefix").orderBy("h", "tid")
    # at most 16 ** PREFIX offsets, whatever the table's size
    inside = rows.where(F.col("prefix") <= counts[last][0]).join(F.broadcast(offsets), "prefix")
    return inside.withColumn("pos", F.col("before") + F.row_number().over(w) - 1).where(F.col("pos") < m).select("tid", "pos")


def cutoff(keys: DataFrame, m: int, seed: int) -> str:
    """The draw key of the m-th id: ids whose key is at most that are the exact draw of m.

    As a predicate on the id it can be set below whatever builds the baskets."""
    rows = keyed(keys, seed)
    counts = _histogram(rows)
    ends = list(accumulate(n for _, n in counts))
    if not counts or m <= 0:
        return ""
    if m >= ends[-1]:
        return "g"  # beyond every hex digit
    at = bisect_left(ends, m)
    rank = m - (ends[at] - counts[at][1])
    # the ids of one prefix of 16 ** PREFIX
    return rows.where(F.col("prefix") == counts[at][0]).orderBy("h").limit(rank).agg(F.max("h")).first()[0]


def numbered(rows: DataFrame, by: str, width: int = 1 << 16) -> DataFrame:
    """rows with ``rank``, their number from 0 in the order of a whole-number column without repeats.

    Ranks are counted inside ranges of ``width`` values; only the ranges' sizes reach the driver, so
    no task sorts everything."""
    own = rows.withColumn("__range", F.floor(F.col(by) / width))
    counts = sorted((r[0], r[1]) for r in own.groupBy("__range").count().collect())
    before = rows.sparkSession.createDataFrame([(k, e - n) for (k, n), e in zip(counts, accumulate(n for _, n in counts), strict=True)], "__range bigint, __before bigint")
    w = Window.partitionBy("__range").orderBy(by)
    # a row for each range
    return own.join(F.broadcast(before), "__range").withColumn("rank", F.col("__before") + F.row_number().over(w) - 1).drop("__range", "__before")


def range_ranked(rows: DataFrame, by: str, weight: str | None = None) -> DataFrame:
    """rows with ``rank``, how much weight (how many rows, where none is given) comes before them in the
    order of a column without repeats.

    Rows are written in ranges of the column; ranks are counted inside ranges, and only the ranges'
    sums reach the driver, so no task sorts everything."""
    w = F.col(weight) if weight else F.lit(1)
    parts = stored(rows.repartitionByRange(by).withColumn("__part", F.spark_partition_id()), "ranges")
    sums = sorted(parts.groupBy("__part").agg(F.min(by).alias("least"), F.sum(w).alias("n")).collect(), key=lambda r: r["least"])
    ends = list(accumulate(r["n"] for r in sums))
    before = rows.sparkSession.createDataFrame([(r["__part"], end - r["n"]) for r, end in zip(sums, ends, strict=True)], "__part int, __before bigint")
    inside = Window.partitionBy("__part").orderBy(by).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    # a row for each range
    return parts.join(F.broadcast(before), "__part").withColumn("rank", F.col("__before") + F.sum(w).over(inside) - w).drop("__part", "__before")


def draw_ratio(keys: DataFrame, ratio: float, seed: int) -> DataFrame:
    """An exact draw of ``floor(ratio * N)`` ids."""
    rows = keyed(keys, seed)
    counts = _histogram(rows)
    return _first(rows, counts, math.floor(ratio * sum(n for _, n in counts) + 1e-9))


def bernoulli_limit(ratio: float) -> str:
    """The hash prefix below which an id is kept with the given probability."""
    return f"{min(round(ratio * 16**8), 16**8 - 1):08x}"


def draw_bernoulli(keys: DataFrame, ratio: float, seed: int) -> DataFrame:
    """Each id is kept with the given probability; the size is random, and there is no shuffle."""
    return keys.where(draw_key(seed) < bernoulli_limit(ratio))


def bucket_numbers(buckets: int, chosen: int, seed: int) -> list[int]:
    """Which buckets a seed picks."""
    return sorted(np.random.default_rng(seed).permutation(buckets)[:chosen].tolist())


def bucket_column(buckets: int) -> Column:
    """The draw bucket of an id, by the first two hex digits of its hash under a fixed key."""
    return (F.conv(F.substring(draw_key(0), 1, 2), 16, 10).cast("int") * buckets / 256).cast("int")


def draw_buckets(store: DataFrame, ratio: float, buckets: int, seed: int) -> DataFrame:
    """Rows of a random set of draw buckets.  On a store partitioned by ``draw_bucket`` only their
    directories are read."""
    return store.where(F.col("draw_bucket").isin(bucket_numbers(buckets, max(1, round(ratio * buckets)), seed)))


def draw_reservoir(keys: DataFrame, m: int, seed: int) -> DataFrame:
    """One pass over ids of unknown number: every task keeps its m smallest keys, and the smallest m
    of those are the draw.  Equal to :func:`draw_exact`."""
    rows = keys.select("tid", draw_key(seed).alias("h"))

    def smallest(batches):
        held = pa.table({"tid": pa.array([], pa.int64()), "h": pa.array([], pa.string())})
        for b in batches:
            held = pa.concat_tables([held, pa.Table.from_batches([b])]).group_by(["tid", "h"]).aggregate([])
            if len(held) > 2 * m:
                held = held.sort_by([("h", "ascending"), ("tid", "ascending")]).slice(0, m)
        yield from held.select(["tid", "h"]).sort_by([("h", "ascending"), ("tid", "ascending")]).slice(0, m).to_batches()

    kept = rows.mapInArrow(smallest, "tid bigint, h string").distinct()
    return kept.orderBy("h", "tid").limit(m).select("tid")


def draw_skip(keys: DataFrame, m: int, seed: int) -> DataFrame:
    """Sequential selection by skipping: the draw is split over the partitions by a hypergeometric
    law from their counts, and each partition jumps from one chosen row to the next."""
    # written first: the counts and the jumps must see the same partitions
    rows = stored(keys.select("tid").withColumn("part", F.spark_partition_id()), "skip-keys").repartitionByRange("part").sortWithinPartitions("part", "tid")
    sizes = sorted((r[0], r[1]) for r in rows.groupBy("part").count().collect())
    rng = np.random.default_rng(seed)
    share = rng.multivariate_hypergeometric([n for _, n in sizes], min(m, sum(n for _, n in sizes)), method="marginals") if sizes else []
    plan = {p: (n, int(s)) for (p, n), s in zip(sizes, share, strict=True)}

    def places(part: int) -> np.ndarray:
        n, s = plan[part]
        own = np.random.default_rng([seed, part])
        chosen, here = [], -1
        for left in range(s, 0, -1):  # the gap to the next of `left` rows among those that remain
            room = n - here - 1
            u, gap, stay = own.random(), 0, 1.0
            while gap < room - left:
                stay *= (room - left - gap) / (room - gap)
                if stay <= u:
                    break
                gap += 1
            here += gap + 1
            chosen.append(here)
        return np.array(chosen, np.int64)

    def jump(batches):
        now, at, chosen = None, 0, None
        for b in batches:
            part = b.column(1).to_numpy()
            cuts = np.concatenate([[0], np.flatnonzero(np.diff(part)) + 1, [len(part)]])
            for x, y in zip(cuts, cuts[1:], strict=False):
                if part[x] != now:
                    now, at, chosen = part[x], 0, places(int(part[x]))
                inside = chosen[(chosen >= at) & (chosen < at + y - x)] - at + x
                yield pa.record_batch([b.column(0).take(pa.array(inside))], names=["tid"])
                at += y - x

    return rows.mapInArrow(jump, "tid bigint")


def draw_stratified(keys: DataFrame, by: str, rates: Mapping[str, float], seed: int) -> DataFrame:
    """For each stratum the ``floor(rate * size)`` ids of smallest key; strata without a rate give none."""
    rows = keys.select("tid", by).distinct().where(F.col(by).isin(list(rates)))
    rows = rows.withColumn("h", draw_key(seed)).withColumn("prefix", F.substring("h", 1, PREFIX))
    # as in an exact draw: whole prefixes are a filter, and only the ids of each stratum's last prefix are ranked
    found = sorted(map(tuple, rows.groupBy(by, "prefix").count().collect()))
    sizes: dict[str, int] = {}
    for stratum, _, n in found:
        sizes[stratum] = sizes.get(stratum, 0) + n
    marks: dict[str, tuple[str, int]] = {}  # the prefix in which a stratum's draw ends, and how many ids of it are drawn
    before = dict.fromkeys(sizes, 0)
    for stratum, prefix, n in found:
        want = math.floor(sizes[stratum] * rates[stratum] + 1e-9)
        if before[stratum] < want:
            marks[stratum] = (prefix, want - before[stratum])
        before[stratum] += n
    kind = keys.schema[by].dataType.simpleString()
    ends = keys.sparkSession.createDataFrame([(k, p, n) for k, (p, n) in marks.items()], f"`{by}` {kind}, mark string, room bigint")
    inside = rows.join(F.broadcast(ends), by).where(F.col("prefix") <= F.col("mark"))  # a row for each stratum
    w = Window.partitionBy(by).orderBy("h", "tid")
    last = inside.where(F.col("prefix") == F.col("mark")).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= F.col("room"))
    return inside.where(F.col("prefix") < F.col("mark")).select("tid", by).unionByName(last.select("tid", by))


def replicate_draws(keys: DataFrame, seeds: Sequence[int], m: int) -> DataFrame:
    """(seed, tid): independent exact draws, all in one job over the keys."""
    rows = keys.select("tid").distinct().withColumn("seed", F.explode(F.lit(list(seeds))))
    rows = rows.withColumn("h", F.md5(F.concat(F.col("seed").cast("string"), F.lit(":"), F.col("tid").cast("string")))).withColumn("prefix", F.substring("h", 1, PREFIX))
    # whole prefixes come first; only ids inside the prefix where a draw ends are ranked
    ends: dict[int, tuple[str, int]] = {}
    for seed, prefix, n in sorted(map(tuple, rows.groupBy("seed", "prefix").count().collect())):
        before = ends.get(seed, ("", 0))[1]
        if before < m:
            ends[seed] = (prefix, before + n)
    marks = keys.sparkSession.createDataFrame([(s, p) for s, (p, _) in ends.items()] or [(0, "")], "seed int, mark string")
    inside = rows.join(F.broadcast(marks), "seed").where(F.col("prefix") <= F.col("mark"))  # a row for each seed
    size = rows.join(F.broadcast(marks), "seed").where(F.col("prefix") < F.col("mark")).groupBy("seed").agg(F.count(F.lit(1)).alias("n"))
    w = Window.partitionBy("seed").orderBy("h", "tid")
    last = inside.where(F.col("prefix") == F.col("mark")).withColumn("rank", F.row_number().over(w)).join(F.broadcast(size), "seed", "left").where(F.col("rank") + F.coalesce("n", F.lit(0)) <= m)
    return inside.where(F.col("prefix") < F.col("mark")).select("seed", "tid").unionByName(last.select("seed", "tid"))


def plan_sample_size(eps: float, delta: float, items: int) -> int:
    """Rows needed so that all of so many supports are within eps with probability 1 - delta."""
    return math.ceil(math.log(2 * items / delta) / (2 * eps * eps))
