"""Trim and grow reducers over basket DataFrames.

``shards=1`` is the sequential method: all baskets of the base sample go to one task in draw order.
``shards=P`` deals the baskets by hash; every shard reduces its own towards the global supports,
and the union is the kept sample: one shuffle, no driver loop.  For D2, D3 and D4 the union is at
most as far from the base sample as the shards are on average.  ``frozen`` passes are pure
DataFrame steps: within a pass counts stand still and every group gives its best row.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from repsample.operators.draw import numbered
from repsample.operators.kernel import Kernel, Trace, grow, grow_each, trim, trim_each
from repsample.operators.supports import counts_array, exact
from repsample.sources.tables import stored

TRACE = "shard int, ord bigint, pos bigint, tid bigint, stage int, group_id int, size bigint, dist double, dist_evals bigint"
LEAST_SHARD = 1000  # rows that a shard should keep


@dataclass(frozen=True)
class Base:
    """A base sample: encoded baskets (tid, pos, items), its dictionary, and its size.  Baskets of few
    items may come as (tid, pos, mask), bits in the order of the item ids."""

    baskets: DataFrame
    items: DataFrame
    size: int

    def counts(self) -> np.ndarray:
        return counts_array(self.items)


MASKS = 1 << 18  # masks that are taken apart at once


def _of_masks(mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Lengths and items of masks, the items of each in order."""
    lengths, items = [np.bitwise_count(mask).astype(np.int64)], [np.zeros(0, np.int16)]
    for at in range(0, len(mask), MASKS):
        bits = np.unpackbits(np.ascontiguousarray(mask[at : at + MASKS], "<i8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        items.append(np.nonzero(bits)[1].astype(np.int16))
    return np.concatenate(lengths), np.concatenate(items)


def _csr(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    table = table.sort_by([("pos", "ascending"), ("tid", "ascending")]).combine_chunks()
    if "mask" in table.column_names:
        lengths, items = _of_masks(table["mask"].to_numpy())
        return table["tid"].to_numpy(), table["pos"].to_numpy(), np.concatenate([[0], np.cumsum(lengths)]), items
    items = table["items"].combine_chunks()
    if isinstance(items, pa.ChunkedArray):
        items = pa.concat_arrays(items.chunks)
    lengths = items.value_lengths().fill_null(0).to_numpy()
    return table["tid"].to_numpy(), table["pos"].to_numpy(), np.concatenate([[0], np.cumsum(lengths)]), items.flatten().to_numpy()


def _rows(shard: int, tid: np.ndarray, pos: np.ndarray, trace: Trace, upto: int | None = None) -> pa.Table:
    at = np.array(trace.pos[:upto], np.int64)
    n = len(at)
    num = [a / b for a, b in trace.dist[:upto]]
    return pa.table({
        "shard": pa.array(np.full(n, shard), pa.int32()), "ord": pa.array(np.arange(1, n + 1), pa.int64()), "pos": pa.array(pos[at], pa.int64()), "tid": pa.array(tid[at], pa.int64()),
        "stage": pa.array(trace.stage[:upto], pa.int32()), "group_id": pa.array(trace.group[:upto], pa.int32()), "size": pa.array(trace.size[:upto], pa.int64()), "dist": pa.array(num, pa.float64()), "dist_evals": pa.array(trace.evals[:upto], pa.int64()),
    })


def reduced_trace(base: Base, n: int, reducer: str = "trim", dist: str = "d2", k: int | None = 10, p: float | str | None = None, stop: str = "fixed", granularity: str = "pass", shards: int = 1, min_keep: int = 1, told: bool = False) -> DataFrame:
    """The changes in order: rows removed (trim) or added and not rolled back (grow).

    The broadcast counts are one number for each item of the base sample."""
    counts = base.counts()
    shared = base.baskets.sparkSession.sparkContext.broadcast(counts)
    m, support = base.size, exact(p) if p is not None else None

    def run(shard: int, table: pa.Table) -> pa.Table:
        tid, pos, indptr, indices = _csr(table)
        kernel = Kernel(indptr, indices, shared.value, m, dist, support)
        own = n if shards == 1 else max(1, round(n * len(tid) / m))
        if reducer == "trim":
            _, trace = trim(kernel, len(tid), own, k, stop, min_keep, told)
            return _rows(shard, tid, pos, trace)
        chosen, trace = grow(kernel, len(tid), own, k, stop, granularity, told)
        return _rows(shard, tid, pos, trace, len(chosen))

    rows = base.baskets.select("tid", "pos", "mask" if "mask" in base.baskets.columns else "items")
    if shards == 1:

        def single(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = list(batches)
            if held:
                yield from run(0, pa.Table.from_batches(held)).to_batches()

        return rows.coalesce(1).mapInArrow(single, TRACE)
    hashed = F.conv(F.substring(F.md5(F.concat(F.lit("shard:"), F.col("tid").cast("string"))), 1, 7), 16, 10).cast("int")
    dealt = rows.withColumn("shard", hashed % shards)
    return dealt.groupBy("shard").applyInArrow(lambda key, table: run(key[0].as_py(), table), TRACE)


def traces_of_each(base: Base, sizes: Sequence[int], reducer: str = "trim", dist: str = "d2", k: int | None = 10, p: float | str | None = None) -> DataFrame:
    """The traces of ``min_distance`` (rolled back by single additions) for several sizes, with what they share made
    and held once: ``trace_of`` has that of one size."""
    shared = base.baskets.sparkSession.sparkContext.broadcast(base.counts())
    m, support, sizes = base.size, exact(p) if p is not None else None, sorted(set(sizes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(batches)
        if not held:
            return
        tid, pos, indptr, indices = _csr(pa.Table.from_batches(held))
        del held
        kernel = Kernel(indptr, indices, shared.value, m, dist, support)
        if reducer == "trim":
            first, after = trim_each(kernel, len(tid), sizes, k)
            yield from told(tid, pos, first, np.zeros(len(first.pos), np.int64))
            del first
            for n, own in zip(sizes, after, strict=True):
                yield from told(tid, pos, own, np.full(len(own.pos), n), max(len(tid) - n, 0))
        else:
            trace, kept = grow_each(kernel, len(tid), sizes, k)
            # the least size that keeps an addition; greater ones keep it too
            yield from told(tid, pos, trace, np.array(sizes)[np.searchsorted(kept, np.arange(1, max(kept) + 1))])

    def told(tid: np.ndarray, pos: np.ndarray, trace: Trace, target: np.ndarray, done: int = 0) -> list[pa.RecordBatch]:
        table = _rows(0, tid, pos, trace, len(target))
        table = table.set_column(1, "ord", pa.array(np.arange(done + 1, done + 1 + len(target)), pa.int64()))
        return table.append_column("target", pa.array(target, pa.int64())).to_batches(1 << 16)

    rows = base.baskets.select("tid", "pos", "mask" if "mask" in base.baskets.columns else "items")
    return rows.coalesce(1).mapInArrow(run, f"{TRACE}, target bigint")


def trace_of(traces: DataFrame, n: int, m: int, reducer: str) -> DataFrame:
    """The trace of one size among ``traces_of_each``, of a base sample of m rows."""
    if reducer == "trim":
        own = ((F.col("target") == 0) & (F.col("ord") <= m - n)) | (F.col("target") == n)
    else:
        own = F.col("target") <= n
    return traces.where(own).drop("target")


def shard_count(n: int, wanted: int) -> int:
    """At most as many shards as leave each of them ``LEAST_SHARD`` rows."""
    return max(1, min(wanted, n // LEAST_SHARD))


def kept_tids(base: Base, trace: DataFrame, reducer: str) -> DataFrame:
    """(tid) of the kept sample."""
    if reducer == "trim":
        return base.baskets.select("tid").join(trace.select("tid"), "tid", "left_anti")
    return trace.select("tid")


def oblivious(base: Base, n: int) -> DataFrame:
    """Trim in draw order without any distance: a filter on the draw position."""
    return base.baskets.where(F.col("pos") >= base.size - n).select("tid")


def frozen_pass(live: DataFrame, counts: DataFrame, size: int, base_items: DataFrame, m: int, k: int, sign: int) -> DataFrame:
    """(group_id, tid): the best row of each group of k live rows in draw order under D2, all
    scored with the same counts.  live: (tid, pos, item); counts: (item, n) of the kept sample."""
    after = size + sign
    rows = live.select("tid", "pos").distinct()
    groups = numbered(rows, "pos").withColumn("group_id", F.floor(F.col("rank") / k)).drop("rank")
    score = F.lit(m) + F.lit(2 * sign) * (F.lit(m) * F.coalesce("c", F.lit(0)) - F.lit(after) * F.col("n_base"))
    scored = live.join(base_items.select("item", F.col("n").alias("n_base")), "item").join(counts.select("item", F.col("n").alias("c")), "item", "left").groupBy("tid").agg(F.sum(score).alias("score"))
    w = Window.partitionBy("group_id").orderBy("score", "pos")
    return groups.join(scored, "tid").withColumn("rank", F.row_number().over(w)).where("rank = 1").select("group_id", "tid")


def frozen(pairs: DataFrame, base_items: DataFrame, m: int, n: int, k: int = 10, reducer: str = "trim", batches: int = 1) -> DataFrame:
    """(tid) kept by frozen passes; pairs: (tid, pos, item) of the base sample.  Every pass is one
    job whose result is written; a pass is split into ``batches`` by group number, with counts
    taken anew for each."""
    live, chosen, size = pairs, None, m if reducer == "trim" else 0
    sign = -1 if reducer == "trim" else 1
    while size != n:
        for batch in range(batches):
            if size == n:
                break
            kept = live if reducer == "trim" else (pairs.join(chosen, "tid", "left_semi") if chosen is not None else pairs.where(F.lit(False)))
            counts = kept.groupBy("item").agg(F.count(F.lit(1)).alias("n"))
            picked = frozen_pass(live, counts, size, base_items, m, k, sign)
            if batches > 1:
                picked = picked.where(F.col("group_id") % batches == batch)
            picked = stored(picked.orderBy("group_id").limit(abs(size - n)).select("tid"), "frozen-pass")
            moved = picked.count()
            if not moved and batch == batches - 1:
                raise RuntimeError("a pass changed nothing")
            size += sign * moved
            chosen = picked if chosen is None else chosen.unionByName(picked)
            live = stored(live.join(picked, "tid", "left_anti"), "frozen-live")
    return live.select("tid").distinct() if reducer == "trim" else chosen
