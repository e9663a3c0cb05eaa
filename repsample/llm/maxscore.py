"""Exact top-k inner products by MaxScore over signed integer components.

Every component of a vector is a term; a candidate's posting for it holds two impacts that are
never negative: how far the component lies above the shard's least value, and how far below its
greatest.  A query uses the first where its own component is positive and the second where it
is negative, so a score is a constant plus a sum of non-negative contributions, and the largest
possible contribution of each term is known for each shard.

For each query and shard the terms are split in two: terms are non-essential while their bounds
together cannot lift a candidate to the current k-th score.  The essential terms' postings are
traversed for all candidates of the shard; candidates that stay competitive are probed in the
non-essential terms, strongest first, and leave as soon as their bound falls short of the
threshold.  Shards are packed as blocks of bounded size; each block of queries first meets one
shard, whose k-th score is a floor for the query, and then with that floor every other shard; the
shards' lists of k are merged.

Vectors that are null or hold null or non-finite components take no part; empty vectors take none
either, and neither do rows without an id.  Vectors of different lengths never meet.  Ties go to the smaller id.  Repeated ids are
separate candidates; a query skips candidates with its own id.  An empty table gives an empty
result, and only the two named columns are read.  Components and scores beyond 64 bits stand at
the largest 64-bit number.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from repsample.llm.shared import written

SHARD_ROWS = 8192
QUERY_ROWS = 2048  # a shard is read again for so many queries
SHELF_SHARDS, SHELVES = 8, 64  # shards that share a shelf at most, and shelves before they do
PART_GROUPS = 32  # blocks of queries that a task holds beside a shelf
K = 5
LOWEST = -(2**63)  # no floor


def quantised(df: DataFrame, id_col: str, vector_col: str, scale: int = 256) -> DataFrame:
    """(id, terms array<bigint>): floor(scale * x) of every component of the vectors that take part."""
    x = F.col(vector_col).cast("array<double>")
    good = x.isNotNull() & (F.size(x) > 0) & F.forall(x, lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < F.lit(float("inf"))))
    return df.where(F.coalesce(good, F.lit(False)) & F.col(id_col).isNotNull()).select(F.col(id_col).cast("bigint").alias("vec"), F.transform(x, lambda v: F.floor(F.lit(float(scale)) * v)).alias("terms"))


def packed(matrix: np.ndarray) -> bytes:
    """Whole numbers in the fewest bytes that hold all of them."""
    low, high = int(matrix.min(initial=0)), int(matrix.max(initial=0))
    width = next(w for w in (1, 2, 4, 8) if -(1 << (8 * w - 1)) <= low and high < 1 << (8 * w - 1))
    return bytes([width]) + matrix.astype(f"<i{width}").tobytes()


def unpacked(blob: bytes, dim: int) -> np.ndarray:
    return np.frombuffer(blob, f"<i{blob[0]}", offset=1).astype(np.int64).reshape(-1, dim)


def blocks(rows: DataFrame, name: str, count: int, salt: int) -> DataFrame:
    """Rows dealt by hash into ``count`` blocks for each vector length, each packed as
    (dim, block, ids binary, data binary, floors binary) parts of at most ``SHARD_ROWS`` rows.
    Ids must not be null."""
    floor = F.col("floor") if "floor" in rows.columns else F.lit(None).cast("bigint")
    dealt = rows.withColumn("dim", F.size("terms")).withColumn(name, F.pmod(F.xxhash64(F.lit(salt), "vec", "terms"), F.lit(count)).cast("int")).withColumn("floor", F.coalesce(floor, F.lit(LOWEST)))

    def run(batches):
        held: dict[tuple[int, int], list[tuple[np.ndarray, ...]]] = {}

        def out(key):
            ids, data, floors = (np.concatenate(x) for x in zip(*held.pop(key), strict=True))
            for at in range(0, len(ids), SHARD_ROWS):
                part = slice(at, at + SHARD_ROWS)
                yield pa.record_batch([pa.array([key[0]], pa.int32()), pa.array([key[1]], pa.int32()), *(pa.array([x], pa.binary()) for x in (ids[part].tobytes(), packed(data[part]), floors[part].tobytes()))], names=["dim", name, f"{name}_ids", f"{name}_data", f"{name}_floors"])

        for b in batches:
            ids, floors, dims, of = (b.column(k).to_numpy(zero_copy_only=False) for k in (0, 2, 3, 4))
            values, starts = b.column(1).flatten().to_numpy(zero_copy_only=False), np.concatenate([[0], np.cumsum(dims)])
            for key in sorted(set(zip(dims.tolist(), of.tolist(), strict=True))):
                at = np.flatnonzero((dims == key[0]) & (of == key[1]))
                matrix = values[(starts[at][:, None] + np.arange(key[0])).ravel()].reshape(len(at), key[0])
                held.setdefault(key, []).append((ids[at].astype(np.int64), matrix.astype(np.int64), floors[at].astype(np.int64)))
                if sum(len(x[0]) for x in held[key]) >= SHARD_ROWS:
                    yield from out(key)
        for key in sorted(held):
            yield from out(key)

    # a range of block numbers goes to one task, so its rows arrive together
    return dealt.select("vec", "terms", "floor", "dim", name).repartition(count, "dim", name).mapInArrow(run, f"dim int, {name} int, {name}_ids binary, {name}_data binary, {name}_floors binary")


class Shard:
    """One block of candidates, ordered by id; sums are exact in floating point up to 2**53, and
    in whole numbers of any size beyond."""

    def __init__(self, ids: np.ndarray, data: np.ndarray) -> None:
        order = np.argsort(ids, kind="stable")
        self.ids, data = ids[order], data[order]
        self.low, self.high = data.min(axis=0), data.max(axis=0)
        self.data = data
        self.columns = np.ascontiguousarray(data.T).astype(np.float64)

    def top(self, own: int, query: np.ndarray, k: int, floor: float) -> list[tuple[int, int]]:
        """The k best (score, id); only those with at least ``floor`` need be there."""
        if float(np.abs(query).sum()) * max(1.0, float(np.abs(self.data).max())) >= 2**52:
            every = [(sum(int(a) * int(b) for a, b in zip(query, row, strict=True)), int(i)) for i, row in zip(self.ids, self.data, strict=True) if i != own]
            return sorted(every, key=lambda x: (-x[0], x[1]))[:k]
        q = query.astype(np.float64)
        base = float(np.where(q > 0, q * self.low, q * self.high).sum())
        bound = np.abs(q) * (self.high - self.low)
        order = np.argsort(bound, kind="stable")  # weakest term first
        within = np.cumsum(bound[order])
        alive = np.flatnonzero(self.ids != own)
        threshold = floor
        if not np.isfinite(threshold):
            # a first threshold from the leading rows, so that terms can be non-essential at all
            first = alive[: max(64, 4 * k)]
            if len(first) > k:
                threshold = float(np.partition(self.data[first] @ q, -k)[-k])
        # non-essential: the longest run of weak terms that cannot reach the threshold alone
        split = int(np.searchsorted(base + within, threshold, side="left")) if np.isfinite(threshold) else 0
        essential, others = order[split:], order[:split][::-1]
        if not len(essential):
            return []
        partial = q[essential] @ self.columns[essential]
        # what the terms not yet seen add at most, and at least (in terms of the raw products)
        most = float(np.where(q[others] > 0, q[others] * self.high[others], q[others] * self.low[others]).sum())
        partial = partial[alive]
        step = 8
        for at in range(0, len(others), step):
            keep = partial + most >= threshold
            if not keep.all():
                alive, partial = alive[keep], partial[keep]
            if not len(alive):
                return []
            probe = others[at : at + step]
            partial = partial + q[probe] @ self.columns[np.ix_(probe, alive)]
            most -= float(np.where(q[probe] > 0, q[probe] * self.high[probe], q[probe] * self.low[probe]).sum())
            if len(partial) > k:
                least = partial + float(np.where(q[others[at + step :]] > 0, q[others[at + step :]] * self.low[others[at + step :]], q[others[at + step :]] * self.high[others[at + step :]]).sum())
                threshold = max(threshold, float(np.partition(least, -k)[-k]))
        if len(partial) > k:
            cut = float(np.partition(partial, -k)[-k])
            keep = partial >= cut
            alive, partial = alive[keep], partial[keep]
        best = np.lexsort((self.ids[alive], -partial))[:k]
        return [(int(partial[i]), int(self.ids[alive[i]])) for i in best]


def _met(held: DataFrame, asked: DataFrame, k: int) -> DataFrame:
    """(query_id, vec_id, score): the k best of each query in each shard it meets, or those of them that reach its floor.

    Shards and queries meet by (dim, shelf, part), each sent once to that group: as a join every
    pair would be a row that holds both, and a side that looks small would be collected by the driver."""

    def run(shards: pa.Table, queries: pa.Table) -> pa.Table:
        out: list[tuple[int, int, int]] = []
        for dim, number, ids, data in zip(*(shards.column(c).to_pylist() for c in ("dim", "shard", "shard_ids", "shard_data")), strict=True):
            shard = None
            for q_ids, q_data, q_floors, block, home in zip(*(queries.column(c).to_pylist() for c in ("asked_ids", "asked_data", "asked_floors", "only", "without")), strict=True):
                if (block is not None and block != number) or home == number:
                    continue
                shard = shard or Shard(np.frombuffer(ids, np.int64), unpacked(data, dim))
                for own, query, floor in zip(np.frombuffer(q_ids, np.int64).tolist(), unpacked(q_data, dim), np.frombuffer(q_floors, np.int64).tolist(), strict=True):
                    out += [(own, i, min(max(s, -(2**63)), 2**63 - 1)) for s, i in shard.top(own, query, k, float("-inf") if floor == LOWEST else float(floor))]
        cols = list(zip(*out, strict=True)) if out else [(), (), ()]
        return pa.table([pa.array(c, pa.int64()) for c in cols], names=["query_id", "vec_id", "score"])

    left, right = (df.groupBy("dim", "shelf", "part") for df in (held.select("dim", "shelf", "part", "shard", "shard_ids", "shard_data"), asked.select("dim", "shelf", "part", "asked_ids", "asked_data", "asked_floors", "only", "without")))
    return left.cogroup(right).applyInArrow(run, "query_id bigint, vec_id bigint, score bigint")


def top_k(rows: DataFrame, queries: DataFrame, k: int = K) -> DataFrame:
    """(query_id, rank, vec_id, score) of (vec, terms) tables."""
    n, m = rows.count(), queries.count()
    shards, groups = max(1, -(-n // SHARD_ROWS)), max(1, -(-m // QUERY_ROWS))
    # neighbouring shards share a shelf, where queries are sent once for all of them; shelves are dealt to tasks
    wide = min(SHELF_SHARDS, max(1, shards // SHELVES))
    shelves, parts = -(-shards // wide), -(-groups // PART_GROUPS)
    held = written(blocks(rows, "shard", shards, 1), "shards")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = lambda found: found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    home = F.pmod("asked", F.lit(shards))
    shelf, none = lambda c: F.floor(F.col(c) / wide).cast("int"), F.lit(None).cast("int")
    # the first groups of queries are at home in the first shards, one after the other
    own = blocks(queries, "asked", groups, 2).withColumn("only", home).select("*", shelf("only").alias("shelf"), F.lit(0).alias("part"), none.alias("without"))
    first = written(_met(held.where(F.col("shard") < groups).select("*", shelf("shard").alias("shelf"), F.lit(0).alias("part")), own, k), "first-shards")
    if shards > 1:
        # vectors that share an id share the lower of their floors
        floors = first.groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.min("score").alias("floor")).where(F.col("n") >= k).select(F.col("query_id").alias("vec"), "floor")
        asked = blocks(queries.join(floors.hint("merge"), "vec", "left"), "asked", groups, 2)
        others = asked.select("*", F.explode(F.sequence(F.lit(0), F.lit(shelves - 1))).alias("shelf"), F.pmod("asked", F.lit(parts)).alias("part"), home.alias("without"), none.alias("only"))
        every = held.select("*", shelf("shard").alias("shelf"), F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"))
        first = first.unionByName(_met(every, others, k))
    return ranked(first).select("query_id", "rank", "vec_id", "score")
