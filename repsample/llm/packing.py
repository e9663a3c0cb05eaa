"""Variable-capacity best-fit packing of token sequences.

Sequences longer than the largest permitted length are cut into pieces of that length; nothing is
dropped.  Pieces are dealt into shards by hash, about ``SHARD_PIECES`` each, and every shard packs
its own: longest piece first, each into the fullest open bin that still holds it.  Where none
does, a bin is opened, and its length is chosen among all permitted ones by least cost for each
token that it can expect to hold: the new piece and the smaller pieces still to come.  At the end
each bin is cut down to the cheapest permitted length that holds its contents.

Null and empty texts have one token, the end mark.  Repeated rows are separate pieces, told apart
by ``copy``; equal lengths are taken in the order of id, copy and piece, so the result depends on
the rows only, not on their order or partitions.  An empty table gives an empty result.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repsample.llm.byte_bpe import encode_text, encoder
from repsample.llm.shared import kind_of

LENGTHS = (512, 1024, 2048, 4096, 8192)
SHARD_PIECES = 40_000


def cost(length: int) -> float:
    """Of a sequence of that length: a fixed part, a linear part, and attention's square."""
    return 64.0 + length + length * length / 32768


def pack(sizes: np.ndarray, lengths: Sequence[int] = LENGTHS) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """Bin and offset of every piece, taken in the given order (longest first), and the final
    length of every bin.  Every size must be at most the largest permitted length."""
    lengths = sorted(lengths)
    n = len(sizes)
    up = sizes[::-1]  # ascending
    tail = np.concatenate([[0], np.cumsum(up, dtype=np.int64)])  # of the k smallest pieces
    fits = {room: int(np.searchsorted(up, room, side="right")) for room in range(lengths[-1] + 1)} if n > 4 * lengths[-1] else None
    of, offset = np.empty(n, np.int64), np.empty(n, np.int64)
    filled: list[int] = []
    open_by_room: dict[int, list[int]] = {}
    mask = 0  # bit r: a bin with r tokens of room is open
    for i, size in enumerate(map(int, sizes)):
        there = mask >> size
        if there and size:
            room = size + (there & -there).bit_length() - 1
            stack = open_by_room[room]
            b = stack.pop()
            if not stack:
                mask &= ~(1 << room)
        else:
            left = n - 1 - i
            best = None
            for length in lengths[bisect_left(lengths, max(size, 1)) :]:
                k = fits[length - size] if fits else int(np.searchsorted(up, length - size, side="right"))
                hold = min(length, size + int(tail[min(k, left)]))
                price = cost(length) / max(hold, 1)
                if best is None or price < best[0]:
                    best = (price, length)
            b, room = len(filled), best[1]
            filled.append(0)
        of[i], offset[i] = b, filled[b]
        filled[b] += size
        room -= size
        if room:
            open_by_room.setdefault(room, []).append(b)
            mask |= 1 << room
    return of, offset, [lengths[bisect_left(lengths, max(x, 1))] for x in filled]


def token_lengths(df: DataFrame, id_col: str, text_col: str, rank_file: str, pattern: str) -> DataFrame:
    """(id, n_tokens): byte-level tokens of a local rank file and one end mark."""

    def run(batches):
        enc = encoder(rank_file, pattern)
        for b in batches:
            n = [len(encode_text(enc, t.as_py())) + 1 for t in b.column(1)]
            yield pa.record_batch([b.column(0), pa.array(n, pa.int64())], names=[id_col, "n_tokens"])

    return df.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind_of(df, id_col)}, n_tokens bigint")


def pieces(rows: DataFrame, id_col: str, longest: int) -> DataFrame:
    """(id, copy, piece, start, size) of every row of (id, n_tokens)."""
    block = 4096
    same = rows.groupBy(id_col, "n_tokens").agg(F.count(F.lit(1)).alias("times"))
    # explode in two steps, so that no row ever holds a long array
    same = same.withColumn("high", F.explode(F.sequence(F.lit(0).cast("bigint"), F.expr(f"(times - 1) div {block}"))))
    same = same.withColumn("copy", F.explode(F.sequence(F.col("high") * block, F.least(F.col("high") * block + block, F.col("times")) - 1)))
    same = same.withColumn("piece", F.explode(F.sequence(F.lit(0).cast("bigint"), F.expr(f"greatest(n_tokens - 1, 0) div {longest}"))))
    return same.select(id_col, "n_tokens", "copy", "piece", (F.col("piece") * longest).alias("start"), F.least(F.lit(longest).cast("bigint"), F.col("n_tokens") - F.col("piece") * longest).alias("size"))


def packed(rows: DataFrame, id_col: str, lengths: Sequence[int] = LENGTHS, shard_pieces: int = SHARD_PIECES) -> DataFrame:
    """(id, copy, piece, start, size, shard, bin, bin_length, bin_offset) of every piece of (id, n_tokens)."""
    lengths = sorted(lengths)
    cut = pieces(rows, id_col, lengths[-1])
    # the number of shards comes from the table, so a shard's size does not grow with it
    n = cut.select(F.count(F.lit(1))).first()[0]
    shards = max(1, -(-n // shard_pieces))
    dealt = cut.withColumn("shard", F.pmod(F.xxhash64(id_col, "n_tokens", "copy", "piece"), F.lit(shards))).drop("n_tokens")

    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by([("size", "descending"), (id_col, "ascending"), ("copy", "ascending"), ("piece", "ascending")])
        of, offset, final = pack(group["size"].to_numpy(), lengths)
        return group.append_column("bin", pa.array(of)).append_column("bin_length", pa.array(np.array(final, np.int64)[of] if len(of) else np.zeros(0, np.int64))).append_column("bin_offset", pa.array(offset))

    schema = f"`{id_col}` {kind_of(rows, id_col)}, copy bigint, piece bigint, start bigint, size bigint, shard bigint, bin bigint, bin_length bigint, bin_offset bigint"
    return dealt.groupBy("shard").applyInArrow(run, schema)
