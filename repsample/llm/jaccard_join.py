r"""N-gram Jaccard self-join by PartEnum signatures, exact.

A text's set holds its distinct five-word shingles as 64-bit hashes.  Sets are banded by size so
that two sets of Jaccard similarity 0.75 or more share a band (a set just above a band's end
belongs to both).  Such sets differ in at most ``k = (|r| + |s|) / 7`` elements.  In a band the
shingle domain is split by hash into first-level partitions of ``N2`` second-level parts each,
and for every partition all subsets of ``N2 - K2`` parts are enumerated: a signature is the
partition, the subset and the set's projection on it.  Killing every non-empty signature of a
partition with e non-empty parts takes ``min(K2 + 1, e)`` differences; a set therefore emits its
partitions in order until that weight has passed k, and two similar sets share a signature
among those emitted.  Bands below ``FINE`` elements have one element a part.  Should a set's whole
weight not exceed its k, its band is redone for all sets with one element a part, which cannot
fail, so no link is ever lost.

The sets that share a signature form a list.  Signatures travel packed (a few rows for each
task and bucket, numbers in arrays) and lists of equal members are one.  Before shingle sets
meet, a pair must pass its size bound and a parity sketch (bits that count elements modulo two;
their Hamming distance never exceeds that of the sets): both are necessary conditions, so nothing
is lost, and sets that share just a passage fall out here.  Links are found in rounds, so that a
group of g near copies costs about g comparisons and not g * g: a forest over each list, then
each member's nearest in another component, and at last every pair of a list whose members are
still in different components.  Every link is confirmed on the whole sets.

Texts with one to four words have one shingle, the whole sequence; null and empty texts have an
empty set and link with nothing.  Equal sets are one node of the join; repeated rows and ids
keep one output row each.  Elements and nodes are 64-bit hashes: with n distinct sets two of
them meet by chance with probability n * n / 2**65.  An empty table gives an empty result.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repsample.llm.components import components
from repsample.llm.shared import arrow_map, kind_of, written
from repsample.llm.words import Texts, mix, pair_hash, slices, windows, word_hashes

SHINGLE = 5
N2, K2 = 2, 1
FINE = 7  # bands of fewer than 2**FINE elements
BUCKET_SIGNATURES = 1_000_000
BLOCK = 8192  # of a list's members
TASK_MEMBERS = 100_000  # rows of lists for each task that compares them
PAIRS_HELD = 1_000_000  # pairs that such a task holds before it sends them
BLOOM_BITS = 1 << 26  # at most; fewer for fewer sets


def shingle_sets(texts: Texts) -> tuple[np.ndarray, np.ndarray]:
    """(values, offsets): the sorted distinct shingles of each text of a slice."""
    words, doc = word_hashes(texts)
    grams, at = windows(words, doc, SHINGLE)
    of = doc[at]
    n = np.bincount(doc, minlength=len(texts))
    short = np.flatnonzero((n > 0) & (n < SHINGLE))
    if len(short):
        begin = np.searchsorted(doc, short)
        whole = mix(n[short].astype(np.uint64))
        for k in range(SHINGLE - 1):
            there = n[short] > k
            whole[there] = pair_hash(whole[there], words[begin[there] + k])
        grams, of = np.concatenate([grams, whole]), np.concatenate([of, short])
    order = np.lexsort((grams, of))
    grams, of = grams[order], of[order]
    if len(grams):
        new = np.ones(len(grams), bool)
        new[1:] = (grams[1:] != grams[:-1]) | (of[1:] != of[:-1])
        grams, of = grams[new], of[new]
    return grams, np.searchsorted(of, np.arange(len(texts) + 1))


def node_ids(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """A hash of each set, as signed 64-bit; of the empty set 0."""
    total = np.zeros(len(values) + 1, np.uint64)
    np.cumsum(mix(values + np.uint64(0x51ED270B)), out=total[1:])
    size = np.diff(offsets).astype(np.uint64)
    return np.where(size > 0, pair_hash(total[offsets[1:]] - total[offsets[:-1]], size), np.uint64(0)).view(np.int64)


def sketches(values: np.ndarray, offsets: np.ndarray) -> list[bytes]:
    """Parity bits of each set, a power of two and at least twice its size of them."""
    size = np.diff(offsets)
    bits = 1 << np.maximum(6, np.ceil(np.log2(np.maximum(size * 2, 1))).astype(np.int64))
    base = np.concatenate([[0], np.cumsum(bits)])
    of = np.repeat(np.arange(len(size)), size)
    flags = np.bincount(base[of] + (values & (bits[of] - 1).astype(np.uint64)).astype(np.int64), minlength=base[-1]) & 1
    data = np.packbits(flags.astype(np.uint8), bitorder="little").tobytes()
    return [data[a // 8 : b // 8] for a, b in zip(base, base[1:], strict=False)]


def _fold(sketch: np.ndarray, words: int) -> np.ndarray:
    while sketch.shape[-1] > words:
        half = sketch.shape[-1] // 2
        sketch = sketch[..., :half] ^ sketch[..., half:]
    return sketch


def similar(a: np.ndarray, b: np.ndarray) -> bool:
    """The link condition on two sorted sets: 100 * intersection >= 75 * union."""
    same = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * same >= 75 * (len(a) + len(b) - same)


def bands(size: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(which sets, band, largest partner) for a set's own band and the band below it."""
    own = np.floor(np.log2(np.maximum(size, 1))).astype(np.int64)
    begin = np.int64(1) << own
    below = (size > 0) & (own > 0) & (3 * size <= 4 * (begin - 1))
    here = np.flatnonzero(size > 0)
    under = np.flatnonzero(below)
    return [(here, own[here], 4 * size[here] // 3), (under, own[under] - 1, begin[under] - 1)]


def signatures(values: np.ndarray, offsets: np.ndarray, fine: frozenset[int] = frozenset()) -> tuple[np.ndarray, np.ndarray, list[int]]:
    """(signature, set index) pairs, and the bands whose partitions are too coarse for some set."""
    size = np.diff(offsets)
    sigs, owners, coarse = [], [], set()
    for which, band, partner in bands(size):
        if not len(which):
            continue
        k = (size[which] + partner) // 7
        single = (band < FINE) | np.isin(band, list(fine))
        # one element a part: the k + 1 smallest elements
        low = which[single]
        if len(low):
            take = np.minimum(k[single] + 1, size[low])
            of = np.repeat(np.arange(len(low)), take)
            at = np.arange(take.sum()) - np.repeat(np.cumsum(take) - take, take) + offsets[low][of]
            sigs.append(pair_hash(values[at], (band[single][of] + 1000).astype(np.uint64)))
            owners.append(low[of])
        high = which[~single]
        if not len(high):
            continue
        k, band = k[~single], band[~single]
        of = np.repeat(np.arange(len(high)), size[high])
        at = np.arange(size[high].sum()) - np.repeat(np.cumsum(size[high]) - size[high], size[high]) + offsets[high][of]
        x = values[at]
        # half of the band's least size in first-level partitions, in the order of the hashes
        count = np.uint64(1) << (band - 1).astype(np.uint64)
        part = ((x >> np.uint64(32)) * count[of]) >> np.uint64(32)
        sub = (((x & np.uint64(0xFFFFFFFF)) * np.uint64(N2)) >> np.uint64(32)).astype(np.int64)
        first = np.ones(len(x), bool)
        first[1:] = (part[1:] != part[:-1]) | (of[1:] != of[:-1])
        start = np.flatnonzero(first)
        g_of, g_part = of[start], part[start]
        mixed = mix(x)
        sums = [np.add.reduceat(np.where(sub == j, mixed, np.uint64(0)), start) for j in range(N2)]
        counts = [np.add.reduceat((sub == j).astype(np.int32), start) for j in range(N2)]
        weight = np.minimum(K2 + 1, sum((c > 0).astype(np.int64) for c in counts))
        run = np.concatenate([[0], np.cumsum(weight)])
        head = np.searchsorted(g_of, np.arange(len(high) + 1))
        before = run[:-1] - run[head[:-1]][g_of]
        coarse.update(band[run[head[1:]] - run[head[:-1]] <= k].tolist())
        out = before <= k[g_of]
        for t, subset in enumerate(combinations(range(N2), N2 - K2)):
            keep = np.flatnonzero(out & (sum(counts[j] for j in subset) > 0))
            sig = pair_hash(g_part[keep], ((band[g_of[keep]] << 8) + t).astype(np.uint64))
            for j in subset:
                sig = pair_hash(sig, sums[j][keep])
            sigs.append(sig)
            owners.append(high[g_of[keep]])
    if not sigs:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64), []
    return np.concatenate(sigs), np.concatenate(owners), sorted(coarse)


def set_table(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(doc, n_shingles, node, sketch): one row for each text."""

    def run(b):
        n, node, sketch = [], [], []
        for t in slices(b.column(1)):
            values, offsets = shingle_sets(t)
            n.append(np.diff(offsets))
            node.append(node_ids(values, offsets))
            sketch += sketches(values, offsets)
        return pa.record_batch([b.column(0), pa.array(np.concatenate(n).astype(np.int64)), pa.array(np.concatenate(node)), pa.array(sketch, pa.binary())], names=["doc", "n_shingles", "node", "sketch"])

    return arrow_map(df.select(id_col, text_col), run, f"doc {kind_of(df, id_col)}, n_shingles bigint, node bigint, sketch binary")


def packed_signatures(df: DataFrame, text_col: str, buckets: int, fine: frozenset[int]) -> DataFrame:
    """(bucket, nodes, counts, signatures): for each batch and bucket the nodes that have
    signatures there, how many each, and the signatures, as arrays of numbers.  A row of bucket
    -1 has in ``nodes`` the bands that some set found too coarse."""

    def run(batches):
        held: list[tuple[np.ndarray, np.ndarray]] = []
        held_n, coarse = 0, set()

        def flush():
            sig, node = np.concatenate([a for a, _ in held]), np.concatenate([b for _, b in held])
            bucket = (sig >> np.uint64(32)) % np.uint64(buckets)
            order = np.lexsort((sig, node, bucket))
            sig, node, bucket = sig[order], node[order], bucket[order]
            new = np.ones(len(sig), bool)
            new[1:] = (sig[1:] != sig[:-1]) | (node[1:] != node[:-1])
            sig, node, bucket = sig[new], node[new], bucket[new]
            cuts = np.searchsorted(bucket, np.arange(buckets + 1, dtype=np.uint64))
            rows = []
            for k in np.flatnonzero(np.diff(cuts)):
                a, b = cuts[k], cuts[k + 1]
                ids, times = np.unique(node[a:b], return_counts=True)
                rows.append((int(k), ids.tobytes(), times.astype(np.uint32).tobytes(), sig[a:b].tobytes()))
            held.clear()
            for at in range(0, len(rows), 64):
                part = list(zip(*rows[at : at + 64], strict=True))
                yield pa.record_batch([pa.array(part[0], pa.int32()), *(pa.array(c, pa.binary()) for c in part[1:])], names=["bucket", "nodes", "counts", "signatures"])

        for b in batches:
            for t in slices(b.column(0)):
                values, offsets = shingle_sets(t)
                sig, owner, bad = signatures(values, offsets, fine)
                coarse.update(bad)
                held.append((sig, node_ids(values, offsets)[owner]))
                held_n += len(sig)
                if held_n >= BUCKET_SIGNATURES:
                    yield from flush()
                    held_n = 0
        if held_n:
            yield from flush()
        if coarse:
            yield pa.record_batch([pa.array([-1], pa.int32()), pa.array([np.array(sorted(coarse), np.int64).tobytes()], pa.binary()), pa.array([b""], pa.binary()), pa.array([b""], pa.binary())], names=["bucket", "nodes", "counts", "signatures"])

    return df.select(text_col).mapInArrow(run, "bucket int, nodes binary, counts binary, signatures binary")


def _bucket_lists(blobs: list[tuple[bytes, bytes, bytes]]):
    """Record batches (list, a, b) of one bucket."""
    sig = np.concatenate([np.frombuffer(s, np.uint64) for _, _, s in blobs])
    node = np.concatenate([np.repeat(np.frombuffer(ids, np.int64), np.frombuffer(times, np.uint32)) for ids, times, _ in blobs])
    order = np.argsort(sig, kind="stable")
    sig, node = sig[order], node[order]
    same = sig[1:] == sig[:-1]
    shared = np.zeros(len(sig), bool)
    shared[1:] |= same
    shared[:-1] |= same
    sig, node = sig[shared], node[shared]
    order = np.lexsort((node, sig))
    sig, node = sig[order], node[order]
    new = np.ones(len(sig), bool)
    new[1:] = (sig[1:] != sig[:-1]) | (node[1:] != node[:-1])
    sig, node = sig[new], node[new]
    if not len(sig):
        return
    begin = np.flatnonzero(np.concatenate([[True], sig[1:] != sig[:-1]]))
    size = np.diff(np.append(begin, len(sig)))
    names = pair_hash(np.add.reduceat(mix(node.view(np.uint64)), begin), size.astype(np.uint64)).view(np.int64)
    _, first = np.unique(names, return_index=True)
    first = first[size[first] > 1]
    small = first[size[first] <= BLOCK]
    for at in range(0, len(small), 20_000):
        part = small[at : at + 20_000]
        n = size[part]
        where = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(begin[part], n)
        members = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]).astype(np.int32)), pa.array(node[where]))
        yield pa.record_batch([pa.array(names[part]), members, pa.array([[]] * len(part), pa.list_(pa.int64()))], names=["list", "a", "b"])
    for g in first[size[first] > BLOCK]:
        members = node[begin[g] : begin[g] + size[g]]
        cut = [members[i : i + BLOCK] for i in range(0, len(members), BLOCK)]
        for i, a in enumerate(cut):
            for j in range(i, len(cut)):
                name = int(pair_hash(names[g : g + 1].view(np.uint64), np.uint64(i << 32 | j)).view(np.int64)[0])
                yield pa.record_batch([pa.array([name]), pa.array([a], pa.list_(pa.int64())), pa.array([cut[j] if j > i else []], pa.list_(pa.int64()))], names=["list", "a", "b"])


def shared_lists(packed: DataFrame, buckets: int) -> DataFrame:
    """(list, a, b): nodes that share a signature, each distinct list of nodes once.

    A list is one row (members in a, b empty); one of more than ``BLOCK`` members is a row for
    each pair of its blocks.  Buckets are taken one after the other, so memory is that of one.
    Bands that are too coarse come through as rows without members."""

    def run(batches):
        now, held = None, []
        for b in batches:
            for bucket, *blob in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if bucket < 0:
                    bands_found = np.frombuffer(blob[0], np.int64)
                    empty = pa.array([[]] * len(bands_found), pa.list_(pa.int64()))
                    yield pa.record_batch([pa.array(bands_found), empty, empty], names=["list", "a", "b"])
                    continue
                if bucket != now and held:
                    yield from _bucket_lists(held)
                    held = []
                now = bucket
                held.append(tuple(blob))
        if held:
            yield from _bucket_lists(held)

    return packed.repartition(buckets, "bucket").sortWithinPartitions("bucket").mapInArrow(run, "list bigint, a array<bigint>, b array<bigint>").dropDuplicates(["list"])


def _bloom(values: np.ndarray, size: int) -> np.ndarray:
    """Two bit positions for each value."""
    h = mix(values.astype(np.int64).view(np.uint64))
    return np.stack([h & np.uint64(size - 1), (h >> np.uint64(32)) & np.uint64(size - 1)]).astype(np.int64)


def needed_sets(df: DataFrame, text_col: str, pairs: DataFrame) -> DataFrame:
    """(node, elements): the sets of the nodes in (a, b), each once.

    A Bloom filter of fixed size keeps most other sets off the shuffle; the join that follows
    drops the rest, so a full filter costs time and never a result."""
    wanted = written(pairs.select(F.col("a").alias("node")).unionByName(pairs.select(F.col("b").alias("node"))).distinct(), "wanted-sets")

    size = min(BLOOM_BITS, max(1 << 19, 1 << (16 * wanted.count()).bit_length()))

    def bits(batches):
        held = np.zeros(size, bool)
        for b in batches:
            held[_bloom(b.column(0).to_numpy(), size).ravel()] = True
        on = np.packbits(held)
        chunks = [(i, on[i * 65536 : (i + 1) * 65536]) for i in range(len(on) // 65536)]
        chunks = [(i, c.tobytes()) for i, c in chunks if c.any()]
        yield pa.record_batch([pa.array([i for i, _ in chunks], pa.int32()), pa.array([c for _, c in chunks], pa.binary())], names=["part", "bits"])

    def either(group: pa.Table) -> pa.Table:
        out = np.zeros(65536, np.uint8)
        for x in group["bits"]:
            out |= np.frombuffer(x.as_py(), np.uint8)
        return pa.table({"part": group["part"][:1], "bits": pa.array([out.tobytes()], pa.binary())})

    filled = np.zeros(size // 8, np.uint8)
    for part, chunk in wanted.mapInArrow(bits, "part int, bits binary").groupBy("part").applyInArrow(either, "part int, bits binary").toLocalIterator():
        filled[part * 65536 : (part + 1) * 65536] = np.frombuffer(chunk, np.uint8)
    shared = df.sparkSession.sparkContext.broadcast(filled.tobytes())  # BLOOM_BITS / 8 bytes at most

    def run(batches):
        on = np.frombuffer(shared.value, np.uint8)
        seen: set[int] = set()
        for b in batches:
            ids, blobs = [], []
            for t in slices(b.column(0)):
                values, offsets = shingle_sets(t)
                node = node_ids(values, offsets)
                at = _bloom(node, size)
                hit = ((on[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1).all(axis=0)
                for i in np.flatnonzero(hit):
                    if int(node[i]) not in seen:
                        seen.add(int(node[i]))
                        ids.append(int(node[i]))
                        blobs.append(values[offsets[i] : offsets[i + 1]].tobytes())
            yield pa.record_batch([pa.array(ids, pa.int64()), pa.array(blobs, pa.binary())], names=["node", "elements"])

    made = df.select(text_col).mapInArrow(run, "node bigint, elements binary")
    return written(made.join(wanted, "node", "left_semi").dropDuplicates(["node"]), "needed-sets")


def confirmed(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The (a, b) pairs whose sets are similar."""
    met = pairs.join(sets.select(F.col("node").alias("b"), F.col("elements").alias("of_b")), "b").join(sets.select(F.col("node").alias("a"), F.col("elements").alias("of_a")), "a")

    def run(b):
        keep = [similar(np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)) for x, y in zip(b.column(2), b.column(3), strict=True)]
        keep = pa.array(keep, pa.bool_())
        return pa.record_batch([b.column(0).filter(keep), b.column(1).filter(keep)], names=["a", "b"])

    return arrow_map(met.select("a", "b", "of_a", "of_b"), run, "a bigint, b bigint")


def _list_work(node, comp, right, n, sketch, mode):
    """(i, to, far) of one list, by the sizes and sketches of its members (see :func:`list_pairs`)."""
    words = min(map(len, sketch)) // 8
    bits = np.stack([_fold(np.frombuffer(s, np.uint64), words) for s in sketch])
    g, blocks = len(node), right.any()
    taken = np.zeros(g, bool)
    names, of, times = np.unique(comp, return_inverse=True, return_counts=True)
    most = of == np.argmax(times)
    if mode == "forest":
        # the member nearest to the majority of each bit goes first: in a group of copies, the original
        flags = np.unpackbits(bits.view(np.uint8), axis=1)
        usual = np.packbits(2 * flags.sum(axis=0) > g).view(np.uint64)
        order = np.argsort(np.bitwise_count(bits ^ usual).sum(axis=1, dtype=np.int64), kind="stable")
    else:
        order = np.flatnonzero(~most)
    for i in order:
        if taken[i]:
            continue
        to = 3 * np.maximum(n, n[i]) <= 4 * np.minimum(n, n[i])
        to[i] = False
        if blocks:
            to &= right != right[i]
        if mode != "forest":
            to &= of != of[i]
            if mode == "all":
                to[:i] &= most[:i]
        to = np.flatnonzero(to)
        if not len(to):
            continue
        far = np.bitwise_count(bits[to] ^ bits[i]).sum(axis=1, dtype=np.int64)
        near = 7 * far <= n[to] + n[i]
        to, far = to[near], far[near]
        if not len(to):
            continue
        j = int(np.argmin(far))
        if mode == "all":
            yield np.full(len(to), i), to, far
            continue
        yield np.array([i]), to[j : j + 1], far[j : j + 1]
        if mode == "forest":
            fresh = ~taken[to]
            yield to[fresh], np.full(int(fresh.sum()), i), far[fresh]
            taken[to] = taken[i] = True


def list_pairs(members: DataFrame, mode: str, tasks: int) -> DataFrame:
    """(a, b), a < b, each once: pairs of one list that sizes and parity sketches leave.

    ``forest``: in each list, members take all that they may link with and that is not yet taken,
    the most central first; each member then names the nearest of those that took it.
    ``nearest``: each member outside a list's largest component names its nearest in another one.
    In both a node keeps one pair over all lists, and every node that may link with any has one.
    ``all``: every pair of members in different components.

    ``tasks``, in proportion to the rows of members, bounds how often a node comes out: once a task."""

    def run(batches):
        held, found = [], []

        def work(rows):
            lists, node, comp, right, n, sketch = rows
            cuts = np.concatenate([[0], np.flatnonzero(lists[1:] != lists[:-1]) + 1, [len(lists)]])
            for x, y in zip(cuts, cuts[1:], strict=False):
                if y - x > 1:
                    found.extend((node[x + i], node[x + to], far) for i, to, far in _list_work(node[x:y], comp[x:y], right[x:y], n[x:y], sketch[x:y], mode))

        def settle():
            """What the task has found so far, each node (or pair) once."""
            a, b, far = (np.concatenate(v) if v else np.zeros(0, np.int64) for v in (zip(*found, strict=True) if found else ([], [], [])))
            if mode == "all":
                a, b = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)]), axis=1)
                far = np.zeros(len(a), np.int64)
            elif len(a):
                best = np.lexsort((b, far, a))
                best = best[np.concatenate([[True], a[best][1:] != a[best][:-1]])]
                a, b, far = a[best], b[best], far[best]
            found[:] = [(a, b, far)]
            return len(a)

        def out():
            a, b, far = found.pop()
            return pa.record_batch([pa.array(a), pa.array(b), pa.array(far)], names=["a", "b", "far"])

        for batch in batches:
            rows = [*(batch.column(k).to_numpy(zero_copy_only=False) for k in range(5)), batch.column(5).to_pylist()]
            if held:
                rows = [*(np.concatenate([h, r]) for h, r in zip(held[:5], rows[:5], strict=True)), held[5] + rows[5]]
            # the last list may go on in the next batch
            last = int(np.searchsorted(rows[0], rows[0][-1], side="left"))
            if last:
                work([r[:last] for r in rows])
                if settle() > PAIRS_HELD:
                    yield out()
            held = [r[last:] for r in rows]
        if held:
            work(held)
        settle()
        yield out()

    rows = members.select("list", "node", "comp", "right", "n_shingles", "sketch")
    # a list stays in one piece where partitions are put together
    found = rows.repartition("list").sortWithinPartitions("list", "node").coalesce(tasks).mapInArrow(run, "a bigint, b bigint, far bigint")
    if mode != "all":
        found = found.groupBy("a").agg(F.min_by("b", F.struct("far", "b")).alias("b"))
    return found.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def joined(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, n_shingles, component_id) of every row; component_id is the smallest id reachable by links."""
    rows = written(set_table(df, id_col, text_col), "shingle-sets")
    total = rows.agg(F.sum("n_shingles")).first()[0] or 0
    buckets = max(1, -(-int(total * 0.5) // BUCKET_SIGNATURES))
    lists = written(shared_lists(packed_signatures(df, text_col, buckets, frozenset()), buckets), "signature-lists")
    fine = frozenset(r[0] for r in lists.where(F.size("a") == 0).select("list").distinct().collect())  # at most 64 bands
    if fine:
        lists = written(shared_lists(packed_signatures(df, text_col, buckets, fine), buckets), "signature-lists")
    info = rows.where("n_shingles > 0").groupBy("node").agg(F.first("n_shingles").alias("n_shingles"), F.first("sketch").alias("sketch"))
    side = lambda name: lists.select("list", F.explode(name).alias("node"), F.lit(name == "b").alias("right"))
    members = side("a").unionByName(side("b"))
    alone = members.withColumn("comp", F.col("node")).join(info, "node")
    rows_of_lists = lists.agg(F.sum(F.size("a") + F.size("b"))).first()[0] or 0
    tasks = max(1, -(-rows_of_lists // TASK_MEMBERS))
    pairs = written(list_pairs(alone, "forest", tasks), "near-pairs")
    # whatever later rounds compare has a pair here, so these sets are all that is ever needed
    sets = needed_sets(df, text_col, pairs)
    links = written(confirmed(pairs, sets), "links")
    labels = components(links)
    for mode in ("nearest", "all"):
        now = members.join(labels, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
        # written: a join of two plain shuffles is one that Spark can split where a list or a component is large
        split = written(now.groupBy("list").agg(F.min("comp").alias("low"), F.max("comp").alias("high")).where("low <> high").select("list"), "split-lists")
        told = now.join(split, "list", "left_semi").join(sets.select("node"), "node", "left_semi").join(info, "node")
        more = written(list_pairs(told, mode, tasks).join(pairs, ["a", "b"], "left_anti"), "cross-pairs")
        if more.isEmpty():
            continue
        pairs = pairs.unionByName(more)
        links = links.unionByName(written(confirmed(more, sets), "links"))
        labels = components(links)
    named = rows.select("doc", "n_shingles", "node").join(labels, "node", "left").withColumn("comp", F.coalesce("comp", "node"))
    least = written(named.where("n_shingles > 0").groupBy("comp").agg(F.min("doc").alias("least")), "least-ids")
    return named.join(least, "comp", "left").select(F.col("doc").alias(id_col), "n_shingles", F.when(F.col("n_shingles") > 0, F.col("least")).otherwise(F.col("doc")).alias("component_id"))
