"""Frequent-itemset miners over (tid, item) pairs, and rules.

All give the same table ``(itemset, items, k, n)``: item names sorted, joined by ``|``; n counts
the baskets that hold all of them.  Infrequent single items are dropped before anything else is
counted, since no frequent set can hold one.  Candidate sets live on the driver (of small samples:
in one task), since each level is made from the one before; a level with more than
``MAX_CANDIDATES`` raises an error instead of being cut.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterable, Iterator
from itertools import combinations, groupby

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from repsample.operators.draw import numbered as numbered_rows
from repsample.sources.tables import stored

MAX_CANDIDATES = 2_000_000
#: Level-wise mining goes through all levels in one task up to so many pairs of frequent items and so
#: many bits of item rows (128 MB), as kept samples do; beyond, every level is a scan.
TASK_PAIRS, TASK_BITS = 4_000_000, 1 << 30
#: Beyond that, up to so many frequent items one number holds a basket's, and up to so many different
#: baskets of frequent items go through all levels in one task.
MASK_ITEMS, TASK_KINDS = 62, 4_000_000
#: Sets that are told at once, and most sets that are told of the same baskets.
WAYS, MAX_WAYS = 1 << 16, 1 << 28
SCHEMA = "itemset string, items array<string>, k int, n bigint"


def itemset_key(items: Column) -> Column:
    return F.array_join(F.array_sort(items), "|")


def frequent_singles(pairs: DataFrame, least: int) -> DataFrame:
    return pairs.groupBy("item").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)


def frequent_baskets(pairs: DataFrame, singles: DataFrame) -> DataFrame:
    """(tid, items): baskets of frequent single items only, names sorted."""
    return pairs.join(singles.select("item"), "item", "left_semi").groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))


def _table(spark: SparkSession, rows: Iterable[tuple[tuple[str, ...], int]]) -> DataFrame:
    return spark.createDataFrame([("|".join(s), list(s), len(s), int(n)) for s, n in rows], SCHEMA)


def next_level(level: set[tuple[str, ...]]) -> list[tuple[str, ...]]:
    """Candidates of the next size: sets that share all but the last item, joined, and kept only if
    every subset is frequent."""
    by_prefix: dict[tuple[str, ...], list[str]] = defaultdict(list)
    for s in level:
        by_prefix[s[:-1]].append(s[-1])
    out = []
    for prefix, tails in by_prefix.items():
        for a, b in combinations(sorted(tails), 2):
            c = (*prefix, a, b)
            if all(c[:i] + c[i + 1 :] in level for i in range(len(c) - 2)):
                out.append(c)
                if len(out) > MAX_CANDIDATES:
                    raise ValueError(f"over {MAX_CANDIDATES} candidates of size {len(c)}: raise the support")
    return sorted(out)


def count_sets(baskets: DataFrame, sets: list[tuple[str, ...]]) -> dict[tuple[str, ...], int]:
    """How many baskets hold each of the sets: one scan.  Each task packs a batch of baskets into
    one bit row for each item and ands the rows of a set; tasks send sums only."""
    names = sorted({x for s in sets for x in s})
    place = {x: i for i, x in enumerate(names)}
    by_size: dict[int, list[int]] = defaultdict(list)
    for i, s in enumerate(sets):
        by_size[len(s)].append(i)
    coded = [(np.array(at), np.array([[place[x] for x in sets[i]] for i in at], np.int32)) for at in by_size.values()]
    shared = baskets.sparkSession.sparkContext.broadcast((names, coded))

    def run(batches):
        names, coded = shared.value
        index = pa.array(names, pa.string())
        total = np.zeros(sum(len(at) for at, _ in coded), np.int64)
        # baskets a time, so that the flags of all items stay within about 32 MB
        step = max(64, (32 << 20) // max(len(names), 1))
        for items in (b.column(0).slice(at, step) for b in batches for at in range(0, len(b), step)):
            codes = pa.compute.index_in(items.flatten(), value_set=index)
            codes = codes.fill_null(-1).to_numpy(zero_copy_only=False)
            of = np.repeat(np.arange(len(items)), items.value_lengths().fill_null(0).to_numpy())
            keep = codes >= 0
            flags = np.zeros((len(names), len(items)), bool)
            flags[codes[keep], of[keep]] = True
            bits = np.packbits(flags, axis=1)
            wide = np.zeros((bits.shape[0], -(-bits.shape[1] // 8) * 8), np.uint8)
            wide[:, : bits.shape[1]] = bits
            words = wide.view(np.uint64)
            for at, sets_ in coded:
                for lo in range(0, len(at), 4096):
                    part = sets_[lo : lo + 4096]
                    both = words[part[:, 0]]
                    for j in range(1, part.shape[1]):
                        both = both & words[part[:, j]]
                    total[at[lo : lo + 4096]] += np.bitwise_count(both).sum(axis=1, dtype=np.int64)
        seen = np.flatnonzero(total)
        yield pa.record_batch([pa.array(seen), pa.array(total[seen])], names=["place", "n"])

    rows = baskets.select("items").mapInArrow(run, "place bigint, n bigint").groupBy("place").agg(F.sum("n").alias("n")).collect()
    return {sets[r[0]]: r[1] for r in rows}


def levels_in_task(pairs: DataFrame, names: list[str], least: int, max_k: int | None = None) -> dict[tuple[str, ...], int]:
    """The frequent sets of two items or more: join, prune and count of every level on the bit rows
    of the frequent items, all in one task.  The scan and the filter before it stay distributed."""
    context = pairs.sparkSession.sparkContext
    shared = context.broadcast(names)

    def run(batches):
        names = shared.value
        held = pa.Table.from_batches(list(batches))
        if not len(held):
            return
        row = pa.compute.index_in(held["item"], value_set=pa.array(names, pa.string())).to_numpy()
        at = held["tid"].combine_chunks().dictionary_encode(null_encoding="encode")
        at = (pa.concat_arrays(at.chunks) if isinstance(at, pa.ChunkedArray) else at).indices.to_numpy()
        width = -(-(int(at.max()) + 1) // 64) * 8
        bits = np.zeros((len(names), width), np.uint8)
        np.bitwise_or.at(bits, (row, at >> 3), (1 << (at & 7)).astype(np.uint8))
        words = bits.view(np.uint64)
        place = {x: i for i, x in enumerate(names)}
        step = max(1, (32 << 20) // width)
        level, k = {(x,) for x in names}, 1
        while level and (max_k is None or k < max_k):
            wanted = next_level(level)
            counts = np.zeros(len(wanted), np.int64)
            for lo in range(0, len(wanted), step):
                part = np.array([[place[x] for x in c] for c in wanted[lo : lo + step]], np.int32)
                both = words[part[:, 0]]
                for j in range(1, part.shape[1]):
                    both &= words[part[:, j]]
                counts[lo : lo + len(part)] = np.bitwise_count(both).sum(axis=1, dtype=np.int64)
            good = np.flatnonzero(counts >= least).tolist()
            level = {wanted[i] for i in good}
            yield pa.record_batch([pa.array([list(wanted[i]) for i in good], pa.list_(pa.string())), pa.array(counts[good])], names=["items", "n"])
            k += 1

    own = pairs.select("tid", "item").join(F.broadcast(pairs.sparkSession.createDataFrame([(x,) for x in names], "item string")), "item", "left_semi")
    rows = own.repartition(1).mapInArrow(run, "items array<string>, n bigint").collect()
    return {tuple(r[0]): r[1] for r in rows}


def basket_kinds(pairs: DataFrame, names: list[str]) -> DataFrame:
    """(mask bigint, n): the different baskets of the named items, as bits in the order of the names, and how often they occur."""
    bits = pairs.sparkSession.createDataFrame([(x, 1 << i) for i, x in enumerate(names)], "item string, bit bigint")
    return pairs.join(F.broadcast(bits), "item").groupBy("tid").agg(F.bit_or("bit").alias("mask")).groupBy("mask").agg(F.count(F.lit(1)).alias("n"))


def item_masks(pairs: DataFrame, names: list[str]) -> DataFrame:
    """(tid, mask bigint): the baskets as bits in the order of the names, which are all items of the pairs.

    The bit is looked up without a join, so a ``distinct`` right below is not needed and goes."""
    bit = F.element_at(F.create_map(*(F.lit(v) for i, x in enumerate(names) for v in (x, 1 << i))).cast("map<string,bigint>"), F.col("item"))
    return pairs.groupBy("tid").agg(F.bit_or(bit).alias("mask"))


def mask_counts(masks: DataFrame, names: list[str]) -> list[int]:
    """How many of the masks have each bit: one row."""
    if not names:
        return []
    one = lambda i: F.coalesce(F.sum(F.call_function("shiftright", F.col("mask"), F.lit(i)).bitwiseAND(F.lit(1))), F.lit(0))
    return list(masks.agg(*(one(i).alias(f"n{i}") for i in range(len(names)))).first())


def mine_masks(masks: DataFrame, names: list[str], least: int, max_k: int | None = None) -> DataFrame:
    """Level-wise mining of baskets that are bits of sorted names: equal ones are counted first, and all
    sets of up to ``TASK_KINDS`` different ones are found in one task and stay off the driver."""
    n = mask_counts(masks, names)
    found = {(x,): c for x, c in zip(names, n, strict=True) if c >= least and c}
    if max_k == 1 or len(found) < 2:
        return _table(masks.sparkSession, sorted(found.items()))
    own = [(x, i) for i, x in enumerate(names) if (x,) in found]
    bit = sum(1 << i for _, i in own)
    kinds = stored(masks.groupBy(F.col("mask").bitwiseAND(F.lit(bit).cast("bigint")).alias("mask")).agg(F.count(F.lit(1)).alias("n")), "kinds")
    if kinds.count() > TASK_KINDS:
        items = F.filter(F.array(*(F.when(F.call_function("shiftright", F.col("mask"), F.lit(i)).bitwiseAND(F.lit(1)) == 1, F.lit(x)) for x, i in own)), lambda x: x.isNotNull())
        return mine_levelwise(masks.select("tid", F.explode(items).alias("item")), least, max_k)
    return _table(masks.sparkSession, sorted(found.items())).unionByName(sets_of_kinds(kinds, own, least, max_k))


def frequent_masks(masks: np.ndarray, n: np.ndarray, bits: list[int], least: int, max_k: int | None = None) -> Iterator[tuple[np.ndarray, int]]:
    """The frequent sets of two items or more as bits, by equal counts: a set's own baskets are looked at for
    what can follow it, and items that all of them hold are added in every way without another look."""
    ways = np.zeros(1, np.int64)  # all choices among the items that every basket of the set holds
    todo = [(0, masks, n, int(n.sum()), bits, ways)]
    while todo:
        prefix, rows, many, total, further, ways = todo.pop()
        counts = [int(many[rows >> b & 1 == 1].sum()) for b in further]
        for b, c in zip(further, counts, strict=True):
            if c == total >= least:
                if len(ways) >= MAX_WAYS:
                    raise ValueError(f"over {MAX_WAYS} sets of the same baskets")
                ways = np.concatenate([ways, ways | np.int64(1 << b)])
        if max_k:
            ways = ways[np.bitwise_count(ways | prefix) <= max_k]
        for at in range(0, len(ways), WAYS):
            found = ways[at : at + WAYS] | np.int64(prefix)
            yield found[np.bitwise_count(found) > 1], total
        if max_k and prefix.bit_count() == max_k:
            continue
        more = [b for b, c in zip(further, counts, strict=True) if total > c >= least]
        for i, b in enumerate(more):
            held = rows >> b & 1 == 1
            own = many[held]
            todo.append((prefix | 1 << b, rows[held], own, int(own.sum()), more[i + 1 :], ways))


def sets_of_kinds(kinds: DataFrame, places: list[tuple[str, int]], least: int, max_k: int | None = None) -> DataFrame:
    """The frequent sets of two items or more among (mask, n), found in one task; places are the sorted items and their bits."""

    def run(batches):
        held = pa.Table.from_batches(list(batches))
        if len(held):
            for found, n in frequent_masks(held["mask"].to_numpy(), held["n"].to_numpy(), [i for _, i in places], least, max_k):
                yield pa.record_batch([pa.array(found), pa.array(np.full(len(found), n, np.int64))], names=["mask", "n"])

    items = F.filter(F.array(*(F.when(F.call_function("shiftright", F.col("mask"), F.lit(i)).bitwiseAND(F.lit(1)) == 1, F.lit(x)) for x, i in places)), lambda x: x.isNotNull())
    found = kinds.repartition(1).mapInArrow(run, "mask bigint, n bigint").repartition("mask")  # names are written by all tasks
    return found.select(items.alias("items"), "n").select(F.array_join("items", "|").alias("itemset"), "items", F.size("items").alias("k"), "n")


def levels_of_kinds(kinds: DataFrame, names: list[str], least: int, max_k: int | None = None) -> dict[tuple[str, ...], int]:
    """The frequent sets of two items or more, all levels in one task; names are sorted, and are the
    bits in their order."""

    def run(batches):
        held = pa.Table.from_batches(list(batches))
        if not len(held):
            return
        masks, n = held["mask"].to_numpy(), held["n"].to_numpy()
        place = {x: i for i, x in enumerate(names)}
        level, k = {(x,) for x in names}, 1
        while level and (max_k is None or k < max_k):
            good = []
            for prefix, wanted in groupby(next_level(level), key=lambda c: c[:-1]):
                both = sum(1 << place[x] for x in prefix)
                own = np.flatnonzero(masks & both == both)
                of, many = masks[own], n[own]
                counted = ((c, int(many[of & (1 << place[c[-1]]) != 0].sum())) for c in wanted)
                good += [(c, m) for c, m in counted if m >= least]
            level = {c for c, _ in good}
            yield pa.record_batch([pa.array([list(c) for c, _ in good], pa.list_(pa.string())), pa.array([m for _, m in good], pa.int64())], names=["items", "n"])
            k += 1

    return {tuple(r[0]): r[1] for r in kinds.repartition(1).mapInArrow(run, "items array<string>, n bigint").collect()}


def mine_levelwise(pairs: DataFrame, least: int, max_k: int | None = None) -> DataFrame:
    """Join, prune and count, one scan a level; small samples, and larger ones of few different baskets, go
    through their levels in one task."""
    spark = pairs.sparkSession
    singles = frequent_singles(pairs, least)
    level = {(r["item"],): r["n"] for r in singles.collect()}
    found = dict(level)
    held = sum(level.values())
    if held <= TASK_PAIRS and held * len(level) <= TASK_BITS:
        if len(level) > 1:
            found |= levels_in_task(pairs, sorted(s[0] for s in level), least, max_k)
        return _table(spark, sorted(found.items()))
    if 1 < len(level) <= MASK_ITEMS and TASK_KINDS:
        names = sorted(s[0] for s in level)
        kinds = stored(basket_kinds(pairs, names), "kinds")
        if kinds.count() <= TASK_KINDS:
            return _table(spark, sorted((found | levels_of_kinds(kinds, names, least, max_k)).items()))
    baskets = frequent_baskets(pairs, singles).persist()
    k = 1
    try:
        while level and (max_k is None or k < max_k):
            wanted = next_level(set(level))
            if not wanted:
                break
            counts = count_sets(baskets, wanted)
            level = {s: n for s, n in counts.items() if n >= least}
            found |= level
            k += 1
    finally:
        baskets.unpersist()
    return _table(spark, sorted(found.items()))


def frequent_pairs(pairs: DataFrame, least: int) -> DataFrame:
    """Pairs by a self-join on the transaction, frequent single items only."""
    a = pairs.join(frequent_singles(pairs, least).select("item"), "item", "left_semi")
    both = a.alias("x").join(a.alias("y"), (F.col("x.tid") == F.col("y.tid")) & (F.col("x.item") < F.col("y.item")))
    found = both.groupBy(F.col("x.item").alias("i1"), F.col("y.item").alias("i2")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)
    return found.select(F.concat_ws("|", "i1", "i2").alias("itemset"), "n")


def frequent_triples(pairs: DataFrame, least: int) -> DataFrame:
    """Triples by two self-joins, pruned by the frequent pairs."""
    a = pairs.join(frequent_singles(pairs, least).select("item"), "item", "left_semi")
    good = frequent_pairs(pairs, least).select("itemset")
    two = a.alias("x").join(a.alias("y"), (F.col("x.tid") == F.col("y.tid")) & (F.col("x.item") < F.col("y.item"))).select(F.col("x.tid").alias("tid"), F.col("x.item").alias("i1"), F.col("y.item").alias("i2"))
    two = two.join(good, F.concat_ws("|", "i1", "i2") == F.col("itemset"), "left_semi")
    three = two.join(a.withColumnRenamed("item", "i3"), "tid").where("i2 < i3")
    found = three.groupBy("i1", "i2", "i3").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)
    return found.select(F.concat_ws("|", "i1", "i2", "i3").alias("itemset"), "n")


def mine_join(pairs: DataFrame, least: int, k: int) -> DataFrame:
    """Level-wise by self-joins only, up to k: shuffles everything, broadcasts nothing."""
    a = stored(pairs.join(frequent_singles(pairs, least).select("item"), "item", "left_semi"), "join-items")
    now = a.select("tid", F.array("item").alias("items"))
    out = now.groupBy("items").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)
    for _ in range(1, k):
        longer = now.join(a, "tid").where(F.col("item") > F.element_at("items", -1)).select("tid", F.array_append("items", F.col("item")).alias("items"))
        good = longer.groupBy("items").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= least)
        now = stored(longer.join(good.select("items"), "items", "left_semi").select("tid", "items"), "join-level")
        out = out.unionByName(now.groupBy("items").agg(F.count(F.lit(1)).alias("n")))
    return out.select(F.array_join("items", "|").alias("itemset"), "items", F.size("items").alias("k"), "n")


def mine_tree(pairs: DataFrame, least: int, max_k: int | None = None) -> DataFrame:
    """Pattern growth: baskets hold their frequent items from the most frequent one on, equal ones are
    merged, and each item grows the sets that end with it from what stands before it, merged again.
    Items are divided among the tasks.  Beyond ``MASK_ITEMS`` frequent items, the pattern-tree miner
    of the machine-learning library."""
    counts = sorted(((r["n"], r["item"]) for r in frequent_singles(pairs, least).collect()), key=lambda x: (-x[0], x[1]))
    if len(counts) > MASK_ITEMS:
        return _tree_of_library(pairs, least, max_k)
    names = [x for _, x in counts]

    def grow(items: tuple[int, ...], masks: np.ndarray, n: np.ndarray, below: int, out: list[tuple[tuple[int, ...], int]]) -> None:
        if max_k is not None and len(items) >= max_k:
            return
        for j in range(below):
            own = np.flatnonzero(masks >> j & 1)
            many = int(n[own].sum())
            if many >= least:
                out.append(((*items, j), many))
                if j:
                    before, of = np.unique(masks[own] & ((1 << j) - 1), return_inverse=True)
                    total = np.zeros(len(before), np.int64)
                    np.add.at(total, of, n[own])
                    grow((*items, j), before, total, j, out)

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        head = int(key[0])
        masks, n = rows["before"].to_numpy(), rows["n"].to_numpy()
        out = [((head,), int(n.sum()))]
        grow((head,), masks, n, head, out)
        named = [(sorted(names[j] for j in s), m) for s, m in out]
        return pd.DataFrame([("|".join(s), s, len(s), m) for s, m in named], columns=["itemset", "items", "k", "n"])

    heads = F.filter(F.sequence(F.lit(0), F.lit(max(len(names) - 1, 0))), lambda j: F.col("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("bigint"), j)) != 0)
    ends = basket_kinds(pairs, names).select("mask", "n", F.explode(heads).alias("head"))
    before = F.col("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("head")) - 1)
    bases = ends.groupBy("head", before.alias("before")).agg(F.sum("n").alias("n"))
    return bases.groupBy("head").applyInPandas(run, SCHEMA)


def _tree_of_library(pairs: DataFrame, least: int, max_k: int | None = None) -> DataFrame:
    from pyspark.ml.fpm import FPGrowth

    baskets = pairs.groupBy("tid").agg(F.collect_set("item").alias("items"))
    size = baskets.count()
    # a hair below the threshold in doubles, then exactly by count
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (least - 0.5) / max(size, 1))).fit(baskets)
    found = model.freqItemsets.where(F.col("freq") >= least).withColumn("items", F.array_sort("items")).withColumn("k", F.size("items"))
    if max_k:
        found = found.where(F.col("k") <= max_k)
    return found.select(F.array_join("items", "|").alias("itemset"), "items", "k", F.col("freq").alias("n"))


def mine_vertical(pairs: DataFrame, least: int) -> DataFrame:
    """Depth-first over packed transaction bitmaps; the class of sets that begin with an item is one
    group.  For samples that fit a task's memory, as kept samples do: every group gets the bitmaps
    of the frequent items that follow its own."""
    singles = frequent_singles(pairs, least)
    own = pairs.join(singles.select("item"), "item", "left_semi")
    tids = own.select("tid").distinct()
    order = stored(numbered_rows(tids, "tid").withColumnRenamed("rank", "row"), "rows")
    lists = stored(own.join(order, "tid").groupBy("item").agg(F.array_sort(F.collect_list("row")).alias("rows")), "row-lists")
    size = order.count()
    # the frequent items' names are on the driver, as in every other miner
    heads = F.lit(sorted(r[0] for r in singles.select("item").collect())) if size else F.array().cast("array<string>")
    classes = lists.withColumn("head", F.explode(F.filter(heads, lambda h: h <= F.col("item"))))

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("item")
        names = rows["item"].tolist()
        bits = np.zeros((len(names), -(-size // 64) * 8), np.uint8)
        for i, at in enumerate(rows["rows"]):
            at = np.asarray(at, np.int64)
            np.bitwise_or.at(bits[i], at >> 3, (1 << (at & 7)).astype(np.uint8))
        words = bits.view(np.uint64)
        out = [((names[0],), int(np.bitwise_count(words[0]).sum()))]
        stack = [((names[0],), words[0], 1)]
        while stack:
            prefix, mine, start = stack.pop()
            if start >= len(names):
                continue
            both = words[start:] & mine
            counts = np.bitwise_count(both).sum(axis=1, dtype=np.int64)
            for j in np.flatnonzero(counts >= least):
                longer = (*prefix, names[start + j])
                out.append((longer, int(counts[j])))
                stack.append((longer, both[j], start + int(j) + 1))
        return pd.DataFrame([("|".join(s), list(s), len(s), n) for s, n in out], columns=["itemset", "items", "k", "n"])

    return classes.groupBy("head").applyInPandas(run, SCHEMA)


def mine_dynamic(pairs: DataFrame, least: int, blocks: int = 4) -> DataFrame:
    """Dynamic candidate counting: candidates start at block boundaries as soon as all their subsets
    look frequent, are counted for one full turn over the blocks, and then stop."""
    spark = pairs.sparkSession
    tids = pairs.select("tid").distinct().count()
    baskets = pairs.groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items")).withColumn("block", F.pmod(F.xxhash64("tid"), F.lit(blocks)))
    baskets = baskets.persist()
    try:
        singles = {(r[0],): r[1] for r in baskets.select(F.explode("items").alias("item")).groupBy("item").count().collect()} if tids else {}
        found = {s: n for s, n in singles.items() if n >= least}
        dense: set[tuple[str, ...]] = set(found)
        open_sets: dict[tuple[str, ...], list[int]] = {c: [0, 0] for c in next_level(dense)}  # count, blocks seen
        done: set[tuple[str, ...]] = set(open_sets)
        block = 0
        while open_sets:
            counts = count_sets(baskets.where(F.col("block") == block), list(open_sets))
            for s, state in open_sets.items():
                state[0] += counts.get(s, 0)
                state[1] += 1
            dense |= {s for s, state in open_sets.items() if state[0] >= least}
            for s in [s for s, state in open_sets.items() if state[1] == blocks]:
                n = open_sets.pop(s)[0]
                if n >= least:
                    found[s] = n
            by_size: dict[int, set[tuple[str, ...]]] = defaultdict(set)
            for s in dense:
                by_size[len(s)].add(s)
            for level in by_size.values():
                for c in next_level(level):
                    if c not in done:
                        done.add(c)
                        open_sets[c] = [0, 0]
            block = (block + 1) % blocks
    finally:
        baskets.unpersist()
    return _table(spark, sorted(found.items()))


def maximal(freq: DataFrame) -> DataFrame:
    """Frequent sets with no frequent superset: those that are no subset, one item smaller, of any."""
    smaller = freq.where("k > 1").select(F.explode(F.transform(F.sequence(F.lit(1), F.size("items")), lambda i: F.array_join(F.filter("items", lambda x, j: j + 1 != i), "|"))).alias("itemset")).distinct()
    return freq.join(smaller, "itemset", "left_anti")


def closed(freq: DataFrame) -> DataFrame:
    """Frequent sets with no superset of the same count."""
    smaller = freq.where("k > 1").select("n", F.explode(F.transform(F.sequence(F.lit(1), F.size("items")), lambda i: F.array_join(F.filter("items", lambda x, j: j + 1 != i), "|"))).alias("itemset")).distinct()
    return freq.join(smaller, ["itemset", "n"], "left_anti")


def mine_maximal(pairs: DataFrame, least: int) -> DataFrame:
    return maximal(mine_levelwise(pairs, least))


def itemsets_occurring(pairs: DataFrame, k: int) -> DataFrame:
    """(itemset, n): every k-set that some basket holds."""
    rows = pairs.groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items")).select(F.transform("items", lambda x: F.array(x)).alias("sets"), "items")
    for _ in range(1, k):
        rows = rows.select("items", F.flatten(F.transform("sets", lambda s: F.transform(F.filter("items", lambda x: x > F.element_at(s, -1)), lambda x: F.array_append(s, x)))).alias("sets"))
    return rows.select(F.explode("sets").alias("s")).groupBy(F.array_join("s", "|").alias("itemset")).agg(F.count(F.lit(1)).alias("n"))


def support_of(pairs: DataFrame, sets: list[tuple[str, ...]]) -> DataFrame:
    """(itemset, n) of given sets, zeros too."""
    spark = pairs.sparkSession
    wanted = spark.createDataFrame([("|".join(sorted(s)), x, len(s)) for s in sets for x in s], "itemset string, item string, k int")
    held = pairs.join(F.broadcast(wanted), "item").groupBy("tid", "itemset", "k").agg(F.count(F.lit(1)).alias("have")).where("have = k")
    return wanted.select("itemset").distinct().join(held.groupBy("itemset").agg(F.count(F.lit(1)).alias("n")), "itemset", "left").na.fill(0, ["n"])


def rules(freq: DataFrame, size: int, confidence: float | str) -> DataFrame:
    """(antecedent, consequent, n, n_ante, support, confidence, lift, leverage, conviction) of all rules
    with at least that confidence, compared as whole numbers."""
    from repsample.operators.supports import exact

    c = exact(confidence)
    # every split of a set: the subsets are the numbers from 1 to 2**k - 2
    split = freq.where("k > 1").withColumn("mask", F.explode(F.expr("sequence(1, cast(pow(2, k) as int) - 2)")))
    pick = lambda bit: F.expr(f"array_join(filter(items, (x, i) -> (shiftright(mask, i) & 1) = {bit}), '|')")
    split = split.select(pick(1).alias("antecedent"), pick(0).alias("consequent"), "n")
    count = lambda side, name: freq.select(F.col("itemset").alias(side), F.col("n").alias(name))
    both = split.join(count("antecedent", "n_ante"), "antecedent").join(count("consequent", "n_cons"), "consequent")
    both = both.where(F.col("n") * c.denominator >= F.col("n_ante") * c.numerator)
    s = F.lit(float(size))
    conf = F.col("n") / F.col("n_ante")
    return both.select(
        "antecedent", "consequent", "n", "n_ante",
        F.round(F.col("n") / s, 9).alias("support"), F.round(conf, 9).alias("confidence"), F.round(conf * s / F.col("n_cons"), 9).alias("lift"),
        F.round(F.col("n") / s - F.col("n_ante") * F.col("n_cons") / (s * s), 9).alias("leverage"),
        F.when(F.col("n") < F.col("n_ante"), F.round((1 - F.col("n_cons") / s) / (1 - conf), 9)).alias("conviction"),
    )


MINERS = {"levelwise": mine_levelwise, "tree": mine_tree, "vertical": mine_vertical, "dynamic": mine_dynamic, "maximal": mine_maximal}
