"""Known answers, agreement of miners, baselines, bounds, orderings and plans."""

from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from repsample.operators import baselines, draw, mine, reduce, supports
from repsample.operators.kernel import Kernel, trim
from repsample.plans import experiments, pipelines
from repsample.sources import baskets, synth
from repsample.sources.tables import stored

KNOWN = [1, 8, 10, 18, 23, 28, 30, 38, 42, 47, 50, 57, 0, 9, 15, 24, 26, 33, 43, 44, 53, 58, 5, 12, 16, 22, 37, 40, 48, 56]


@pytest.fixture(scope="module")
def w3(spark, small):
    return stored(baskets.order_brand(spark, small), "w3")


@pytest.fixture(scope="module")
def w6(spark, small):
    return stored(baskets.user_day_event(spark, small), "w6")


def table(df):
    return {r["itemset"]: r["n"] for r in df.select("itemset", "n").collect()}


def test_known_draw_and_known_removals(w3):
    assert [r[0] for r in draw.draw_exact(w3, 5, 7).orderBy("pos").select("tid").collect()] == [12411, 8904, 6478, 11065, 12387]
    base, _ = pipelines.base_sample(w3, 60, 7)
    assert [r[0] for r in reduce.reduced_trace(base, 30, "trim", "d2", 5).orderBy("ord").select("pos").collect()] == KNOWN


def test_known_greedy_removals(spark, tiny):
    base, _ = pipelines.base_sample(baskets.order_brand(spark, tiny), 80, 7)
    gone = lambda b: [r[0] for r in reduce.reduced_trace(b, 40, "trim", "d2", None).orderBy("ord").select("tid").collect()]
    assert gone(base)[:2] == [746, 273]
    # the known last removal has its ties by id: rows in the order of ids give it
    assert gone(reduce.Base(base.baskets.withColumn("pos", F.col("tid")), base.items, base.size))[-1] == 159


def test_known_level_sizes(spark, small, w3, w6):
    sizes = lambda df: [r["count"] for r in df.groupBy("k").count().orderBy("k").collect()]
    assert sizes(baselines.mine_exact(w6, "0.05")) == [5, 10, 8]
    assert sizes(baselines.mine_exact(w3, "0.03")) == [25, 3]
    assert sizes(baselines.mine_exact(stored(baskets.line_word(spark, small), "w1"), "0.05")) == [59, 192, 237, 155, 49, 4]


def test_miners_agree(w6):
    least = supports.least("0.02", baselines.size_of(w6))
    wanted = table(mine.mine_levelwise(w6, least))
    for name in ("tree", "vertical", "dynamic"):
        assert table(mine.MINERS[name](w6, least)) == wanted, name
    assert table(mine.mine_join(w6, least, 5)) == wanted
    top = table(mine.mine_maximal(w6, least))
    assert all(not any(set(s.split("|")) < set(t.split("|")) for t in wanted) for s in top)


def test_candidates_are_never_cut(monkeypatch):
    monkeypatch.setattr(mine, "MAX_CANDIDATES", 3)
    with pytest.raises(ValueError):
        mine.next_level({(x,) for x in "abcd"})


def test_verify_has_no_false_sets_and_can_be_exact(w3):
    exact = table(baselines.mine_exact(w3, "0.02"))
    found, failures = baselines.verify_mine(w3, 0.05, "0.02", 7, "0.019", max_k=2)
    got = table(found)
    assert all(exact[s] == n for s, n in got.items())
    if not failures.count():
        assert got == exact
    assert table(baselines.verify_mine(w3, 0.02, "0.02", 7, "0.02", second_pass=True)[0]) == exact


def test_a_failing_border_set_is_reported(spark):
    # "c" is in every basket but none of the sampled: it cannot be in the sample's sets
    pairs = spark.createDataFrame([(t, x) for t in range(40) for x in ("a", "b", "c")], "tid long, item string")
    drawn = {r[0] for r in draw.draw_ratio(pairs, 0.25, 7).select("tid").collect()}
    pairs = pairs.where(~((F.col("item") == "c") & F.col("tid").isin(list(drawn))))
    found, failures = baselines.verify_mine(pairs, 0.25, "0.5", 7, "0.5")
    assert "c" in table(failures) and "c" in table(found) and "a|c" not in table(found)
    assert table(baselines.verify_mine(pairs, 0.25, "0.5", 7, "0.5", second_pass=True)[0]) == table(baselines.mine_exact(pairs, "0.5"))


def test_thresholds_are_exact():
    assert supports.least("0.1", 30) == 3 and supports.least("0.1", 31) == 4
    assert supports.least("0.1", 30, strict=True) == 4 and supports.least(Fraction(1, 3), 3) == 1


def test_draws(spark, w3):
    a, b = ({r[0] for r in draw.draw_exact(w3, m, 3).select("tid").collect()} for m in (100, 250))
    assert len(a) == 100 and len(b) == 250 and a < b  # nested
    assert draw.draw_exact(w3, 10**6, 3).count() == baselines.size_of(w3)
    ranks = draw.numbered(draw.draw_exact(w3, 500, 3).where("pos % 3 = 0"), "pos", 64).orderBy("pos").collect()
    assert [r["rank"] for r in ranks] == list(range(167))
    assert draw.draw_exact(w3, 0, 3).count() == 0
    assert draw.draw_exact(w3.where("false"), 5, 3).count() == 0
    skip = [r[0] for r in draw.draw_skip(spark.range(1000).withColumnRenamed("id", "tid"), 100, 5).collect()]
    assert len(skip) == len(set(skip)) == 100
    assert draw.plan_sample_size(0.01, 0.05, 1000) == 52_984


def test_a_draw_of_buckets_reads_only_its_folders(spark, w3):
    from repsample.sources import store
    from repsample.sources.tables import scratch

    path = scratch(spark, "store")
    store.write_store(w3, path)
    some = draw.draw_buckets(store.read_store(spark, path), 5 / 16, 16, 7)
    plan = some._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan and "draw_bucket" in plan.split("PartitionFilters: [")[1][:40]


def test_bucket_draws_are_like_random_ones(w3):
    # chi-square of the item counts of a bucket draw against the population's
    share = {r[0]: r[1] for r in supports.item_supports(w3).collect()}
    own = w3.where(draw.bucket_column(16).isin(draw.bucket_numbers(16, 5, 7)))
    part = {r[0]: r[1] for r in supports.item_supports(own).collect()}
    ratio = sum(part.values()) / sum(share.values())
    chi = sum((part[x] - ratio * n) ** 2 / (ratio * n) for x, n in share.items())
    assert chi < 60  # 24 degrees of freedom


def test_sharded_reduction_keeps_the_bound(w3):
    base, own = pipelines.base_sample(w3, 4000, 7)
    trace = reduce.reduced_trace(base, 2000, "trim", "d2", 10, shards=4, told=True)
    kept = reduce.kept_tids(base, trace, "trim")
    n = kept.count()
    assert n == 2000
    counts = base.counts()
    ids = {r["item"]: r["item_id"] for r in base.items.collect()}
    f = counts / base.size
    shard = own.select("tid", "item").join(kept, "tid").withColumn("shard", F.pmod(F.xxhash64("tid"), F.lit(4)))
    by = shard.groupBy("shard", "item").count().collect()
    size = {r[0]: r[1] for r in shard.select("shard", "tid").distinct().groupBy("shard").count().collect()}
    gaps = {s: -f.copy() for s in size}
    union = -f.copy()
    for r in by:
        gaps[r["shard"]][ids[r["item"]]] += r["count"] / size[r["shard"]]
        union[ids[r["item"]]] += r["count"] / n
    assert (union @ union) <= sum(size[s] / n * (g @ g) for s, g in gaps.items()) + 1e-12
    assert reduce.shard_count(500, 8) == 1 and reduce.shard_count(5000, 8) == 5


def test_frozen_passes_reach_their_size(w3):
    base, own = pipelines.base_sample(w3, 300, 7)
    items = supports.item_supports(own)
    assert reduce.frozen(own, items, 300, 200, 10, "trim").count() == 200
    assert reduce.frozen(own, items, 300, 50, 10, "grow").distinct().count() == 50


def test_reduction_beats_plain_sampling(spark, small):
    grid = experiments.Grid(spark, "order_attr", baskets.order_attr(spark, small), "0.2", 2)
    seeds = range(3)
    mean = lambda rows: np.mean([r[13] for r in rows])
    srs = mean([grid.srs(0.05, s) for s in seeds])
    assert mean([grid.reduced("trim", "d2", 0.05, s) for s in seeds]) > srs - 0.005
    assert mean([grid.reduced("grow", "d2", 0.05, s) for s in seeds]) > srs - 0.005
    assert mean([grid.srs(0.30, s) for s in seeds]) > srs
    row = grid.verify(0.05, 7)
    assert row[12] == 0  # nothing false


def test_trimming_lowers_the_distance_of_its_sample():
    rng = np.random.default_rng(0)
    rows = [np.flatnonzero(rng.random(30) < 0.3) for _ in range(400)]
    indptr, indices = np.concatenate([[0], np.cumsum([len(r) for r in rows])]), np.concatenate(rows)
    k = Kernel(indptr, indices, np.bincount(indices, minlength=30), 400)
    trim(k, 400, 60, 10)
    near = Fraction(*k.distance())
    k.start(np.arange(60))
    assert near < Fraction(*k.distance()) / 4


def test_pipeline_with_rules_and_budget(w3):
    done = pipelines.reduce_and_mine(w3, "0.02", "0.1", final=0.1, reducer="grow")
    assert done.size == 1474 and done.frequent.count() > 25 and done.rules.count() > 0
    assert set(done.seconds) == {"draw", "reduce", "mine"}


def test_filters_and_columns_reach_the_scan(spark, small):
    own = baskets.order_brand(spark, small, keep=lambda tid: draw.draw_key(7, tid) < "1000")
    plan = own._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    scan = [x for x in plan.split("\n") if "FileScan" in x and "l_orderkey" in x][0]
    assert "l_extendedprice" not in scan  # two columns of eleven
    below = plan.split("\n")
    at = next(i for i, x in enumerate(below) if "FileScan" in x and "l_orderkey" in x)
    assert any("md5" in x for x in below[max(0, at - 3) : at])  # the draw sits on the scan


def test_generator(spark):
    made = synth.stats(synth.baskets(spark, 500, 100, 60))
    assert made["baskets"] == 500 and 4 < made["mean_length"] < 16 and made["items"] <= 100
    again = synth.baskets(spark, 500, 100, 60, partitions=3)
    assert again.exceptAll(synth.baskets(spark, 500, 100, 60)).count() == 0


def test_late_rows_are_dropped(spark, tmp_path):
    from repsample.streaming import streams

    rows = lambda ts: spark.sql(f"SELECT 1L AS event_id, timestamp'{ts}' AS ts, 1L AS user_id, 'view' AS event_type, 0D AS value, '' AS props")
    for k, ts in enumerate(("2024-01-01 00:00:00", "2024-01-20 00:00:00", "2024-01-21 00:00:00", "2024-01-02 00:00:00")):
        rows(ts).coalesce(1).write.mode("append").parquet(str(tmp_path / "in" / f"b{k}"))
    import os
    import time

    flat = tmp_path / "flat"
    flat.mkdir()
    for k in range(4):
        part = next(p for p in (tmp_path / "in" / f"b{k}").iterdir() if p.suffix == ".parquet")
        os.rename(part, flat / f"{k}.parquet")
        os.utime(flat / f"{k}.parquet", (time.time() - 100 + k, time.time() - 100 + k))
    stream = spark.readStream.schema(streams.EVENTS).option("maxFilesPerTrigger", 1).parquet(str(flat))
    seen = streams.drained(streams.tumbling_supports(stream), "late").collect()
    assert {r["day"] for r in seen} <= {"2024-01-01"}  # the 2nd came after the watermark had passed it


def test_ranks_by_range_are_dense(spark):
    from repsample.operators.draw import range_ranked

    names = spark.createDataFrame([(f"i{k * 7919 % 1000:03d}", k % 5 + 1) for k in range(1000)], "item string, n int").repartition(5)
    assert [tuple(r) for r in range_ranked(names, "item").select("item", "rank").orderBy("item").collect()] == [(f"i{k:03d}", k) for k in range(1000)]
    rows, before = range_ranked(names, "item", "n").orderBy("item").collect(), 0
    for r in rows:
        assert r["rank"] == before
        before += r["n"]


def test_dictionary_beyond_the_bound_is_the_same(spark, w6, monkeypatch):
    from repsample.operators import supports

    wanted = sorted(map(tuple, supports.dictionary(w6).collect()))
    monkeypatch.setattr(supports, "BROADCAST_ITEMS", 1)
    assert sorted(map(tuple, supports.dictionary(w6).collect())) == wanted


def test_levels_in_one_task_equal_scans(spark, w6, monkeypatch):
    wanted = sorted((r["itemset"], r["n"]) for r in mine.mine_levelwise(w6, 5).collect())
    monkeypatch.setattr(mine, "TASK_PAIRS", 0)
    assert wanted and sorted((r["itemset"], r["n"]) for r in mine.mine_levelwise(w6, 5).collect()) == wanted
    assert mine.mine_levelwise(w6.where("false"), 1).count() == 0


def test_kinds_of_baskets_give_the_same_sets(spark, tiny, monkeypatch):
    pairs = baskets.order_attr(spark, tiny).persist()
    least = supports.least("0.25", baselines.size_of(pairs))
    sets = lambda df: sorted((r["itemset"], tuple(r["items"]), r["k"], r["n"]) for r in df.collect())
    wanted, short = sets(mine.mine_levelwise(pairs, least)), sets(mine.mine_levelwise(pairs, least, 2))
    monkeypatch.setattr(mine, "TASK_PAIRS", 0)
    scan = mine.count_sets
    monkeypatch.setattr(mine, "count_sets", None)  # a scan for each level
    monkeypatch.setattr(mine, "_tree_of_library", None)
    for miner in (mine.mine_levelwise, mine.mine_tree):
        assert sets(miner(pairs, least)) == wanted and sets(miner(pairs, least, 2)) == short
        assert sets(miner(pairs, 10**9)) == []
    monkeypatch.undo()
    monkeypatch.setattr(mine, "TASK_PAIRS", 0)
    monkeypatch.setattr(mine, "TASK_KINDS", 0)
    monkeypatch.setattr(mine, "MASK_ITEMS", 3)
    assert scan is mine.count_sets and sets(mine.mine_levelwise(pairs, least)) == wanted == sets(mine.mine_tree(pairs, least))
