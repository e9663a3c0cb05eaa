"""Queries for draws, distances, reducers, miners, baselines, measures, pipelines and experiments."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from repsample import twins
from repsample.operators import baselines, countdata, distance, draw, measures, mine, reduce, search, supports
from repsample.plans import experiments, pipelines
from repsample.registry import Registry
from repsample.sources import baskets, store, synth
from repsample.sources.tables import load, scratch, stored

REGISTRY = Registry()
query = REGISTRY
SEED = twins.SEED
W1, W2, W3, W6 = (baskets.SQL[k] for k in ("line_word", "order_attr", "order_brand", "user_day_event"))
N3 = "(SELECT count(DISTINCT tid) FROM w)"


def ranked(workload: str) -> str:
    """CTEs: w(tid, item) of a workload and d(tid, pos), its keyed order."""
    return f"w AS ({workload}), d AS (SELECT tid, row_number() OVER (ORDER BY md5('{SEED}:' || tid), tid) - 1 AS pos FROM (SELECT DISTINCT tid FROM w))"


def combos(workload: str, most: int) -> str:
    """CTEs: w and c(tid, last, itemset, k), every subset of every basket up to a size."""
    return f"""w AS ({workload}), c(tid, last, itemset, k) AS (SELECT tid, item, item, 1 FROM w
        UNION ALL SELECT c.tid, w.item, c.itemset || '|' || w.item, k + 1 FROM c JOIN w ON w.tid = c.tid AND w.item > c.last WHERE k < {most})"""


def frequent(p: str, table: str = "c", size: str = N3) -> str:
    return f"SELECT itemset, k, count(*) AS n FROM {table} GROUP BY itemset, k HAVING count(*) >= ceil({p} * {size})"


def w1(s: SparkSession, d: str) -> DataFrame:
    return baskets.line_word(s, d)


def w2(s: SparkSession, d: str) -> DataFrame:
    return baskets.order_attr(s, d)


def w3(s: SparkSession, d: str) -> DataFrame:
    return baskets.order_brand(s, d)


def w6(s: SparkSession, d: str) -> DataFrame:
    return baskets.user_day_event(s, d)


# ---- draws


@query("draw_exact", f"WITH {ranked(W3)} SELECT tid FROM d WHERE pos < 4000")
def draw_exact(s, d):
    return draw.draw_exact(w3(s, d), 4000, SEED).select("tid")


@query("draw_ratio", f"WITH {ranked(W1)} SELECT tid FROM d WHERE pos < floor(0.3 * (SELECT count(*) FROM d))")
def draw_ratio(s, d):
    return draw.draw_ratio(w1(s, d), 0.3, SEED).select("tid")


@query("draw_bernoulli_hash", f"WITH w AS ({W3}) SELECT DISTINCT tid FROM w WHERE md5('{SEED}:' || tid) < '{draw.bernoulli_limit(0.1)}'")
def draw_bernoulli_hash(s, d):
    return draw.draw_bernoulli(w3(s, d).select("tid"), 0.1, SEED).distinct()


_BUCKET = "CAST(CAST('0x' || substr(md5('0:' || tid), 1, 2) AS INT) * 16 // 256 AS INT)"
_CHOSEN = ", ".join(map(str, draw.bucket_numbers(16, 5, SEED)))


@query("draw_buckets", f"WITH w AS ({W3}) SELECT {_BUCKET} AS draw_bucket, count(DISTINCT tid) AS n FROM w WHERE {_BUCKET} IN ({_CHOSEN}) GROUP BY 1")
def draw_buckets(s, d):
    path = scratch(s, "store")
    store.write_store(w3(s, d), path, 16)
    return draw.draw_buckets(store.read_store(s, path), 5 / 16, 16, SEED).groupBy("draw_bucket").agg(F.count(F.lit(1)).alias("n"))


@query("draw_reservoir", f"WITH {ranked(W3)} SELECT tid FROM d WHERE pos < 500")
def draw_reservoir(s, d):
    return draw.draw_reservoir(w3(s, d), 500, SEED)


@query("draw_skip")
def draw_skip(s, d):
    return draw.draw_skip(load(s, d, "orders").select(F.col("o_orderkey").alias("tid")), 500, SEED)


_RATES = {"1-URGENT": 0.2, "2-HIGH": 0.1, "5-LOW": 0.05}


@query(
    "draw_stratified",
    f"""SELECT tid, prio FROM (SELECT o_orderkey AS tid, o_orderpriority AS prio, row_number() OVER (PARTITION BY o_orderpriority ORDER BY md5('{SEED}:' || o_orderkey), o_orderkey) AS r,
        count(*) OVER (PARTITION BY o_orderpriority) AS n FROM orders) WHERE r <= floor(n * CASE prio WHEN '1-URGENT' THEN 0.2 WHEN '2-HIGH' THEN 0.1 WHEN '5-LOW' THEN 0.05 ELSE 0 END)""",
)
def draw_stratified(s, d):
    return draw.draw_stratified(load(s, d, "orders").select(F.col("o_orderkey").alias("tid"), F.col("o_orderpriority").alias("prio")), "prio", _RATES, SEED)


@query(
    "replicate_draws",
    f"""WITH w AS ({W3}), k AS (SELECT DISTINCT tid FROM w), r AS (SELECT CAST(s AS INT) AS seed, tid, row_number() OVER (PARTITION BY s ORDER BY md5(s || ':' || tid), tid) AS x FROM k, range(5) t(s))
        SELECT seed, count(*) AS n, CAST(sum(tid) AS BIGINT) AS sum_tid FROM r WHERE x <= 100 GROUP BY seed""",
)
def replicate_draws(s, d):
    return draw.replicate_draws(w3(s, d), range(5), 100).groupBy("seed").agg(F.count(F.lit(1)).alias("n"), F.sum("tid").alias("sum_tid"))


@query("item_supports", f"WITH {ranked(W1)}, b AS (SELECT * FROM w JOIN d USING (tid) WHERE pos < floor(0.3 * (SELECT count(*) FROM d))) SELECT item, count(*) AS n, (SELECT count(DISTINCT tid) FROM b) AS size FROM b GROUP BY item")
def item_supports(s, d):
    pairs = w1(s, d)
    drawn = stored(draw.draw_ratio(pairs, 0.3, SEED), "draw")
    return supports.supports_with_size(baselines.sample_pairs(pairs, drawn), drawn.count()).select("item", "n", "size")


@query("sample_size_plan", f"WITH w AS ({W3}), i AS (SELECT CAST(count(DISTINCT item) AS INT) AS items FROM w) SELECT eps, delta, items, CAST(ceil(ln(2 * items / delta) / (2 * eps * eps)) AS BIGINT) AS rows FROM i, (VALUES (0.01::DOUBLE), (0.001)) a(eps), (VALUES (0.05::DOUBLE), (0.01)) b(delta)")
def sample_size_plan(s, d):
    items = w3(s, d).select("item").distinct().count()
    return s.createDataFrame([(e, dl, items, draw.plan_sample_size(e, dl, items)) for e in (0.01, 0.001) for dl in (0.05, 0.01)], "eps double, delta double, items int, rows bigint")


# ---- distances: the first 5 % of the keyed order against the first 30 %


def _two(s, d):
    pairs = stored(w3(s, d), "w3")
    n = baselines.size_of(pairs)
    big, small = int(0.3 * n + 1e-9), int(0.05 * n + 1e-9)
    order = stored(draw.draw_exact(pairs, big, SEED), "order")
    own = pairs.join(order, "tid")
    base, kept = (stored(supports.item_supports(x), "counts") for x in (own, own.where(F.col("pos") < small)))
    return kept, small, base, big


_GAPS = f"""{ranked(W3)}, z AS (SELECT CAST(floor(0.05 * count(*)) AS BIGINT) AS s, CAST(floor(0.3 * count(*)) AS BIGINT) AS m FROM d),
    g AS (SELECT item, count(*) AS n_base, count(*) FILTER (pos < (SELECT s FROM z)) AS n_kept FROM w JOIN d USING (tid) WHERE pos < (SELECT m FROM z) GROUP BY item),
    h AS (SELECT *, n_kept / CAST(s AS DOUBLE) - n_base / CAST(m AS DOUBLE) AS gap FROM g, z)"""


@query("dist1", f"WITH {_GAPS}, x AS (SELECT count(*) FILTER ((n_kept >= ceil(0.15 * s)) <> (n_base >= ceil(0.15 * m))) AS num, count(*) FILTER (n_kept >= ceil(0.15 * s)) + count(*) FILTER (n_base >= ceil(0.15 * m)) AS den FROM h) SELECT num, den, round(CASE WHEN den = 0 THEN 0.0 ELSE num / CAST(den AS DOUBLE) END, 9) AS d1 FROM x")
def dist1(s, d):
    return distance.d1(*_two(s, d), "0.15")


@query("dist2", f"WITH {_GAPS} SELECT round(sum(gap * gap), 9) AS d2 FROM h")
def dist2(s, d):
    return distance.d2(*_two(s, d))


@query("dist3", f"WITH {_GAPS} SELECT round(sum(abs(gap)), 9) AS d3 FROM h")
def dist3(s, d):
    return distance.d3(*_two(s, d))


@query("dist4", f"WITH {_GAPS} SELECT round(max(abs(gap)), 9) AS d4 FROM h")
def dist4(s, d):
    return distance.d4(*_two(s, d))


@query("dist_q3", f"WITH {_GAPS} SELECT round(sum(abs(gap) ** 3.0), 9) AS dq FROM h")
def dist_q3(s, d):
    return distance.dq(*_two(s, d), 3.0)


@query("dist_norm_order", f"WITH {_GAPS} SELECT round(max(abs(gap)), 9) AS d4, round(sqrt(sum(gap * gap)), 9) AS root_d2, round(sum(abs(gap)), 9) AS d3, true AS ok FROM h")
def dist_norm_order(s, d):
    return distance.compared(*_two(s, d))


@query("dist2_frequent", f"WITH {_GAPS} SELECT round(sum(gap * gap), 9) AS d2 FROM h WHERE n_base >= ceil(0.15 * m)")
def dist2_frequent(s, d):
    kept, n, base, m = _two(s, d)
    return distance.d2_where(kept, n, base, m, F.col("n_base") >= supports.least("0.15", m))


# ---- reducers: base sample 30 % and kept sample 5 % of the baskets, groups of 10 (SQL at 60 and 30 baskets: tests/test_reducer_sql.py)

FINAL, K, P1 = 0.05, experiments.GROUP, "0.15"


def _whole(s, d) -> tuple[reduce.Base, DataFrame, int]:
    """The base sample, its pairs, and how many baskets to keep."""
    pairs = stored(w3(s, d), "w3")
    size = baselines.size_of(pairs)
    return *pipelines.base_sample(pairs, int(experiments.BASE * size + 1e-9), SEED), int(FINAL * size + 1e-9)


def _few(s, d) -> tuple[reduce.Base, int]:
    """The same base sample with a mask for each basket, and how many to keep."""
    names, masks = pipelines.masked(w3(s, d), "w3")
    if masks is None:  # many items
        base, _, n = _whole(s, d)
        return base, n
    size = masks.count()
    return pipelines.mask_base(masks, names, int(experiments.BASE * size + 1e-9), SEED)[0], int(FINAL * size + 1e-9)


def _reducer(reducer, dist="d2", k=K, final=str(FINAL), **more) -> str:
    return f"WITH RECURSIVE w AS ({W3}), {twins.order_of()}, {twins.reducer('w', reducer, dist, k, P1, final=final, **more)}"


def _changes(name):
    def run(reducer, dist, k=K):
        def q(s, d):
            base, n = _few(s, d)
            trace = reduce.reduced_trace(base, n, reducer, dist, k, P1 if dist == "d1" else None)
            return trace.select(F.col("ord").alias(name), "tid")

        return q

    return run


for _r, _name in (("trim", "removal_order"), ("grow", "add_order")):
    for _d in ("d1", "d2", "d3", "d4"):
        query(f"{_r}_{_d}", f"{_reducer(_r, _d)} SELECT step AS {_name}, d.tid FROM r JOIN d USING (pos) WHERE step > 0")(_changes(_name)(_r, _d))
    # greedy trimming looks at all live rows for each removal: too slow in SQL, held against it at 60 baskets
    query(f"{_r}_greedy_d2", f"{_reducer(_r, 'd2', None)} SELECT step AS change_order, d.tid FROM r JOIN d USING (pos) WHERE step > 0" if _r == "grow" else None)(_changes("change_order")(_r, "d2", k=None))


@query("trim_oblivious", f"WITH {ranked(W3)}, z AS (SELECT CAST(floor(0.3 * count(*)) AS BIGINT) AS m FROM d) SELECT tid FROM d, z WHERE pos < m AND pos >= m - 737")
def trim_oblivious(s, d):
    pairs = w3(s, d)
    base, _ = pipelines.base_sample(pairs, int(0.3 * baselines.size_of(pairs) + 1e-9), SEED)
    return reduce.oblivious(base, 737)


def _frozen_sql(sign: int) -> str:
    score = f"sum(m + 2 * ({sign}) * (m * {'n' if sign < 0 else '0'} - {'(m - 1)' if sign < 0 else '1'} * n))"
    return f"""WITH {ranked(W3)}, z AS (SELECT CAST(floor(0.3 * count(*)) AS BIGINT) AS m FROM d), b AS (SELECT tid, pos, item FROM w JOIN d USING (tid), z WHERE pos < m),
        i AS (SELECT item, count(*) AS n FROM b GROUP BY item), t AS (SELECT tid, pos, pos // 10 AS group_id, {score} AS score FROM b JOIN i USING (item), z GROUP BY tid, pos)
        SELECT group_id, tid FROM (SELECT *, row_number() OVER (PARTITION BY group_id ORDER BY score, pos) AS r FROM t) WHERE r = 1"""


def _frozen(sign):
    def q(s, d):
        pairs = w3(s, d)
        m = int(0.3 * baselines.size_of(pairs) + 1e-9)
        base, own = pipelines.base_sample(pairs, m, SEED)
        items = supports.item_supports(own)
        counts = items if sign < 0 else items.where(F.lit(False))
        return reduce.frozen_pass(own, counts, m if sign < 0 else 0, items, m, 10, sign)

    return q


query("trim_frozen_pass", _frozen_sql(-1))(_frozen(-1))
query("grow_frozen_pass", _frozen_sql(1))(_frozen(1))


@query("trim_frozen_all")
def trim_frozen_all(s, d):
    base, own, n = _whole(s, d)
    return reduce.frozen(own, supports.item_supports(own), base.size, n, K, "trim", 2)


@query("trim_mindist_d2", f"{_reducer('trim', mindist=True)} SELECT row_number() OVER (ORDER BY step) AS removal_order, d.tid FROM r JOIN d USING (pos) WHERE pos >= 0")
def trim_mindist_d2(s, d):
    base, _, n = _whole(s, d)
    return reduce.reduced_trace(base, n, "trim", "d2", K, stop="min_distance").select(F.col("ord").alias("removal_order"), "tid")


_DIST = "list_sum(list_transform(counts, lambda c, i: CAST(m * c - size * base[i] AS HUGEINT) * (m * c - size * base[i])))::DOUBLE / (CAST(size AS HUGEINT) * m * size * m)::DOUBLE"


@query("grow_rollback_d2", f"{_reducer('grow')} SELECT CAST(step AS INT) AS best_stage, step AS size FROM r WHERE step > 0 ORDER BY {_DIST}, step LIMIT 1")
def grow_rollback_d2(s, d):
    base, _, n = _whole(s, d)
    trace = reduce.reduced_trace(base, n, "grow", "d2", K, stop="min_distance", granularity="addition")
    return trace.agg(F.max("ord").cast("int").alias("best_stage"), F.count(F.lit(1)).alias("size"))


@query("trim_trace", f"{_reducer('trim')} SELECT CAST(0 AS INT) AS shard, step AS ord, pos, tid, CAST(stage_of AS INT) AS stage, CAST(group_of AS INT) AS group_id, size, round({_DIST}, 9) AS dist, evals AS dist_evals FROM r JOIN d USING (pos) WHERE step > 0")
def trim_trace(s, d):
    base, _, n = _whole(s, d)
    return reduce.reduced_trace(base, n, "trim", "d2", K, told=True).withColumn("dist", F.round("dist", 9))


@query("grow_trace", f"{_reducer('grow')} SELECT CAST(0 AS INT) AS shard, step AS ord, pos, tid, CAST(stage_of AS INT) AS stage, CAST(group_of AS INT) AS group_id, size, round({_DIST}, 9) AS dist, evals AS dist_evals FROM r JOIN d USING (pos) WHERE step > 0")
def grow_trace(s, d):
    base, _, n = _whole(s, d)
    return reduce.reduced_trace(base, n, "grow", "d2", K, told=True).withColumn("dist", F.round("dist", 9))


@query("trim_sharded_d2", f"{_reducer('trim', shards=2)} SELECT tid FROM b WHERE pos NOT IN (SELECT pos FROM r)")
def trim_sharded_d2(s, d):
    base, _, n = _whole(s, d)
    return reduce.kept_tids(base, reduce.reduced_trace(base, n, "trim", "d2", K, shards=2), "trim")


@query("grow_sharded_d2", f"{_reducer('grow', shards=2)} SELECT tid FROM b WHERE pos IN (SELECT pos FROM r)")
def grow_sharded_d2(s, d):
    base, _, n = _whole(s, d)
    return reduce.kept_tids(base, reduce.reduced_trace(base, n, "grow", "d2", K, shards=2), "grow")


@query(
    "eval_counts",
    f"""WITH RECURSIVE {ranked(W3)}, z AS (SELECT CAST(floor(0.3 * count(*) + 1e-9) AS BIGINT) AS m, CAST(floor(0.05 * count(*) + 1e-9) AS BIGINT) AS n FROM d),
        e AS (SELECT reducer, CAST(coalesce(k, m) AS INT) AS k, m AS live, CASE reducer WHEN 'trim' THEN m - n ELSE n END AS todo, 0::BIGINT AS total FROM z, (VALUES ('trim'), ('grow')) AS a(reducer), (VALUES (1), (10), (NULL)) AS b(k)
            UNION ALL SELECT reducer, k, live - least(ceil(live / least(k, live)), todo)::BIGINT, todo - least(ceil(live / least(k, live)), todo)::BIGINT, total + least(live, todo * least(k, live)) FROM e WHERE todo > 0)
        SELECT reducer, k, total AS dist_evals FROM e WHERE todo = 0""",
)
def eval_counts(s, d):
    base, n = _few(s, d)
    out = None
    for r in ("trim", "grow"):
        for k in (1, K, None):
            row = reduce.reduced_trace(base, n, r, "d2", k).agg(F.max("dist_evals").alias("dist_evals")).select(F.lit(r).alias("reducer"), F.lit(k or base.size).alias("k"), "dist_evals")
            out = row if out is None else out.unionByName(row)
    return out


def _matrix(s, d, m: int) -> np.ndarray:
    base, _ = pipelines.base_sample(w3(s, d), m, SEED)
    rows = base.baskets.orderBy("pos").select("items").collect()
    indptr = np.concatenate([[0], np.cumsum([len(r[0]) for r in rows])])
    return search.matrix(indptr, np.array([x for r in rows for x in r[0]]), base.items.count())


@query(
    "best_subset",
    f"""WITH {ranked(W3)}, b AS (SELECT pos, item FROM w JOIN d USING (tid) WHERE pos < 12), i AS (SELECT item, count(*) AS n, CAST(sum(1 << CAST(pos AS INT)) AS BIGINT) AS bits FROM b GROUP BY item),
        s AS (SELECT mask, CAST(sum((12 * bit_count(mask & bits) - 6 * n) ** 2) AS BIGINT) AS value FROM range(4096) AS t(mask), i WHERE bit_count(mask) = 6 GROUP BY mask),
        best AS (SELECT mask, value FROM s ORDER BY value, list_filter(range(12), lambda p: (mask >> CAST(p AS INT)) % 2 = 1) LIMIT 1)
        SELECT CAST(p AS INT) AS pos, value FROM best, range(12) AS t(p) WHERE (mask >> CAST(p AS INT)) % 2 = 1""",
)
def best_subset(s, d):
    rows, value = search.best_subset(_matrix(s, d, 12), 6)
    return s.createDataFrame([(int(r), int(value)) for r in rows], "pos int, value bigint")


@query("randomised_searches")
def randomised_searches(s, d):
    return search.restarts(s, _matrix(s, d, 200), 50, 400, [1, 2])


# ---- miners and rules


def _enough(pairs: DataFrame, p: str) -> int:
    return supports.least(p, baselines.size_of(pairs))


@query("frequent_pairs", f"WITH RECURSIVE {combos(W2, 2)} SELECT itemset, n FROM ({frequent('0.2')}) WHERE k = 2")
def frequent_pairs(s, d):
    pairs = stored(w2(s, d), "w2")
    return mine.frequent_pairs(pairs, _enough(pairs, "0.2"))


@query("frequent_triples", f"WITH RECURSIVE {combos(W2, 3)} SELECT itemset, n FROM ({frequent('0.2')}) WHERE k = 3")
def frequent_triples(s, d):
    pairs = stored(w2(s, d), "w2")
    return mine.frequent_triples(pairs, _enough(pairs, "0.2"))


_SIZE = "(SELECT count(DISTINCT tid) FROM w)"


def _deep(workload: str, p: str) -> str:
    """All frequent sets of a workload, at any number of items, as f(itemset, k, n)."""
    return f"WITH RECURSIVE w AS ({workload}), {twins.sets('f', 'w', twins.least(p, _SIZE))}"


_ALL6 = f"WITH RECURSIVE {combos(W6, 5)} {frequent('0.05')}"


def _all(df: DataFrame) -> DataFrame:
    return df.select("itemset", "k", "n")


@query("mine_exact", _ALL6)
def mine_exact(s, d):
    return _all(baselines.mine_exact(w6(s, d), "0.05"))


@query("mine_levelwise", f"{_deep(W2, '0.2')} SELECT * FROM f")
def mine_levelwise(s, d):
    pairs = stored(w2(s, d), "w2")
    return _all(mine.mine_levelwise(pairs, _enough(pairs, "0.2")))


@query("mine_join", f"WITH RECURSIVE {combos(W3, 2)} {frequent('0.02')}")
def mine_join(s, d):
    pairs = w3(s, d)
    return _all(mine.mine_join(pairs, _enough(pairs, "0.02"), 2))


@query("mine_tree", f"{_deep(W2, '0.2')} SELECT * FROM f")
def mine_tree(s, d):
    pairs = stored(w2(s, d), "w2")
    return _all(mine.mine_tree(pairs, _enough(pairs, "0.2")))


@query("mine_vertical", f"{_deep(W2, '0.2')} SELECT * FROM f")
def mine_vertical(s, d):
    pairs = stored(w2(s, d), "w2")
    return _all(mine.mine_vertical(pairs, _enough(pairs, "0.2")))


@query("mine_dynamic", f"{_deep(W2, '0.3')} SELECT * FROM f")
def mine_dynamic(s, d):
    pairs = stored(w2(s, d), "w2")
    return _all(mine.mine_dynamic(pairs, _enough(pairs, "0.3")))


def _mined(workload: str, p: str) -> None:
    @query(f"mine_{workload}", f"{_deep(baskets.SQL[workload], p)} SELECT * FROM f")
    def q(s, d):
        pairs = stored(baskets.WORKLOADS[workload](s, d), workload)
        return _all(mine.mine_levelwise(pairs, _enough(pairs, p)))

    @query(f"supports_{workload}", f"WITH w AS ({baskets.SQL[workload]}) SELECT item, count(*) AS n, {_SIZE} AS size FROM w GROUP BY item")
    def of_items(s, d):
        pairs = stored(baskets.WORKLOADS[workload](s, d), workload)
        return supports.supports_with_size(pairs, baselines.size_of(pairs)).select("item", "n", "size")


for _w, _p in (("order_name", "0.005"), ("cust_name", "0.2"), ("turn_word", "0.05"), ("doc_word", "0.15")):
    _mined(_w, _p)


def _no_superset(more: str) -> str:
    inside = "list_has_all(string_split(b.itemset, '|'), string_split(a.itemset, '|'))"
    return f"WITH RECURSIVE {combos(W6, 5)}, f AS ({frequent('0.05')}) SELECT itemset, n FROM f a WHERE NOT EXISTS (SELECT 1 FROM f b WHERE b.k = a.k + 1 {more} AND {inside})"


@query("maximal_itemsets", _no_superset(""))
def maximal_itemsets(s, d):
    pairs = w6(s, d)
    return mine.mine_maximal(pairs, _enough(pairs, "0.05")).select("itemset", "n")


@query("closed_itemsets", _no_superset("AND b.n = a.n"))
def closed_itemsets(s, d):
    pairs = w6(s, d)
    return mine.closed(mine.mine_levelwise(pairs, _enough(pairs, "0.05"))).select("itemset", "n")


@query("itemsets_k2", f"WITH RECURSIVE {combos(W6, 2)} SELECT itemset, count(*) AS n FROM c WHERE k = 2 GROUP BY itemset")
def itemsets_k2(s, d):
    return mine.itemsets_occurring(w6(s, d), 2)


@query("support_lookup", f"WITH RECURSIVE {combos(W3, 2)} SELECT x AS itemset, (SELECT count(*) FROM c WHERE itemset = x) AS n FROM (VALUES ('Brand#11'), ('Brand#11|Brand#12'), ('nothing')) AS t(x)")
def support_lookup(s, d):
    return mine.support_of(w3(s, d), [("Brand#11",), ("Brand#12", "Brand#11"), ("nothing",)])


_RULES = f"""{_deep(W2, '0.4')}, s AS (SELECT count(DISTINCT tid) AS size FROM w),
    r AS (SELECT a.itemset AS antecedent, array_to_string(list_sort(list_filter(string_split(b.itemset, '|'), lambda x: NOT list_contains(string_split(a.itemset, '|'), x))), '|') AS consequent, b.n AS n, a.n AS n_ante
        FROM f a JOIN f b ON a.k < b.k AND list_has_all(string_split(b.itemset, '|'), string_split(a.itemset, '|')) WHERE b.n * 10 >= a.n * 6)"""


def _rules(s, d):
    pairs = stored(w2(s, d), "w2")
    size = baselines.size_of(pairs)
    return mine.rules(mine.mine_levelwise(pairs, supports.least("0.4", size)), size, "0.6")


@query("assoc_rules", f"{_RULES} SELECT antecedent, consequent, n, n_ante FROM r")
def assoc_rules(s, d):
    return _rules(s, d).select("antecedent", "consequent", "n", "n_ante")


@query(
    "rule_measures",
    f"""{_RULES} SELECT antecedent, consequent, r.n, n_ante, round(r.n / size::DOUBLE, 9) AS support, round(r.n / n_ante::DOUBLE, 9) AS confidence, round(r.n / n_ante::DOUBLE * size / f.n, 9) AS lift,
        round(r.n / size::DOUBLE - n_ante * f.n / (size::DOUBLE * size), 9) AS leverage, CASE WHEN r.n < n_ante THEN round((1 - f.n / size::DOUBLE) / (1 - r.n / n_ante::DOUBLE), 9) END AS conviction
        FROM r JOIN f ON f.itemset = consequent, s""",
)
def rule_measures(s, d):
    return _rules(s, d)


# ---- baselines and measures

_SRS2 = f"""w AS ({W2}), {twins.order_of()}, z AS (SELECT CAST(floor(0.05 * count(*)) AS BIGINT) AS m FROM d), ws AS (SELECT tid, item FROM w JOIN d USING (tid), z WHERE pos < m),
    {twins.sets('fd', 'w', twins.least('0.2', _SIZE))}, {twins.sets('fs', 'ws', twins.least('0.2', '(SELECT m FROM z)'))}"""
_MET = "met AS (SELECT coalesce(fd.k, fs.k) AS k, fd.k IS NOT NULL AS in_d, fs.k IS NOT NULL AS in_s FROM fd FULL OUTER JOIN fs ON fd.itemset = fs.itemset)"
_COUNTS = "count(*) FILTER (in_d) AS n_d, count(*) FILTER (in_s) AS n_s, count(*) FILTER (in_d AND NOT in_s) AS n_missing, count(*) FILTER (NOT in_d AND in_s) AS n_false"
_ACC = "round(CASE WHEN n_d + n_s = 0 THEN 1.0 ELSE 1 - (n_missing + n_false) / (n_d + n_s)::DOUBLE END, 9) AS accuracy"


def _truth_and_sample(s, d):
    pairs = stored(w2(s, d), "w2")
    return baselines.mine_exact(pairs, "0.2"), baselines.srs_mine(pairs, 0.05, "0.2", SEED)


@query("srs_mine", f"WITH RECURSIVE {_SRS2} SELECT itemset, n FROM fs")
def srs_mine(s, d):
    return pipelines.srs_of(baskets.source(s, d, "order_attr"), 0.05, "0.2", SEED).select("itemset", "n")


@query("accuracy", f"WITH RECURSIVE {_SRS2}, {_MET}, x AS (SELECT {_COUNTS} FROM met) SELECT *, {_ACC} FROM x")
def accuracy(s, d):
    return measures.accuracy(*_truth_and_sample(s, d))


@query("accuracy_by_k", f"WITH RECURSIVE {_SRS2}, {_MET}, x AS (SELECT k, {_COUNTS} FROM met GROUP BY k) SELECT *, {_ACC} FROM x")
def accuracy_by_k(s, d):
    return measures.accuracy_by_k(*_truth_and_sample(s, d))


@query("miss_false", f"WITH RECURSIVE {_SRS2}, {_MET}, x AS (SELECT {_COUNTS} FROM met) SELECT n_missing, n_false, round(n_missing / greatest(n_d, 1)::DOUBLE, 9) AS missed_share, round(n_false / greatest(n_d, 1)::DOUBLE, 9) AS false_share FROM x")
def miss_false(s, d):
    return measures.miss_false(*_truth_and_sample(s, d))


_SETS = "SELECT itemset FROM {} WHERE itemset {} IN (SELECT itemset FROM {})"


@query("set_missing", f"WITH RECURSIVE {_SRS2} {_SETS.format('fd', 'NOT', 'fs')}")
def set_missing(s, d):
    a, b = _truth_and_sample(s, d)
    return a.select("itemset").exceptAll(b.select("itemset"))


@query("set_false", f"WITH RECURSIVE {_SRS2} {_SETS.format('fs', 'NOT', 'fd')}")
def set_false(s, d):
    a, b = _truth_and_sample(s, d)
    return b.select("itemset").subtract(a.select("itemset"))


@query("set_common", f"WITH RECURSIVE {_SRS2} {_SETS.format('fd', '', 'fs')}")
def set_common(s, d):
    a, b = _truth_and_sample(s, d)
    return a.select("itemset").intersect(b.select("itemset"))


_V3 = f"""{combos(W3, 2)}, d AS (SELECT tid, row_number() OVER (ORDER BY md5('{SEED}:' || tid), tid) - 1 AS pos FROM (SELECT DISTINCT tid FROM w)), z AS (SELECT CAST(floor(0.05 * count(*)) AS BIGINT) AS m FROM d),
    low AS (SELECT itemset, k FROM c JOIN d USING (tid) WHERE pos < (SELECT m FROM z) GROUP BY itemset, k HAVING count(*) >= ceil(0.015 * (SELECT m FROM z))),
    tried AS (SELECT DISTINCT item AS itemset, 1 AS k FROM w UNION ALL SELECT a.itemset || '|' || b.itemset, 2 FROM low a JOIN low b ON a.k = 1 AND b.k = 1 AND a.itemset < b.itemset),
    full_count AS (SELECT itemset, k, count(*) AS n FROM c GROUP BY itemset, k)"""
_GOOD3 = f"JOIN full_count USING (itemset, k) WHERE n >= ceil(0.02 * {N3})"


def _verify(s, d):
    return baselines.verify_mine(w3(s, d), 0.05, "0.02", SEED, "0.015", max_k=2)


@query("verify_mine", f"WITH RECURSIVE {_V3} SELECT itemset, n FROM tried {_GOOD3}")
def verify_mine(s, d):
    return _verify(s, d)[0].select("itemset", "n")


@query("border_failures", f"WITH RECURSIVE {_V3} SELECT itemset, n FROM tried {_GOOD3} AND itemset NOT IN (SELECT itemset FROM low)")
def border_failures(s, d):
    return _verify(s, d)[1].select("itemset", "n")


@query("negative_border", f"WITH RECURSIVE {_V3.replace('0.015', '0.02')} SELECT itemset FROM tried WHERE itemset NOT IN (SELECT itemset FROM low)")
def negative_border(s, d):
    pairs = w3(s, d)
    drawn = stored(draw.draw_ratio(pairs, 0.05, SEED), "draw")
    found = {tuple(r[0]) for r in mine.mine_levelwise(baselines.sample_pairs(pairs, drawn), supports.least("0.02", drawn.count()), 2).select("items").collect()}
    border = baselines.negative_border(found, {r[0] for r in pairs.select("item").distinct().collect()}, 2)
    return s.createDataFrame([("|".join(x),) for x in border], "itemset string")


@query("verify_exact", f"WITH RECURSIVE {combos(W3, 2)} SELECT itemset, n FROM ({frequent('0.02')})")
def verify_exact(s, d):
    return baselines.verify_mine(w3(s, d), 0.05, "0.02", SEED, "0.015", max_k=2, second_pass=True)[0].select("itemset", "n")


_GROWN = f"""{combos(W6, 5)}, {twins.order_of()}, size AS (SELECT count(*) AS n FROM d), x AS (SELECT CAST(m AS BIGINT) AS m FROM size, {{sizes}}),
    f AS (SELECT m, itemset FROM c JOIN d USING (tid) JOIN x ON pos < m GROUP BY m, itemset HAVING count(*) >= ceil(0.05 * m))"""


@query(
    "progressive_trace",
    f"""WITH RECURSIVE {_GROWN.format(sizes="(VALUES (50), (100), (200), (400)) AS v(m)")}, g AS (SELECT m, count(itemset) AS sets FROM x LEFT JOIN f USING (m) GROUP BY m)
        SELECT CAST(m AS INT) AS size, sets FROM g AS a WHERE NOT EXISTS (SELECT 1 FROM g AS b WHERE b.m < a.m AND b.sets >= 24)""",
)
def progressive_trace(s, d):
    pairs = stored(w6(s, d), "w6")
    rows = baselines.progressive_mine(pairs, [50, 100, 200, 400], "0.05", SEED, lambda found: found.count() >= 24)
    return s.createDataFrame(rows, "size int, sets bigint")


@query(
    "dynamic_sample_trace",
    f"""WITH RECURSIVE {_GROWN.format(sizes="LATERAL (SELECT least(100 * k, n) AS m FROM range(1, CAST(ceil(n / 100) AS BIGINT) + 1) AS t(k))")}, g AS (SELECT m, list(itemset) FILTER (itemset IS NOT NULL) AS sets, row_number() OVER (ORDER BY m) AS k FROM x LEFT JOIN f USING (m) GROUP BY m),
        h AS (SELECT b.k, b.m, len(a.sets) + len(b.sets) AS total, len(a.sets) + len(b.sets) - 2 * len(list_intersect(a.sets, b.sets)) AS differ FROM g AS a JOIN g AS b ON b.k = a.k + 1)
        SELECT CAST(m AS INT) AS size, differ / CAST(greatest(total, 1) AS DOUBLE) AS change FROM h AS a WHERE NOT EXISTS (SELECT 1 FROM h AS b WHERE b.k < a.k AND b.differ / CAST(greatest(b.total, 1) AS DOUBLE) <= 0.05)""",
)
def dynamic_sample_trace(s, d):
    return s.createDataFrame(baselines.dynamic_sample(stored(w6(s, d), "w6"), 100, "0.05", SEED), "size int, change double")


@query(
    "trimmed_mean",
    """WITH x AS (SELECT l_extendedprice AS v, row_number() OVER (ORDER BY l_extendedprice) AS r, count(*) OVER () AS n FROM lineitem WHERE l_extendedprice IS NOT NULL)
        SELECT count(*) AS n_kept, round(avg(v), 6) AS trimmed_mean FROM x WHERE r > floor(0.05 * n) AND r <= n - floor(0.05 * n)""",
)
def trimmed_mean(s, d):
    return baselines.trimmed_mean(load(s, d, "lineitem"), "l_extendedprice", 0.05)


@query("mean_outliers", "SELECT c_custkey, c_acctbal FROM customer, (SELECT avg(c_acctbal) AS a, stddev_samp(c_acctbal) AS b FROM customer) WHERE abs(c_acctbal - a) > 1.5 * b")
def mean_outliers(s, d):
    return baselines.mean_outliers(load(s, d, "customer"), "c_custkey", "c_acctbal", 1.5)


@query("mad_outliers", "WITH m AS (SELECT median(c_acctbal) AS a FROM customer), s AS (SELECT median(abs(c_acctbal - a)) AS b FROM customer, m) SELECT c_custkey, c_acctbal FROM customer, m, s WHERE abs(c_acctbal - a) > 1.7 * b")
def mad_outliers(s, d):
    return baselines.median_outliers(load(s, d, "customer"), "c_custkey", "c_acctbal", 1.7)


@query(
    "robust_location",
    """WITH RECURSIVE q AS (SELECT quantile_cont(value, 0.5) AS mid, greatest(abs(quantile_cont(value, 0.75) - quantile_cont(value, 0.5)) / 0.6745, 1e-12) AS scale FROM events),
        r AS (SELECT 0 AS k, mid, scale FROM q UNION ALL SELECT k + 1, (SELECT sum(least(1.0, 1.345 * r.scale / greatest(abs(value - r.mid), 1e-12)) * value) / sum(least(1.0, 1.345 * r.scale / greatest(abs(value - r.mid), 1e-12))) FROM events), scale FROM r WHERE k < 12)
        SELECT round(mid, 4) AS location FROM r ORDER BY k DESC LIMIT 1""",
)
def robust_location(s, d):
    return s.createDataFrame([(round(baselines.robust_location(load(s, d, "events"), "value"), 4),)], "location double")


@query(
    "length_bias",
    f"""WITH {ranked(W3)}, l AS (SELECT tid, count(*) AS k FROM w GROUP BY tid), z AS (SELECT count(*) AS n FROM d),
        x AS (SELECT count(*) FILTER (pos < floor(0.05 * n)) AS kept_baskets, CAST(sum(k) FILTER (pos < floor(0.05 * n)) AS BIGINT) AS kept_items, count(*) AS base_baskets, CAST(sum(k) AS BIGINT) AS base_items FROM l JOIN d USING (tid), z WHERE pos < floor(0.3 * n))
        SELECT *, round(kept_items / kept_baskets::DOUBLE - base_items / base_baskets::DOUBLE, 9) AS length_bias FROM x""",
)
def length_bias(s, d):
    pairs = stored(w3(s, d), "w3")
    n = baselines.size_of(pairs)
    order = stored(draw.draw_exact(pairs, int(0.3 * n + 1e-9), SEED), "order")
    own = pairs.join(order, "tid")
    return supports.length_bias(own.where(F.col("pos") < int(0.05 * n + 1e-9)), own)


@query(
    "run_summary",
    f"""WITH w AS ({W3}), k AS (SELECT tid, max(CAST(item = 'Brand#11' AS INT)) AS hit FROM w GROUP BY tid), r AS (SELECT s, hit, row_number() OVER (PARTITION BY s ORDER BY md5(s || ':' || tid), tid) AS x FROM k, range(5) t(s)),
        runs AS (SELECT s, avg(hit) AS accuracy FROM r WHERE x <= 100 GROUP BY s)
        SELECT 'srs' AS algo, 100.0::DOUBLE AS final_ratio, count(*) AS runs, round(avg(accuracy), 9) AS accuracy, round(stddev_samp(accuracy), 9) AS accuracy_sd, round(1.96 * stddev_samp(accuracy) / sqrt(count(*)), 9) AS accuracy_ci FROM runs""",
)
def run_summary(s, d):
    pairs = stored(w3(s, d), "w3")
    hit = pairs.groupBy("tid").agg(F.max((F.col("item") == "Brand#11").cast("int")).alias("hit"))
    runs = draw.replicate_draws(pairs, range(5), 100).join(hit, "tid").groupBy("seed").agg(F.avg("hit").alias("accuracy"))
    return measures.summarize_runs(runs.select(F.lit("srs").alias("algo"), F.lit(100.0).alias("final_ratio"), "accuracy"))


@query(
    "time_at_accuracy",
    """WITH t AS (SELECT event_type AS algo, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS day, count(*) AS n FROM events GROUP BY 1, 2),
        c AS (SELECT algo, sum(n) OVER (PARTITION BY algo ORDER BY day) / sum(n) OVER (PARTITION BY algo)::DOUBLE AS accuracy, 86400.0::DOUBLE * (day + 1) AS seconds FROM t),
        x AS (SELECT algo, accuracy, seconds, lag(accuracy) OVER (PARTITION BY algo ORDER BY accuracy) AS a0, lag(seconds) OVER (PARTITION BY algo ORDER BY accuracy) AS t0 FROM c)
        SELECT algo, round(t0 + (0.9 - a0) / (accuracy - a0) * (seconds - t0), 3) AS seconds FROM x WHERE accuracy >= 0.9 AND a0 < 0.9""",
)
def time_at_accuracy(s, d):
    """When nine tenths of each type's events had come: the share seen by the end of each day is a curve over time."""
    day = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))
    days = load(s, d, "events").groupBy(F.col("event_type").alias("algo"), day.alias("day")).agg(F.count(F.lit(1)).alias("n"))
    whole = Window.partitionBy("algo")
    curve = days.select("algo", (F.sum("n").over(whole.orderBy("day")) / F.sum("n").over(whole)).alias("accuracy"), (F.lit(86400.0) * (F.col("day") + 1)).alias("seconds"))
    return measures.time_at_accuracy(curve, 0.90).select("algo", F.round("seconds", 3).alias("seconds"))


@query("scan_cost")
def scan_cost(s, d):
    """What the plan says of the scans, beside the pairs that they gave when they were run."""
    pairs = w3(s, d)
    stats = measures.scan_stats(pairs)
    return pairs.agg(F.count(F.lit(1)).alias("pairs")).select(F.lit("order_brand").alias("workload"), F.lit(stats["files"]).cast("int").alias("files"), F.lit(stats["plan_bytes"]).cast("bigint").alias("plan_bytes"), "pairs")


# ---- pipelines, count data, generator


@query("pipeline_trim_d2")
def pipeline_trim_d2(s, d):
    return pipelines.reduce_and_mine(baskets.source(s, d, "line_word"), "0.05", reducer="trim", seed=SEED).frequent.select("itemset", "k", "n")


@query("pipeline_grow_d2")
def pipeline_grow_d2(s, d):
    return pipelines.reduce_and_mine(baskets.source(s, d, "line_word"), "0.05", reducer="grow", seed=SEED).frequent.select("itemset", "k", "n")


def _pipeline_sql(workload: str, reducer: str, p: str, final: str) -> str:
    kept = "NOT IN" if reducer == "trim" else "IN"
    return f"""WITH RECURSIVE w AS ({workload}), {twins.order_of()}, {twins.reducer('w', reducer, 'd2', K, final=final)}, kept AS (SELECT tid FROM b WHERE pos {kept} (SELECT pos FROM r)),
        wk AS (SELECT tid, item FROM w WHERE tid IN (SELECT tid FROM kept)), {twins.sets('f', 'wk', twins.least(p, '(SELECT count(*) FROM kept)'))}"""


@query("pipeline_trim_attr", f"{_pipeline_sql(W2, 'trim', '0.2', '0.05')} SELECT * FROM f")
def pipeline_trim_attr(s, d):
    return _all(pipelines.reduce_and_mine(baskets.source(s, d, "order_attr"), "0.2", reducer="trim", seed=SEED).frequent)


@query("pipeline_grow_attr", f"{_pipeline_sql(W2, 'grow', '0.2', '0.05')} SELECT * FROM f")
def pipeline_grow_attr(s, d):
    return _all(pipelines.reduce_and_mine(baskets.source(s, d, "order_attr"), "0.2", reducer="grow", seed=SEED).frequent)


@query(
    "pipeline_rules",
    f"""{_pipeline_sql(W3, 'trim', '0.02', '0.1')}, r2 AS (SELECT a.itemset AS antecedent, array_to_string(list_sort(list_filter(string_split(b.itemset, '|'), lambda x: NOT list_contains(string_split(a.itemset, '|'), x))), '|') AS consequent, b.n AS n, a.n AS n_ante
        FROM f a JOIN f b ON a.k < b.k AND list_has_all(string_split(b.itemset, '|'), string_split(a.itemset, '|')) WHERE b.n * 100 >= a.n * 15)
        SELECT antecedent, consequent, n, n_ante FROM r2""",
)
def pipeline_rules(s, d):
    return pipelines.reduce_and_mine(baskets.source(s, d, "order_brand"), "0.02", "0.15", final=0.10, seed=SEED).rules.select("antecedent", "consequent", "n", "n_ante")


@query("pipeline_budget")
def pipeline_budget(s, d):
    done = pipelines.budgeted(baskets.source(s, d, "order_brand"), "0.02", 30.0, trial=0.02, seed=SEED)
    return done.frequent.select("itemset", "k", "n")


@query("contingency_table", "SELECT l_returnflag AS a, l_linestatus AS b, count(*) AS n FROM lineitem GROUP BY 1, 2")
def contingency_table(s, d):
    return countdata.contingency(load(s, d, "lineitem"), "l_returnflag", "l_linestatus")


@query("cluster_counts")
def cluster_counts(s, d):
    return countdata.cluster_counts(w6(s, d), 3).groupBy("cluster").agg(F.count(F.lit(1)).alias("n"))


@query("synth_stats", f"WITH w AS ({W3}), l AS (SELECT tid, count(*) AS n FROM w GROUP BY tid) SELECT count(*) AS baskets, avg(n) AS mean_length, max(n) AS longest, (SELECT count(DISTINCT item) FROM w) AS items FROM l")
def synth_stats(s, d):
    """The numbers that describe a generated workload, of a given one."""
    found = synth.stats(stored(w3(s, d), "w3"))
    return s.createDataFrame([tuple(found[k] for k in ("baskets", "mean_length", "longest", "items"))], "baskets bigint, mean_length double, longest bigint, items bigint")


# ---- experiments (full grids: bench.py --experiments)

_SHOWN = ("algo", "final_ratio", "seed", "n_kept", "n_missing", "n_false", "accuracy", "dist_evals")
#: Draws of each run; accuracy_sd is the deviation over them.
DRAWS = range(SEED, SEED + 3)


def _shown(runs: DataFrame, *more: str) -> DataFrame:
    alike = Window.partitionBy("algo", "final_ratio", "k")
    return runs.select(*more, *_SHOWN, F.round(F.stddev_samp("accuracy").over(alike), 9).alias("accuracy_sd"))


def _grid(s, d, workload="order_attr", p="0.2", max_k=None):
    return experiments.Grid(s, workload, baskets.WORKLOADS[workload](s, d), p, max_k)


@query("exp_accuracy_fixed")
def exp_accuracy_fixed(s, d):
    return _shown(experiments.accuracy_vs_ratio(_grid(s, d), DRAWS))


@query("exp_accuracy_mindist")
def exp_accuracy_mindist(s, d):
    return _shown(experiments.accuracy_vs_ratio(_grid(s, d), DRAWS, stop="min_distance", granularity="addition"))


@query("exp_verify")
def exp_verify(s, d):
    return _shown(experiments.versus_verify(_grid(s, d), DRAWS))


@query("exp_miss_false")
def exp_miss_false(s, d):
    return _shown(experiments.miss_false_table(_grid(s, d), DRAWS))


@query("exp_group_size")
def exp_group_size(s, d):
    return _shown(experiments.sweep_k(_grid(s, d), DRAWS), "k")


@query("exp_distance")
def exp_distance(s, d):
    return _shown(experiments.sweep_distance(_grid(s, d), DRAWS))


@query("exp_retail_like")
def exp_retail_like(s, d):
    return _shown(experiments.accuracy_vs_ratio(_grid(s, d, "order_brand", "0.02"), DRAWS))


@query("exp_miners")
def exp_miners(s, d):
    return _shown(experiments.sweep_miners(_grid(s, d, "order_brand", "0.02"), DRAWS))


@query("exp_synthetic")
def exp_synthetic(s, d):
    grid = experiments.Grid(s, "synthetic", synth.baskets(s, 100_000, 1000, 2000, 10, 4, SEED), "0.0077")
    rows = [row for x in DRAWS for row in (grid.srs(0.05, x), grid.srs(0.15, x), *(grid.reduced(r, "d2", 0.05, x) for r in ("trim", "grow")), grid.verify(0.05, x))]
    return _shown(s.createDataFrame(rows, experiments.RECORD))


_TIMED = ("accuracy", "draw_s", "reduce_s", "mine_s", "seconds")


@query("exp_time_vs_ratio")
def exp_time_vs_ratio(s, d):
    return experiments.time_vs_ratio(_grid(s, d, "order_attr", "0.3"), DRAWS[:1]).select("algo", "final_ratio", *(F.round(c, 6).alias(c) for c in _TIMED))


@query("exp_accuracy_vs_time")
def exp_accuracy_vs_time(s, d):
    times = stored(experiments.time_vs_ratio(_grid(s, d, "order_brand", "0.02"), DRAWS[:1]), "times")
    return experiments.accuracy_vs_time(times, (0.6, 0.7, 0.8, 0.9)).select("wanted", "algo", F.round("seconds", 6).alias("seconds"))


@query("exp_stops")
def exp_stops(s, d):
    return experiments.stops_compared(_grid(s, d, "order_attr", "0.3"), DRAWS[:1])


@query("exp_searches")
def exp_searches(s, d):
    """D2 (scaled to a whole number) of every search's best subset, and of both reducers', on one base sample."""
    m, n = 200, 50
    x = _matrix(s, d, m)
    base, _ = pipelines.base_sample(w3(s, d), m, SEED)
    rows = []
    for r in ("trim", "grow"):
        kept = {t[0] for t in reduce.kept_tids(base, reduce.reduced_trace(base, n, r, "d2", K), r).collect()}
        at = np.array([t["pos"] for t in base.baskets.select("tid", "pos").collect() if t["tid"] in kept])
        rows.append((r, 0, float(search.gap2(x, at))))
    found = search.restarts(s, x, n, 400, [1, 2, 3]).select("search", "seed", "best")
    return found.unionByName(s.createDataFrame(rows, "search string, seed int, best double"))
