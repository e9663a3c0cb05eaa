"""Queries for the operators around the methods: sources, joins, aggregations, windows, functions, streams."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from repsample.catalog_methods import SEED, W2, W3, W6, _deep, combos, frequent, ranked
from repsample.functions import itemsets as fn
from repsample.operators import baselines, draw, mine, reduce, supports
from repsample.plans import pipelines
from repsample.registry import Registry
from repsample.sources import baskets, store
from repsample.sources.tables import flat_file, load, round_trip, scratch, stored
from repsample.streaming import streams

REGISTRY = Registry()
query = REGISTRY
W3_BASKETS = f"b AS (SELECT tid, list_sort(list(item)) AS items FROM ({W3}) GROUP BY tid)"


# ---- sources and sinks


@query("scan_parquet", "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity > 40 GROUP BY 1")
def scan_parquet(s, d):
    return load(s, d, "lineitem").where("l_quantity > 40").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


def _round(kind):
    def q(s, d):
        return round_trip(load(s, d, "supplier").select("s_suppkey", "s_name", "s_nationkey"), kind)

    return q


for _kind in ("csv", "json", "orc", "parquet"):
    query(f"roundtrip_{_kind}", "SELECT s_suppkey, s_name, s_nationkey FROM supplier")(_round(_kind))


@query("flatfile_baskets", f"SELECT tid, replace(item, ' ', '_') AS item FROM ({W3})")
def flatfile_baskets(s, d):
    return flat_file(baskets.order_brand(s, d))


@query("store_roundtrip", f"SELECT tid, item FROM ({W3})")
def store_roundtrip(s, d):
    path = scratch(s, "store")
    store.write_store(baskets.order_brand(s, d), path)
    return store.as_pairs(store.read_store(s, path))


@query("results_roundtrip", f"WITH RECURSIVE {combos(W6, 5)} {frequent('0.05')}")
def results_roundtrip(s, d):
    pairs = stored(baskets.user_day_event(s, d), "w6")
    size = baselines.size_of(pairs)
    found = mine.mine_levelwise(pairs, supports.least("0.05", size))
    path = scratch(s, "results")
    store.write_results(found, mine.rules(found, size, "0.4"), path)
    return s.read.schema(mine.SCHEMA).parquet(f"{path}/itemsets").select("itemset", "k", "n")


# ---- basket predicates


def _lists(s, d):
    return baskets.order_brand(s, d).groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))


@query("filter_baskets", f"WITH {W3_BASKETS} SELECT tid, len(items) AS n FROM b WHERE len(items) BETWEEN 3 AND 5 AND tid % 7 IN (1, 2)")
def filter_baskets(s, d):
    return _lists(s, d).where(F.size("items").between(3, 5) & (F.col("tid") % 7).isin(1, 2)).select("tid", F.size("items").cast("bigint").alias("n"))


@query("contains_all", f"WITH {W3_BASKETS} SELECT tid FROM b WHERE list_has_all(items, ['Brand#11', 'Brand#22'])")
def contains_all(s, d):
    return _lists(s, d).where(fn.contains_all(F.col("items"), ["Brand#11", "Brand#22"])).select("tid")


@query("contains_any_none", f"WITH {W3_BASKETS} SELECT tid FROM b WHERE list_has_any(items, ['Brand#11', 'Brand#22']) AND NOT list_has_any(items, ['Brand#33'])")
def contains_any_none(s, d):
    x = F.col("items")
    return _lists(s, d).where(fn.contains_any(x, ["Brand#11", "Brand#22"]) & fn.contains_none(x, ["Brand#33"])).select("tid")


# ---- joins


@query("join_inner", "SELECT p_brand, CAST(sum(l_quantity) AS BIGINT) AS quantity FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_inner(s, d):
    a, b = load(s, d, "lineitem"), load(s, d, "part")
    return a.join(b, a.l_partkey == b.p_partkey).groupBy("p_brand").agg(F.sum("l_quantity").cast("bigint").alias("quantity"))


@query("join_broadcast_dictionary", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_broadcast_dictionary(s, d):
    a, b = load(s, d, "customer"), load(s, d, "nation")  # 25 nations
    return a.join(F.broadcast(b), a.c_nationkey == b.n_nationkey).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@query("join_left_orders", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1")
def join_left_orders(s, d):
    a, b = load(s, d, "customer"), load(s, d, "orders")
    return a.join(b, a.c_custkey == b.o_custkey, "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


@query("join_semi_sample", f"WITH {ranked(W3)} SELECT w.tid, item FROM w WHERE tid IN (SELECT tid FROM d WHERE pos < 100)")
def join_semi_sample(s, d):
    pairs = baskets.order_brand(s, d)
    return pairs.join(draw.draw_exact(pairs, 100, SEED), "tid", "left_semi")


@query("join_anti_removed", f"WITH {ranked(W3)} SELECT DISTINCT tid FROM w WHERE tid NOT IN (SELECT tid FROM d WHERE pos < 100)")
def join_anti_removed(s, d):
    pairs = baskets.order_brand(s, d)
    return pairs.join(draw.draw_exact(pairs, 100, SEED), "tid", "left_anti").select("tid").distinct()


@query("join_full_gap", f"WITH {ranked(W3)}, z AS (SELECT CAST(floor(0.05 * count(*)) AS BIGINT) AS h FROM d), a AS (SELECT item, count(*) AS x FROM w JOIN d USING (tid) JOIN z ON pos < h GROUP BY 1), b AS (SELECT item, count(*) AS y FROM w JOIN d USING (tid) JOIN z ON pos >= h AND pos < 2 * h GROUP BY 1) SELECT item, coalesce(x, 0) - coalesce(y, 0) AS gap FROM a FULL JOIN b USING (item)")
def join_full_gap(s, d):
    pairs = stored(baskets.order_brand(s, d), "w3")
    half = int(0.05 * baselines.size_of(pairs) + 1e-9)
    own = stored(pairs.join(draw.draw_exact(pairs, 2 * half, SEED), "tid"), "own")
    a, b = (own.where(c).groupBy("item").agg(F.count(F.lit(1)).alias(n)) for c, n in ((f"pos < {half}", "x"), (f"pos >= {half}", "y")))
    return a.join(b, "item", "full_outer").select("item", (F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0))).alias("gap"))


@query("join_theta_prefix", "SELECT a.n_name AS low, b.n_name AS high FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_name < b.n_name")
def join_theta_prefix(s, d):
    n = load(s, d, "nation")
    a, b = n.select("n_regionkey", F.col("n_name").alias("low")), n.select("n_regionkey", F.col("n_name").alias("high"))
    return a.join(b, "n_regionkey").where("low < high").select("low", "high")


@query("join_cross_replicates", "SELECT r_name, CAST(s AS INT) AS seed FROM region, range(3) t(s)")
def join_cross_replicates(s, d):
    return load(s, d, "region").select("r_name", F.explode(F.array(*[F.lit(k) for k in range(3)])).alias("seed"))


@query("join_range_band", "SELECT low, count(*) AS n FROM lineitem JOIN (SELECT CAST(b * 10 AS INT) AS low FROM range(6) t(b)) ON l_quantity >= low AND l_quantity < low + 10 GROUP BY 1")
def join_range_band(s, d):
    # a range join as an equi-join on the band's number, then the exact condition
    bands = s.range(6).select((F.col("id") * 10).cast("int").alias("low"), F.col("id").alias("band"))
    rows = load(s, d, "lineitem").select("l_quantity", F.floor(F.col("l_quantity") / 10).alias("band"))
    return rows.join(bands, "band").where("l_quantity >= low and l_quantity < low + 10").groupBy("low").agg(F.count(F.lit(1)).alias("n"))


@query(
    "join_asof_event",
    """WITH p AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), q AS (SELECT user_id, ts, max(event_id) AS seen FROM events WHERE event_type <> 'purchase' GROUP BY 1, 2)
        SELECT p.event_id, q.seen FROM p ASOF LEFT JOIN q ON p.user_id = q.user_id AND p.ts >= q.ts""",
)
def join_asof_event(s, d):
    e = load(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    # one window over the union: the last other event at or before each purchase
    w = Window.partitionBy("user_id").orderBy("ts", F.col("mark").cast("int"), "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    rows = e.withColumn("mark", F.col("event_type") == "purchase")
    seen = rows.withColumn("seen", F.last(F.when(~F.col("mark"), F.col("event_id")), ignorenulls=True).over(w))
    return seen.where("mark").select("event_id", "seen")


@query("join_interval_events", "SELECT a.event_type AS first, b.event_type AS then, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY 1, 2")
def join_interval_events(s, d):
    e = load(s, d, "events").select("user_id", "ts", "event_type")
    hour = F.floor(F.unix_timestamp("ts") / 3600)
    # the hour, and the hour before it: an equi-join on (user, hour) that holds every pair in range
    a = e.select("user_id", F.col("ts").alias("t0"), F.col("event_type").alias("first"), F.explode(F.array(hour, hour + 1)).alias("h"))
    b = e.select("user_id", F.col("ts").alias("t1"), F.col("event_type").alias("then"), hour.alias("h"))
    return a.join(b, ["user_id", "h"]).where("t1 > t0 and t1 <= t0 + interval 1 hour").groupBy("first", "then").agg(F.count(F.lit(1)).alias("n"))


# ---- aggregations


def _orders(s, d):
    o, c = load(s, d, "orders"), load(s, d, "customer")
    return o.join(c, o.o_custkey == c.c_custkey).select(F.col("c_mktsegment").alias("seg"), F.col("o_orderpriority").alias("prio"), "o_totalprice", "o_orderdate")


_ORD = "(SELECT c_mktsegment AS seg, o_orderpriority AS prio, o_totalprice, o_orderdate FROM orders JOIN customer ON o_custkey = c_custkey)"


@query("agg_supports_by_segment", f"SELECT seg, count(*) AS n, count(DISTINCT prio) AS kinds, max_by(prio, o_totalprice) AS top, round(min(o_totalprice), 2) AS least, count(*) FILTER (o_totalprice > 100000) AS big FROM {_ORD} GROUP BY seg")
def agg_supports_by_segment(s, d):
    return _orders(s, d).groupBy("seg").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("prio").alias("kinds"), F.max_by("prio", "o_totalprice").alias("top"), F.round(F.min("o_totalprice"), 2).alias("least"), F.count_if(F.col("o_totalprice") > 100000).alias("big"))


for _how, _f in (("CUBE", "cube"), ("ROLLUP", "rollup")):

    def _grouped(s, d, f=_f):
        return getattr(_orders(s, d), f)("seg", "prio").agg(F.count(F.lit(1)).alias("n"))

    query(f"{_f}_supports", f"SELECT seg, prio, count(*) AS n FROM {_ORD} GROUP BY {_how} (seg, prio)")(_grouped)


@query("grouping_sets_supports", f"SELECT seg, prio, count(*) AS n FROM {_ORD} GROUP BY GROUPING SETS ((seg), (prio), ())")
def grouping_sets_supports(s, d):
    return _orders(s, d).groupingSets([["seg"], ["prio"], []], "seg", "prio").agg(F.count(F.lit(1)).alias("n"))


@query("pivot_contingency", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY 1")
def pivot_contingency(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).count().na.fill(0).select("l_returnflag", F.col("F").alias("f"), F.col("O").alias("o"))


@query("approx_items")
def approx_items(s, d):
    return baskets.line_word(s, d).agg(F.approx_count_distinct("item", 0.02).alias("items"))


@query("agg_quantiles", "SELECT l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) AS median, CAST(floor(min(l_quantity) / 10) AS BIGINT) AS low_band FROM lineitem GROUP BY 1")
def agg_quantiles(s, d):
    return load(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.percentile("l_quantity", F.lit(0.5)), 6).alias("median"), F.floor(F.min("l_quantity") / 10).alias("low_band"))


# ---- windows, order, top-k


@query("win_groups", f"WITH {ranked(W3)} SELECT tid, pos // 10 AS group_id, ntile(4) OVER (ORDER BY pos) AS quarter FROM d WHERE pos < 200")
def win_groups(s, d):
    order = draw.draw_exact(baskets.order_brand(s, d), 200, SEED)
    return order.select("tid", F.floor(F.col("pos") / 10).alias("group_id"), F.ntile(4).over(Window.orderBy("pos")).alias("quarter"))


@query("win_top_items", f"WITH n AS (SELECT item, count(*) AS n FROM ({W3}) GROUP BY 1) SELECT item, n, rank() OVER (ORDER BY n DESC) AS r, dense_rank() OVER (ORDER BY n DESC) AS dr FROM n")
def win_top_items(s, d):
    w = Window.orderBy(F.desc("n"))
    return supports.item_supports(baskets.order_brand(s, d)).withColumn("r", F.rank().over(w)).withColumn("dr", F.dense_rank().over(w))


@query("win_running_support", "SELECT day, n, CAST(sum(n) OVER (ORDER BY day) AS BIGINT) AS so_far, CAST(sum(n) OVER (ORDER BY day ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS last3 FROM (SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, count(*) AS n FROM events GROUP BY 1)")
def win_running_support(s, d):
    days = load(s, d, "events").groupBy(F.to_date("ts").cast("string").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    w = Window.orderBy("day")
    return days.withColumn("so_far", F.sum("n").over(w)).withColumn("last3", F.sum("n").over(w.rowsBetween(-2, 0)))


@query("win_lag_curve", "SELECT day, n - lag(n) OVER (ORDER BY day) AS change, lead(n) OVER (ORDER BY day) AS after FROM (SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, count(*) AS n FROM events GROUP BY 1)")
def win_lag_curve(s, d):
    days = load(s, d, "events").groupBy(F.to_date("ts").cast("string").alias("day")).agg(F.count(F.lit(1)).alias("n"))
    w = Window.orderBy("day")
    return days.select("day", (F.col("n") - F.lag("n").over(w)).alias("change"), F.lead("n").over(w).alias("after"))


@query("topk_items", f"SELECT item, count(*) AS n FROM ({W3}) GROUP BY 1 ORDER BY n DESC, item LIMIT 10")
def topk_items(s, d):
    return supports.item_supports(baskets.order_brand(s, d)).orderBy(F.desc("n"), "item").limit(10)


@query("topk_per_level", f"{_deep(W2, '0.2')} SELECT k, itemset, n FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY n DESC, itemset) AS r FROM f) WHERE r <= 5")
def topk_per_level(s, d):
    found = baselines.mine_exact(stored(baskets.order_attr(s, d), "w2"), "0.2")
    w = Window.partitionBy("k").orderBy(F.desc("n"), "itemset")
    return found.withColumn("r", F.row_number().over(w)).where("r <= 5").select("k", "itemset", "n")


@query("union_levels", f"SELECT item, 'order' AS of FROM ({W3}) GROUP BY 1 UNION SELECT p_type, 'part' FROM part")
def union_levels(s, d):
    a = baskets.order_brand(s, d).select("item", F.lit("order").alias("of"))
    return a.unionByName(load(s, d, "part").select(F.col("p_type").alias("item"), F.lit("part").alias("of"))).distinct()


# ---- scalar functions


@query("fn_string", "SELECT p_partkey, upper(p_type) AS u, concat_ws('-', p_brand, p_type) AS c, md5(p_name) AS h, len(string_split(p_name, ' ')) AS words, regexp_extract(p_brand, '[0-9]+') AS digits, p_name LIKE '%a%' AS has_a FROM part")
def fn_string(s, d):
    return load(s, d, "part").select("p_partkey", F.upper("p_type").alias("u"), F.concat_ws("-", "p_brand", "p_type").alias("c"), F.md5("p_name").alias("h"), F.size(F.split("p_name", " ")).cast("bigint").alias("words"), F.regexp_extract("p_brand", "[0-9]+", 0).alias("digits"), F.col("p_name").like("%a%").alias("has_a"))


@query("fn_date", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE)::VARCHAR AS month, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days, CAST(year(o_orderdate) AS INT) AS y FROM orders")
def fn_date(s, d):
    return load(s, d, "orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").cast("string").alias("month"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).cast("bigint").alias("days"), F.year("o_orderdate").alias("y"))


@query("fn_math", "SELECT l_orderkey, l_linenumber, CAST(ceil(l_quantity / 7) AS BIGINT) AS up, round(ln(l_quantity), 9) AS ln, round(l_quantity ** 2.0, 6) AS sq, CAST(l_quantity AS BIGINT) % 7 AS rest FROM lineitem")
def fn_math(s, d):
    q = F.col("l_quantity")
    return load(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.ceil(q / 7).alias("up"), F.round(F.log(q), 9).alias("ln"), F.round(F.pow(q, F.lit(2.0)), 6).alias("sq"), (q.cast("bigint") % 7).alias("rest"))


@query("fn_array", f"WITH {W3_BASKETS} SELECT tid, array_to_string(items, ',') AS all_items, len(list_distinct(items)) AS n, items[1] AS first, array_to_string(list_transform(items, lambda x: substr(x, 7)), '') AS digits, array_to_string(list_filter(items, lambda x: x > 'Brand#3'), ',') AS late, array_to_string(items[1:2], '+') AS two FROM b")
def fn_array(s, d):
    x = F.col("items")
    return _lists(s, d).select("tid", F.array_join(x, ",").alias("all_items"), F.size(F.array_distinct(x)).cast("bigint").alias("n"), F.element_at(x, 1).alias("first"), F.array_join(F.transform(x, lambda v: F.substring(v, 7, 99)), "").alias("digits"), F.array_join(F.filter(x, lambda v: v > "Brand#3"), ",").alias("late"), F.array_join(F.slice(x, 1, 2), "+").alias("two"))


@query("fn_map", "SELECT user_id, count(*) FILTER (event_type = 'purchase') AS bought, count(DISTINCT event_type) AS kinds FROM events GROUP BY 1")
def fn_map(s, d):
    per = load(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    counts = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return counts.select("user_id", F.coalesce(F.col("m")["purchase"], F.lit(0)).alias("bought"), F.size(F.map_filter("m", lambda k, v: v > 0)).cast("bigint").alias("kinds"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(s, d):
    return load(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"))


# ---- functions for users


@query("udf_itemset_key", f"WITH {W3_BASKETS} SELECT tid, array_to_string(items, '|') AS itemset FROM b")
def udf_itemset_key(s, d):
    return _lists(s, d).select("tid", fn.itemset_key("items").alias("itemset"))


@query("udaf_dist2", f"WITH {ranked(W3)}, z AS (SELECT CAST(floor(0.05 * count(*)) AS BIGINT) AS h, CAST(floor(0.3 * count(*)) AS BIGINT) AS m FROM d), g AS (SELECT item, count(*) AS b, count(*) FILTER (pos < h) AS a FROM w JOIN d USING (tid), z WHERE pos < m GROUP BY 1) SELECT round(sum((a / h::DOUBLE - b / m::DOUBLE) ** 2.0), 9) AS d2 FROM g, z")
def udaf_dist2(s, d):
    pairs = stored(baskets.order_brand(s, d), "w3")
    size = baselines.size_of(pairs)
    half, m = int(0.05 * size + 1e-9), int(0.3 * size + 1e-9)
    own = pairs.join(draw.draw_exact(pairs, m, SEED), "tid")
    counts = own.groupBy("item").agg(F.count(F.lit(1)).alias("b"), F.count_if(F.col("pos") < half).alias("a"))
    return counts.agg(fn.dist2(F.col("a"), F.lit(half), F.col("b"), F.lit(m)).alias("d2")).select(F.round("d2", 9).alias("d2"))


@query("udtf_itemsets", f"WITH RECURSIVE {combos(W6, 5)} SELECT itemset, k, count(*) AS n FROM c GROUP BY 1, 2")
def udtf_itemsets(s, d):
    fn.register(s)
    baskets.user_day_event(s, d).groupBy("tid").agg(F.collect_list("item").alias("items")).createOrReplaceTempView("baskets_user_day")
    return s.sql("SELECT itemset, k, count(*) AS n FROM baskets_user_day, LATERAL itemsets_of(items, 5) GROUP BY itemset, k")


@query(
    "udtf_subsets",
    f"""WITH w AS ({W6}), b AS (SELECT list_sort(list(item)) AS items FROM w GROUP BY tid), k AS (SELECT items, count(*) AS n FROM b GROUP BY items),
        m AS (SELECT items, n, unnest(range(1, (1 << len(items)) - 1)) AS mask FROM k)
        SELECT array_to_string(list_filter(items, lambda x, i: (mask >> (i - 1)) % 2 = 1), '|') AS part, array_to_string(list_filter(items, lambda x, i: (mask >> (i - 1)) % 2 = 0), '|') AS rest, CAST(sum(n) AS BIGINT) AS n FROM m GROUP BY 1, 2""",
)
def udtf_subsets(s, d):
    fn.register(s)
    whole = baskets.user_day_event(s, d).groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))
    whole.groupBy("items").agg(F.count(F.lit(1)).alias("n")).createOrReplaceTempView("kinds_user_day")
    return s.sql("SELECT part, rest, sum(n) AS n FROM kinds_user_day, LATERAL subsets_of(items) GROUP BY part, rest")


@query("sql_supports", f"SELECT item, count(*) AS n FROM ({W3}) GROUP BY 1 HAVING count(*) >= 0.15 * (SELECT count(DISTINCT tid) FROM ({W3}))")
def sql_supports(s, d):
    baskets.order_brand(s, d).createOrReplaceTempView("baskets_order_brand")
    return s.sql("SELECT item, count(*) AS n FROM baskets_order_brand GROUP BY item HAVING count(*) >= :p * (SELECT count(DISTINCT tid) FROM baskets_order_brand)", args={"p": 0.15})


# ---- streams

_DAYS = "SELECT CAST(CAST(ts AS DATE) AS VARCHAR) AS day, event_type AS item, count(*) AS n FROM events GROUP BY 1, 2"


@query("stream_tumbling_supports", _DAYS)
def stream_tumbling_supports(s, d):
    return streams.drained_complete(streams.tumbling_supports(streams.event_stream(s, d)))


@query("stream_sliding", "SELECT day, item, CAST(sum(n) AS BIGINT) AS n FROM (SELECT CAST(CAST(ts AS DATE) - CAST(b AS INT) AS VARCHAR) AS day, event_type AS item, count(*) AS n FROM events, range(2) t(b) GROUP BY 1, 2) GROUP BY 1, 2")
def stream_sliding(s, d):
    return streams.drained_complete(streams.sliding_supports(streams.event_stream(s, d)))


@query(
    "stream_session_baskets",
    """WITH o AS (SELECT *, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events), m AS (SELECT *, sum(CASE WHEN before IS NULL OR ts >= before + INTERVAL 2 HOUR THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o)
        SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS began, array_to_string(list_sort(list(DISTINCT event_type)), '|') AS itemset, count(*) AS n FROM m GROUP BY user_id, k""",
)
def stream_session_baskets(s, d):
    return streams.drained_complete(streams.session_baskets(streams.event_stream(s, d)))


@query("stream_reservoir", f"SELECT event_type, event_id FROM (SELECT event_type, event_id, row_number() OVER (PARTITION BY event_type ORDER BY md5('{SEED}:' || event_id), event_id) AS r FROM events) WHERE r <= 20")
def stream_reservoir(s, d):
    return streams.reservoir_now(streams.drained(streams.reservoir(streams.event_stream(s, d), 20, SEED), "reservoir"), 20)


@query("stream_dedup", "SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup(s, d):
    return streams.drained(streams.deduplicated(streams.event_stream(s, d)), "dedup").agg(F.count(F.lit(1)).alias("n"))


@query("stream_static_join", "SELECT item_id, count(*) AS n FROM events JOIN (SELECT event_type, CAST(row_number() OVER (ORDER BY event_type) - 1 AS INT) AS item_id FROM (SELECT DISTINCT event_type FROM events)) USING (event_type) GROUP BY 1")
def stream_static_join(s, d):
    items = stored(supports.dictionary(baskets.user_day_event(s, d)).select("item", "item_id"), "dictionary")
    return streams.drained(streams.with_dictionary(streams.event_stream(s, d), items), "joined").groupBy("item_id").agg(F.count(F.lit(1)).alias("n"))


@query("stream_rereduced")
def stream_rereduced(s, d):
    def grown(seen):
        """5 % of the (user, day) baskets seen so far, grown from a base sample of 30 %."""
        pairs = stored(seen.select((F.col("user_id") * 1000 + F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))).alias("tid"), F.col("event_type").alias("item")).distinct(), "seen")
        size = baselines.size_of(pairs)
        base, _ = pipelines.base_sample(pairs, int(0.3 * size + 1e-9), SEED)
        return reduce.reduced_trace(base, max(1, int(0.05 * size + 1e-9)), "grow").select("tid")

    return s.read.parquet(streams.reduce_each_batch(streams.event_stream(s, d), grown, scratch(s, "rereduced")))
