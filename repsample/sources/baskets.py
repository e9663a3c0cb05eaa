"""Basket workloads on the given tables, in long form: distinct (tid, item) pairs.

Every builder is one declarative plan, so column pruning and key filters reach the scans; a
filter on ``tid`` set by a draw is applied below the joins and the shuffle.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from repsample.sources.tables import load

Keep = Callable[[Column], Column]


def _kept(df: DataFrame, tid: Column, keep: Keep | None) -> DataFrame:
    df = df.withColumn("tid", tid)
    return df.where(keep(F.col("tid"))) if keep else df


def words(text: Column, least: int) -> Column:
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(f"[a-z]{{{least},}}"), F.lit(0)))


def line_word(spark: SparkSession, sf: str, keep: Keep | None = None) -> DataFrame:
    lines = load(spark, sf, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "body"))
    return _kept(lines, F.col("doc_id") * 100000 + F.col("line"), keep).select("tid", F.explode(words(F.col("body"), 2)).alias("item"))


def order_attr(spark: SparkSession, sf: str, keep: Keep | None = None) -> DataFrame:
    items = _kept(load(spark, sf, "lineitem").select("l_orderkey", "l_partkey", "l_quantity", "l_returnflag", "l_linestatus"), F.col("l_orderkey"), keep)
    part = load(spark, sf, "part").select("p_partkey", "p_type", "p_size")
    of_line = items.join(part, items.l_partkey == part.p_partkey).select(
        "tid",
        F.explode(
            F.array(
                F.concat(F.lit("type="), "p_type"),
                F.concat(F.lit("flag="), "l_returnflag"),
                F.concat(F.lit("line="), "l_linestatus"),
                F.concat(F.lit("size="), F.floor(F.col("p_size") / 10).cast("string")),
                F.concat(F.lit("qty="), F.floor(F.col("l_quantity") / 10).cast("string")),
            )
        ).alias("item"),
    )
    orders = load(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderpriority")
    customer = load(spark, sf, "customer").select("c_custkey", "c_mktsegment")
    of_order = (
        _kept(orders, F.col("o_orderkey"), keep)
        .join(customer, F.col("o_custkey") == F.col("c_custkey"))
        .join(items.select("tid").distinct(), "tid", "left_semi")
        .select("tid", F.explode(F.array(F.concat(F.lit("status="), "o_orderstatus"), F.concat(F.lit("prio="), "o_orderpriority"), F.concat(F.lit("seg="), "c_mktsegment"))).alias("item"))
    )
    return of_line.unionByName(of_order).distinct()


def _order_part(spark: SparkSession, sf: str, column: str, keep: Keep | None) -> DataFrame:
    items = _kept(load(spark, sf, "lineitem").select("l_orderkey", "l_partkey"), F.col("l_orderkey"), keep)
    part = load(spark, sf, "part").select("p_partkey", column)
    return items.join(part, items.l_partkey == part.p_partkey).select("tid", F.col(column).alias("item")).distinct()


def order_brand(spark: SparkSession, sf: str, keep: Keep | None = None) -> DataFrame:
    return _order_part(spark, sf, "p_brand", keep)


def order_name(spark: SparkSession, sf: str, keep: Keep | None = None) -> DataFrame:
    return _order_part(spark, sf, "p_name", keep)


def cust_name(spark: SparkSession, sf: str, keep: Keep | None = None) -> DataFrame:
    orders = _kept(load(spark, sf, "orders").select("o_orderkey", "o_custkey"), F.col("o_custkey"), keep)
    items = load(spark, sf, "lineitem").select("l_orderkey", "l_partkey")
    part = load(spark, sf, "part").select("p_partkey", "p_name")
    return orders.join(items, orders.o_orderkey == items.l_orderkey).join(part, items.l_partkey == part.p_partkey).select("tid", F.col("p_name").alias("item")).distinct()


def user_day_event(spark: SparkSession, sf: str, keep: Keep | None = None) -> DataFrame:
    events = load(spark, sf, "events").select("user_id", "ts", "event_type")
    day = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))
    return _kept(events, F.col("user_id") * 1000 + day, keep).select("tid", F.col("event_type").alias("item")).distinct()


def turn_word(spark: SparkSession, sf: str, keep: Keep | None = None) -> DataFrame:
    rows = _kept(load(spark, sf, "conversations"), F.col("conv_id") * 1000 + F.col("turn"), keep)
    return rows.select("tid", F.explode(words(F.col("text"), 4)).alias("item"))


def doc_word(spark: SparkSession, sf: str, keep: Keep | None = None) -> DataFrame:
    return _kept(load(spark, sf, "documents"), F.col("doc_id"), keep).select("tid", F.explode(words(F.col("text"), 4)).alias("item"))


WORKLOADS: dict[str, Callable[..., DataFrame]] = {
    "line_word": line_word,
    "order_attr": order_attr,
    "order_brand": order_brand,
    "order_name": order_name,
    "cust_name": cust_name,
    "user_day_event": user_day_event,
    "turn_word": turn_word,
    "doc_word": doc_word,
}

@dataclass(frozen=True)
class Source:
    """A population that is not built yet: its ids, and its pairs under a filter on ids."""

    keys: Callable[[], DataFrame]
    build: Callable[[Keep | None], DataFrame]


def _keys(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """(tid) of a workload, read from as few columns as tell which baskets there are."""
    if name == "line_word":
        lines = load(spark, sf, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("line", "body"))
        return lines.where(F.lower("body").rlike("[a-z]{2,}")).select((F.col("doc_id") * 100000 + F.col("line")).alias("tid"))
    if name in ("order_attr", "order_brand", "order_name"):
        return load(spark, sf, "lineitem").select(F.col("l_orderkey").alias("tid")).distinct()
    return WORKLOADS[name](spark, sf).select("tid").distinct()


def source(spark: SparkSession, sf: str, name: str) -> Source:
    return Source(lambda: _keys(spark, sf, name), lambda keep: WORKLOADS[name](spark, sf, keep))


_ORDER_PART = "SELECT DISTINCT l_orderkey AS tid, {} AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
#: The same long forms for DuckDB.
SQL: dict[str, str] = {
    "line_word": """SELECT DISTINCT tid, item FROM (SELECT tid, unnest(regexp_extract_all(lower(body), '[a-z]{2,}')) AS item FROM (
        SELECT doc_id * 100000 + line - 1 AS tid, parts[line] AS body FROM (
            SELECT doc_id, parts, unnest(range(1, len(parts) + 1)) AS line FROM (SELECT doc_id, string_split(text, chr(10)) AS parts FROM documents))))""",
    "order_attr": """SELECT DISTINCT tid, item FROM (
        SELECT l_orderkey AS tid, unnest(['type=' || p_type, 'flag=' || l_returnflag, 'line=' || l_linestatus,
            'size=' || CAST(floor(p_size / 10) AS BIGINT), 'qty=' || CAST(floor(l_quantity / 10) AS BIGINT)]) AS item
        FROM lineitem JOIN part ON l_partkey = p_partkey
        UNION ALL SELECT o_orderkey, unnest(['status=' || o_orderstatus, 'prio=' || o_orderpriority, 'seg=' || c_mktsegment])
        FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem))""",
    "order_brand": _ORDER_PART.format("p_brand"),
    "order_name": _ORDER_PART.format("p_name"),
    "cust_name": "SELECT DISTINCT o_custkey AS tid, p_name AS item FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey",
    "user_day_event": "SELECT DISTINCT user_id * 1000 + date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS tid, event_type AS item FROM events",
    "turn_word": "SELECT DISTINCT tid, item FROM (SELECT conv_id * 1000 + turn AS tid, unnest(regexp_extract_all(lower(text), '[a-z]{4,}')) AS item FROM conversations)",
    "doc_word": "SELECT DISTINCT tid, item FROM (SELECT doc_id AS tid, unnest(regexp_extract_all(lower(text), '[a-z]{4,}')) AS item FROM documents)",
}
