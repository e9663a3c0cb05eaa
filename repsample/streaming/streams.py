"""Streaming forms over the events table.

The methods assume a population that stands still, so each trigger's result is a snapshot.  The
runs here use ``availableNow`` and write parquet, and give the written table back."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repsample.sources.tables import scratch

EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    # a pattern with one match: the source reads folders or patterns
    return spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{sf_dir}/events.parque[t]")


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there and return what it wrote."""
    path = scratch(stream.sparkSession, name)
    query = stream.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start(path)
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(path)


def drained_complete(stream: DataFrame) -> DataFrame:
    """Run a stream whose result is updated as a whole; the last batch's table."""
    path = scratch(stream.sparkSession, "snapshot")
    schema = stream.schema

    def save(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/now")

    stream.writeStream.outputMode("complete").foreachBatch(save).option("checkpointLocation", f"{path}-state").trigger(availableNow=True).start().awaitTermination()
    return stream.sparkSession.read.schema(schema).parquet(f"{path}/now")


def tumbling_supports(events: DataFrame, width: str = "1 day") -> DataFrame:
    """(day, item, n): events of each type by tumbling window, updated as a whole."""
    return events.withWatermark("ts", "2 days").groupBy(F.window("ts", width).alias("w"), F.col("event_type").alias("item")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("date").cast("string").alias("day"), "item", "n")


def sliding_supports(events: DataFrame, width: str = "2 days", slide: str = "1 day") -> DataFrame:
    return events.withWatermark("ts", "2 days").groupBy(F.window("ts", width, slide).alias("w"), F.col("event_type").alias("item")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").cast("date").cast("string").alias("day"), "item", "n")


def session_baskets(events: DataFrame, gap: str = "2 hours") -> DataFrame:
    """(user_id, began, items, n): a session is a basket of event types."""
    s = F.session_window("ts", gap)
    made = events.withWatermark("ts", "1 hour").groupBy(s.alias("s"), "user_id").agg(F.array_sort(F.collect_set("event_type")).alias("items"), F.count(F.lit(1)).alias("n"))
    return made.select("user_id", F.date_format("s.start", "yyyy-MM-dd HH:mm:ss").alias("began"), F.array_join("items", "|").alias("itemset"), "n")


def deduplicated(events: DataFrame) -> DataFrame:
    return events.withWatermark("ts", "2 days").dropDuplicatesWithinWatermark(["event_id"])


def with_dictionary(events: DataFrame, items: DataFrame) -> DataFrame:
    """A stream joined with a still dictionary (item, item_id)."""
    return events.join(items, events.event_type == items.item).select("event_id", "item_id")


def reservoir(events: DataFrame, m: int, seed: int) -> DataFrame:
    """(event_type, event_id) of a keyed reservoir: for each event type the m smallest hash keys, kept
    as state; a batch gives the rows that it added."""
    keyed = events.select("event_type", "event_id", F.md5(F.concat(F.lit(f"{seed}:"), F.col("event_id").cast("string"))).alias("h"))

    def step(key, batches: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        held = list(zip(*state.get, strict=True)) if state.exists else []
        before = set(held)
        for rows in batches:
            held = sorted({*held, *zip(rows["h"], rows["event_id"].astype(int), strict=True)})[:m]
        state.update(([h for h, _ in held], [int(i) for _, i in held]))
        fresh = [x for x in held if x not in before]
        yield pd.DataFrame({"event_type": [key[0]] * len(fresh), "event_id": [i for _, i in fresh], "h": [h for h, _ in fresh]})

    return keyed.groupBy("event_type").applyInPandasWithState(step, "event_type string, event_id bigint, h string", "h array<string>, ids array<bigint>", "append", "NoTimeout")


def reservoir_now(written: DataFrame, m: int) -> DataFrame:
    """The reservoir that the written additions leave."""
    from pyspark.sql import Window

    w = Window.partitionBy("event_type").orderBy("h", "event_id")
    return written.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= m).select("event_type", "event_id")


def reduce_each_batch(events: DataFrame, reduce: Callable[[DataFrame], DataFrame], base: str) -> str:
    """Re-reduce what has come so far at every trigger; the path of the last result."""
    path = f"{base}/{uuid.uuid4().hex}"

    def on_batch(batch: DataFrame, number: int) -> None:
        # a batch that comes again replaces itself
        batch.write.mode("overwrite").parquet(f"{path}/seen/batch={number}")
        reduce(batch.sparkSession.read.schema(batch.schema).parquet(f"{path}/seen")).write.mode("overwrite").parquet(f"{path}/kept")

    events.writeStream.foreachBatch(on_batch).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).start().awaitTermination()
    return f"{path}/kept"
