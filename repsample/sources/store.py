"""The basket store: baskets built once, as parquet partitioned by draw bucket.

A later draw picks whole buckets, so it reads as many bytes as its sample has."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repsample.operators.draw import bucket_column

STORE = "tid bigint, items array<string>, draw_bucket int"


def write_store(pairs: DataFrame, path: str, buckets: int = 16) -> None:
    rows = pairs.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items")).withColumn("draw_bucket", bucket_column(buckets))
    rows.repartition("draw_bucket").write.partitionBy("draw_bucket").parquet(path)


def read_store(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(STORE).parquet(path)


def as_pairs(store: DataFrame) -> DataFrame:
    return store.select("tid", F.explode("items").alias("item"))


def write_results(freq: DataFrame, rules: DataFrame, path: str) -> None:
    """Itemset and rule tables beside each other."""
    freq.write.parquet(f"{path}/itemsets")
    rules.write.json(f"{path}/rules")
