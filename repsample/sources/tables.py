"""Scans and round trips of the file formats that Spark reads."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repsample.session import scratch_dir


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession, name: str) -> str:
    return f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame, name: str) -> DataFrame:
    """df as a written table in the shared folder: lineage ends, any executor can read it again."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def round_trip(df: DataFrame, kind: str) -> DataFrame:
    """Write and read as ``csv``, ``json``, ``orc`` or ``parquet``, with the schema given, never inferred."""
    path = scratch(df.sparkSession, kind)
    options = {"header": True} if kind == "csv" else {}
    df.write.format(kind).options(**options).save(path)
    return df.sparkSession.read.format(kind).options(**options).schema(df.schema).load(path)


def flat_file(pairs: DataFrame) -> DataFrame:
    """Baskets through text files, one transaction a line: ``tid item item ...``."""
    path = scratch(pairs.sparkSession, "flat")
    rows = pairs.groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("items"))
    rows.select(F.concat_ws(" ", F.col("tid").cast("string"), F.array_join(F.transform("items", lambda x: F.replace(x, F.lit(" "), F.lit("_"))), " "))).write.text(path)
    return read_flat(pairs.sparkSession, path)


def read_flat(spark: SparkSession, path: str) -> DataFrame:
    """(tid, item) of flat transaction files."""
    words = F.split("value", " ")
    return spark.read.text(path).select(F.get(words, F.lit(0)).cast("bigint").alias("tid"), F.explode(F.slice(words, 2, 1 << 30)).alias("item"))
