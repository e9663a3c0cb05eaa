"""Other uses of a representative sample of count data: contingency tables and clustering."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def contingency(df: DataFrame, a: str, b: str) -> DataFrame:
    return df.groupBy(F.col(a).alias("a"), F.col(b).alias("b")).agg(F.count(F.lit(1)).alias("n"))


def contingency_gap(kept: DataFrame, base: DataFrame, a: str, b: str) -> DataFrame:
    """(a, b, gap): the cells' shares in the kept sample less those in the base."""
    share = lambda df: contingency(df, a, b).withColumn("share", F.col("n") / F.sum("n").over(_all())).select("a", "b", "share")
    both = share(base).withColumnRenamed("share", "of_base").join(share(kept).withColumnRenamed("share", "of_kept"), ["a", "b"], "left").na.fill(0.0)
    return both.select("a", "b", (F.col("of_kept") - F.col("of_base")).alias("gap"))


def _all():
    from pyspark.sql import Window

    return Window.partitionBy()


def cluster_counts(pairs: DataFrame, clusters: int, seed: int = 7, features: int = 1 << 10) -> DataFrame:
    """(tid, cluster) by k-means on hashed item counts."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import HashingTF

    rows = pairs.groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))
    vectors = HashingTF(inputCol="items", outputCol="features", numFeatures=features).transform(rows)
    model = KMeans(k=clusters, seed=seed, maxIter=10).fit(vectors)
    return model.transform(vectors).select("tid", F.col("prediction").alias("cluster"))
