"""Connected components of an edge table by smallest label and pointer jumping."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repsample.llm.shared import written


def components(edges: DataFrame, limit: int = 200) -> DataFrame:
    """(node, comp) for every node of (a, b) edges; comp is the component's smallest node.

    Each round takes the smallest label among a node and its neighbours, then the label's own
    label, so the number of rounds grows with the logarithm of a chain's length.  Sums and joins
    are by node with one row for each node on one side, so a hub is only many rows of a join
    that Spark can split.  Every round's table is written to the shared folder."""
    both = written(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a <> b").distinct(), "component-edges")
    labels = written(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("comp")), "component-labels")
    for _ in range(limit):
        heard = both.join(labels.select(F.col("node").alias("b"), "comp"), "b").select(F.col("a").alias("node"), "comp")
        least = heard.unionByName(labels).groupBy("node").agg(F.min("comp").alias("comp"))
        own = labels.select(F.col("node").alias("comp"), F.col("comp").alias("next"))
        before = labels.select("node", F.col("comp").alias("was"))
        after = written(least.join(own, "comp", "left").join(before, "node").select("node", F.least("comp", F.coalesce("next", "comp")).alias("comp"), "was"), "component-labels")
        labels = after.select("node", "comp")
        if after.where("comp <> was").isEmpty():
            return labels
    raise RuntimeError(f"no fixed point after {limit} rounds")
