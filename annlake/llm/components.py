"""Connected components by alternating stars: every join is an equi-join, no link leaves the executors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import table


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node, label (the smallest node it is linked with) for the nodes of ``edges`` (a, b).

    A round hangs every neighbour larger than a node, and then every smaller one, under the smallest node around; the
    links' number falls to one a node as each ends at its component's smallest. Self links are ignored.
    """
    links = table(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "links")
    for _ in range(most_rounds):
        ends = links.select(F.col("u").alias("node"), F.lit(1).alias("hung")).unionByName(links.select(F.col("v").alias("node"), F.lit(0).alias("hung")))
        ends = ends.groupBy("node").agg(F.sum("hung").alias("times"), F.min("hung").alias("least"))
        if ends.where("times > 1 or (times = 1 and least = 0)").isEmpty():  # stars around their smallest nodes
            return links.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(links.select(F.col("v").alias("node")).distinct().withColumn("label", F.col("node")))
        both = links.unionByName(links.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        # Larger neighbours of u go under m.
        links = both.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v")  # repeated ones go below
        # Each node and its smaller neighbours go under the smallest of those.
        down = links.groupBy("u").agg(F.min("v").alias("m"))
        pairs = links.join(down, "u")
        links = pairs.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(down.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        links = table(links, "links")
    raise RuntimeError("the components have not settled")
