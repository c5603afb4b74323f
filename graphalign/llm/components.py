"""Connected components of a link table, by alternating stars; nothing is gathered on the driver but a count."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


def components(links: DataFrame, scratch: Scratch, name: str = "cc") -> DataFrame:
    """node, root for every node of links(a, b): root is the smallest node that it reaches.

    Each round sends every neighbour to the smallest one around (first over both directions,
    then downwards), which halves paths.  The minimum is summed up before the shuffle and joined
    back, so that a node with very many neighbours is no single task.
    """
    edges = scratch.put(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), f"{name}-0")
    k = 0
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        down = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(down, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(down.select("u", F.col("m").alias("v"))).distinct()
        k += 1
        after = scratch.put(small, f"{name}-{k}")
        # a forest of stars is the end: every node has one neighbour below, which has none
        if after.groupBy("u").count().where("count > 1").isEmpty() and after.join(after.select(F.col("u").alias("v")), "v", "left_semi").isEmpty():
            ends = after.select(F.col("u").alias("node"), F.col("v").alias("root"))
            return scratch.put(ends.unionByName(ends.select(F.col("root").alias("node"), "root").distinct()), f"{name}-end")
        edges = after
