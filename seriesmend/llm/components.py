"""Connected components of links in a table, by rounds of neighbour minima that shortcut chains."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from seriesmend.llm.common import materialise


def components(links: DataFrame) -> DataFrame:
    """links: a, b (long, not null). Returns doc_id, component_id: each linked id and the smallest it reaches.

    Alternates two moves until nothing changes: each node's larger neighbours go to its smallest one, then
    each node's smaller neighbours do. Work is a few aggregates by node a round; rounds grow with the
    logarithm of the longest chain, and a hub is only ever joined to its minimum."""
    edges = materialise(links.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a != b").distinct())
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("low"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("low").alias("b")).where("a != b").distinct()
        small_least = large.groupBy("a").agg(F.min("b").alias("low"))
        small = large.join(small_least, "a").select(F.col("b").alias("x"), "a", "low")
        after = small.where("x != low").select(F.col("x").alias("a"), F.col("low").alias("b")).unionByName(small_least.select("a", F.col("low").alias("b"))).distinct()
        after = materialise(after)
        if edges.exceptAll(after).isEmpty() and after.exceptAll(edges).isEmpty():
            return after.groupBy("a").agg(F.min("b").alias("component_id")).withColumnRenamed("a", "doc_id").unionByName(after.select(F.col("b").alias("doc_id"), F.col("b").alias("component_id")).distinct())
        edges = after
