"""How many factors to keep, over tables of centroid values (group_id, j, centroid)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F


def shares(centroids: DataFrame) -> DataFrame:
    w = Window.partitionBy("group_id")
    p = F.pow("centroid", 2) / F.sum(F.pow("centroid", 2)).over(w)
    rows = centroids.withColumn("p", p).withColumn("m", F.count("*").over(w))
    return rows.withColumn("upto", F.sum("p").over(w.orderBy("j").rowsBetween(Window.unboundedPreceding, 0)))


def entropy(centroids: DataFrame) -> DataFrame:
    """group_id, evenness, keep: the first j whose shares reach the entropy of all, at most m - 1."""
    rows = shares(centroids)
    even = rows.groupBy("group_id").agg((F.sum(F.when(F.col("p") > 0, -F.col("p") * F.log("p")).otherwise(0.0)) / F.log(F.max("m"))).alias("evenness"))
    found = rows.join(even, "group_id").groupBy("group_id", "evenness", "m").agg(F.min(F.when(F.col("upto") >= F.col("evenness") - 1e-12, F.col("j"))).alias("at"))
    keep = F.when(F.col("m") == 1, 1).otherwise(F.least(F.greatest(F.col("at"), F.lit(1)), F.col("m") - 1))
    return found.select("group_id", "evenness", keep.cast("int").alias("keep"))


def energy(centroids: DataFrame, fraction: float = 0.9) -> DataFrame:
    return shares(centroids).groupBy("group_id").agg(F.min(F.when(F.col("upto") >= fraction - 1e-12, F.col("j"))).cast("int").alias("keep"))
