"""First values for missing cells, without a window over a whole series: chunks are filled on their own, and
the last and next present cells of other chunks come from a table of one row a chunk."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F

from seriesmend.operators.panel import present


def neighbours(long: DataFrame, chunk: int = 4096) -> DataFrame:
    """Adds prev_seq, prev_value, next_seq, next_value of the nearest present cells of the series."""
    cell = F.when(present(F.col("value")), F.struct("seq", "value"))
    rows = long.withColumn("__cell", cell).withColumn("__chunk", F.floor(F.col("seq") / chunk))
    keys = ["group_id", "series_ix"]
    inside = Window.partitionBy(*keys, "__chunk").orderBy("seq")
    rows = rows.withColumn("__prev", F.last("__cell", True).over(inside.rowsBetween(Window.unboundedPreceding, 0)))
    rows = rows.withColumn("__next", F.first("__cell", True).over(inside.rowsBetween(0, Window.unboundedFollowing)))
    ends = rows.groupBy(*keys, "__chunk").agg(F.max("__cell").alias("__tail"), F.min("__cell").alias("__head"))
    over = Window.partitionBy(*keys).orderBy("__chunk")
    ends = ends.withColumn("__before", F.last("__tail", True).over(over.rowsBetween(Window.unboundedPreceding, -1)))
    ends = ends.withColumn("__after", F.first("__head", True).over(over.rowsBetween(1, Window.unboundedFollowing)))
    rows = rows.join(ends.select(*keys, "__chunk", "__before", "__after"), [*keys, "__chunk"])
    rows = rows.withColumn("__prev", F.coalesce("__prev", "__before")).withColumn("__next", F.coalesce("__next", "__after"))
    named = [F.col(f"__{a}.{b}").alias(f"{a}_{b}") for a in ("prev", "next") for b in ("seq", "value")]
    return rows.select(*long.columns, *named)


def fill(long: DataFrame, interior: str = "linear", edge: str = "zero", chunk: int = 4096) -> DataFrame:
    """long with `value` filled. Edges: zero (the mean of z-scored series), nearest, or linear from the two nearest cells."""
    rows = neighbours(long, chunk)
    share = (F.col("seq") - F.col("prev_seq")) / (F.col("next_seq") - F.col("prev_seq"))
    inner = F.col("prev_value") + (F.col("next_value") - F.col("prev_value")) * share
    if interior == "last":
        inner = F.col("prev_value")
    near = F.coalesce("prev_value", "next_value", F.lit(0.0))
    outer = F.lit(0.0) if edge == "zero" else near
    if edge == "linear":
        seen = long.where(present(F.col("value")))
        w = Window.partitionBy("group_id", "series_ix")
        first = seen.withColumn("k", F.row_number().over(w.orderBy("seq"))).where("k <= 2")
        last = seen.withColumn("k", F.row_number().over(w.orderBy(F.desc("seq")))).where("k <= 2")
        slope = lambda d, name: d.groupBy("group_id", "series_ix").agg(F.regr_slope("value", "seq").alias(name))
        rows = rows.join(slope(first, "__up"), ["group_id", "series_ix"], "left").join(slope(last, "__down"), ["group_id", "series_ix"], "left")
        outer = F.when(F.col("prev_seq").isNull(), F.col("next_value") + F.coalesce("__up", F.lit(0.0)) * (F.col("seq") - F.col("next_seq"))).otherwise(F.col("prev_value") + F.coalesce("__down", F.lit(0.0)) * (F.col("seq") - F.col("prev_seq")))
        outer = F.coalesce(outer, F.lit(0.0))
    filled = F.when(present(F.col("value")), F.col("value")).when(F.col("prev_seq").isNotNull() & F.col("next_seq").isNotNull(), inner).otherwise(outer)
    return rows.select(*[c for c in long.columns if c != "value"], filled.alias("value"))


def mean_fill(long: DataFrame) -> DataFrame:
    mean = long.where(present(F.col("value"))).groupBy("group_id", "series_ix").agg(F.avg("value").alias("__mean"))
    rows = long.join(mean, ["group_id", "series_ix"], "left")
    return rows.select(*[c for c in long.columns if c != "value"], F.when(present(F.col("value")), F.col("value")).otherwise(F.coalesce("__mean", F.lit(0.0))).alias("value"))
