"""Accuracy of recovered cells. Rows: group_id, series_ix, seq, truth, value."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F


def rmse() -> Column:
    return F.sqrt(F.avg(F.pow(F.col("truth") - F.col("value"), 2)))


def pearson() -> Column:
    """Null where either side is constant."""
    return F.try_divide(F.covar_pop("truth", "value"), F.stddev_pop("truth") * F.stddev_pop("value"))


def ranked(cells: DataFrame, by: list[str]) -> DataFrame:
    """truth and value as ranks within `by`, ties averaged."""
    rows = cells
    for c in ("truth", "value"):
        w = Window.partitionBy(*by).orderBy(c)
        ties = Window.partitionBy(*by, c)
        rows = rows.withColumn(f"__{c}", F.rank().over(w) + (F.count("*").over(ties) - 1) / 2)
    return rows.withColumn("truth", F.col("__truth").cast("double")).withColumn("value", F.col("__value").cast("double")).drop("__truth", "__value")


def spearman(cells: DataFrame, by: list[str]) -> DataFrame:
    return ranked(cells, by).groupBy(*by).agg(pearson().alias("spearman"))


def report(cells: DataFrame, by: list[str]) -> DataFrame:
    base = cells.groupBy(*by).agg(rmse().alias("rmse"), pearson().alias("pearson"), F.count("*").alias("cells"))
    return base.join(spearman(cells, by), by)


def improvement(own: Column, base: Column) -> Column:
    return F.lit(1.0) - own / base


def growth(times: DataFrame, size: str = "n", seconds: str = "seconds", by: list[str] | None = None) -> DataFrame:
    """Slope of log time over log size."""
    return times.groupBy(*(by or [])).agg(F.regr_slope(F.log(seconds), F.log(size)).alias("exponent"))
