"""Panels: one row for each time point of a group, (group_id, seq, t, x array<double>); null cells are missing."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window, functions as F

LONG = ["group_id", "seq", "series_ix", "value"]


def number(rows: DataFrame, chunk: Column, by: str = "group_id", order: str = "t") -> DataFrame:
    """Adds seq 1, 2, ... within the group. Rows are numbered inside chunks, and chunks shift by the counts of
    those before, so no task sorts a whole group. chunk must rise with order."""
    rows = rows.withColumn("__chunk", chunk)
    inside = Window.partitionBy(by, "__chunk").orderBy(order)
    ahead = Window.partitionBy(by).orderBy("__chunk").rowsBetween(Window.unboundedPreceding, -1)
    shift = rows.groupBy(by, "__chunk").agg(F.count("*").alias("__n")).withColumn("__before", F.coalesce(F.sum("__n").over(ahead), F.lit(0))).drop("__n")
    numbered = rows.withColumn("__at", F.row_number().over(inside)).join(shift, [by, "__chunk"])
    return numbered.withColumn("seq", (F.col("__at") + F.col("__before")).cast("long")).drop("__chunk", "__at", "__before")


def from_measures(rows: DataFrame, measures: Sequence[str], chunk: Column, by: str = "group_id") -> DataFrame:
    """Wide rows (group_id, t, a column for each series) to a numbered panel."""
    x = F.array(*[F.col(m).cast("double") for m in measures])
    return number(rows.select(by, "t", x.alias("x")), chunk, by).select(by, "seq", "t", "x")


def pivot(long: DataFrame, names: Sequence, agg: Column, key: str = "series", by: Sequence[str] = ("group_id", "t")) -> DataFrame:
    """Long to wide with declared series, so Spark needn't look for them."""
    return long.groupBy(*by).pivot(key, list(names)).agg(agg)


def unpivot(panel: DataFrame) -> DataFrame:
    """group_id, seq, series_ix (from 1), value."""
    return panel.select("group_id", "seq", F.posexplode("x").alias("at", "value")).select("group_id", "seq", (F.col("at") + 1).alias("series_ix"), "value")


def from_long(long: DataFrame) -> DataFrame:
    """Back to arrays; series without a row at a time point are missing there."""
    widths = long.groupBy("group_id").agg(F.max("series_ix").alias("m"))  # a row a group
    cells = long.groupBy("group_id", "seq").agg(F.map_from_entries(F.collect_list(F.struct("series_ix", "value"))).alias("v"))
    return cells.join(widths, "group_id").select("group_id", "seq", F.transform(F.sequence(F.lit(1), "m"), lambda j: F.element_at("v", j)).alias("x"))


def densify(cells: DataFrame, calendar: DataFrame, names: DataFrame) -> DataFrame:
    """Every time point of the calendar (group_id, t) for every series (group_id, series); absent cells are null."""
    return calendar.join(names, "group_id").join(cells, ["group_id", "t", "series"], "left")


def append(panel: DataFrame, delta: DataFrame) -> DataFrame:
    """The rows of delta after those of the panel; delta's seq begins at 1 in each group."""
    shift = panel.groupBy("group_id").agg(F.max("seq").alias("__last"))
    moved = delta.join(shift, "group_id", "left").withColumn("seq", F.col("seq") + F.coalesce("__last", F.lit(0))).drop("__last")
    return panel.unionByName(moved.select(panel.columns))


def present(cell: Column) -> Column:
    return cell.isNotNull() & ~F.isnan(cell)


def scale(long: DataFrame) -> DataFrame:
    """group_id, series_ix, mean, std over present cells."""
    value = F.when(present(F.col("value")), F.col("value"))
    return long.groupBy("group_id", "series_ix").agg(F.avg(value).alias("mean"), F.stddev_pop(value).alias("std"))


def zscore(long: DataFrame, meta: DataFrame | None = None) -> DataFrame:
    """Each series to mean 0 and deviation 1; a constant series to 0."""
    meta = scale(long) if meta is None else meta
    z = F.when(F.col("std") > 0, (F.col("value") - F.col("mean")) / F.col("std")).otherwise(F.col("value") * 0)
    return long.join(meta, ["group_id", "series_ix"]).select("group_id", "seq", "series_ix", F.when(present(F.col("value")), z).alias("value"))


def unscale(long: DataFrame, meta: DataFrame) -> DataFrame:
    return long.join(meta, ["group_id", "series_ix"]).select("group_id", "seq", "series_ix", (F.col("value") * F.col("std") + F.col("mean")).alias("value"))
