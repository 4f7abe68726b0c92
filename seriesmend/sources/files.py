"""Panels in files and from clocks: long rows group_id, seq, series_ix, value with a stated schema."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

CELLS = "group_id string, seq long, series_ix int, value double"
FORMATS = ("csv", "json", "parquet")


def write_cells(long: DataFrame, path: str, form: str = "parquet", by: tuple[str, ...] = (), chunk: int = 1 << 20) -> None:
    """Cells as files, with a folder for each value of `by`. Rows are dealt by folder and chunk of time points, so a
    task writes few folders and a large group is written by many tasks. Missing cells stay missing in all formats; a
    group without name and one of empty name are the same folder."""
    if form not in FORMATS:
        raise ValueError(f"form must be one of {FORMATS}")
    rows = long.select("group_id", F.col("seq").cast("long"), F.col("series_ix").cast("int"), F.col("value").cast("double"))
    if by:
        rows = rows.repartition(*by, F.floor(F.col("seq") / chunk))
    out = rows.write.format(form).mode("overwrite")
    (out.partitionBy(*by) if by else out).save(path)


def read_cells(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """A text row that doesn't fit the schema is an error, not a null."""
    if form not in FORMATS:
        raise ValueError(f"form must be one of {FORMATS}")
    reader = spark.read.schema(CELLS).format(form)
    return (reader if form == "parquet" else reader.option("mode", "FAILFAST")).load(path).select("group_id", "seq", "series_ix", "value")


def clock_cells(spark: SparkSession, series: int, rows_per_batch: int) -> DataFrame:
    """A stream of cells from Spark's own generator: `series` cells a time point, so many rows a micro-batch, with t an
    instant that moves on by a second a batch. The value is the time point's remainder by the series' number plus one."""
    ticks = spark.readStream.format("rate-micro-batch").option("rowsPerBatch", rows_per_batch).option("advanceMillisPerBatch", 1000).load()
    seq, ix = F.expr(f"value div {series} + 1"), F.col("value") % series + 1
    return ticks.select(F.lit("all").alias("group_id"), F.col("timestamp").alias("t"), seq.alias("seq"), ix.cast("int").alias("series_ix"), F.pmod(seq, ix + 1).cast("double").alias("value"))
