"""Gap scenarios from integer arithmetic alone, detection, and blocks of missing cells.

A scenario is a table of intervals (group_id, series_ix, block_id, start_seq, end_seq); what it hides is the
truth of an experiment. Long panels: group_id, seq, series_ix, value."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F


def _lengths(long: DataFrame) -> DataFrame:
    return long.groupBy("group_id").agg(F.max("seq").alias("n"), F.max("series_ix").alias("m"))


def _series(long: DataFrame, first: int, count: int | None) -> DataFrame:
    last = F.col("m") if count is None else F.least(F.col("m"), F.lit(first + count - 1))
    return _lengths(long).withColumn("series_ix", F.explode(F.sequence(F.lit(first), last)))


def tip(long: DataFrame, series_ix: int, percent: int) -> DataFrame:
    """One block at the end of one series."""
    return tip_multi(long, 1, percent, series_ix)


def tip_multi(long: DataFrame, count: int | None, percent: int, first: int = 1) -> DataFrame:
    """A block at the end of each of `count` series."""
    size = F.floor(F.col("n") * percent / 100)
    return _series(long, first, count).select("group_id", "series_ix", F.lit(1).alias("block_id"), (F.col("n") - size + 1).alias("start_seq"), F.col("n").alias("end_seq"))


def blackout(long: DataFrame, percent: int) -> DataFrame:
    """All series at once."""
    return tip_multi(long, None, percent)


def lcg(*parts: Column) -> Column:
    """An integer hash that any SQL engine computes alike."""
    h = F.lit(12345).cast("long")
    for p in parts:
        h = F.pmod((h + p.cast("long")) * F.lit(1103515245).cast("long") + F.lit(12345), F.lit(2147483648).cast("long"))
    return h


def mcar(long: DataFrame, count: int | None, percent: int, block: int, seed: int) -> DataFrame:
    """Blocks of `block` cells at hashed places, percent of each series in total; blocks of a series stay apart."""
    blocks = F.greatest(F.lit(1), F.floor(F.col("n") * percent / (100 * block)))
    stride = F.floor(F.col("n") / blocks)
    rows = _series(long, 1, count).withColumn("block_id", F.explode(F.sequence(F.lit(1).cast("long"), blocks)))
    room = F.greatest(F.lit(1), stride - block)
    start = (F.col("block_id") - 1) * stride + F.pmod(lcg(F.lit(seed), F.col("series_ix"), F.col("block_id")), room) + 1
    return rows.select("group_id", "series_ix", F.col("block_id").cast("int").alias("block_id"), start.alias("start_seq"), F.least(F.col("n"), start + block - 1).alias("end_seq"))


def disjoint(long: DataFrame, count: int, block: int) -> DataFrame:
    """One block for each series, one after the other in time."""
    start = F.col("n") - (F.lit(count) - F.col("series_ix") + 1) * block + 1
    return _series(long, 1, count).select("group_id", "series_ix", F.lit(1).alias("block_id"), start.alias("start_seq"), (start + block - 1).alias("end_seq"))


def overlap(long: DataFrame, count: int, block: int) -> DataFrame:
    """One block for each series, each half a block after the one before."""
    start = F.col("n") - F.lit(block) - (F.lit(count) - F.col("series_ix")) * F.lit(block // 2) + 1
    return _series(long, 1, count).select("group_id", "series_ix", F.lit(1).alias("block_id"), start.alias("start_seq"), (start + block - 1).alias("end_seq"))


def hide(long: DataFrame, intervals: DataFrame, width: int = 64) -> DataFrame:
    """The panel with a `truth` column and `value` null inside the intervals: a range join over slots of `width` time points."""
    slots = intervals.withColumn("slot", F.explode(F.sequence(F.floor(F.col("start_seq") / width), F.floor(F.col("end_seq") / width))))
    slots = slots.select("group_id", "series_ix", "slot", "start_seq", "end_seq", F.lit(True).alias("hidden"))
    marked = long.withColumn("slot", F.floor(F.col("seq") / width)).alias("a").join(slots.alias("b"), (F.col("a.group_id") == F.col("b.group_id")) & (F.col("a.series_ix") == F.col("b.series_ix")) & (F.col("a.slot") == F.col("b.slot")) & F.col("a.seq").between(F.col("b.start_seq"), F.col("b.end_seq")), "left")
    return marked.select("a.group_id", "a.seq", "a.series_ix", F.col("a.value").alias("truth"), F.when(F.col("hidden").isNull(), F.col("a.value")).alias("value"))


def hide_panel(panel: DataFrame, intervals: DataFrame, width: int = 64) -> DataFrame:
    """As hide, over a panel of arrays: x with nulls inside the intervals, truth as x was. A slot's intervals come to
    its rows as one list, so the join has a row for each time point."""
    slots = intervals.withColumn("slot", F.explode(F.sequence(F.floor(F.col("start_seq") / width), F.floor(F.col("end_seq") / width))))
    slots = slots.groupBy("group_id", "slot").agg(F.collect_list(F.struct("series_ix", "start_seq", "end_seq")).alias("hidden"))
    met = panel.withColumn("slot", F.floor(F.col("seq") / width)).join(slots, ["group_id", "slot"], "left")
    gone = lambda i: F.exists("hidden", lambda h: (h["series_ix"] == i + 1) & F.col("seq").between(h["start_seq"], h["end_seq"]))
    x = F.when(F.col("hidden").isNull(), F.col("x")).otherwise(F.transform("x", lambda v, i: F.when(~gone(i), v)))
    return met.select("group_id", "seq", x.alias("x"), F.col("x").alias("truth"))


def detect(long: DataFrame) -> DataFrame:
    return long.where(F.col("value").isNull() | F.isnan("value")).select("group_id", "seq", "series_ix")


def blocks(long: DataFrame) -> DataFrame:
    """Islands of missing cells: group_id, series_ix, block_id, start_seq, end_seq, len."""
    w = Window.partitionBy("group_id", "series_ix").orderBy("seq")
    missing = detect(long).withColumn("island", F.col("seq") - F.row_number().over(w))
    found = missing.groupBy("group_id", "series_ix", "island").agg(F.min("seq").alias("start_seq"), F.max("seq").alias("end_seq"), F.count("*").alias("len"))
    return found.withColumn("block_id", F.row_number().over(Window.partitionBy("group_id", "series_ix").orderBy("start_seq"))).select("group_id", "series_ix", "block_id", "start_seq", "end_seq", "len")
