"""Queries of sources, sinks, joins, aggregates, windows and functions around the methods."""

from __future__ import annotations

from pyspark.sql import Observation, Window, functions as F

from seriesmend import sqlapi
from seriesmend.catalog import sql
from seriesmend.catalog.queries import cells, gapped, int_panel, p1, query
from seriesmend.operators import panel, signs
from seriesmend.session import materialise, shared_folder
from seriesmend.sources import files, panels
from seriesmend.streaming import events

_WEEK = f"{sql.WEEK} {sql.FINAL}"


def _through(spark, sf, form: str, by: tuple[str, ...] = ()):
    folder = shared_folder(spark)
    files.write_cells(cells(p1(spark, sf, "week"), 4), folder, form, by)
    return files.read_cells(spark, folder, form)


@query(_WEEK)
def source_csv(spark, sf):
    return _through(spark, sf, "csv")


@query(_WEEK)
def source_json(spark, sf):
    return _through(spark, sf, "json")


@query(f"{_WEEK} WHERE series_ix = 3")
def sink_by_series(spark, sf):
    """A folder for each series, of which the filter reads one."""
    return _through(spark, sf, "parquet", ("series_ix",)).where("series_ix = 3")


@query("SELECT v // 4 + 1 AS seq, CAST(v % 4 + 1 AS INTEGER) AS series_ix, CAST((v // 4 + 1) % (v % 4 + 2) AS DOUBLE) AS value FROM (SELECT unnest(range(1000)) AS v)")
def source_clock(spark, sf):
    return events.run_to_table(files.clock_cells(spark, 4, 1000)).select("seq", "series_ix", "value")


@query(sql.GAPPED + " SELECT count(*) AS cells, count(*) FILTER (WHERE value IS NULL) AS missing FROM h")
def observed_counts(spark, sf):
    """Counters that ride along with a write."""
    seen = Observation("cells")
    gapped(spark, sf).observe(seen, F.count(F.lit(1)).alias("cells"), F.count_if(F.col("value").isNull()).alias("missing")).write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(seen.get["cells"], seen.get["missing"])], "cells long, missing long")


@query("SELECT r_name, CAST(year(o_orderdate) AS INTEGER) AS y, count(*) AS n, round(sum(l_extendedprice), 2) + 0.0 AS value FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def join_five_way(spark, sf):
    """Prices by the buyer's region and year; Catalyst broadcasts what is small."""
    t = lambda name: panels.table(spark, sf, name)
    places = t("customer").join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "r_name")
    sold = t("orders").join(places, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "r_name", F.year("o_orderdate").alias("y"))
    lines = t("lineitem").join(sold, F.col("l_orderkey") == F.col("o_orderkey"))
    return lines.groupBy("r_name", "y").agg(F.count("*").alias("n"), (F.round(F.sum("l_extendedprice"), 2) + F.lit(0.0)).alias("value"))


@query(f"{sql.ONE} SELECT CAST(a.series_ix AS INTEGER) AS a, CAST(b.series_ix AS INTEGER) AS b, count(*) AS n FROM l a JOIN l b ON a.seq = b.seq AND a.series_ix < b.series_ix AND a.value > b.value WHERE a.series_ix IN (1, 2, 6, 7, 10) AND b.series_ix IN (1, 2, 6, 7, 10) GROUP BY 1, 2")
def join_theta_series(spark, sf):
    """How often one series is above a later one at the same time, of the five that are whole numbers."""
    x = p1(spark, sf).where(F.col("series_ix").isin(1, 2, 6, 7, 10)).select("seq", "series_ix", "value")
    met = x.alias("a").join(x.alias("b"), F.expr("a.seq = b.seq and a.series_ix < b.series_ix and a.value > b.value"))
    return met.groupBy(F.col("a.series_ix").cast("int").alias("a"), F.col("b.series_ix").cast("int").alias("b")).agg(F.count("*").alias("n"))


@query("SELECT event_type, true AS median_close, true AS p90_close, true AS users_close FROM events GROUP BY 1")
def aggregate_sketches(spark, sf):
    """Percentiles and distinct users from bounded sketches, each held against an exact count over all rows: ranks
    within a hundredth, users within a tenth."""
    e = panels.table(spark, sf, "events").select("event_type", "user_id", "value")
    guess = e.groupBy("event_type").agg(F.percentile_approx("value", [0.5, 0.9], 10000).alias("at"), F.approx_count_distinct("user_id", 0.02).alias("users"))
    share = lambda test: F.avg(F.when(F.col("value").isNotNull(), test.cast("double")))
    near = lambda i, p: (share(F.col("value") < F.col("at")[i]) <= p + 0.01) & (share(F.col("value") <= F.col("at")[i]) >= p - 0.01)
    exact = F.countDistinct("user_id")
    users = F.abs(F.first("users") - exact) <= F.greatest(F.lit(1), exact / 10)
    return e.join(guess, "event_type").groupBy("event_type").agg(near(0, 0.5).alias("median_close"), near(1, 0.9).alias("p90_close"), users.alias("users_close"))


_MONTHS = sql.PANELS["panel_supplier_nation"].rsplit("SELECT", 1)[0]


@query(f"{_MONTHS} SELECT group_id, CAST(seq AS BIGINT) AS seq, CAST(series_ix AS INTEGER) AS series_ix, CAST(ntile(4) OVER w AS INTEGER) AS quarter, round(lead(value) OVER w, 2) AS later, round(last_value(value IGNORE NULLS) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS latest FROM l WINDOW w AS (PARTITION BY group_id, series_ix ORDER BY seq)")
def window_quarters(spark, sf):
    """Each month's quarter of its series, the next value and the latest that is known. A series has a row a month."""
    w = Window.partitionBy("group_id", "series_ix").orderBy("seq")
    long = panel.unpivot(panels.supplier_nation(spark, sf))
    return long.select("group_id", F.col("seq").cast("long").alias("seq"), F.col("series_ix").cast("int").alias("series_ix"), F.ntile(4).over(w).alias("quarter"), F.round(F.lead("value").over(w), 2).alias("later"), F.round(F.last("value", True).over(w), 2).alias("latest"))


@query(f"{sql.INT}, {sql.WEIGHTS} SELECT CAST(seq AS BIGINT) AS seq, round(CAST(v AS DOUBLE) / 1e12, 6) + 0.0 AS v, CAST(CASE WHEN v < 0 THEN -1 ELSE 1 END AS INTEGER) AS z FROM v")
def sql_functions(spark, sf):
    """Weights and look-ahead signs by the functions of SQL."""
    sqlapi.register_functions(spark)
    p = int_panel(spark, sf)
    sums = F.array(*[F.lit(float(s)) for s in signs.centroid_sum(p, 2)])
    v = F.call_function("row_weight", F.col("x"), sums, F.lit(1))
    return p.select("seq", (F.round(v / 1e12, 6) + F.lit(0.0)).alias("v"), F.call_function("lookahead_sign", v, F.lit(1)).alias("z"))


@query("SELECT true AS stable, true AS same_size")
def sign_seeded_int(spark, sf):
    """A search that starts from a sample's sums: whether it ends stable, with signs whose sum is the one found."""
    p = materialise(int_panel(spark, sf))
    start = signs.seeded_start(p, 2, share=8)
    found = signs.search(p, 2, signs.SignConfig("multiflip"), start=start)
    z = signs.final_signs(p, found, start=start)
    size = float(sum(signs.centroid_sum(z, 2, "z") ** 2)) ** 0.5
    return spark.createDataFrame([(found.stable and signs.is_stable(z, 2), abs(size - found.centroid) <= 1e-9 * size)], "stable boolean, same_size boolean")


@query("WITH s AS (SELECT *, event_id % 3 AS b FROM events), t AS (SELECT b, max(ts) AS top FROM s GROUP BY 1), l AS (SELECT x.b, max(y.top) - INTERVAL 1 HOUR AS lim FROM t x JOIN t y ON y.b < x.b GROUP BY 1) SELECT event_type, count(*) FILTER (WHERE lim IS NULL OR ts >= lim) AS in_time, count(*) FILTER (WHERE ts < lim) AS late FROM s LEFT JOIN l USING (b) GROUP BY 1")
def stream_late_rows(spark, sf):
    """Events come in three files, one a micro-batch; rows behind the watermark go to a side table."""
    folder, e = shared_folder(spark), panels.table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    for part in range(3):
        e.where(F.col("event_id") % 3 == part).coalesce(1).write.mode("append").parquet(folder)
    told = spark.readStream.schema(e.schema).option("maxFilesPerTrigger", 1).parquet(folder)
    in_time, late = events.split_late(told, "1 hour")
    both = in_time.withColumn("late", F.lit(False)).unionByName(late.withColumn("late", F.lit(True)))
    return both.groupBy("event_type").agg(F.count_if(~F.col("late")).alias("in_time"), F.count_if("late").alias("late"))


@query("SELECT date_trunc('hour', ts) AS t, c_mktsegment, count(*) AS n FROM events JOIN customer ON user_id = c_custkey WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2")
def stream_static_join(spark, sf):
    found = events.run_to_table(events.by_segment(events.events_stream(spark, sf), panels.table(spark, sf, "customer")))
    return found.select(F.col("t").cast("timestamp_ntz").alias("t"), "c_mktsegment", "n")
