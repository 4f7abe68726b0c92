"""Every registered query with its DuckDB twin, where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from seriesmend import sqlapi, workloads
from seriesmend.catalog import sql
from seriesmend.config import RankConfig, RecoverConfig, SignConfig
from seriesmend.functions import linalg
from seriesmend.operators import augment, centroid, gaps, metrics, panel, prefill, rank, recover, signs, state
from seriesmend.session import materialise, shared_folder
from seriesmend.sources import panels
from seriesmend.streaming import events

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(twin: str | None = None, name: str | None = None):
    def register(f):
        QUERIES[name or f.__name__] = f
        if twin:
            SQL[name or f.__name__] = twin
        return f

    return register


def cells(long: DataFrame, digits: int = 6) -> DataFrame:
    return long.select("group_id", F.col("seq").cast("long").alias("seq"), F.col("series_ix").cast("int").alias("series_ix"), (F.round("value", digits) + F.lit(0.0)).alias("value"))


def p1(spark, sf, unit: str = "day") -> DataFrame:
    return panel.unpivot(panels.lineitem_measures(spark, sf, unit))


def p1z(spark, sf, unit: str = "day") -> DataFrame:
    return panel.zscore(p1(spark, sf, unit))


def gapped(spark, sf) -> DataFrame:
    z = p1z(spark, sf)
    return gaps.hide(z, gaps.mcar(z, None, 10, 20, 7))


def filled_cells(spark, sf, **how) -> DataFrame:
    """truth, value of the hidden cells after a fill."""
    h = gapped(spark, sf)
    hidden = h.where("value is null").select("group_id", "seq", "series_ix", "truth")
    return prefill.fill(h.drop("truth"), **how).join(hidden, ["group_id", "seq", "series_ix"])


for _name, _f in panels.PANELS.items():
    query(sql.PANELS[_name], _name)(lambda spark, sf, f=_f: cells(panel.unpivot(f(spark, sf)), 6 if f is panels.events_measures else 4))


@query(f"{sql.ONE}, {sql.Z} " + sql.CELL_FINAL.format(v="value", src="z"))
def panel_zscore(spark, sf):
    return cells(p1z(spark, sf))


@query(f"{sql.ONE} " + sql.CELL_FINAL.format(v="value", src="l").replace("6)", "5)"))
def panel_unscale(spark, sf):
    long = p1(spark, sf)
    meta = panel.scale(long)
    return cells(panel.unscale(panel.zscore(long, meta), meta), 5)


@query(f"{sql.ONE} SELECT group_id, CAST(seq AS BIGINT) AS seq, round(m3, 4) AS price, round(m2, 4) AS qty FROM p1")
def panel_pivot(spark, sf):
    wide = panel.pivot(p1(spark, sf), [3, 2], F.first("value"), "series_ix", ("group_id", "seq"))
    return wide.select("group_id", "seq", F.round("3", 4).alias("price"), F.round("2", 4).alias("qty"))


@query(f"{sql.ONE} SELECT group_id, series_ix, count(*) AS n, round(sum(value), 2) AS total FROM l GROUP BY 1, 2".replace("series_ix, count", "CAST(series_ix AS INTEGER) AS series_ix, count"))
def series_long_from_panel(spark, sf):
    return p1(spark, sf).groupBy("group_id", "series_ix").agg(F.count("*").alias("n"), F.round(F.sum("value"), 2).alias("total"))


QUERIES["panel_unpivot"], SQL["panel_unpivot"] = QUERIES["series_long_from_panel"], SQL["series_long_from_panel"]


@query("SELECT h AS hour, t AS event_type, count(event_id) AS n FROM (SELECT unnest(generate_series(date_trunc('hour', min(ts)), date_trunc('hour', max(ts)), INTERVAL 1 HOUR)) AS h FROM events) CROSS JOIN (SELECT DISTINCT event_type AS t FROM events) LEFT JOIN events ON date_trunc('hour', ts) = h AND event_type = t GROUP BY 1, 2")
def panel_densify(spark, sf):
    e = panels.table(spark, sf, "events").select(F.lit("all").alias("group_id"), F.date_trunc("hour", "ts").alias("t"), F.col("event_type").alias("series"))
    found = e.groupBy("group_id", "t", "series").agg(F.count("*").alias("n"))
    bounds = e.groupBy("group_id").agg(F.min("t").alias("a"), F.max("t").alias("b"))
    hours = bounds.select("group_id", F.explode(F.expr("sequence(a, b, interval 1 hour)")).alias("t"))
    return panel.densify(found, hours, e.select("group_id", "series").distinct()).select(F.col("t").cast("timestamp_ntz").alias("hour"), F.col("series").alias("event_type"), F.coalesce("n", F.lit(0)).alias("n"))


@query(f"{sql.WEEK} " + sql.CELL_FINAL.format(v="value", src="l").replace("6)", "4)"))
def panel_append(spark, sf):
    p = panels.lineitem_measures(spark, sf, "week")
    old, new = p.where("seq <= 300"), p.where("seq > 300").withColumn("seq", F.col("seq") - 300)
    return cells(panel.unpivot(panel.append(old, new)), 4)


def _intervals(g: DataFrame) -> DataFrame:
    return g.select(*[F.col(c).cast("int" if c in ("series_ix", "block_id") else "long").alias(c) for c in ("series_ix", "block_id", "start_seq", "end_seq")])


for _name, _twin, _make in (
    ("gap_tip", sql.tip(3, 1, 20), lambda x: gaps.tip(x, 3, 20)),
    ("gap_tip_multi", sql.tip(1, 5, 10), lambda x: gaps.tip_multi(x, 5, 10)),
    ("gap_blackout", sql.tip(1, None, 10), lambda x: gaps.blackout(x, 10)),
    ("gap_mcar", sql.mcar(None, 10, 20, 7), lambda x: gaps.mcar(x, None, 10, 20, 7)),
    ("gap_disjoint", f"{sql.N}, g AS (SELECT series_ix, 1 AS block_id, n - (5 - series_ix) * 40 - 40 + 1 AS start_seq, n - (5 - series_ix) * 40 AS end_seq FROM (SELECT n, unnest(range(1, 6)) AS series_ix FROM n))", lambda x: gaps.disjoint(x, 5, 40)),
    ("gap_overlap", f"{sql.N}, g AS (SELECT series_ix, 1 AS block_id, n - 40 - (5 - series_ix) * 20 + 1 AS start_seq, n - (5 - series_ix) * 20 AS end_seq FROM (SELECT n, unnest(range(1, 6)) AS series_ix FROM n))", lambda x: gaps.overlap(x, 5, 40)),
):
    query(f"{sql.ONE}, {_twin} {sql.GAP_FINAL}", _name)(lambda spark, sf, make=_make: _intervals(make(p1(spark, sf))))

_GRID = sql.PANELS["panel_events_type_grid"].rsplit("SELECT", 1)[0]
_ISLANDS = ", d AS (SELECT series_ix, seq, seq - row_number() OVER (PARTITION BY series_ix ORDER BY seq) AS isl FROM l WHERE value IS NULL) SELECT CAST(series_ix AS INTEGER) AS series_ix, CAST(min(seq) AS BIGINT) AS start_seq, CAST(max(seq) AS BIGINT) AS end_seq, count(*) AS len FROM d GROUP BY series_ix, isl"


@query(_GRID + _ISLANDS)
def gap_blocks_islands(spark, sf):
    return gaps.blocks(panel.unpivot(panels.events_type_grid(spark, sf))).select(F.col("series_ix").cast("int").alias("series_ix"), "start_seq", "end_seq", "len")


@query(_GRID + "SELECT CAST(series_ix AS INTEGER) AS series_ix, CAST(seq AS BIGINT) AS seq FROM l WHERE value IS NULL")
def gap_natural_events(spark, sf):
    return gaps.detect(panel.unpivot(panels.events_type_grid(spark, sf))).select(F.col("series_ix").cast("int").alias("series_ix"), "seq")


for _name, _kind, _how in (("fill_linear", "linear", {}), ("fill_nearest_edges", "nearest", {"edge": "nearest"}), ("fill_locf", "locf", {"interior": "last", "edge": "nearest"})):
    query(sql.fill(_kind), _name)(lambda spark, sf, how=_how: cells(filled_cells(spark, sf, **how)))


@query(sql.fill("zero"))
def fill_zero_edges(spark, sf):
    return cells(gapped(spark, sf).where("value is null").withColumn("value", F.lit(0.0)))


@query(sql.fill("mean"))
def fill_mean(spark, sf):
    h = gapped(spark, sf)
    return cells(prefill.mean_fill(h.drop("truth")).join(h.where("value is null").select("group_id", "seq", "series_ix"), ["group_id", "seq", "series_ix"]))


@query(sql.RECOVERED + " SELECT group_id, count(*) AS cells, round(sqrt(avg(pow(truth - value, 2))), 6) AS rmse FROM c GROUP BY 1")
def metric_rmse(spark, sf):
    return filled_cells(spark, sf).groupBy("group_id").agg(F.count("*").alias("cells"), F.round(metrics.rmse(), 6).alias("rmse"))


@query(sql.RECOVERED + " SELECT CAST(series_ix AS INTEGER) AS series_ix, round(corr(truth, value), 6) AS pearson FROM c GROUP BY 1")
def metric_pearson(spark, sf):
    return filled_cells(spark, sf).groupBy(F.col("series_ix").cast("int").alias("series_ix")).agg(F.round(metrics.pearson(), 6).alias("pearson"))


_RANKED = "rk AS (SELECT series_ix, rank() OVER (PARTITION BY series_ix ORDER BY round(truth, 9)) + (count(*) OVER (PARTITION BY series_ix, round(truth, 9)) - 1) / 2.0 AS a, rank() OVER (PARTITION BY series_ix ORDER BY round(value, 9)) + (count(*) OVER (PARTITION BY series_ix, round(value, 9)) - 1) / 2.0 AS b FROM c)"


@query(sql.RECOVERED + f", {_RANKED} SELECT CAST(series_ix AS INTEGER) AS series_ix, round(corr(a, b), 6) AS spearman FROM rk GROUP BY 1")
def metric_spearman(spark, sf):
    c = filled_cells(spark, sf).withColumn("truth", F.round("truth", 9)).withColumn("value", F.round("value", 9))
    return metrics.spearman(c, ["series_ix"]).select(F.col("series_ix").cast("int").alias("series_ix"), F.round("spearman", 6).alias("spearman"))


@query(sql.RECOVERED + " SELECT CAST(series_ix AS INTEGER) AS series_ix, CAST(seq // 500 AS BIGINT) AS part, round(sqrt(avg(pow(truth - value, 2))), 6) AS rmse FROM c GROUP BY 1, 2")
def metric_by_block(spark, sf):
    return filled_cells(spark, sf).groupBy(F.col("series_ix").cast("int").alias("series_ix"), F.floor(F.col("seq") / 500).alias("part")).agg(F.round(metrics.rmse(), 6).alias("rmse"))


for _name, _word in (("metric_rollup", "ROLLUP"), ("metric_cube", "CUBE")):
    query(sql.RECOVERED + f" SELECT CAST(series_ix AS INTEGER) AS series_ix, CAST(seq // 1000 AS BIGINT) AS part, round(sqrt(avg(pow(truth - value, 2))), 6) AS rmse, count(*) AS cells FROM c GROUP BY {_word} (series_ix, seq // 1000)", _name)(
        lambda spark, sf, word=_word: getattr(filled_cells(spark, sf).select(F.col("series_ix").cast("int").alias("series_ix"), F.floor(F.col("seq") / 1000).alias("part"), "truth", "value"), word.lower())("series_ix", "part").agg(F.round(metrics.rmse(), 6).alias("rmse"), F.count("*").alias("cells"))
    )


@query(sql.RECOVERED + " SELECT round(avg(e), 6) AS mean, round(stddev_samp(e), 6) AS std FROM (SELECT series_ix, sqrt(avg(pow(truth - value, 2))) AS e FROM c GROUP BY 1)")
def metric_mean_std_panels(spark, sf):
    e = filled_cells(spark, sf).groupBy("series_ix").agg(metrics.rmse().alias("e"))
    return e.agg(F.round(F.avg("e"), 6).alias("mean"), F.round(F.stddev_samp("e"), 6).alias("std"))


def int_panel(spark, sf) -> DataFrame:
    """Weekly quantity and price as whole numbers, centred by integer division; columns a, b, and x."""
    p = panels.lineitem_measures(spark, sf, "week").select("group_id", "seq", F.round(F.col("x")[1] * 100).cast("long").alias("a"), F.round(F.col("x")[2]).cast("long").alias("b"))
    centre = p.groupBy("group_id").agg(F.expr("sum(a) div count(*)").alias("ca"), F.expr("sum(b) div count(*)").alias("cb"))
    p = p.join(centre, "group_id").select("group_id", "seq", (F.col("a") - F.col("ca")).alias("a"), (F.col("b") - F.col("cb")).alias("b"))
    return p.withColumn("x", F.array(F.col("a").cast("double"), F.col("b").cast("double")))


def tiny(spark, extra: bool = False) -> DataFrame:
    """The worked example, and with the two appended rows."""
    rows = [(5, 1, -1), (-10, 5, 1), (-9, 4, 1), (4, 6, -1), (2, -4, -1), (0, 2, 1), (8, 7, 1)][: 7 if extra else 5]
    return spark.createDataFrame([("all", i, [float(a), float(b)], z) for i, (a, b, z) in enumerate(rows, 1)], "group_id string, seq long, x array<double>, z0 int")


@query(f"{sql.INT} SELECT CAST(sum(a) AS BIGINT) AS sa, CAST(sum(b) AS BIGINT) AS sb FROM i")
def centroid_sum_int(spark, sf):
    a, b = signs.centroid_sum(int_panel(spark, sf), 2)
    return spark.createDataFrame([(int(a), int(b))], "sa long, sb long")


def _signed(v: str) -> str:
    return f"SELECT CAST(seq AS BIGINT) AS seq, round(CAST({v} AS DOUBLE) / 1e12, 6) + 0.0 AS v FROM v"


def _weights(spark, sf) -> DataFrame:
    p = int_panel(spark, sf).withColumn("z", F.lit(1))
    return signs.weights(p, signs.centroid_sum(p, 2))


@query(f"{sql.INT}, {sql.WEIGHTS} {_signed('v')}")
def weights_full_int(spark, sf):
    return _weights(spark, sf).select("seq", (F.round(F.col("v") / 1e12, 6) + F.lit(0.0)).alias("v"))


_WORST = "w AS (SELECT arg_max(seq, CAST(abs(v) AS HUGEINT) * 100000 - seq) AS p FROM v WHERE z * v < 0)"


@query(f"{sql.INT}, {sql.WEIGHTS}, {_WORST}, q AS (SELECT seq AS ps, a AS pa, b AS pb FROM v WHERE seq = (SELECT p FROM w)) SELECT CAST(seq AS BIGINT) AS seq, round(CAST(CASE WHEN seq = ps THEN v ELSE v - 2 * (CAST(a AS HUGEINT) * pa + CAST(b AS HUGEINT) * pb) END AS DOUBLE) / 1e12, 6) + 0.0 AS v FROM v, q")
def weights_after_flip_int(spark, sf):
    v = materialise(_weights(spark, sf))
    worst = v.where("z * v < 0").agg(F.max_by(F.struct("seq", "x"), F.struct(F.abs("v"), -F.col("seq"))).alias("w")).first()["w"]
    out = signs.weights_after_flips(v, [-2 * c for c in worst["x"]], F.col("seq") == worst["seq"])
    return out.select("seq", (F.round(F.col("v_after") / 1e12, 6) + F.lit(0.0)).alias("v"))


@query(f"{sql.INT}, {sql.WEIGHTS}, q AS (SELECT CAST(sum(a) AS HUGEINT) AS pa, CAST(sum(b) AS HUGEINT) AS pb FROM v WHERE z * v < 0) SELECT CAST(seq AS BIGINT) AS seq, round(CAST(v - 2 * (a * pa + b * pb) + CASE WHEN z * v < 0 THEN 2 * (CAST(a AS HUGEINT) * a + CAST(b AS HUGEINT) * b) ELSE 0 END AS DOUBLE) / 1e12, 6) + 0.0 AS v FROM v, q")
def weights_after_flips_int(spark, sf):
    v = materialise(_weights(spark, sf))
    bad = F.col("z") * F.col("v") < 0
    change = v.where(bad).agg(linalg.vector_sum(F.col("x"), 2).alias("s")).first()["s"]
    return signs.weights_after_flips(v, [-2 * c for c in change], bad).select("seq", (F.round(F.col("v_after") / 1e12, 6) + F.lit(0.0)).alias("v"))


@query(f"{sql.INT}, {sql.WEIGHTS} SELECT CAST(seq AS BIGINT) AS seq, CAST(CASE WHEN v < 0 THEN -1 ELSE 1 END AS INTEGER) AS z FROM v")
def lookahead_int(spark, sf):
    return _weights(spark, sf).select("seq", signs.anticipate(F.col("v"), F.col("z")).cast("int").alias("z"))


@query(f"{sql.INT}, {sql.WEIGHTS}, u AS (SELECT *, CASE WHEN v < 0 THEN -1 ELSE 1 END AS za FROM v), s AS (SELECT CAST(sum(za * a) AS HUGEINT) AS ta, CAST(sum(za * b) AS HUGEINT) AS tb FROM u) SELECT count(*) FILTER (WHERE za * (a * ta + b * tb - za * (CAST(a AS HUGEINT) * a + CAST(b AS HUGEINT) * b)) < 0) AS disagreeing FROM u, s")
def lookahead_check_int(spark, sf):
    u = materialise(_weights(spark, sf).withColumn("z", signs.anticipate(F.col("v"), F.col("z"))).drop("v"))
    return spark.createDataFrame([(signs.disagreeing(u, 2),)], "disagreeing long")


@query(f"{sql.INT} SELECT round((CAST(sum(a) AS DOUBLE) * sum(a) + CAST(sum(b) AS DOUBLE) * sum(b) - sum(CAST(a AS DOUBLE) * a + CAST(b AS DOUBLE) * b)) / 1e15, 4) + 0.0 AS objective FROM i")
def objective_int(spark, sf):
    found = signs.objective(int_panel(spark, sf).withColumn("z", F.lit(1)), 2)
    return spark.createDataFrame([(round(found / 1e15, 4) + 0.0,)], "objective double")


def _found(p: DataFrame, strategy: str, start=None) -> DataFrame:
    p = materialise(p)
    found = signs.search(p, 2, SignConfig(strategy), start=start)
    return signs.final_signs(p, found, start=start).select("seq", "z")


_ZF, _ZW = sql.SIGNS_FINAL.format(z0="1"), sql.SIGNS_FINAL.format(z0="z0")


@query(f"{sql.TINY.format(r='RECURSIVE ')}, {sql.single_flip()}{_ZF}")
def sign_single_flip_tiny5(spark, sf):
    return _found(tiny(spark), "single_flip")


@query(f"{sql.TINY.format(r='')}, {sql.WEIGHTS} SELECT CAST(seq AS BIGINT) AS seq, CAST(CASE WHEN v < 0 THEN -1 ELSE 1 END AS INTEGER) AS z FROM v")
def sign_anticipatory_tiny5(spark, sf):
    return _found(tiny(spark), "anticipatory")


@query(f"{sql.TINY7.format(r='RECURSIVE ')}, {sql.single_flip('z0')}{_ZW}")
def sign_warm_tiny7(spark, sf):
    return _found(tiny(spark, True), "single_flip", F.col("z0"))


@query(f"{sql.TINY.format(r='')} SELECT max(sa * sa + sb * sb) AS size2 FROM (SELECT m, CAST(sum(CASE WHEN (m >> (seq - 1)) & 1 = 1 THEN -a ELSE a END) AS DOUBLE) AS sa, CAST(sum(CASE WHEN (m >> (seq - 1)) & 1 = 1 THEN -b ELSE b END) AS DOUBLE) AS sb FROM range(32) r(m), i GROUP BY m)")
def sign_brute_force_tiny5(spark, sf):
    return signs.brute_force(tiny(spark), 2, 5).agg(F.max("size2").alias("size2"))


_INT = sql.INT.replace("WITH", "WITH RECURSIVE", 1)


@query(f"{_INT}, {sql.single_flip()}{_ZF}")
def sign_single_flip_int(spark, sf):
    return _found(int_panel(spark, sf), "single_flip")


@query(f"{_INT}, {sql.anticipatory()}")
def sign_anticipatory_int(spark, sf):
    return _found(int_panel(spark, sf), "anticipatory")


@query(f"{sql.INT.replace('WITH', 'WITH RECURSIVE', 1)}, {sql.multiflip()} SELECT CAST(seq AS BIGINT) AS seq, CAST(CASE WHEN a * sa + b * sb < 0 THEN -1 ELSE 1 END AS INTEGER) * CAST(CASE WHEN sa < 0 THEN -1 ELSE 1 END AS INTEGER) AS z FROM fin, i")
def sign_multiflip_int(spark, sf):
    p = materialise(int_panel(spark, sf))
    found = signs.search(p, 2, SignConfig("multiflip"))
    side = -1 if found.total[0] < 0 else 1
    return signs.final_signs(p, found).select("seq", (F.col("z") * side).cast("int").alias("z"))


@query(f"{sql.INT.replace('WITH', 'WITH RECURSIVE', 1)}, {sql.multiflip('CASE WHEN a < 0 THEN -1 ELSE 1 END')} SELECT CAST(seq AS BIGINT) AS seq, CAST(CASE WHEN a * sa + b * sb < 0 THEN -1 ELSE 1 END AS INTEGER) AS z FROM fin, i")
def sign_warm_multiflip_int(spark, sf):
    return _found(int_panel(spark, sf), "multiflip", F.when(F.col("a") < 0, -1).otherwise(1))


@query(f"{sql.WEEK}, {sql.Z}, zw AS (SELECT seq, {', '.join(f'max(value) FILTER (WHERE series_ix = {i}) AS x{i}' for i in range(1, 11))} FROM z GROUP BY 1) " + " UNION ALL ".join(f"SELECT {i} AS i, {j} AS j, round(sum(x{i} * x{j}), 4) + 0.0 AS value FROM zw" for i in range(1, 11) for j in range(i, 11)))
def gram_matrix(spark, sf):
    z = panel.from_long(p1z(spark, sf, "week"))
    g = z.agg(linalg.outer_sum(F.col("x"), 10).alias("g"))
    pairs = F.array(*[F.struct(F.lit(i + 1).alias("i"), F.lit(j + 1).alias("j")) for i in range(10) for j in range(i, 10)])
    return g.select(F.explode(F.arrays_zip(pairs.alias("p"), F.col("g").alias("v"))).alias("c")).select("c.p.i", "c.p.j", (F.round("c.v", 4) + F.lit(0.0)).alias("value"))


QUERIES["gram_delta"], SQL["gram_delta"] = None, SQL["gram_matrix"]


def gram_delta(spark, sf):
    """Gram of the first 300 weeks plus that of the rest, against the whole."""
    z = panel.from_long(p1z(spark, sf, "week"))
    whole = centroid.gram_after(centroid.gram(z.where("seq <= 300"), 10), z.where("seq > 300"))
    rows = [(i + 1, j + 1, round(float(whole[i, j]), 4) + 0.0) for i in range(10) for j in range(i, 10)]
    return spark.createDataFrame(rows, "i int, j int, value double")


QUERIES["gram_delta"] = gram_delta


def _weekly(spark, sf) -> DataFrame:
    return materialise(panel.from_long(p1z(spark, sf, "week")))


MULTI = SignConfig("multiflip", polish=1)  # flips in the order of the twins


@query(f"{sql.WEEK_FACTORS}{sql.factors(4)}, {sql.all_factors(4)} SELECT CAST(j AS INTEGER) AS j, round(c, 6) AS centroid FROM fs")
def centroid_values(spark, sf):
    return centroid.decompose(_weekly(spark, sf), 10, 4, MULTI).frame(spark).select("j", F.round("centroid", 6).alias("centroid"))


@query(f"{sql.WEEK_FACTORS}{sql.factors(1)} SELECT CAST(unnest(range(1, 11)) AS INTEGER) AS series_ix, round(unnest(r), 6) AS value FROM f1")
def relevance_first(spark, sf):
    d = centroid.decompose(_weekly(spark, sf), 10, 1, MULTI).frame(spark)
    return d.select(F.posexplode("r").alias("at", "value")).select((F.col("at") + 1).alias("series_ix"), F.round("value", 6).alias("value"))


@query(f"{sql.WEEK_FACTORS}{sql.factors(1)} SELECT seq, round(list_dot_product(x, r), 6) + 0.0 AS loading FROM y0, f1")
def loading_first(spark, sf):
    p = _weekly(spark, sf)
    return centroid.loadings(p, centroid.decompose(p, 10, 1, MULTI)).select("seq", (F.round(F.col("loading")[0], 6) + F.lit(0.0)).alias("loading"))


@query(f"{sql.WEEK_FACTORS}{sql.factors(1)} SELECT seq, CAST(unnest(range(1, 11)) AS INTEGER) AS series_ix, round(unnest(x), 6) + 0.0 AS value FROM y1")
def deflate_first(spark, sf):
    p = _weekly(spark, sf)
    d = centroid.decompose(p, 10, 1, MULTI)
    return p.select("seq", F.posexplode(linalg.residual(F.col("x"), d.relevance)).alias("at", "value")).select("seq", (F.col("at") + 1).alias("series_ix"), (F.round("value", 6) + F.lit(0.0)).alias("value"))


@query(f"{sql.WEEK_FACTORS}{sql.factors(1)} SELECT seq, round(list_dot_product(x, r) * r[3], 6) + 0.0 AS price FROM y0, f1")
def reconstruct_keep1(spark, sf):
    p = _weekly(spark, sf)
    return centroid.reconstruct(p, centroid.decompose(p, 10, 1, MULTI), 1).select("seq", (F.round(F.col("rebuilt")[2], 6) + F.lit(0.0)).alias("price"))


@query(f"{sql.ONE}, c AS (SELECT group_id, row_number() OVER (ORDER BY sqrt(sum(value * value)) DESC) AS j, sqrt(sum(value * value)) AS centroid FROM l GROUP BY group_id, series_ix), p AS (SELECT *, centroid * centroid / sum(centroid * centroid) OVER () AS p FROM c), e AS (SELECT -sum(p * ln(p)) / ln(10) AS evenness FROM p), u AS (SELECT j, sum(p) OVER (ORDER BY j) AS upto FROM p) SELECT round(evenness, 6) AS evenness, CAST(least(greatest(min(j) FILTER (WHERE upto >= evenness - 1e-12), 1), 9) AS INTEGER) AS keep FROM u, e GROUP BY evenness")
def rank_entropy(spark, sf):
    """The rule over the norms of the ten daily series as stand-ins for centroid values."""
    norms = p1(spark, sf).groupBy("group_id", "series_ix").agg(F.sqrt(F.sum(F.col("value") * F.col("value"))).alias("centroid"))
    c = norms.withColumn("j", F.row_number().over(Window.partitionBy("group_id").orderBy(F.desc("centroid"))))
    return rank.entropy(c.select("group_id", "j", "centroid")).select(F.round("evenness", 6).alias("evenness"), "keep")


@query()
def decompose_full(spark, sf):
    d = centroid.decompose(_weekly(spark, sf), 10, None, MULTI).frame(spark)
    return d.select("j", F.round("centroid", 6).alias("centroid"), F.posexplode("r").alias("at", "value")).select("j", "centroid", (F.col("at") + 1).alias("series_ix"), F.round("value", 6).alias("value"))


@query(f"{sql.WEEK_FACTORS}{sql.factors(3)}, {sql.all_factors(3)} SELECT CAST(j AS INTEGER) AS j, round(c, 6) AS centroid FROM fs")
def decompose_truncated(spark, sf):
    return centroid.decompose(_weekly(spark, sf), 10, 3, MULTI).frame(spark).select("j", F.round("centroid", 6).alias("centroid"))


def _appended(spark, sf, keep: int = 2, cut: int = 330):
    """A store with the signs of the first rows; then the whole panel, its decomposition from those signs, and the store."""
    p = _weekly(spark, sf)
    old, new = p.where(F.col("seq") <= cut), p.where(F.col("seq") > cut).withColumn("seq", F.col("seq") - cut)
    store = state.SignStore(spark, shared_folder(spark))
    store.write(centroid.sign_bits(old, centroid.decompose(old, 10, keep, MULTI)))
    return *centroid.decompose_incremental(old, new, store, 10, keep, MULTI), store


@query(f"{sql.WEEK_FACTORS}{sql.warm_factors(330, 2)}, {sql.all_factors(2)} SELECT CAST(j AS INTEGER) AS j, round(c, 6) AS centroid FROM fs")
def decompose_incremental(spark, sf):
    return _appended(spark, sf)[1].frame(spark).select("j", F.round("centroid", 6).alias("centroid"))


@query(f"{sql.WEEK_FACTORS}{sql.warm_factors(330, 2)} SELECT ys.seq, CAST(CASE WHEN list_dot_product(ys.x, (SELECT r FROM f1)) < 0 THEN -1 ELSE 1 END AS INTEGER) AS z1, CAST(CASE WHEN list_dot_product(y1.x, (SELECT r FROM f2)) < 0 THEN -1 ELSE 1 END AS INTEGER) AS z2 FROM ys JOIN y1 USING (seq)")
def sign_store_incremental(spark, sf):
    """The signs that the store has after rows came and were searched from the cached ones."""
    store = _appended(spark, sf)[2]
    return store.read().select("seq", *[state.sign_at(F.col("bits"), j).cast("int").alias(f"z{j + 1}") for j in range(2)])


@query(f"{sql.WEEK} SELECT count(*) AS n, CAST(count(*) * 1 AS BIGINT) AS sign_bytes, CAST(count(*) * 80 AS BIGINT) AS data_bytes, 1 / 80.0 AS ratio FROM p1")
def state_memory(spark, sf):
    """Bytes that two columns of signs take, against ten series of doubles."""
    p = _weekly(spark, sf)
    return state.state_bytes(centroid.sign_bits(p, centroid.decompose(p, 10, 2, MULTI)), p)


def _scored(h: DataFrame, method: str = "centroid_recover", **options) -> DataFrame:
    truth = h.where("value is null").select("group_id", "seq", "series_ix", "truth")
    return recover.by_group(h.drop("truth"), method, **options).join(truth, ["group_id", "seq", "series_ix"]).select("group_id", "seq", "series_ix", (F.round("truth", 6) + F.lit(0.0)).alias("truth"), (F.round("value", 6) + F.lit(0.0)).alias("value"))


FAST = RecoverConfig(sign=SignConfig("multiflip"), rank=RankConfig(refresh="first"), max_iter=100)


def _hidden(spark, sf, make) -> DataFrame:
    z = p1z(spark, sf)
    return gaps.hide(z, make(z))


@query()
def recover_tip_p1(spark, sf):
    return _scored(_hidden(spark, sf, lambda z: gaps.tip(z, 3, 10)), cfg=FAST)


_TWO = RecoverConfig(sign=MULTI, rank=RankConfig("fixed", 1), max_iter=2, eps=0.0)


@query(f"{sql.WEEK.replace('WITH', 'WITH RECURSIVE', 1)}, {sql.Z}, {sql.rounds(2, sql.tip(3, 1, 10))} SELECT 'all' AS group_id, seq, CAST(3 AS INTEGER) AS series_ix, round(x[3], 5) + 0.0 AS value FROM g2 WHERE miss[3]")
def recover_tip_two_rounds(spark, sf):
    """A tip block on the weekly panel after two rounds with one factor, the second from the signs of the first."""
    z = p1z(spark, sf, "week")
    return cells(recover.by_group(gaps.hide(z, gaps.tip(z, 3, 10)).drop("truth"), cfg=_TWO), 5)


@query(SQL["recover_tip_two_rounds"])
def udtf_recover_gaps(spark, sf):
    """The same through SQL, by the table function."""
    z = p1z(spark, sf, "week")
    sqlapi.register(spark, _TWO, "recover_gaps_twice")
    gaps.hide(z, gaps.tip(z, 3, 10)).drop("truth").createOrReplaceTempView("holed_cells")
    return cells(spark.sql("SELECT * FROM recover_gaps_twice(TABLE(holed_cells) PARTITION BY group_id)"), 5)


@query(f"{sql.WEEK.replace('WITH', 'WITH RECURSIVE', 1)}, {sql.Z}, {sql.rounds(2, sql.mcar(None, 10, 8, 7))} SELECT 'all' AS group_id, seq, CAST(i AS INTEGER) AS series_ix, round(x[i], 5) + 0.0 AS value FROM (SELECT seq, x, miss, unnest(range(1, 11)) AS i FROM g2) WHERE miss[i]")
def recover_mcar_two_rounds(spark, sf):
    """Random blocks in all series, through passes over all tasks."""
    z = p1z(spark, sf, "week")
    return cells(recover.recover(gaps.hide(z, gaps.mcar(z, None, 10, 8, 7)).drop("truth"), replace(_TWO, path="expr")), 5)


@query()
def recover_multi_p1(spark, sf):
    return _scored(_hidden(spark, sf, lambda z: gaps.tip_multi(z, 4, 10)), cfg=FAST)


@query()
def recover_mcar_p1(spark, sf):
    return _scored(gapped(spark, sf), cfg=FAST)


@query(f"{sql.ONE}, {sql.Z}, {sql.tip(1, None, 10)}, {sql.HIDE.format(src='z')} SELECT group_id, CAST(seq AS BIGINT) AS seq, CAST(series_ix AS INTEGER) AS series_ix, round(truth, 6) + 0.0 AS truth, CAST(0 AS DOUBLE) AS value FROM h WHERE value IS NULL")
def recover_blackout_p1(spark, sf):
    return _scored(_hidden(spark, sf, lambda z: gaps.blackout(z, 10)), cfg=FAST)


@query()
def recover_groups_users(spark, sf):
    return cells(recover.by_group(panel.zscore(panel.unpivot(panels.user_groups(spark, sf))), cfg=FAST))


@query()
def recover_grid_events(spark, sf):
    return cells(recover.by_group(panel.zscore(panel.unpivot(panels.events_type_grid(spark, sf))), cfg=FAST))


@query()
def recover_stats(spark, sf):
    return recover.stats_by_group(gapped(spark, sf).drop("truth"), FAST).drop("change")


@query()
def recover_large_group(spark, sf):
    """The distributed loop on the daily panel with a tip block, until it settles; each cell with how the loop ended. The
    entropy rule chooses the rank in the first round."""
    z = p1z(spark, sf)
    h = gaps.hide(z, gaps.tip(z, 3, 10))
    miss = panel.from_long(h.select("group_id", "seq", "series_ix", F.col("value").isNull().alias("value"))).withColumnRenamed("x", "miss")
    p = materialise(panel.from_long(prefill.fill(h.drop("truth"))).join(miss, ["group_id", "seq"]))
    out, stats = recover.recover_large(p, 10, RecoverConfig(sign=SignConfig("multiflip"), rank=RankConfig(refresh="first")))
    end = stats[-1]
    return out.where(F.exists("miss", lambda v: v)).select("seq", F.round(F.col("x")[2], 4).alias("value"), F.lit(end.iteration).alias("iterations"), F.lit(end.keep).alias("keep"), F.lit(end.status).alias("status"))


for _method in ("ar_gradient", "subspace_gradient", "block_stream_pca", "hidden_var_ar", "pattern_match", "recurrent_net", "decompose_rescan", "batch_recover", "svd_recover", "knn_rows"):

    def _run(spark, sf, method=_method):
        z = p1z(spark, sf, "day" if method == "decompose_rescan" else "week")  # many arrivals
        options = {"cfg": FAST} if method in ("decompose_rescan", "batch_recover", "svd_recover") else {}
        return _scored(gaps.hide(z, gaps.tip(z, 3, 10)), method, **options)

    query({"knn_rows": sql.KNN, "ar_gradient": sql.AR}.get(_method), f"baseline_{_method}")(_run)


@query("WITH e AS (SELECT date_trunc('hour', ts) AS h, event_type, value, event_id FROM events), g AS (SELECT h, t FROM (SELECT unnest(generate_series(date_trunc('hour', min(ts)), date_trunc('hour', max(ts)), INTERVAL 1 HOUR)) AS h FROM events) CROSS JOIN (SELECT DISTINCT event_type AS t FROM events)) SELECT h AS hour, t AS event_type FROM g WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.h = g.h AND e.event_type = g.t)")
def anti_unobserved_cells(spark, sf):
    return panel_densify(spark, sf).where("n = 0").select("hour", "event_type")


@query("SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF JOIN (SELECT user_id, ts, max(event_id) AS event_id FROM events WHERE event_type = 'view' GROUP BY 1, 2) v ON p.user_id = v.user_id AND p.ts >= v.ts")
def asof_last_observed(spark, sf):
    """Each purchase's latest view by the same user: both sides in one order by user and time, the last view carried on."""
    e = panels.table(spark, sf, "events").where(F.col("event_type").isin("purchase", "view")).select("user_id", "ts", "event_id", "event_type")
    view = F.when(F.col("event_type") == "view", F.col("event_id"))
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    # among views of one instant the largest id; instants rise, so the struct's maximum is the latest view
    latest = F.max(F.when(view.isNotNull(), F.struct("ts", "event_id"))).over(w)
    return e.withColumn("v", latest).where("event_type = 'purchase' and v is not null").select("event_id", F.col("v.event_id").alias("view_id"))


@query(sql.GAPPED + " SELECT CAST(g.series_ix AS INTEGER) AS series_ix, CAST(g.block_id AS INTEGER) AS block_id, count(*) AS cells, round(sum(z.value), 5) + 0.0 AS total FROM g JOIN z ON z.series_ix = g.series_ix AND z.seq BETWEEN g.start_seq AND g.end_seq GROUP BY 1, 2")
def range_gap_join(spark, sf):
    z = p1z(spark, sf)
    g = gaps.mcar(z, None, 10, 20, 7)
    slots = g.withColumn("slot", F.explode(F.sequence(F.floor(F.col("start_seq") / 64), F.floor(F.col("end_seq") / 64)))).drop("group_id")
    met = z.withColumn("slot", F.floor(F.col("seq") / 64)).join(slots, ["series_ix", "slot"]).where("seq between start_seq and end_seq")
    return met.groupBy(F.col("series_ix").cast("int").alias("series_ix"), F.col("block_id").cast("int").alias("block_id")).agg(F.count("*").alias("cells"), (F.round(F.sum("value"), 5) + F.lit(0.0)).alias("total"))


@query(sql.GAPPED + " SELECT CAST(series_ix AS INTEGER) AS series_ix, count(*) AS cells FROM h WHERE value IS NULL GROUP BY 1")
def semi_open_groups(spark, sf):
    h = gapped(spark, sf)
    return h.where("value is null").join(h.where("value is null").select("group_id").distinct(), "group_id", "left_semi").groupBy(F.col("series_ix").cast("int").alias("series_ix")).agg(F.count("*").alias("cells"))


@query("SELECT CAST(0 AS BIGINT) AS changed")
def setop_observed_unchanged(spark, sf):
    """Observed cells that differ after a fill: none."""
    h = materialise(gapped(spark, sf))
    after = prefill.fill(h.drop("truth")).join(h.where("value is null").select("group_id", "seq", "series_ix"), ["group_id", "seq", "series_ix"], "left_anti")
    before = h.where("value is not null").select(*after.columns)
    return before.exceptAll(after).unionByName(after.exceptAll(before)).agg(F.count("*").alias("changed"))


@query(_GRID + _ISLANDS + " ORDER BY len DESC, series_ix, start_seq LIMIT 5")
def topk_largest_gaps(spark, sf):
    return gap_blocks_islands(spark, sf).orderBy(F.desc("len"), "series_ix", "start_seq").limit(5)


@query(f"{sql.ONE} SELECT CAST(seq AS BIGINT) AS seq, round(avg(m3) OVER (ORDER BY seq RANGE BETWEEN 6 PRECEDING AND CURRENT ROW), 4) AS mean7 FROM p1")
def moving_average_range(spark, sf):
    """Seven-row means without a window over all rows: each row adds to the seven sums it is part of."""
    p = panels.lineitem_measures(spark, sf).select("seq", F.col("x")[2].alias("v"))
    parts = p.select("v", F.explode(F.sequence(F.col("seq"), F.col("seq") + 6)).alias("seq")).join(p.select("seq"), "seq", "left_semi")
    return parts.groupBy("seq").agg(F.round(F.avg("v"), 4).alias("mean7"))


@query("SELECT event_type, CAST(json_extract_string(props, '$.k') AS VARCHAR) AS k, count(*) AS n FROM events GROUP BY 1, 2")
def json_prop_series(spark, sf):
    return panels.table(spark, sf, "events").groupBy("event_type", F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n"))


@query(sql.PANELS["panel_supplier_nation"].rsplit("SELECT", 1)[0] + ", a AS (SELECT *, avg(value) OVER (PARTITION BY group_id, series_ix) AS m, stddev_pop(value) OVER (PARTITION BY group_id, series_ix) AS s FROM l) SELECT group_id, CAST(seq AS BIGINT) AS seq, CAST(series_ix AS INTEGER) AS series_ix FROM a WHERE value > m + 2 * s")
def flood_alerts(spark, sf):
    """Months of a nation beyond two deviations of its own mean."""
    long = panel.unpivot(panels.supplier_nation(spark, sf))
    return long.join(panel.scale(long), ["group_id", "series_ix"]).where("value > mean + 2 * std").select("group_id", "seq", F.col("series_ix").cast("int").alias("series_ix"))


@query()
def flood_alerts_recovered(spark, sf):
    """Months whose value, recovered where the first nation of each region was silent at the end, is beyond nine tenths of
    the months before it. A series has as many rows as there are months."""
    long = panel.unpivot(panels.supplier_nation(spark, sf))
    meta = panel.scale(long)
    z = panel.zscore(long, meta)
    silent = gaps.hide(z, gaps.tip(z, 1, 10)).drop("truth")
    found = recover.by_group(silent, cfg=FAST).withColumn("recovered", F.lit(True))
    seen = silent.where(panel.present(F.col("value"))).withColumn("recovered", F.lit(False))
    whole = seen.unionByName(found.select(seen.columns))
    whole = panel.unscale(whole, meta).join(whole.select("group_id", "seq", "series_ix", "recovered"), ["group_id", "seq", "series_ix"])
    before = Window.partitionBy("group_id", "series_ix").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    limit = F.percentile("value", F.lit(0.9)).over(before)
    return whole.withColumn("limit", limit).where("value > limit").select("group_id", "seq", F.col("series_ix").cast("int").alias("series_ix"), "recovered", F.round("value", 2).alias("value"), F.round("limit", 2).alias("limit"))


@query()
def stream_throughput(spark, sf):
    """Rows a second of each micro-batch of the hourly means."""
    return events.throughput(events.hourly(events.events_stream(spark, sf)))


@query("SELECT date_trunc('hour', ts) AS t, event_type, count(*) AS n, round(avg(value), 6) AS value FROM events WHERE date_trunc('hour', ts) + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2")
def stream_hourly_avg(spark, sf):
    return events.run_to_table(events.hourly(events.events_stream(spark, sf))).select(F.col("t").cast("timestamp_ntz").alias("t"), "event_type", "n", F.round("value", 6).alias("value"))


@query("WITH w AS (SELECT unnest([time_bucket(INTERVAL 3 HOUR, ts), time_bucket(INTERVAL 3 HOUR, ts) - INTERVAL 3 HOUR]) AS t, event_type, value FROM events) SELECT t, event_type, count(*) AS n, round(avg(value), 6) AS value FROM w WHERE t + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events) GROUP BY 1, 2")
def stream_sliding_avg(spark, sf):
    return events.run_to_table(events.sliding(events.events_stream(spark, sf))).select(F.col("t").cast("timestamp_ntz").alias("t"), "event_type", "n", F.round("value", 6).alias("value"))


@query("WITH s AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 2 HOUR THEN 0 ELSE 1 END AS new FROM events), n AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM s) SELECT min(ts) AS t, user_id, count(*) AS n, round(sum(value), 4) AS value FROM n GROUP BY user_id, k HAVING max(ts) + INTERVAL 2 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)")
def stream_sessions(spark, sf):
    return events.run_to_table(events.sessions(events.events_stream(spark, sf))).select(F.col("t").cast("timestamp_ntz").alias("t"), "user_id", "n", F.round("value", 4).alias("value"))


@query("SELECT event_type, count(DISTINCT event_id) AS n, round(sum(value), 3) AS value FROM events GROUP BY 1")
def stream_dedup(spark, sf):
    kept = events.run_to_table(events.deduplicated(events.events_stream(spark, sf)))
    return kept.groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 3).alias("value"))


@query()
def stream_recover_events(spark, sf):
    return events.recover_events(spark, sf, panels.TYPES).withColumnRenamed("bucket", "hour").withColumn("value", F.round("value", 6))


@query()
def augment_widen(spark, sf):
    return cells(augment.widen(p1z(spark, sf, "week"), 20))


for _name, _f in workloads.WORKLOADS.items():
    query(name=_name)(_f)
