"""Experiments: accuracy over gap size, length, width and layout, and the cost of methods and of sign strategies.

Every run is a group of one table, named panel|scenario, so all runs of an experiment go side by side. What a run
costs is timed inside its task, on the matrix alone; of three runs the median counts."""

from __future__ import annotations

import time
from dataclasses import replace
from statistics import median

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from seriesmend.config import RankConfig, RecoverConfig, SignConfig
from seriesmend.kernels import baselines
from seriesmend.kernels.baselines import UnsupportedGap
from seriesmend.kernels.factors import decompose
from seriesmend.kernels.recovery import recover as recover_matrix
from seriesmend.operators import augment, gaps, metrics, panel
from seriesmend.session import materialise
from seriesmend.sources import panels

FAST = RecoverConfig(sign=SignConfig("multiflip"), rank=RankConfig(refresh="first"), max_iter=100)
METHODS = ("centroid_recover", "svd_recover", "block_stream_pca", "subspace_gradient", "hidden_var_ar", "ar_gradient", "recurrent_net", "pattern_match", "knn_rows", "linear_fill", "zero_fill")
CONFIGURED = ("centroid_recover", "svd_recover", "batch_recover", "decompose_rescan")
#: Tasks that runs are dealt to; most of them get one run or none.
TASKS = 256
#: The panels of the accuracy runs; measures of the same rows, so their series are related.
ACCURACY = ("lineitem_measures", "lineitem_lagged", "orders_priority", "lineitem_wide", "events_measures")


def zscored(spark: SparkSession, sf: str, name: str, *unit) -> DataFrame:
    """A panel of arrays, z-scored, its rows with natural gaps left out: those have no truth."""
    whole = materialise(getattr(panels, name)(spark, sf, *unit)).where(~F.exists("x", lambda v: v.isNull()))  # numbering and scaling read it more than once
    rows = panel.number(whole.select("group_id", "t", "x"), F.date_trunc("year", "t"))
    return panel.from_long(panel.zscore(panel.unpivot(rows))).withColumn("group_id", F.lit(name))


def several(spark, sf, names=ACCURACY) -> DataFrame:
    out = None
    for name in names:
        p = zscored(spark, sf, name)
        out = p if out is None else out.unionByName(p)
    return materialise(out)


def scenarios(whole: DataFrame, makers: dict[str, object]) -> DataFrame:
    """group_id (panel|scenario), seq, x with gaps, truth: the panels once for each named scenario."""
    out, shape = None, whole.select("group_id", "seq", F.size("x").alias("series_ix"))
    for name, make in makers.items():
        h = gaps.hide_panel(whole, make(shape)).withColumn("group_id", F.concat_ws("|", "group_id", F.lit(name)))
        out = h if out is None else out.unionByName(h)
    return materialise(out)


def _matrix(group: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """x with zeros for gaps, gaps, truth, seq."""
    group = group.sort_by("seq")
    x, truth = (group[c].combine_chunks().flatten().to_numpy(zero_copy_only=False).astype(float).reshape(group.num_rows, -1) for c in ("x", "truth"))
    miss = ~np.isfinite(x)
    return np.where(miss, 0.0, x), miss, truth, group["seq"].to_numpy()


def _each(hidden: DataFrame, settings: tuple[str, ...], run, schema: str) -> DataFrame:
    """run(matrix, setting) -> columns, for each group and setting; all of them in one stage."""

    def call(group: pa.Table) -> pa.Table:
        name, setting = group["group_id"][0].as_py(), group["setting"][0].as_py()
        columns = run(_matrix(group), setting)
        k = len(next(iter(columns.values())))
        return pa.table({"group_id": pa.array([name] * k, pa.string()), "setting": pa.array([setting] * k, pa.string()), **columns})

    dealt = hidden.select("group_id", "seq", "x", "truth", F.explode(F.array(*map(F.lit, settings))).alias("setting"))
    dealt = dealt.repartition(TASKS, "group_id", "setting")  # by bytes, several long runs would be put into one task
    return dealt.groupBy("group_id", "setting").applyInArrow(call, f"group_id string, setting string, {schema}")


def _fill(matrix, method: str, cfg: RecoverConfig) -> dict:
    x, miss, truth, seq = matrix
    try:
        values = baselines.METHODS[method](x, miss, **({"cfg": cfg} if method in CONFIGURED else {}))
    except UnsupportedGap:
        values = np.full(x.shape, np.nan)
    row, col = np.nonzero(miss)
    return {"seq": pa.array(seq[row], pa.int64()), "series_ix": pa.array(col + 1, pa.int32()), "truth": pa.array(truth[row, col]), "value": pa.array(values[row, col], from_pandas=True)}


def cells_of(hidden: DataFrame, methods=METHODS, cfg: RecoverConfig = FAST) -> DataFrame:
    return _each(hidden, methods, lambda matrix, method: _fill(matrix, method, cfg), "seq long, series_ix int, truth double, value double")


def scored(hidden: DataFrame, methods=METHODS, cfg: RecoverConfig = FAST) -> DataFrame:
    """panel, scenario, method, rmse, pearson, spearman, cells; measures are null where a method can't fill the layout."""
    rows = metrics.report(materialise(cells_of(hidden, methods, cfg)), ["group_id", "setting"])  # measured by values and by ranks
    name = F.split("group_id", r"\|")
    return rows.select(name[0].alias("panel"), name[1].alias("scenario"), F.col("setting").alias("method"), *[F.round(c, 6).alias(c) for c in ("rmse", "pearson", "spearman")], "cells")


def over_panels(found: DataFrame) -> DataFrame:
    """scenario, method: mean and deviation of the error over panels."""
    return found.groupBy("scenario", "method").agg(F.count("rmse").alias("panels"), F.round(F.avg("rmse"), 6).alias("mean_rmse"), F.round(F.stddev_samp("rmse"), 6).alias("std_rmse"))


def tip_sizes(spark: SparkSession, sf: str) -> DataFrame:
    """One block at the end of one series, 10 to 80 percent, on five panels."""
    return scored(scenarios(several(spark, sf), {f"tip{p}": lambda x, p=p: gaps.tip(x, 3, p) for p in range(10, 90, 10)}))


def improvement(spark, sf) -> DataFrame:
    """A5 over W1: how much smaller the error is than that of each other method, on average over panels and sizes."""
    found = tip_sizes(spark, sf).select("panel", "scenario", "method", "rmse")
    own = found.where("method = 'centroid_recover'").select("panel", "scenario", F.col("rmse").alias("own"))
    rows = found.where("method != 'centroid_recover' and rmse is not null").join(own, ["panel", "scenario"])
    return rows.withColumn("gain", metrics.improvement(F.col("own"), F.col("rmse"))).groupBy("method").agg(F.count("*").alias("runs"), F.round(F.avg("gain"), 6).alias("gain"), F.round(F.percentile_approx("gain", 0.5), 6).alias("median_gain"))


def lengths(spark, sf) -> DataFrame:
    """Longer and longer prefixes to the whole length, a block of a tenth of the longest at the end; over panels."""
    whole, out = several(spark, sf, ("lineitem_measures", "lineitem_lagged", "orders_priority")), None
    for n in (500, 1000, 1500, 2000, 1 << 30):
        h = scenarios(whole.where(F.col("seq") <= n), {f"n{n:04d}" if n < 1 << 30 else "whole": lambda x: gaps.disjoint(x, 1, 200)})
        out = h if out is None else out.unionByName(h)
    return over_panels(scored(out))


def widths(spark, sf) -> DataFrame:
    """More and more series of the wide weekly panel and of generated ones."""
    wide, out = zscored(spark, sf, "lineitem_wide"), None
    wave = panel.from_long(panel.zscore(panel.unpivot(panels.wave(spark, 1000, 63)))).withColumn("group_id", F.lit("wave"))
    whole = materialise(wide.unionByName(wave))
    for m in (5, 9, 18, 27, 36, 45, 54, 63):
        h = scenarios(whole.withColumn("x", F.slice("x", 1, m)), {f"m{m:02d}": lambda x: gaps.tip(x, 3, 10)})
        out = h if out is None else out.unionByName(h)
    return scored(out)


def many_incomplete(spark, sf) -> DataFrame:
    """End blocks in more and more series, up to all of them at once."""
    return scored(scenarios(several(spark, sf, ("lineitem_measures", "lineitem_lagged", "orders_priority")), {f"q{q:02d}": lambda x, q=q: gaps.tip_multi(x, q, 10) for q in range(1, 11)}))


def random_blocks(spark, sf) -> DataFrame:
    """Blocks at hashed places in more and more series, error and shape."""
    return scored(scenarios(several(spark, sf), {f"mcar{q:02d}": lambda x, q=q: gaps.mcar(x, q, 10, 20, 7) for q in (1, 2, 4, 6, 8, 10)}))


def panels_shape(spark, sf) -> DataFrame:
    """The same gaps over panels of different kind, flat spectra included."""
    whole = several(spark, sf, (*ACCURACY, "events_type_grid")).unionByName(panel.from_long(panel.zscore(panel.unpivot(materialise(panels.embedding_rows(spark, sf))))).withColumn("group_id", F.lit("embedding_rows")))
    return scored(scenarios(whole, {"mcar": lambda x: gaps.mcar(x, None, 10, 20, 7)}), cfg=replace(FAST, max_iter=30))


def eps_sweep(spark, sf) -> DataFrame:
    """Iterations, last change and error for each stop threshold."""
    h = scenarios(zscored(spark, sf, "lineitem_measures"), {"tip10": lambda x: gaps.tip(x, 3, 10)})

    def run(matrix, digits: str) -> dict:
        x, miss, truth, _ = matrix
        r = recover_matrix(x, miss, RecoverConfig(sign=SignConfig("multiflip"), eps=10.0 ** -int(digits)))
        error = float(np.sqrt(np.mean((r.values[miss] - truth[miss]) ** 2)))
        return {"iterations": pa.array([r.iterations], pa.int32()), "status": pa.array([r.status]), "last_change": pa.array([r.change]), "rmse": pa.array([error])}

    rows = _each(h, tuple(map(str, range(1, 9))), run, "iterations int, status string, last_change double, rmse double")
    return rows.select(F.col("setting").cast("int").alias("digits"), "iterations", "status", F.round("last_change", 9).alias("last_change"), F.round("rmse", 6).alias("rmse"))


def augmented(spark, sf) -> DataFrame:
    """The weekly panel widened to thirty series."""
    long = panel.zscore(panel.unpivot(panels.lineitem_measures(spark, sf, "week")))
    wide = panel.from_long(augment.widen(long, 30)).withColumn("group_id", F.lit("wide30"))
    return scored(scenarios(materialise(wide), {"mcar": lambda x: gaps.mcar(x, None, 10, 8, 7)}))


# cost


def _timed(f) -> tuple[float, object]:
    """Median seconds of three runs, and what the last gave."""
    times = []
    for _ in range(3):
        began = time.perf_counter()
        found = f()
        times.append(time.perf_counter() - began)
    return median(times), found


TIMES = "n long, m int, seconds double"


def _time_of(matrix, method: str) -> dict:
    x, miss, _, _ = matrix
    seconds, _ = _timed(lambda: baselines.METHODS[method](x, miss, **({"cfg": FAST} if method in CONFIGURED else {})))
    return {"n": pa.array([x.shape[0]], pa.int64()), "m": pa.array([x.shape[1]], pa.int32()), "seconds": pa.array([seconds])}


def _waves(spark, shapes) -> DataFrame:
    out = None
    for n, m in shapes:
        whole = panels.wave(spark, n, m).withColumn("group_id", F.lit(f"wave{n}x{m}"))
        h = scenarios(whole, {"mcar": lambda x: gaps.mcar(x, None, 10, 50, 3)})
        out = h if out is None else out.unionByName(h)
    return out


def _with_growth(times: DataFrame, size: str) -> DataFrame:
    """Each time with its method's growth exponent over all sizes."""
    return times.join(metrics.growth(times, size, by=["method"]), "method")


def time_lengths(spark, sf) -> DataFrame:
    """Seconds of recovery over growing length, ten series, random blocks in all; exponent of growth."""
    rows = _each(_waves(spark, [(n, 10) for n in (10_000, 50_000, 100_000, 250_000, 500_000)]), ("centroid_recover", "svd_recover", "block_stream_pca"), _time_of, TIMES)
    return _with_growth(materialise(rows.select(F.col("setting").alias("method"), "n", "m", "seconds")), "n")


def time_widths(spark, sf) -> DataFrame:
    """Seconds of recovery over growing width; exponent of growth."""
    rows = _each(_waves(spark, [(5000, m) for m in (10, 20, 40, 70, 100)]), ("centroid_recover", "svd_recover", "block_stream_pca", "subspace_gradient"), _time_of, TIMES)
    return _with_growth(materialise(rows.select(F.col("setting").alias("method"), "n", "m", "seconds")), "m")


STRATEGIES = tuple(f"{s}|{'warm' if w else 'cold'}" for s in ("single_flip", "anticipatory", "multiflip") for w in (False, True))


def _strategy(matrix, setting: str) -> dict:
    """First column of all rows; a warm search starts from the signs of the first 95 percent."""
    x = matrix[0]
    strategy, how = setting.split("|")
    cfg = SignConfig(strategy, how == "warm")
    cache = decompose(x[: int(0.95 * len(x))], 1, SignConfig(strategy)).signs if cfg.warm else None
    seconds, f = _timed(lambda: decompose(x, 1, cfg, cache))
    return {"n": pa.array([x.shape[0]], pa.int64()), "m": pa.array([x.shape[1]], pa.int32()), "passes": pa.array([f.passes], pa.int64()), "flips": pa.array([f.flips], pa.int64()), "centroid": pa.array([round(float(f.centroids[0]), 6)]), "seconds": pa.array([seconds])}


def _sped_up(rows: DataFrame) -> DataFrame:
    """Adds A7: how many times faster than the cold single-flip search of the same run, and of fewer passes."""
    rows = materialise(rows)
    base = rows.where("setting = 'single_flip|cold'").select("group_id", F.col("seconds").alias("slow"), F.col("passes").alias("many"))
    part, name = F.split("setting", r"\|"), F.split("group_id", r"\|")
    return rows.join(base, "group_id").withColumn("speed_up", F.col("slow") / F.col("seconds")).withColumn("pass_ratio", F.col("many") / F.col("passes")).drop("slow", "many").select(name[0].alias("panel"), name[1].alias("scenario"), part[0].alias("strategy"), (part[1] == "warm").alias("warm"), *[c for c in rows.columns if c not in ("group_id", "setting")], "speed_up", "pass_ratio")


def strategies(spark, sf) -> DataFrame:
    """W10 and the end of W11: passes, flips, centroid, seconds and speed-up of each strategy, cold and warm, over length
    and width, with rows in order and shuffled."""
    daily = materialise(zscored(spark, sf, "lineitem_measures"))
    out = [daily.where(F.col("seq") <= n).withColumn("group_id", F.lit(f"lineitem_measures|n{n:04d}")) for n in (500, 1000, 2000)]
    shuffled = daily.withColumn("seq", F.row_number().over(panel.Window.partitionBy("group_id").orderBy(F.xxhash64("seq"))).cast("long"))
    out += [daily.withColumn("group_id", F.lit("lineitem_measures|whole")), shuffled.withColumn("group_id", F.lit("lineitem_measures|shuffled"))]
    wide = materialise(zscored(spark, sf, "lineitem_wide"))
    out += [wide.withColumn("x", F.slice("x", 1, m)).withColumn("group_id", F.lit(f"lineitem_wide|m{m:02d}")) for m in (9, 27, 45, 63)]
    out += [panels.wave(spark, n, 10, noise).withColumn("group_id", F.lit(f"wave|n{n}noise{noise}")) for n in (1000, 4000) for noise in (0.2, 1.0)]
    whole = None
    for p in out:
        p = p.select("group_id", "seq", "x", F.col("x").alias("truth"))
        whole = p if whole is None else whole.unionByName(p)
    return _sped_up(_each(whole, STRATEGIES, _strategy, "n long, m int, passes long, flips long, centroid double, seconds double"))


def _strategy_recovery(matrix, setting: str) -> dict:
    x, miss, truth, _ = matrix
    strategy, how = setting.split("|")
    cfg = RecoverConfig(sign=SignConfig(strategy, how == "warm"), rank=RankConfig("fixed", 2), max_iter=20)
    seconds, r = _timed(lambda: recover_matrix(x, miss, cfg))
    return {"iterations": pa.array([r.iterations], pa.int64()), "passes": pa.array([r.passes], pa.int64()), "rmse": pa.array([float(np.sqrt(np.mean((r.values[miss] - truth[miss]) ** 2)))]), "seconds": pa.array([seconds])}


def missing_rates(spark, sf) -> DataFrame:
    """Recovery with each strategy, cold and warm, over the share of one series that is missing."""
    weekly = zscored(spark, sf, "lineitem_measures", "week")
    h = scenarios(materialise(weekly), {f"rate{p}": lambda x, p=p: gaps.tip(x, 3, p) for p in (10, 20, 40, 60, 80)})
    return _sped_up(_each(h, STRATEGIES, _strategy_recovery, "iterations long, passes long, rmse double, seconds double"))


WORKLOADS = {f"workload_{f.__name__}": f for f in (tip_sizes, improvement, lengths, widths, many_incomplete, random_blocks, panels_shape, eps_sweep, augmented, time_lengths, time_widths, strategies, missing_rates)}
