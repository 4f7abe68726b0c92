"""Recovery of panels: many groups or one to a task where they fit, passes over all tasks for a group that doesn't."""

from __future__ import annotations

from dataclasses import asdict, dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from seriesmend.config import RecoverConfig, SignConfig
from seriesmend.kernels import baselines, stacked
from seriesmend.kernels.baselines import UnsupportedGap
from seriesmend.kernels.factors import choose_keep, columns_for
from seriesmend.kernels.recovery import recover as recover_matrix
from seriesmend.functions.linalg import project
from seriesmend.operators.centroid import decompose
from seriesmend.operators import prefill
from seriesmend.operators.panel import append, from_long, present
from seriesmend.plans import planner
from seriesmend.session import materialise

CELLS = "group_id string, seq long, series_ix int, value double"
STATS = "group_id string, iterations int, keep int, change double, status string, blackout boolean, passes long, n long, m int"


def _matrix(group: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """A group's long rows as (matrix with zeros for missing, missing, seq of rows, series of columns)."""
    seq, row = np.unique(group["seq"].to_numpy(), return_inverse=True)
    series, col = np.unique(group["series_ix"].to_numpy(), return_inverse=True)
    x = np.full((len(seq), len(series)), np.nan)
    x[row, col] = group["value"].to_numpy().astype(float)
    miss = ~np.isfinite(x)
    return np.where(miss, 0.0, x), miss, seq, series


def _cells(group_id, values, miss, seq, series) -> pa.Table:
    row, col = np.nonzero(miss)
    return pa.table({"group_id": pa.array([group_id] * len(row), pa.string()), "seq": pa.array(seq[row], pa.int64()), "series_ix": pa.array(series[col], pa.int32()), "value": pa.array(values[row, col], pa.float64())})


def _dense(code: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Place of each entry's value among the distinct values of its group, ascending, and how many a group has."""
    order = np.lexsort((of, code))
    c, v = code[order], of[order]
    first = np.append(True, c[1:] != c[:-1])[: len(c)]
    step = np.append(True, first[1:] | (v[1:] != v[:-1]))[: len(c)]
    rank = np.cumsum(step) - 1
    rank -= np.repeat(rank[first], np.diff(np.append(np.flatnonzero(first), len(c))))
    out = np.empty(len(c), np.int64)
    out[order] = rank
    return out, np.maximum.reduceat(rank, np.flatnonzero(first)) + 1 if len(c) else np.zeros(0, np.int64)


def _stacks(rows: pa.Table):
    """The groups of long rows as stacks of one width and similar length: names, x, missing, seq, series."""
    names = rows["group_id"].combine_chunks().dictionary_encode()
    code, seq, series = names.indices.to_numpy(), rows["seq"].to_numpy(), rows["series_ix"].to_numpy()
    value = rows["value"].to_numpy().astype(float)
    row, n = _dense(code, seq)
    col, m = _dense(code, series)
    kind = m * 64 + np.array([int(k).bit_length() for k in n], np.int64)
    for own in (np.flatnonzero(kind == k) for k in np.unique(kind)):
        place = np.full(len(n), -1)
        place[own] = np.arange(len(own))
        mine = place[code] >= 0
        at, r, c = place[code[mine]], row[mine], col[mine]
        x = np.full((len(own), n[own].max(), m[own[0]]), np.nan)
        seqs, columns = np.zeros(x.shape[:2], np.int64), np.zeros((len(own), x.shape[2]), np.int64)
        x[at, r, c], seqs[at, r], columns[at, c] = value[mine], seq[mine], series[mine]
        real = np.arange(x.shape[1]) < n[own][:, None]
        miss = ~np.isfinite(x) & real[:, :, None]
        yield [names.dictionary[int(i)].as_py() for i in own], np.where(np.isfinite(x), x, 0.0), miss, seqs, columns


def _many(rows: pa.Table, cfg: RecoverConfig):
    for names, x, miss, seq, series in _stacks(rows):
        yield names, stacked.recover(x, miss, cfg), miss, seq, series


def _by_bucket(long: DataFrame, each: int = 16) -> DataFrame:
    """Groups dealt to buckets, so a call has many small ones; as many buckets as `each` times the session's partitions."""
    buckets = each * int(long.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return long.select("group_id", "seq", "series_ix", "value", F.pmod(F.xxhash64("group_id"), F.lit(buckets)).cast("int").alias("bucket")).groupBy("bucket")


def by_group(long: DataFrame, method: str = "centroid_recover", **options) -> DataFrame:
    """The missing cells of each group as `method` of the kernels fills them; value null where it can't.

    long: group_id, seq, series_ix, value of groups that fit a task each (`recover` sends others elsewhere).
    With multi-flips the method goes over many groups of a bucket at once."""
    f = baselines.METHODS[method]
    cfg = options.get("cfg") or RecoverConfig()

    def run(group: pa.Table) -> pa.Table:
        x, miss, seq, series = _matrix(group)
        try:
            values = f(x, miss, **options)
        except UnsupportedGap:
            values = np.full(x.shape, np.nan)
        out = _cells(group["group_id"][0].as_py(), values, miss, seq, series)
        return out.set_column(3, "value", pa.array(out["value"].to_numpy(), from_pandas=True))

    def run_many(rows: pa.Table) -> pa.Table:
        out = [pa.table({"group_id": pa.array([], pa.string()), "seq": pa.array([], pa.int64()), "series_ix": pa.array([], pa.int32()), "value": pa.array([], pa.float64())})]
        for names, found, miss, seq, series in _many(rows, cfg):
            g, r, c = np.nonzero(miss)
            out.append(pa.table({"group_id": pa.array(names, pa.string()).take(pa.array(g)), "seq": pa.array(seq[g, r], pa.int64()), "series_ix": pa.array(series[g, c], pa.int32()), "value": pa.array(found.values[g, r, c], pa.float64())}))
        return pa.concat_tables(out)

    if method == "centroid_recover" and cfg.sign.strategy == "multiflip":
        return _by_bucket(long.where("group_id is not null")).applyInArrow(run_many, CELLS)
    return long.select("group_id", "seq", "series_ix", "value").groupBy("group_id").applyInArrow(run, CELLS)


def stats_by_group(long: DataFrame, cfg: RecoverConfig | None = None) -> DataFrame:
    """Iterations, rank, last change and status of each group's recovery."""
    cfg = cfg or RecoverConfig()

    def run(group: pa.Table) -> pa.Table:
        x, miss, _, _ = _matrix(group)
        r = recover_matrix(x, miss, cfg)
        row = (group["group_id"][0].as_py(), r.iterations, r.keep, float(r.change), r.status, r.blackout, r.passes, *x.shape)
        types = (pa.string(), pa.int32(), pa.int32(), pa.float64(), pa.string(), pa.bool_(), pa.int64(), pa.int64(), pa.int32())
        return pa.Table.from_arrays([pa.array([v], t) for v, t in zip(row, types)], ["group_id", "iterations", "keep", "change", "status", "blackout", "passes", "n", "m"])

    return long.select("group_id", "seq", "series_ix", "value").groupBy("group_id").applyInArrow(run, STATS)


def by_panel(panel: DataFrame, method: str = "centroid_recover", **options) -> DataFrame:
    """As by_group, over panels of arrays: group_id, seq, x of the rows that had a missing cell (null or NaN), filled."""
    f = baselines.METHODS[method]

    def run(group: pa.Table) -> pa.Table:
        group = group.sort_by("seq")
        lists = group["x"].combine_chunks()
        x = lists.flatten().to_numpy(zero_copy_only=False).astype(float).reshape(len(lists), -1)
        miss = ~np.isfinite(x)
        rows = np.flatnonzero(miss.any(axis=1))
        try:
            values = f(np.where(miss, 0.0, x), miss, **options)[rows]
        except UnsupportedGap:
            values = np.where(miss, np.nan, x)[rows]
        filled = pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1) * x.shape[1], pa.int32()), pa.array(values.reshape(-1), from_pandas=True))
        return pa.table({"group_id": group["group_id"].take(pa.array(rows)), "seq": group["seq"].take(pa.array(rows)), "x": filled})

    return panel.select("group_id", "seq", "x").groupBy("group_id").applyInArrow(run, "group_id string, seq long, x array<double>")


def recover(long: DataFrame, cfg: RecoverConfig | None = None) -> DataFrame:
    """The missing cells of every group, filled: groups that fit a task in one each, larger ones one after the other in
    passes over all tasks. There are no more large groups than the data has times max_group_bytes."""
    cfg = cfg or RecoverConfig()
    sizes = planner.sizes(long)
    large = [(r["group_id"], r["m"]) for r in sizes.where(planner.too_large(cfg)).collect()]
    names = [g for g, _ in large]
    out = by_group(long.where(~F.col("group_id").isin(names)) if names else long, cfg=cfg)
    for group_id, m in large:
        own = long.where(F.col("group_id") == group_id)
        cells, _ = recover_large(_filled_panel(own, cfg), m, replace(cfg, sign=replace(cfg.sign, strategy="multiflip")))
        found = cells.where(F.exists("miss", lambda v: v)).select("group_id", "seq", F.posexplode(F.arrays_zip("x", "miss")).alias("at", "c"))
        out = out.unionByName(found.where("c.miss").select("group_id", "seq", (F.col("at") + 1).cast("int").alias("series_ix"), F.col("c.x").alias("value")))
    return out


def _filled_panel(long: DataFrame, cfg: RecoverConfig) -> DataFrame:
    """group_id, seq, x with first values in the gaps, miss."""
    gone = from_long(long.select("group_id", "seq", "series_ix", (~present(F.col("value"))).alias("value"))).withColumnRenamed("x", "miss")
    return from_long(prefill.fill(long, cfg.fill.interior, cfg.fill.edge)).join(gone, ["group_id", "seq"])


@dataclass
class LoopStats:
    iteration: int
    keep: int
    change: float
    status: str = "open"  # of the last iteration: converged, max_iter, diverged; no_gap where there is nothing to do


def overwrite(rows: DataFrame) -> DataFrame:
    """x with rebuilt values where miss is set; all other cells as they were."""
    return rows.withColumn("new_x", F.zip_with("x", F.arrays_zip("rebuilt", "miss"), lambda a, b: F.when(b["miss"], b["rebuilt"]).otherwise(a)))


def change_norm(rows: DataFrame, parts: int | None = None) -> float:
    """Root of the summed squared moves of missing cells, over their number or over `parts`; rows: x, new_x, miss."""
    moved = F.aggregate(F.zip_with("x", "new_x", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v)
    gaps = F.size(F.filter("miss", lambda v: v))
    found = rows.agg(F.sum(moved).alias("s"), F.sum(gaps).alias("c")).first()
    return float(np.sqrt((found["s"] or 0.0) / max(parts or found["c"] or 0, 1)))


def blocks_in(panel: DataFrame) -> int:
    """How many runs of missing cells there are: missing cells whose predecessor in the series isn't."""
    cells = panel.where(F.exists("miss", lambda v: v)).select("group_id", "seq", F.posexplode("miss").alias("at", "gone")).where("gone").drop("gone")
    after = cells.select("group_id", (F.col("seq") + 1).alias("seq"), "at")
    return cells.join(after, ["group_id", "seq", "at"], "left_anti").count()


def recover_large(panel: DataFrame, m: int, cfg: RecoverConfig | None = None, delta: DataFrame | None = None) -> tuple[DataFrame, list[LoopStats]]:
    """One group over many tasks. panel: group_id, seq, x (filled), miss; delta: rows that came since, alike, with seq
    from 1. Rows without gaps are written once and only read after that; rows with gaps are a small table that each
    iteration replaces. Searches start from the signs of the iteration before, which its sums imply, so nothing of the
    panel's length is written or joined. The last of the stats says how the loop ended."""
    cfg = cfg or RecoverConfig(sign=SignConfig("multiflip"))
    panel = panel.select("group_id", "seq", "x", "miss")
    panel = materialise(panel if delta is None else append(panel, delta))
    holed = F.exists("miss", lambda v: v)
    whole, gaps = panel.where(~holed), panel.where(holed)
    parts = blocks_in(panel) if cfg.norm == "per_block" else None
    if gaps.isEmpty():
        return panel, [LoopStats(0, m, 0.0, "no_gap")]
    gaps = materialise(gaps)
    found, keep, stats, grew = None, None, [], 0
    for i in range(1, cfg.max_iter + 1):
        rows = whole.unionByName(gaps)
        full = keep is None or cfg.rank.refresh == "each"
        starts = found.implied_starts() if found and cfg.sign.warm else None
        found = decompose(rows, m, columns_for(cfg.rank) if full else keep, cfg.sign, starts=starts)
        if full:
            keep = choose_keep(np.array(found.centroids + [0.0] * (m - len(found.centroids))), cfg.rank)
        moved = materialise(overwrite(gaps.withColumn("rebuilt", project(F.col("x"), found.relevance[:keep]))))
        change = change_norm(moved, parts)
        gaps = moved.select("group_id", "seq", F.col("new_x").alias("x"), "miss")
        grew = grew + 1 if stats and change > stats[-1].change else 0
        stats.append(LoopStats(i, keep, change))
        if change < cfg.eps or grew >= 3 or i == cfg.max_iter:
            stats[-1].status = "converged" if change < cfg.eps else "diverged" if grew >= 3 else "max_iter"
            break
    return whole.unionByName(gaps), stats


def stats_frame(spark, stats: list[LoopStats]) -> DataFrame:
    return spark.createDataFrame([tuple(asdict(s).values()) for s in stats], "iteration int, keep int, change double, status string")
