"""Registered queries against their DuckDB twins on the smallest tables."""

import glob
import os

import duckdb
import numpy as np
import pytest

import __spark_entry__
from seriesmend.config import SignConfig
from seriesmend.kernels.factors import decompose as in_memory
from seriesmend.operators import centroid, panel, recover, signs
from seriesmend.operators.state import SignStore
from seriesmend.plans import planner
from seriesmend.session import shared_folder

SF = "/root/testdata/sf0.001"
NAMES = ("udtf_recover_gaps", "baseline_knn_rows", "baseline_ar_gradient", "recover_blackout_p1", "centroid_sum_int", "objective_int", "relevance_first", "deflate_first", "recover_tip_two_rounds", "sign_store_incremental", "state_memory", "panel_lineitem_measures", "panel_lineitem_lagged", "panel_events_type_grid", "panel_user_groups", "gap_mcar", "gap_blocks_islands", "fill_linear", "fill_locf", "metric_spearman", "metric_rollup", "weights_after_flip_int", "lookahead_check_int", "sign_single_flip_tiny5", "sign_warm_tiny7", "sign_multiflip_int", "asof_last_observed", "setop_observed_unchanged", "stream_hourly_avg", "stream_sessions", "source_csv", "source_json", "sink_by_series", "source_clock", "observed_counts", "join_five_way", "join_theta_series", "aggregate_sketches", "window_quarters", "sql_functions", "sign_seeded_int", "stream_late_rows", "stream_static_join")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"create view {os.path.basename(f)[:-8]} as select * from '{f}'")
    return con


@pytest.mark.parametrize("name", NAMES)
def test_twin(spark, duck, name):
    ours, theirs = __spark_entry__.queries()[name](spark, SF).toPandas(), duck.execute(__spark_entry__.oracle_sql()[name]).df()
    columns = sorted(ours.columns)
    assert columns == sorted(theirs.columns) and len(ours) == len(theirs)
    ours, theirs = (x[columns].sort_values(columns).reset_index(drop=True) for x in (ours, theirs))
    for c in columns:
        assert ((ours[c] == theirs[c]) | (ours[c].isna() & theirs[c].isna())).all(), c


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() > 0


def matrix(spark, x):
    return spark.createDataFrame([("g", i + 1, [float(v) for v in r]) for i, r in enumerate(x)], "group_id string, seq long, x array<double>")


@pytest.mark.parametrize("strategy", ["single_flip", "anticipatory", "multiflip"])
def test_distributed_search_is_stable(spark, strategy):
    x = np.random.default_rng(4).integers(-9, 9, (14, 3)).astype(float)
    p = matrix(spark, x).cache()
    found = signs.search(p, 3, SignConfig(strategy))
    z = np.array([r["z"] for r in signs.final_signs(p, found).orderBy("seq").collect()])
    assert found.stable and z @ x == pytest.approx(found.total)
    v = x @ (z @ x) - z * (x * x).sum(axis=1)
    assert (z * v >= -1e-9).all()


def test_incremental_and_store(spark):
    x = np.random.default_rng(5).standard_normal((30, 3)) + np.outer(np.sin(np.arange(30) / 3), [3, 2, -2])
    cfg = SignConfig("multiflip")
    old, new = matrix(spark, x[:24]).cache(), matrix(spark, x[24:])
    store = SignStore(spark, shared_folder(spark))
    assert store.read().count() == 0
    store.write(centroid.sign_bits(old, centroid.decompose(old, 3, 2, cfg)))
    whole, found = centroid.decompose_incremental(old, new, store.read(), 3, 2, cfg)
    assert whole.count() == 30
    assert found.centroids[0] == pytest.approx(in_memory(x, 2, cfg).centroids[0], rel=0.01)
    assert np.array(found.relevance) @ np.array(found.relevance).T == pytest.approx(np.eye(2), abs=1e-9)
    assert centroid.gram_after(centroid.gram(old, 3), new) == pytest.approx(x.T @ x)


@pytest.mark.parametrize("strategy", ["single_flip", "anticipatory", "multiflip"])
def test_written_signs_give_the_centroids(spark, strategy):
    """Cold and warm: the signs that the store gets are those whose sums the searches found."""
    x = np.random.default_rng(8).standard_normal((20, 3)) + np.outer(np.sin(np.arange(20) / 3), [3, 2, -2])
    cfg = SignConfig(strategy)
    old, new = matrix(spark, x[:17]).cache(), matrix(spark, x[17:])
    cold = centroid.decompose(old, 3, 2, cfg)
    store = SignStore(spark, shared_folder(spark))
    store.write(centroid.sign_bits(old, cold))
    _, warm = centroid.decompose_incremental(old, new, store, 3, 2, cfg)
    for version, found, rows in ((1, cold, x[:17]), (2, warm, x)):
        bits = [int.from_bytes(r["bits"], "little") for r in store.read(version).orderBy("seq").collect()]
        y = rows.copy()
        for j in range(2):
            z = np.array([1 if b >> j & 1 else -1 for b in bits])
            assert np.linalg.norm(z @ y) == pytest.approx(found.centroids[j]) and z @ y / found.centroids[j] == pytest.approx(found.relevance[j])
            y = y - np.outer(y @ found.relevance[j], found.relevance[j])
    assert cold.stable and warm.stable
    again = [np.array([r["z"] for r in old.select("seq", c.alias("z")).orderBy("seq").collect()]) for c in cold.implied_starts()]
    bits = [int.from_bytes(r["bits"], "little") for r in store.read(1).orderBy("seq").collect()]
    for j, z in enumerate(again):
        assert z.tolist() == [1 if b >> j & 1 else -1 for b in bits]


def test_signs_of_many_columns(spark):
    """A cache of more columns than a long has bits."""
    from pyspark.sql import functions as F

    from seriesmend.operators.state import pack_bits, sign_at

    wide = spark.range(5).select((F.col("id") + 1).alias("seq"), pack_bits([F.pmod(F.col("id") * 7 + j, F.lit(3)) > 0 for j in range(100)]).alias("bits"))
    row = wide.where("seq = 3").select(F.octet_length("bits").alias("n"), *[sign_at(F.col("bits"), j).alias(f"z{j}") for j in range(101)]).first()
    assert row["n"] == 13 and [row[f"z{j}"] for j in range(100)] == [1 if (14 + j) % 3 else -1 for j in range(100)] and row["z100"] == 1


def test_stable_and_warm_start(spark):
    from pyspark.sql import functions as F

    p = spark.createDataFrame([("g", i, [float(a), float(b)], z) for i, (a, b, z) in enumerate([(5, 1, -1), (-10, 5, 1), (-9, 4, 1), (4, 6, -1), (2, -4, -1)], 1)], "group_id string, seq long, x array<double>, z int")
    assert signs.is_stable(p, 2) and not signs.is_stable(p.withColumn("z", F.lit(1)), 2)
    found = centroid.decompose(p, 2, 1)
    start = signs.warm_start(p, centroid.sign_bits(p, found))
    assert signs.is_stable(start.withColumn("z", F.col("start")), 2)
    assert signs.centroid_sum(signs.apply_signature(p), 2) == pytest.approx(signs.centroid_sum(p, 2, "z"))


def test_stacked_groups_follow_their_own_path():
    from seriesmend.config import RankConfig, RecoverConfig
    from seriesmend.kernels import stacked
    from seriesmend.kernels.recovery import recover as alone

    rng = np.random.default_rng(3)
    x = rng.standard_normal((40, 30, 5)) + np.sin(np.arange(30) / 4)[None, :, None] * rng.standard_normal((40, 1, 5)) * 2
    x[5], x[6, :, 2] = 0, 0
    miss = rng.random(x.shape) < rng.random((40, 1, 1)) * 0.5
    miss[7], miss[8] = False, True
    x = np.where(miss, 0, x)
    for cfg in (RecoverConfig(sign=SignConfig("multiflip"), max_iter=40), RecoverConfig(sign=SignConfig("multiflip", warm=False), rank=RankConfig(refresh="first"), max_iter=40, norm="per_block")):
        found = stacked.recover(x, miss, cfg)
        for g in range(40):
            r = alone(x[g], miss[g], cfg)
            assert (r.status, r.iterations, r.keep) == (found.status[g], found.iterations[g], found.keep[g])
            assert np.allclose(r.values, found.values[g], atol=1e-8)


def test_routes_give_the_same_cells(spark):
    """A group past the bound goes through passes over all tasks, others in a task; panels of arrays give the same cells."""
    from pyspark.sql import functions as F

    from seriesmend.config import RankConfig, RecoverConfig

    rng = np.random.default_rng(6)
    rows = []
    for g, n in (("large", 60), ("small", 12), ("other", 12)):
        base = np.outer(np.sin(np.arange(n) / 3), [1.0, -1.2, 0.8]) + 0.05 * rng.standard_normal((n, 3))
        rows += [(g, i + 1, j + 1, None if j == 1 and i >= n - 4 else float(base[i, j])) for i in range(n) for j in range(3)]
    long = spark.createDataFrame(rows, "group_id string, seq long, series_ix int, value double").cache()
    cfg = RecoverConfig(sign=SignConfig("multiflip", polish=1), rank=RankConfig("fixed", 1), max_iter=4, max_group_bytes=1000)
    cells_of = lambda df: {(r["group_id"], r["seq"], r["series_ix"]): r["value"] for r in df.collect()}
    one, routed = cells_of(recover.by_group(long, cfg=cfg)), cells_of(recover.recover(long, cfg))
    assert planner.choose(long, cfg).path == "expr" and set(one) == set(routed) and len(one) == 12
    assert all(routed[k] == pytest.approx(v, abs=1e-6) for k, v in one.items())
    arrays = recover.by_panel(panel.from_long(long), cfg=cfg).select("group_id", "seq", F.lit(2).alias("series_ix"), F.col("x")[1].alias("value"))
    assert {k: pytest.approx(v, abs=1e-9) for k, v in cells_of(arrays).items()} == one


def test_group_edge_cases(spark):
    """All missing, none missing, one row, NaN and null."""
    rows = [("all", i, j, None) for i in range(1, 4) for j in (1, 2)] + [("none", i, j, float(i)) for i in range(1, 4) for j in (1, 2)] + [("one", 1, 1, None), ("one", 1, 2, 5.0), ("nan", 1, 1, float("nan")), ("nan", 2, 1, 1.0)]
    long = spark.createDataFrame(rows, "group_id string, seq long, series_ix int, value double")
    out = {(r["group_id"], r["seq"], r["series_ix"]): r["value"] for r in recover.by_group(long).collect()}
    assert set(k[0] for k in out) == {"all", "one", "nan"} and all(np.isfinite(v) for v in out.values())
    assert recover.by_group(long.limit(0)).count() == 0
    from seriesmend.config import RecoverConfig

    multi = RecoverConfig(sign=SignConfig("multiflip"))
    assert {(r["group_id"], r["seq"], r["series_ix"]): r["value"] for r in recover.by_group(long, cfg=multi).collect()} == pytest.approx(out)
    assert recover.by_group(long.limit(0), cfg=multi).count() == 0
    assert planner.choose(long).path == "grouped"


def test_pushdown(spark):
    from seriesmend.sources.panels import table

    plan = planner.explain_plan(table(spark, SF, "events").where("value > 10").select("event_id"))
    assert "PushedFilters: [IsNotNull(value), GreaterThan(value,10.0)]" in plan and "ReadSchema: struct<event_id:bigint,value:double>" in plan


def test_seq_without_one_window(spark):
    from pyspark.sql import functions as F

    rows = spark.range(1000).select(F.lit("g").alias("group_id"), (F.col("id") * 3).alias("t"))
    out = panel.number(rows, F.floor(F.col("t") / 100)).orderBy("t").collect()
    assert [r["seq"] for r in out] == list(range(1, 1001))


def test_recover_large_group_whole(spark, monkeypatch):
    """The query asks for the whole loop on the daily panel, and says how it ended."""
    seen = {}

    def loop(p, m, cfg):
        seen.update(rows=p.count(), cfg=cfg)
        return p, [recover.LoopStats(7, 2, 0.0, "converged")]

    monkeypatch.setattr(recover, "recover_large", loop)
    rows = __spark_entry__.queries()["recover_large_group"](spark, SF).collect()
    cfg = seen["cfg"]
    assert seen["rows"] > 2000 and (cfg.eps, cfg.max_iter, cfg.rank.rule) == (1e-6, 200, "entropy")
    assert {(r["iterations"], r["keep"], r["status"]) for r in rows} == {(7, 2, "converged")}


def test_recover_large_status(spark):
    """The loop over tasks ends where and how the loop in memory does."""
    from seriesmend.config import RecoverConfig
    from seriesmend.kernels.recovery import recover as in_memory_loop

    x = np.outer(np.sin(np.arange(1, 25)), [1.0, 1.2, -0.9])
    miss = np.zeros(x.shape, bool)
    miss[-2:, 0] = True
    x[miss] = 0.0
    p = spark.createDataFrame([("g", i + 1, [float(v) for v in r], [bool(v) for v in b]) for i, (r, b) in enumerate(zip(x, miss))], "group_id string, seq long, x array<double>, miss array<boolean>")
    for cfg in (RecoverConfig(sign=SignConfig("multiflip"), eps=1e-2), RecoverConfig(sign=SignConfig("multiflip"), max_iter=1)):
        end = in_memory_loop(x, miss, cfg)
        out, stats = recover.recover_large(p, 3, cfg)
        assert (stats[-1].iteration, stats[-1].keep, stats[-1].status) == (end.iterations, end.keep, end.status)
        got = np.array([r["x"] for r in out.orderBy("seq").collect()])
        assert np.allclose(got, end.values, atol=1e-6)
