"""Files of cells, samples as starts, and rows behind a watermark."""

import datetime as dt

import numpy as np
import pytest

from seriesmend.config import SignConfig, StreamConfig
from seriesmend.operators import signs
from seriesmend.session import shared_folder
from seriesmend.sources import files
from seriesmend.streaming import events

ROWS = [("a", 1, 1, 0.1), ("a", 2, 1, None), ("b c", 1, 2, -1e300), ("b c", 3, 1, 5e-324), ("d,\"e\"", 1, 1, 2.0)]


@pytest.mark.parametrize("form", files.FORMATS)
@pytest.mark.parametrize("by", [(), ("group_id",)])
def test_cells_come_back(spark, form, by):
    folder = shared_folder(spark)
    files.write_cells(spark.createDataFrame(ROWS, files.CELLS), folder, form, by, chunk=2)
    assert sorted(map(tuple, files.read_cells(spark, folder, form).collect()), key=str) == sorted(ROWS, key=str)


def test_unknown_form(spark):
    with pytest.raises(ValueError):
        files.read_cells(spark, "x", "xml")


def test_text_that_does_not_fit(spark, tmp_path):
    (tmp_path / "x.csv").write_text("a,1,one,2.0\n")
    with pytest.raises(Exception):
        files.read_cells(spark, str(tmp_path), "csv").collect()


def test_seeded_search(spark):
    x = np.random.default_rng(8).integers(-9, 9, (200, 4)).astype(float)
    p = spark.createDataFrame([("g", i + 1, [float(v) for v in r]) for i, r in enumerate(x)], "group_id string, seq long, x array<double>").cache()
    start = signs.seeded_start(p, 4, share=5)
    found = signs.search(p, 4, SignConfig("multiflip"), start=start)
    z = np.array([r["z"] for r in signs.final_signs(p, found, start=start).orderBy("seq").collect()])
    assert z @ x == pytest.approx(found.total)
    assert (z * (x @ (z @ x)) - (x * x).sum(axis=1) >= -1e-9).all()
    assert signs.seeded_start(p.where("false"), 4) is None


def test_late_rows(spark, tmp_path):
    at = lambda h: dt.datetime(2024, 1, 1, h)
    schema, folder = "k int, ts timestamp", str(tmp_path / "in")
    for rows in ([(1, at(5))], [(2, at(3)), (3, at(4)), (4, None), (5, at(9))], [(6, at(7)), (7, at(8))]):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(folder)
    told = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(folder)
    in_time, late = events.split_late(told, "1 hour")
    assert sorted(r["k"] for r in late.collect()) == [2, 6]
    assert sorted(r["k"] for r in in_time.collect()) == [1, 3, 4, 5, 7]


def _buckets(spark, folder, rounds):
    for rows in rounds:
        spark.createDataFrame(rows, BUCKETS).coalesce(1).write.mode("append").parquet(folder)
    return spark.readStream.schema(BUCKETS).option("maxFilesPerTrigger", 1).parquet(folder)


BUCKETS = "group_id string, t timestamp, event_type string, value double"


def _rows(group, quarters, types=("u", "v")):
    return [(group, dt.datetime(2024, 1, 1) + dt.timedelta(minutes=15 * q), e, float(q % 5 + k)) for q in quarters for k, e in enumerate(types)]


def test_silent_group_is_filled_by_timer(spark, tmp_path):
    stream = StreamConfig(bucket="15 minutes", watermark="15 minutes", timers=True)
    told = _buckets(spark, str(tmp_path / "in"), [_rows("a", range(8)) + _rows("b", range(8)), _rows("a", range(8, 20)), _rows("a", range(20, 24))])
    found = events.run_to_table(events.recover_stream(told, ("u", "v"), stream=stream)).toPandas()
    start = int(dt.datetime(2024, 1, 1, tzinfo=dt.timezone.utc).timestamp()) // 900
    assert set(found["group_id"]) == {"b"} and found["value"].notna().all()
    at = sorted(found["bucket"] - start)
    assert at == sorted([*range(8, at[-1] + 1)] * 2) and 18 <= at[-1] <= 22


def test_pause_is_filled_without_timer(spark, tmp_path):
    stream = StreamConfig(bucket="15 minutes")
    told = _buckets(spark, str(tmp_path / "in"), [_rows("a", range(8)), _rows("a", [10], ("u",)) + _rows("a", [11])])
    found = events.run_to_table(events.recover_stream(told, ("u", "v"), stream=stream)).toPandas()
    start = int(dt.datetime(2024, 1, 1, tzinfo=dt.timezone.utc).timestamp()) // 900
    assert sorted(zip(found["bucket"] - start, found["event_type"])) == [(8, "u"), (8, "v"), (9, "u"), (9, "v"), (10, "v")]
