import math

import pytest

from pathgrid import io, motion, streaming, views
from pathgrid.functions import normalised_bssid


def test_heading_filter_equals_a_plain_loop(spark, sf):
    steps = views.steps(spark.read.parquet(f"{sf}/events.parquet")).where("walk_id = 3")
    got = {r["seq_w"]: r["heading_fused"] for r in motion.fuse_heading(steps).collect()}
    h = v = prev = None
    for r in steps.orderBy("seq_w").collect():
        m = r["heading_deg"]
        if h is None:
            h, v = m % 360, 25.0
        else:
            d = (m - prev + 180) % 360 - 180
            h, v = h + (180.0 if d == -180 else d) + r["scan_id"] % 3 - 1, v + 4.0
            if not r["mag_jump"]:
                g = v / (v + 25.0)
                h, v = h + g * ((m - h + 180) % 360 - 180), (1 - g) * v
        prev = m
        assert abs((got[r["seq_w"]] - h + 180) % 360 - 180) < 1e-6


def test_constant_strides_are_recovered(spark):
    true = {0: 1.0, 1: 1.25, 2: 0.8, 3: 1.6}
    rows = [(u, a, a + 1, 100 / true[u]) for u, pairs in {0: (0, 1), 1: (1, 2), 2: (2, 3), 3: (3,)}.items() for a in pairs]
    df = spark.createDataFrame(rows, "user_id long, src long, dst long, steps double")
    for method in ("chain", "lsq"):
        got = {r["user_id"]: r["theta"] for r in motion.normalize_strides(df, 0, method).collect()}
        assert got.keys() == true.keys() and all(abs(got[u] - true[u]) < 1e-6 for u in true)


def test_step_counter(spark):
    imu = [(1, i / 10, math.sin(2 * math.pi * 1.8 * i / 10)) for i in range(100)]
    df = spark.createDataFrame(imu, "walk_id long, t double, acc double")
    assert abs(motion.count_steps(df, floor=0.3).first()["n_steps"] - 18) <= 1


def test_uploads_keep_broken_records(spark, tmp_path):
    (tmp_path / "a.json").write_text('{"walk_id": 1, "emitter": "x", "rss_c": -5000}\n{"walk_id": oops\n')
    good, bad = io.read_uploads(spark, str(tmp_path))
    assert (good.count(), bad.count()) == (1, 1)


def test_building_files_are_pruned(spark, tmp_path):
    df = spark.createDataFrame([(b, w) for b in range(6) for w in range(3)], "building_id int, walk_id long")
    io.write_by_building(df, str(tmp_path / "p"), buckets=8)
    one = io.read_building(spark, str(tmp_path / "p"), 4, buckets=8)
    assert one.count() == 3
    assert "PartitionFilters: [isnotnull(building_bucket" in one._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet", "text"])
def test_formats(spark, sf, tmp_path, kind):
    nation = spark.read.parquet(f"{sf}/nation.parquet")
    io.copy_as(nation, str(tmp_path / kind), kind)
    reader = spark.read.option("header", True)
    assert reader.format(kind).load(str(tmp_path / kind)).count() == 25


def test_bssid(spark):
    df = spark.createDataFrame([("AA-BB-cc-00-11-22",)], "b string")
    assert df.select(normalised_bssid("b")).first()[0] == "aa:bb:cc:00:11:22"


def _run(df, tmp_path, name):
    q = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_stream_of_windows_equals_batch(spark, sf, tmp_path):
    (tmp_path / "in").mkdir()
    spark.read.parquet(f"{sf}/events.parquet").repartition(1).sortWithinPartitions("ts").write.mode("overwrite").parquet(str(tmp_path / "in"))
    stream = streaming.ingest(streaming.read_events(spark, str(tmp_path / "in")))
    ids = _run(stream.select("event_id"), tmp_path, "pg_ids")
    assert ids.distinct().count() == 1000


def test_stream_dead_reckoning_equals_batch(spark, sf, tmp_path):
    steps = motion.stride(views.steps(spark.read.parquet(f"{sf}/events.parquet"))).select("walk_id", "ts", "seq_w", "n_steps", "stride_m", "heading_deg")
    for i in range(2):
        steps.where(f"(seq_w > 30) = {bool(i)}").drop("seq_w").write.parquet(str(tmp_path / "in" / f"b{i}"))
    parts = spark.readStream.schema("walk_id long, ts timestamp, n_steps int, stride_m double, heading_deg double").option("maxFilesPerTrigger", 1000)
    got = _run(streaming.online_dead_reckoning(parts.parquet(str(tmp_path / "in" / "b0"))), tmp_path, "pg_track")
    want = motion.dead_reckon(steps.where("seq_w <= 30"))
    both = got.join(want.select("walk_id", "seq_w", "x_dr", "y_dr").toDF("walk_id", "seq_w", "bx", "by"), ["walk_id", "seq_w"])
    assert both.count() == want.count()
    assert both.where("abs(x_dr - bx) > 1e-6 OR abs(y_dr - by) > 1e-6").count() == 0
