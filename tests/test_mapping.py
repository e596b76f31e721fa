"""The chain to the map, clusters of any size, streams against batch, and the SQL surface."""

import numpy as np
import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from pathgrid import cluster, io, locate, mapgen, mapping, metrics, motion, plans, registry, signal, sqlapi, streaming, views
from pathgrid.embed import graph, solve


def greedy(d, cut):
    """Average linkage by definition: the nearest pair of clusters joins until none is below the cut."""
    groups = [[i] for i in range(len(d))]
    while len(groups) > 1:
        best = min((np.mean(d[np.ix_(a, b)]), i, j) for i, a in enumerate(groups) for j, b in enumerate(groups) if i < j)
        if best[0] >= cut:
            break
        groups[best[1]] += groups.pop(best[2])
    label = np.empty(len(d), int)
    for g in groups:
        label[g] = min(g)
    return label


@pytest.mark.parametrize("matrix_rows", (1000, 5))
def test_blocks_of_any_size_are_clustered_exactly(matrix_rows):
    rng = np.random.default_rng(4)
    maps = [{k: float(v) for k, v in zip("abc", rng.normal(20 * (i % 3), 9, 3), strict=True) if rng.random() < 0.8} for i in range(60)]
    peaks, ids = rng.uniform(-70, -50, 60), np.arange(60) * 7 + 3
    d = cluster.distance_matrix(maps, peaks)
    got = cluster.cluster_block(maps, peaks, ids, 15.0, matrix_rows)
    assert (got == ids[greedy(d, 15.0)]).all()


def test_pairs_of_directions_and_the_master(spark):
    rows = [(0, "e", i, a, 0.0, {"n": 5.0}, -60.0) for i, a in enumerate((0.0, 15.0, 30.0, 45.0))]
    df = spark.createDataFrame(rows, "building_id int, emitter string, sighting_id long, d_in double, d_out double, neigh map<string,double>, peak_dbm double")
    linked = {r["node_id"] for r in cluster.identify(df).collect()}
    paired = [r["node_id"] for r in cluster.identify(df, mode="pair").orderBy("sighting_id").collect()]
    assert linked == {0} and paired == [0, 0, 2, 2]  # a chain of directions is one group, pairs beyond 20 degrees are not
    one = df.select(cluster.neighbour_distance(F.col("neigh"), F.expr("map('n', 11D)"), F.col("peak_dbm"), F.col("peak_dbm"), count_master=True).alias("d")).first()["d"]
    assert abs(one - 6 / 2**0.5) < 1e-9


def test_detection_details(spark):
    t = lambda n: F.timestamp_seconds(F.lit(1_700_000_000) + F.col(n))
    points = spark.createDataFrame([(1, "e", 5, 0, 10), (2, "e", 5, 0, 10)], "walk_id long, emitter string, peak_seq long, a long, b long").withColumn("rise_start", t("a")).withColumn("fall_end", t("b"))
    steps = spark.createDataFrame([(w, i, float(180 if w == 2 and i in (4, 5) else 0)) for w in (1, 2) for i in range(10)], "walk_id long, seq_w int, heading_deg double").withColumn("ts", t("seq_w"))
    assert [r["walk_id"] for r in signal.reject_inner_uturns(points, steps).collect()] == [1]
    scans = spark.createDataFrame([(w, e, i, -6000 - (2000 if w == 2 and i > 5 else 0)) for w in (1, 2) for e in "abc" for i in range(10)], "walk_id long, emitter string, seq int, rss_c long").withColumn("ts", t("seq"))
    assert [r["walk_id"] for r in signal.reject_placement_changes(points, scans).collect()] == [1]


def test_relocation_by_epochs(spark):
    rows = [(0, "e", i, f"2024-01-{1 + i // 4:02d} 0{i % 4}:00:00", {"p" if i % 2 else "q": 3.0} if i < 8 else {"z": 3.0}, -50.0) for i in range(12)]
    df = spark.createDataFrame(rows, "building_id int, emitter string, sighting_id long, ts string, neigh map<string,double>, peak_dbm double").withColumn("peak_ts", F.to_timestamp("ts"))
    got = {r["sighting_id"]: r["version"] for r in registry.epoch_versions(df).collect()}
    assert got == {i: int(i >= 8) for i in range(12)}  # two landmarks of one emitter do not look like a move


@pytest.fixture(scope="module")
def surveyed(spark, sf):
    """The 28 rounds of one building, noise-free, with what the chain makes of them."""
    from pathgrid import experiments, world

    supplier = spark.range(28).select(F.col("id").alias("s_suppkey"), (F.col("id") % 25).cast("int").alias("s_nationkey"), F.lit(0.0).alias("s_acctbal"))
    steps = world.walk_steps(world.rounds(supplier), 0.0)
    sweeps = world.sweeps(steps, world.emitters(spark.read.parquet(f"{sf}/supplier.parquet")))
    steps, sweeps = steps.cache(), sweeps.cache()
    found = experiments.sightings_of(steps, sweeps).cache()
    cfg = mapping.MapConfig(min_age_s=0, relocation=False, cell=0.5, radius=4)
    model = motion.fit_stride(world.stride_training(steps), ("user_id",))
    return steps, sweeps, found, cfg, model, mapping.build_map(sweeps, steps, cfg, model, sightings=found)


def test_a_survey_without_noise_maps_back(spark, sf, surveyed):
    from pathgrid import experiments, world

    steps, sweeps, found, cfg, model, built = surveyed
    anchors, points = experiments.passages(built.calibrated)
    mean = anchors.groupBy("building_id", "anchor_id").agg(F.avg("x").alias("x"), F.avg("y").alias("y"))
    real = experiments.real_anchors(spark, sf, mean)
    gdm = metrics.percentiles(metrics.gdm(mean, real), "gdm").first()
    assert gdm["n"] >= 200 and gdm["p90"] < 3.5
    sampled = points.groupBy("building_id", "a", "b", "i").agg(F.avg("x").alias("x"), F.avg("y").alias("y"))
    sdm = metrics.percentiles(metrics.sdm_points(sampled, world.true_samples(spark.read.parquet(f"{sf}/nation.parquet")), metrics.alignment(mean, real)), "sdm").first()
    assert sdm["p90"] < 3.5
    assert 260 < built.raster.count() * 0.25 < 900  # 260 m of path, about two metres wide
    assert built.radio.count() > 0.5 * sweeps.count()
    text = mapgen.pgm(built.raster, 0)
    assert text.startswith("P2\n") and len(text.split("\n")) > 50
    placed = locate.place_annotations(spark.createDataFrame([(1, built.calibrated.where("walk_id = 1").agg(F.min(F.unix_micros("ts"))).first()[0], "door")], "walk_id long, t long, label string"), built.calibrated.select("walk_id", F.unix_micros("ts").alias("t"), "x", "y"))
    assert placed.count() == 1 and placed.first()["x"] is not None


def test_normalised_strides_follow_the_users(spark, surveyed):
    steps, _, found, cfg, _, built = surveyed
    counts = motion.dead_reckon(motion.stride(steps, mode="count"))
    theta = {r["user_id"]: r["theta"] for r in mapping.user_factors(built.sightings, counts).collect()}
    true = {r["user_id"]: r["s"] for r in steps.groupBy("user_id").agg(F.avg("stride_true").alias("s")).collect()}
    assert set(theta) == set(true) and np.corrcoef([theta[u] for u in true], list(true.values()))[0, 1] > 0.8


def test_only_changed_buildings_are_built_again(spark, surveyed):
    steps, sweeps, found, cfg, model, _ = surveyed
    two = lambda df: df.unionByName(df.withColumn("building_id", F.lit(7)).withColumn("walk_id", F.col("walk_id") + 1000).withColumn("scan_id", F.col("scan_id") + 1_000_000))
    few = steps.where("walk_id < 10")
    first = mapping.build_map(two(sweeps.where("walk_id < 10")), two(few), cfg, model)
    new = sweeps.where("walk_id >= 10")
    later = mapping.update_map(first, two(sweeps.where("walk_id < 10")).unionByName(new), two(few).unionByName(steps.where("walk_id >= 10")), new, cfg, model)
    key = lambda df, b: sorted((r["node_id"], round(r["x"], 6)) for r in df.where(f"building_id = {b}").collect())
    assert key(later.coords, 7) == key(first.coords, 7) and len(key(later.coords, 0)) > len(key(first.coords, 0))


def test_packed_and_spread_take_the_same_options(spark):
    rng = np.random.default_rng(1)
    p = rng.random((12, 2)) * 50
    pairs = [(0, i, j, float(p[i][0] - p[j][0]), float(p[i][1] - p[j][1])) for i in range(12) for j in range(12) if i != j and rng.random() < 0.4]
    edges = spark.createDataFrame(pairs, "building_id int, src long, dst long, dx double, dy double")
    for options in ({"tol": 1e-4, "damping": 0.4},):
        a = {r["node_id"]: r for r in solve.plan(edges, **options).collect()}
        b = {r["node_id"]: r for r in solve.plan(edges, packed_pairs=0, **options).collect()}
        assert a.keys() == b.keys() and all(r["converged"] for r in [*a.values(), *b.values()])
        assert max(abs((a[k]["x"] - a[0]["x"]) - (b[k]["x"] - b[0]["x"])) for k in a) < 0.5
    stopped = solve.vector_spring_spread(edges, max_iter=10).collect()
    assert not any(r["converged"] for r in stopped) and {r["iterations"] for r in stopped} == {10}


def test_sampled_energy_ratio_is_near_the_whole(spark):
    rng = np.random.default_rng(2)
    t = [(0, i, float(x), float(y)) for i, (x, y) in enumerate(rng.random((300, 2)) * 100)]
    c = [(b, i, x + float(rng.normal()), y + float(rng.normal())) for b, i, x, y in t]
    schema = "building_id int, node_id long, x double, y double"
    truth, coords = spark.createDataFrame(t, schema), spark.createDataFrame(c, schema)
    whole, some = metrics.ger(coords, truth).first(), metrics.ger(coords, truth, partners=60).first()
    assert some["pairs"] == 299 * 60 and abs(whole["ger"] - some["ger"]) < 0.3 * whole["ger"]


def test_drift_grows_without_landmarks(spark):
    rows = [(1, i, float(i), 0.0, 1.0, 1.0, 0.0) for i in range(1, 50)]
    df = spark.createDataFrame(rows, "walk_id long, seq_w int, true_x double, true_y double, n_steps double, stride_m double, z double")
    track = motion.dead_reckon(df.withColumn("heading_deg", F.lit(80.0)))
    out = motion.drift_profile(track.drop("true_x", "true_y"), df.select("walk_id", "seq_w", "true_x", "true_y")).orderBy("seq_w").collect()
    errors = [r["error"] for r in out]
    assert errors[0] == 0 and all(b > a for a, b in zip(errors, errors[1:], strict=False)) and abs(out[-1]["walked"] - 49) < 1e-9


def test_latency_shift(spark):
    df = spark.sql("SELECT TIMESTAMP '2024-01-01 00:00:10' AS ts")
    assert str(signal.shift_for_latency(df).first()["ts"]).endswith("00:00:08.500000")


def run_stream(df, path, name):
    q = df.writeStream.format("memory").queryName(name).outputMode("append").option("checkpointLocation", str(path / name)).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def file_stream(df, path, name, order, parts=3):
    """The rows in ``parts`` files in order, read one after another."""
    n = df.count()
    numbered = df.withColumn("__k", F.row_number().over(Window.orderBy(*order)))
    for i in range(parts):
        numbered.where((F.col("__k") > i * n // parts) & (F.col("__k") <= (i + 1) * n // parts)).drop("__k").coalesce(1).write.mode("append").parquet(str(path / name))
    return df.sparkSession.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(str(path / name))


def test_streamed_heading_and_locator_equal_batch(spark, sf, tmp_path):
    steps = motion.stride(views.steps(spark.read.parquet(f"{sf}/events.parquet"))).where("walk_id < 4")
    cols = steps.select("building_id", "walk_id", "ts", "scan_id", "seq_w", "heading_deg", "mag_jump", F.col("n_steps").cast("double").alias("n_steps"), "stride_m", F.when(F.col("seq_w") % 9 == 4, F.col("seq_w").cast("long")).alias("node_id"))
    stream = file_stream(cols, tmp_path, "bursts", ("ts", "scan_id"))
    want = {(r["walk_id"], r["seq_w"]): r["heading_fused"] for r in motion.fuse_heading(steps).collect()}
    got = {(r["walk_id"], r["seq_w"]): r["heading_fused"] for r in run_stream(streaming.online_heading(stream), tmp_path, "pg_heading").collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-9 for k in want)
    coords = spark.range(1000).select(F.explode(F.array(F.lit(0), F.lit(1))).alias("building_id"), F.col("id").alias("node_id"), (F.col("id") * 2.0).alias("x"), (F.col("id") * -1.0).alias("y"))
    batch = locate.locate_by_landmark(motion.dead_reckon(cols), coords).where("x IS NOT NULL")
    want = {(r["walk_id"], r["seq_w"]): (r["x"], r["y"], r["since"]) for r in batch.collect()}
    got = {(r["walk_id"], r["seq_w"]): (r["x"], r["y"], r["since"]) for r in run_stream(streaming.online_locator(stream, coords), tmp_path, "pg_located").collect()}
    assert got.keys() == want.keys() and all(abs(got[k][0] - want[k][0]) < 1e-6 and got[k][2] == want[k][2] for k in want)


def test_parked_sightings_are_let_go_when_their_emitter_is_old(spark, tmp_path):
    rows = [(0, "old", i, f"2024-01-0{1 + i} 00:00:00") for i in range(3)] + [(0, "young", 10 + i, f"2024-01-01 0{i}:00:00") for i in range(3)]
    df = spark.createDataFrame(rows, "building_id int, emitter string, sighting_id long, ts string").withColumn("peak_ts", F.to_timestamp("ts")).drop("ts")
    streaming.use_rocksdb(spark)
    try:
        got = run_stream(streaming.aged_sightings(file_stream(df, tmp_path, "seen", ("peak_ts", "sighting_id"), 6)), tmp_path, "pg_aged").collect()
    finally:
        spark.conf.unset("spark.sql.streaming.stateStore.providerClass")
    assert sorted(r["sighting_id"] for r in got) == [0, 1, 2] and all('"sighting_id"' in r["payload"] for r in got)


def test_streamed_nodes_and_statistics_equal_batch(spark, sf, tmp_path):
    found = plans.sightings(spark, sf).select("building_id", "walk_id", "scan_id", "emitter", "sighting_id", "d_in", "d_out", "peak_dbm", "peak_ts", "neigh")
    stream = file_stream(found, tmp_path, "found", ("peak_ts", "sighting_id"))
    streaming.update_nodes(stream, str(tmp_path / "nodes"), str(tmp_path / "cp")).trigger(availableNow=True).start().awaitTermination()
    pairs = lambda df: sorted((r["sighting_id"], r["node_id"]) for r in df.collect())
    assert pairs(streaming.current_nodes(spark, str(tmp_path / "nodes"))) == pairs(cluster.identify(found))
    cfg = mapping.MapConfig(min_age_s=0, min_members=1, relocation=False)
    coords = streaming.update_coords(spark, str(tmp_path / "nodes"), plans.track(spark, sf), None, cfg)
    assert coords.count() == mapping.place(mapping.identify_nodes(found, cfg), plans.track(spark, sf), cfg).count()
    edges = plans.edges(spark, sf)
    more = file_stream(edges, tmp_path, "edges", ("edge_id", "dst"))
    streaming.update_statistics(more, str(tmp_path / "stats"), str(tmp_path / "cp2")).trigger(availableNow=True).start().awaitTermination()
    key = lambda df: sorted((r["src"], r["dst"], r["n"], round(r["sx"], 6)) for r in df.collect())
    assert key(streaming.edge_statistics(spark, str(tmp_path / "stats"))) == key(graph.edge_stats(graph.build_graph(edges)))


def test_late_rows_and_the_rest_are_all_rows(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    closed = events.groupBy(F.col("user_id").alias("walk_id")).agg(F.percentile_approx("ts", 0.3).alias("closed_ts"))
    late = streaming.late_rows(events, closed)
    on_time = events.join(closed, events["user_id"] == closed["walk_id"]).where("ts >= closed_ts").select(*events.columns)
    assert 0 < late.count() < events.count() and late.unionByName(on_time).exceptAll(events).count() == 0 and late.count() + on_time.count() == events.count()


def test_sql_functions_and_tables(spark, sf):
    sqlapi.register(spark)
    sqlapi.register_views(spark, sf)
    assert spark.sql("SELECT pg_ang_diff(10, 350) AS d").first()["d"] == 20.0
    got = spark.sql("SELECT * FROM pg_sample_polyline(array(named_struct('x', 0D, 'y', 0D), named_struct('x', 3D, 'y', 0D), named_struct('x', 3D, 'y', 6D)), 4)").collect()
    assert [(r["i"], r["x"], r["y"]) for r in got] == [(0, 0.0, 0.0), (1, 3.0, 0.0), (2, 3.0, 3.0), (3, 3.0, 6.0)]
    line = spark.sql("SELECT array(named_struct('x', 0D, 'y', 0D), named_struct('x', 3D, 'y', 0D), named_struct('x', 3D, 'y', 6D)) AS polyline")
    assert [tuple(p) for p in line.select(metrics.sample_polyline(samples=4)).first()[0]] == [(r["i"], r["x"], r["y"]) for r in got]
    cells = {(r["ix"], r["iy"]): r["w"] for r in spark.sql("SELECT * FROM pg_raster_cells(0D, 0D, 4D, 1D, 0.5D, 1D)").collect()}
    seg = spark.createDataFrame([(0, 1, 1, 0, 0.0, 0.0), (0, 1, 1, 1, 4.0, 1.0)], "building_id int, walk_id long, snippet long, seq_w int, x double, y double")
    want = {(r["ix"], r["iy"]): r["w"] for r in mapgen.expand(seg, 0.5, 1.0).collect()}
    assert cells.keys() == want.keys() and all(abs(cells[k] - want[k]) < 1e-9 for k in want)
    points = spark.sql("SELECT p.* FROM pg_turning_points(TABLE(SELECT walk_id, emitter, seq, rss_c FROM pg_scans) PARTITION BY (walk_id, emitter) ORDER BY seq) p")
    batch = signal.turning_points(signal.spans(signal.trend(signal.smooth(spark.table("pg_scans")))))
    key = lambda df: sorted((r["walk_id"], r["emitter"], r["peak_seq"]) for r in df.collect())
    assert key(points) == key(batch)


def test_bucketed_tables_join_without_an_exchange(spark):
    df = spark.range(1000).select((F.col("id") % 50).alias("walk_id"), "id")
    io.write_bucketed(df, "pg_bucketed", 4)
    try:
        one, two = spark.table("pg_bucketed"), spark.table("pg_bucketed").withColumnRenamed("id", "other")
        plan = one.hint("merge").join(two, "walk_id")._jdf.queryExecution().executedPlan().toString()
        assert "Exchange" not in plan and one.join(two, "walk_id").count() == 20_000
    finally:
        spark.sql("DROP TABLE pg_bucketed")


def test_walking_patterns_around_one_emitter(spark):
    """Straight past it, two parallel corridors, two turns at it, and two U-turns: five landmarks and two errors."""
    line = lambda x0, y0, x1, y1, n=30: [(x0 + (x1 - x0) * i / n, y0 + (y1 - y0) * i / n) for i in range(n)]
    patterns = {
        1: line(-15, 3, 15, 3), 2: line(-6, -15, -6, 15), 3: line(6, -15, 6, 15), 4: line(-15, 3, 0, 3, 20) + line(0, 3, 0, 18, 20),
        5: line(0, 18, 0, 3, 20) + line(0, 3, 15, 3, 20), 6: line(-15, 3, -3, 3, 20) + line(-3, 3, -15, 3, 20), 7: line(-6, -15, -6, -4, 20) + line(-6, -4, -6, -15, 20),
    }
    aps = {"ap1": (0.0, 0.0), "ap2": (-16.0, 0.0), "ap3": (16.0, 0.0)}
    scans, steps = [], []
    for pattern, path in patterns.items():
        for again in range(3):
            walk = pattern * 10 + again
            for i, (x, y) in enumerate(path):
                px, py = path[i - 1] if i else (2 * x - path[1][0], 2 * y - path[1][1])
                steps.append((0, walk, walk * 1000 + i, i, float(np.degrees(np.arctan2(x - px, y - py)) % 360), 1.8, "walking"))
                for name, (ax, ay) in aps.items():
                    rss = -40 - 30 * np.log10(max(1.0, np.hypot(x - ax, y - ay))) - again * 3  # receivers of other gain
                    if rss + again * 3 > -76 or name == "ap1":
                        scans.append((0, walk, walk * 1000 + i, i, name, name, int(rss * 100), i + 1))
    at = lambda df: df.withColumn("ts", F.timestamp_seconds(F.lit(1_700_000_000) + F.col("k") * 2)).drop("k")
    sweeps = at(spark.createDataFrame(scans, "building_id int, walk_id long, scan_id long, k int, emitter string, heard string, rss_c long, seq int"))
    moves = at(spark.createDataFrame(steps, "building_id int, walk_id long, scan_id long, k int, heading_deg double, cadence_hz double, motion string"))
    found = signal.detect_sightings(sweeps, moves, half_window=1, key="emitter").where("emitter = 'ap1'").cache()
    assert {r["walk_id"] // 10 for r in found.collect()} == {1, 2, 3, 4, 5}  # both U-turns are gone
    groups = lambda identity: {frozenset(w // 10 for w in r["w"]) for r in cluster.identify(found, identity).groupBy("node_id").agg(F.collect_set("walk_id").alias("w")).collect()}
    assert groups("direction") == {frozenset(x) for x in ({1}, {2, 3}, {4}, {5})}
    assert groups("full") == {frozenset(x) for x in ({1}, {2}, {3}, {4}, {5})}
