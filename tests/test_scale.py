"""Plans that must hold for large tables, seen on small ones."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from pathgrid import cluster, experiments, locate, mapping, motion, runtime, signal, walks, world
from pathgrid.embed import graph
from pathgrid.runtime import table


def test_rounds_are_dealt_to_all_tasks_and_not_taken_for_small(spark, sf):
    legs = world.rounds(table(spark, sf, "supplier"))
    assert legs.rdd.getNumPartitions() == int(spark.conf.get("spark.sql.shuffle.partitions"))
    few = legs.select("walk_id", "leg")
    estimate = int(str(few._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    assert estimate >= 12 * few.count()
    assert legs.select("walk_id", "leg").distinct().count() == len(world.tour()) * table(spark, sf, "supplier").count()


def test_probes_meet_all_points_without_a_row_for_any_pair(spark):
    rows = [(0, i, float(i % 7), float(i % 5), {f"e{(i + j) % 9}": -40.0 - (i * (j + 3)) % 50 for j in range(3)}) for i in range(60)]
    rows += [(1, 900, 1.0, 2.0, {"far": -60.0})]
    points = spark.createDataFrame(rows, "building_id int, point_id long, x double, y double, readings map<string, double>")
    probes = points.select("building_id", (F.col("point_id") * 3).alias("probe_id"), F.transform_values("readings", lambda _, v: v - 1.0).alias("readings"))
    probes = probes.union(spark.createDataFrame([(0, 7, {"unknown": -50.0})], probes.schema))
    found = locate.locate_by_fingerprint(probes, points, 3, rows=16)
    got = {(r["building_id"], r["probe_id"]): (round(r["x"], 9), round(r["y"], 9)) for r in found.collect()}
    for b, probe, own in [tuple(r) for r in probes.collect()]:
        d = []
        for _, i, x, y, m in [r for r in rows if r[0] == b]:
            d2 = sum((v + 100) ** 2 for v in own.values()) + sum((v + 100) ** 2 for v in m.values()) - 2 * sum((own[e] + 100) * (m[e] + 100) for e in own.keys() & m.keys())
            d.append((0 if own.keys() & m.keys() else 1, round(d2, 6), i, x, y))
        shared = [e for e in d if e[0] == 0]
        if len(shared) < 3:
            quiet = sorted((sum((v + 100) ** 2 for v in m.values()), i) for c, i, _, _, m in rows if c == b)[:6]
            shared += [e for e in d if e[0] == 1 and e[2] in {i for _, i in quiet}]
        best = sorted(e[1:] for e in shared)[:3]
        assert got[b, probe] == (round(sum(e[2] for e in best) / len(best), 9), round(sum(e[3] for e in best) / len(best), 9))
    assert len(got) == probes.count()


def test_neighbours_are_looked_up_by_reading_number_and_points_are_made_once(spark):
    readings = [(w, i, e, -4000 - (w * 7 + i * 31 + len(e) * 13) % 5000) for w in (1, 2) for i in range(1, 40) for e in ("a", "bb", "ccc") if (i * len(e) + w) % 4]
    scans = spark.createDataFrame(readings, "walk_id long, seq int, heard string, rss_c long")
    own = [(0, w, e, i, -50.5 - i) for w in (1, 2, 3) for e in ("a", "bb") for i in (1, 7, 20, 39)]
    points = spark.createDataFrame(own, "building_id int, walk_id long, emitter string, peak_seq int, peak_dbm double")
    found = signal.with_neighbours(points, scans, 2)
    plan = str(found._jdf.queryExecution().optimizedPlan().toString())
    assert plan.count("Join ") == 1 and "(__at#" in plan
    assert found.columns == [*points.columns, "neigh"]
    got = {(r["walk_id"], r["emitter"], r["peak_seq"]): r["neigh"] for r in found.collect()}
    assert len(got) == len(own)
    for _, w, e, i, peak in own:
        latest = {h: r for v, s, h, r in readings if v == w and 0 < abs(s - i) <= 2 and h != e}  # in the order of seq
        assert {k: round(v, 9) for k, v in got[w, e, i].items()} == {h: round(peak - r / 100, 9) for h, r in latest.items()}


def test_equal_sightings_are_one_row_of_the_linkage(monkeypatch):
    rng = np.random.default_rng(3)
    kinds = [{f"e{k}": float(v) for k, v in enumerate(rng.normal(0, 12, 4)) if rng.random() < 0.7} for _ in range(30)]
    ids = rng.permutation(1200)[:300].astype(np.int64)
    maps, peaks = [kinds[i % 30] for i in range(300)], np.array([-50.0 - i % 30 for i in range(300)])
    seen = []
    linkage = cluster.average_linkage
    monkeypatch.setattr(cluster, "average_linkage", lambda d, *a: seen.append(len(d)) or linkage(d, *a))
    got = cluster.cluster_block(maps, peaks, ids)
    assert sum(seen) == 30
    order = np.argsort(ids)
    whole = linkage(cluster.distance_matrix([maps[i] for i in order], peaks[order]))
    assert (got[order] == ids[order][whole]).all()
    for rows in (0, 5, 12):  # no matrix, or one as soon as so few clusters are left
        assert (cluster.cluster_block(maps, peaks, ids, matrix_rows=rows) == got).all()


def test_pairs_come_from_parts_of_a_block_dealt_to_all_tasks(spark):
    rows = [(0, f"ap{i % 2}", i, -40.0 - i % 7, {f"e{(i + j) % 9}": float((i * (j + 3)) % 50) for j in range(i % 4)}) for i in range(90)]
    seen = spark.createDataFrame(rows, "building_id int, emitter string, sighting_id long, peak_dbm double, neigh map<string,double>")
    pairs = cluster.neighbour_distance_pairs(seen, rows=16)
    plan = str(pairs._jdf.queryExecution().executedPlan().toString())
    assert "FlatMapGroupsIn" in plan and "REPARTITION_BY_NUM" in plan
    got = {(r["emitter"], r["a_id"], r["b_id"]): r["dist"] for r in pairs.collect()}
    assert pairs.count() == len(got) == 2 * 45 * 44 // 2
    for e in ("ap0", "ap1"):
        own = [r for r in rows if r[1] == e]
        d = cluster.distance_matrix([r[4] for r in own], np.array([r[3] for r in own]))
        for x in range(45):
            for y in range(x + 1, 45):
                assert abs(got[e, own[x][2], own[y][2]] - d[x, y]) < 1e-12


def test_sightings_of_whole_walks_are_those_of_the_readings_and_need_no_exchange(spark, sf):
    steps = experiments.rounds(spark, sf)
    aps = experiments.aps(spark, sf)
    found = walks.sightings(steps, aps)
    plan = str(found._jdf.queryExecution().executedPlan().toString())
    assert plan.count("Exchange hashpartitioning") == 1 and "Sort" not in plan and "Window" not in plan
    own = [f.split()[0] for f in walks.SIGHTINGS.split(", ")]
    for steps, floors in ((steps, False), (experiments.whole_walks(world.two_floors(steps.where("round < 2").drop("round"))), True)):
        got = {r["sighting_id"]: r.asDict() for r in walks.sightings(steps, aps, walking_only=floors).collect()}
        moves = steps.where("motion = 'walking'") if floors else steps
        want = {r["sighting_id"]: r.asDict() for r in experiments.sightings_of(moves, world.sweeps(steps, aps)).select(*own).collect()}
        assert got.keys() == want.keys() and len(got) > 10
        for k, r in want.items():
            for c in own:
                close = c in ("d_in", "d_out", "peak_dbm", "true_x", "true_y")
                assert abs(got[k][c] - r[c]) < 1e-9 if close else got[k][c].keys() == r[c].keys() if c == "neigh" else got[k][c] == r[c]
            assert all(abs(got[k]["neigh"][e] - v) < 1e-9 for e, v in r["neigh"].items())


def test_small_blocks_share_arrow_batches_of_the_clustering(spark):
    rows = [(i % 40, f"ap{i % 3}", i, -40.0 - i % 7, {f"e{(i + j) % 5}": float((i * (j + 3)) % 40) for j in range(i % 4)}) for i in range(400)]
    seen = spark.createDataFrame(rows, "building_id int, emitter string, sighting_id long, peak_dbm double, neigh map<string,double>")
    seen = seen.union(seen.sparkSession.createDataFrame([(7, "ap1", 999, -50.0, None)], seen.schema))
    found = cluster.cluster(seen, block=("building_id", "emitter"))
    assert "MapInArrow" in (plan := str(found._jdf.queryExecution().executedPlan().toString())) and "FlatMapGroups" not in plan
    got = {r["sighting_id"]: r["node_id"] for r in found.collect()}
    assert len(got) == len(rows) + 1
    blocks: dict = {}
    for r in [*rows, (7, "ap1", 999, -50.0, {})]:
        blocks.setdefault(r[:2], []).append(r)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 7)  # blocks go over the ends of batches
    try:
        again = {r["sighting_id"]: r["node_id"] for r in found.collect()}
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    for own in blocks.values():
        lab = cluster.cluster_block([r[4] for r in own], np.array([r[3] for r in own]), np.array([r[2] for r in own]))
        assert [got[r[2]] for r in own] == [again[r[2]] for r in own] == lab.tolist()


def test_a_survey_walks_all_variants_at_once_and_exchanges_no_records(spark, sf):
    steps = experiments.rounds(spark, sf)
    found = walks.sightings(steps, experiments.aps(spark, sf)).cache()
    found = experiments.variants(found, steps.select("walk_id").distinct().crossJoin(spark.range(2).selectExpr("CAST(id AS INT) AS variant")).where("variant = 0 OR walk_id % 3 > 0"))
    model = motion.fit_stride(world.stride_training(steps), ("user_id",)).cache()
    built = experiments.survey(steps, found, experiments.CFG, model, experiments.VARIANTS)
    own = built.sightings
    passed = walks.passages(steps, own.join(built.coords, ["building_id", "node_id"]).select("walk_id", "seq_w", "node_id", "x", "y"), model, "linear", experiments.VARIANTS)
    exchanged = [line for line in str(passed._jdf.queryExecution().executedPlan().toString()).splitlines() if "Exchange hashpartitioning(" in line]
    assert exchanged and not any("seq_w, leg" in line or "heading" in line for line in exchanged)
    members = own.select("walk_id").distinct().select((F.expr("walk_id div 100")).alias("walk_id"), (F.col("walk_id") % 100).cast("int").alias("variant"))
    track = mapping.dead_reckoned(experiments.variants(steps, members), experiments.CFG, model).cache()
    want = mapping.calibrated_track(own, track, built.coords, experiments.CFG).cache()
    key = lambda r: (r["walk_id"], r["snippet"], r["seq_w"])
    a, b = ({key(r): r for r in df.select("building_id", "walk_id", "snippet", "scan_id", "seq_w", "src", "dst", "x", "y").collect()} for df in (built.calibrated, want))
    assert a.keys() == b.keys() and len(a) > 100
    for k, r in b.items():
        assert all(a[k][c] == r[c] for c in ("building_id", "scan_id", "src", "dst")) and abs(a[k]["x"] - r["x"]) < 1e-9 and abs(a[k]["y"] - r["y"]) < 1e-9
    anchors, points = experiments.passages(want)
    for ours, theirs, by in ((built.anchors, anchors, ("building_id", "anchor_id")), (built.samples, points, ("building_id", "a", "b", "i"))):
        mean = {tuple(r[c] for c in by): (r["x"], r["y"]) for r in theirs.groupBy(*by).agg(F.avg("x").alias("x"), F.avg("y").alias("y")).collect()}
        got = {tuple(r[c] for c in by): (r["x"], r["y"]) for r in ours.collect()}
        assert got.keys() == mean.keys() and all(abs(p - q) < 1e-9 for k in mean for p, q in zip(got[k], mean[k], strict=True))


def test_readings_of_records_are_those_of_the_sweeps(spark, sf):
    steps, aps = experiments.rounds(spark, sf).where("round < 2"), experiments.aps(spark, sf)
    got = {r["scan_id"]: r["readings"] for r in walks.readings(steps, aps, ("scan_id",)).collect()}
    want: dict = {}
    for r in world.sweeps(steps, aps).select("scan_id", "emitter", "rss_c").collect():
        want.setdefault(r["scan_id"], {})[r["emitter"]] = r["rss_c"] / 100
    assert got == want and len(got) > 100


def test_estimates_of_kept_tables_stay_small_over_the_rounds_of_a_loop(spark):
    rows = spark.range(40).select((F.col("id") % 8).alias("k"), (F.col("id") * 3).alias("v"))
    kept = runtime.checkpointed(rows.groupBy("k").agg(F.sum("v").alias("v")))
    want = sorted(tuple(r) for r in kept.collect())
    for _ in range(7):
        kept = runtime.checkpointed(kept.join(kept.select("k", F.col("v").alias("w")), "k").join(kept.select("k", F.col("v").alias("u")), "k").select("k", F.expr("(u + v + w) div 3").alias("v")))
        assert runtime.estimated_bits(kept) <= runtime.MOST_BITS
    assert sorted(tuple(r) for r in kept.collect()) == want


def test_parts_of_buildings_are_found_in_one_task_each(spark):
    rng = np.random.default_rng(5)
    edges = [(b, int(s), int(d)) for b in range(5) for s, d in rng.integers(0, 60, (35, 2)) * (b + 1) + 7]
    edges += [(9, i, i + 1) for i in range(120)]  # a long chain
    frame = spark.createDataFrame(edges, "building_id int, src long, dst long")
    packed = graph.components(frame)
    assert "FlatMapGroupsInPandas" in str(packed._jdf.queryExecution().executedPlan().toString())
    got = sorted(tuple(r) for r in packed.collect())
    assert got == sorted(tuple(r) for r in graph.components(frame, packed_pairs=60).collect()) == sorted(tuple(r) for r in graph.components(frame, packed_pairs=0).collect())
    assert {p for b, _, p in got if b == 9} == {0} and packed.schema["node_id"].dataType.simpleString() == "bigint"


def test_sensitivities_are_looked_at_in_one_pass_over_the_records(spark, sf):
    steps, aps = experiments.rounds(spark, sf).where("round < 6"), experiments.aps(spark, sf)
    levels = (-72.0, -79.0, -100.0)
    found = walks.sightings(steps, aps, levels)
    assert str(found._jdf.queryExecution().executedPlan().toString()).count("MapInArrow") == 1
    got = sorted((r.asDict() for r in found.collect()), key=lambda r: (r["variant"], r["sighting_id"]))
    want = [r.asDict() | {"variant": k} for k, dbm in enumerate(levels) for r in sorted(walks.sightings(steps, aps, dbm).collect(), key=lambda r: r["sighting_id"])]
    assert got == want and {r["variant"] for r in got} == {0, 1, 2}


def test_sightings_at_one_record_come_in_the_order_of_their_nodes(spark):
    own = [(0, 1, 10 * s, n) for s in (1, 2, 3) for n in (7, 3, 5, 9, 1)]
    track = spark.createDataFrame([(1, 10 * s, s, float(s), -2.0 * s) for s in (1, 2, 3)], "walk_id long, scan_id long, seq_w int, x_dr double, y_dr double")
    for rows in (own, own[::-1]):
        seen = spark.createDataFrame(rows, "building_id int, walk_id long, scan_id long, node_id long")
        moves = sorted((r["src"], r["dst"], r["dx"]) for r in motion.displacements(seen, track).collect())
        assert moves == sorted([(a, b, 0.0) for a, b in ((1, 3), (3, 5), (5, 7), (7, 9))] * 3 + [(9, 1, 1.0)] * 2)


def test_sightings_of_variants_leave_their_neighbours_at_the_clustering(spark, sf):
    steps = experiments.rounds(spark, sf)
    found = walks.sightings(steps, experiments.aps(spark, sf))
    keep = ("building_id", "walk_id", "scan_id", "seq_w", "user_id")
    slim = mapping.identify_nodes(found, experiments.CFG, keep=keep)
    assert slim.columns == [*keep, "node_id"]
    want = mapping.identify_nodes(found, experiments.CFG).select(*slim.columns)
    got = sorted(tuple(r) for r in slim.collect())
    assert got == sorted(tuple(r) for r in want.collect()) and len(got) > 10
    members = steps.select("walk_id").distinct().withColumn("variant", F.lit(0))
    built = experiments.survey(steps, experiments.variants(found, members), experiments.CFG, None, experiments.VARIANTS)
    assert "neigh" not in built.sightings.columns
    one, other = (sorted((r["building_id"] % 100, r["x"]) for r in experiments.only(built, {v: ""}).anchors.collect()) for v in (0, 1))
    assert len(one) == built.anchors.count() and not other
