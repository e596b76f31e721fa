import numpy as np
import pytest
from pyspark.sql import functions as F

from pathgrid import cluster, locate, mapgen, metrics


def naive_linkage(d, cut):
    groups = [[i] for i in range(len(d))]
    while len(groups) > 1:
        best = min(((np.mean([d[a, b] for a in x for b in y]), min(x), min(y), x, y) for k, x in enumerate(groups) for y in groups[k + 1 :]), key=lambda t: t[:3])
        if best[0] >= cut:
            break
        groups = [g for g in groups if g is not best[3] and g is not best[4]] + [sorted(best[3] + best[4])]
    out = np.empty(len(d), int)
    for g in groups:
        out[g] = min(g)
    return out


@pytest.mark.parametrize("seed", range(5))
def test_linkage_equals_the_naive_one(seed):
    x = np.random.default_rng(seed).random((14, 3)) * 40
    d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(2))
    assert (cluster.average_linkage(d, 15.0) == naive_linkage(d, 15.0)).all()


def test_large_blocks_are_whole():
    rng = np.random.default_rng(3)
    maps = [{"a": float(10 * (i % 2) * 10 + rng.random())} for i in range(60)]
    labels = cluster.cluster_block(maps, np.full(60, -50.0), np.arange(60), matrix_rows=10)
    assert len(set(labels[::2])) == 1 and len(set(labels[1::2])) == 1 and labels[0] != labels[1]


def test_neighbour_distance_with_orphans(spark):
    import pyspark.sql.functions as F

    df = spark.createDataFrame([({"p": 3.0, "q": 5.0}, {"p": 7.0}, -60.0, -50.0)], "a map<string,double>, b map<string,double>, pa double, pb double")
    got = df.select(cluster.neighbour_distance(F.col("a"), F.col("b"), F.col("pa"), F.col("pb")).alias("d")).first()["d"]
    expect = np.sqrt(((3 - 7) ** 2 + (5 - (-50 + 100)) ** 2) / 2)
    assert abs(got - expect) < 1e-9
    m = cluster.distance_matrix([{"p": 3.0, "q": 5.0}, {"p": 7.0}], np.array([-60.0, -50.0]))
    assert abs(m[0, 1] - expect) < 1e-9


def test_direction_groups_wrap(spark):
    rows = [(0, "e", 1, 359.0, 90.0), (0, "e", 2, 1.0, 95.0), (0, "e", 3, 180.0, 90.0), (0, "e", 4, 355.0, 200.0)]
    df = spark.createDataFrame(rows, "building_id int, emitter string, sighting_id long, d_in double, d_out double")
    got = {r["sighting_id"]: r["dir_group"] for r in cluster.direction_groups(df).collect()}
    assert got[1] == got[2] and len({got[1], got[3], got[4]}) == 3


def test_small_clusters_do_not_count(spark):
    rows = [(0, "e", i, float(n)) for i, n in ((1, 1), (2, 1), (3, 1), (4, 4), (5, 4))]
    df = spark.createDataFrame([(b, e, s, int(n), 0.0, 0.0) for b, e, s, n in rows], "building_id int, emitter string, sighting_id long, node_id long, d_in double, d_out double")
    assert [r["node_id"] for r in cluster.enrol_clusters(df).collect()] == [1]


def track(spark, rows):
    return spark.createDataFrame(rows, "building_id int, walk_id long, seq_w int, x_dr double, y_dr double, node_id long")


def test_snippets_and_calibration(spark):
    t = track(spark, [(0, 1, 1, 9.0, 9.0, None), (0, 1, 2, 0.0, 0.0, 1), (0, 1, 3, 1.0, 0.0, None), (0, 1, 4, 2.0, 0.0, 2), (0, 1, 5, 3.0, 1.0, None)])
    s = mapgen.snippets(t)
    assert [(r["snippet"], r["seq_w"], r["src"], r["dst"]) for r in s.orderBy("seq_w").collect()] == [(1, 2, 1, 2), (1, 3, 1, 2), (1, 4, 1, 2)]
    coords = spark.createDataFrame([(0, 1, 10.0, 10.0), (0, 2, 10.0, 14.0)], "building_id int, node_id long, x double, y double")
    got = [(round(r["x"], 6), round(r["y"], 6)) for r in mapgen.calibrate(s, coords).orderBy("seq_w").collect()]
    assert got == [(10.0, 10.0), (10.0, 12.0), (10.0, 14.0)]


def test_zero_length_snippet_is_spread(spark):
    t = track(spark, [(0, 1, 1, 5.0, 5.0, 1), (0, 1, 2, 5.0, 5.0, None), (0, 1, 3, 5.0, 5.0, 2)])
    coords = spark.createDataFrame([(0, 1, 0.0, 0.0), (0, 2, 4.0, 2.0)], "building_id int, node_id long, x double, y double")
    got = [(r["x"], r["y"]) for r in mapgen.calibrate(mapgen.snippets(t), coords).orderBy("seq_w").collect()]
    assert got == [(0.0, 0.0), (2.0, 1.0), (4.0, 2.0)]


def test_raster_rules(spark):
    cells = [(0, x, y, 1.0) for x in range(3) for y in range(3)] + [(0, 9, 9, 5.0), (0, 2, 9, 0.1)]
    r = spark.createDataFrame(cells, "building_id int, ix int, iy int, w double")
    kept = {(c["ix"], c["iy"]) for c in mapgen.drop_isolated(r).collect()}
    assert kept == {(x, y) for x in range(3) for y in range(3)}
    assert {(c["ix"], c["iy"]) for c in mapgen.smooth_edges(mapgen.drop_isolated(r)).collect()} == {(1, 1), (0, 1), (1, 0), (2, 1), (1, 2)}
    near = {(c["ix"], c["iy"]) for c in mapgen.shrink(r, 0.3, 2).collect()}
    assert (2, 9) in near and (9, 9) in near  # nothing large stands near either
    assert (2, 9) not in {(c["ix"], c["iy"]) for c in mapgen.shrink(r, 0.3, 7).collect()}
    assert {(c["ix"], c["iy"]) for c in mapgen.shrink(r, 0.3, local=False).collect()} == {(9, 9)}


def test_positions_in_time_and_fingerprints(spark):
    q = spark.createDataFrame([(1, 5, "a"), (1, 0, "b"), (1, 99, "c")], "walk_id long, t long, tag string")
    p = spark.createDataFrame([(1, 2, 0.0, 0.0), (1, 8, 6.0, 12.0)], "walk_id long, t long, x double, y double")
    got = {r["tag"]: (r["x"], r["y"]) for r in locate.as_of_positions(q, p).collect()}
    assert got == {"a": (3.0, 6.0), "b": (0.0, 0.0), "c": (6.0, 12.0)}
    probes = spark.createDataFrame([(0, 1, {"a": -50.0, "b": -70.0})], "building_id int, probe_id long, readings map<string,double>")
    radio = spark.createDataFrame([(0, 1, 0.0, 0.0, {"a": -51.0, "b": -69.0}), (0, 2, 9.0, 9.0, {"a": -80.0}), (0, 3, 4.0, 0.0, {"a": -55.0, "b": -75.0})], "building_id int, point_id long, x double, y double, readings map<string,double>")
    assert locate.locate_by_fingerprint(probes, radio, 1).first()["x"] == 0.0
    assert locate.locate_by_fingerprint(probes, radio, 2).first()["x"] == 2.0
    alone = spark.createDataFrame([(0, 7, {"z": -50.0})], "building_id int, probe_id long, readings map<string,double>")
    got = locate.locate_by_fingerprint(alone, radio, 1).collect()
    assert [(r["probe_id"], r["x"]) for r in got] == [(7, 9.0)]  # shares no emitter: the weakest point


def test_measures(spark):
    truth = spark.createDataFrame([(0, 0, 0.0, 0.0), (0, 1, 3.0, 4.0)], "building_id int, anchor_id long, x double, y double")
    got = spark.createDataFrame([(0, 0, 1.0, 1.0), (0, 1, 4.0, 5.0)], "building_id int, anchor_id long, x double, y double")
    assert metrics.gdm(got, truth).first()["gdm"] == 0.0
    line = lambda df: df.groupBy("building_id").agg(F.array_sort(F.collect_list(F.struct("x", "y"))).alias("polyline")).select("building_id", F.lit(0).alias("a"), F.lit(1).alias("b"), "polyline")
    assert metrics.percentiles(metrics.sdm(line(got), line(truth), metrics.alignment(got, truth)), "sdm").first()["max"] < 1e-9
    q = metrics.cluster_quality(spark.createDataFrame([(1, 1), (1, 1), (2, 1), (2, 2)], "node_id long, true_id long")).first()
    assert q["purity"] == 0.75 and abs(q["f1"] - 2 * 1 / (2 + 3)) < 1e-9


def test_closest_pairs_without_pair_rows(spark, sf):
    """Parts of a block meet one another: the same as the least of all pairs, ties by ids."""
    from pathgrid import cluster, plans

    fp = plans.fingerprint_sightings(spark, sf)
    twice = fp.union(fp.withColumn("sighting_id", F.col("sighting_id") + 1_000_000))
    for df in (fp, twice):
        show = lambda d: sorted((r["emitter"], r["a_id"], r["b_id"], round(r["dist"], 9)) for r in d.collect())
        assert show(cluster.closest_pairs(df, rows=7)) == show(cluster.first_merge(cluster.neighbour_distance_pairs(df)))
    plan = plans.QUERIES["first_merge"](spark, sf)._jdf.queryExecution().optimizedPlan().toString()
    assert "map_zip_with" not in plan


def test_loc_error_from_rounded_places(spark, tmp_path):
    """Places are rounded to four digits before the error, as in the twin."""
    from pathgrid import plans

    rows = [(i, [1.0 if k == i // 2 % 64 else 0.0 for k in range(64)], 0) for i in range(400)]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").write.parquet(str(tmp_path / "embeddings.parquet"))
    plan = plans.QUERIES["loc_error"](spark, str(tmp_path))._jdf.queryExecution().optimizedPlan().toString()
    assert "round(" in plan.split("HYPOT")[-1] and ", 4)" in plan
