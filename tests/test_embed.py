import numpy as np
import pytest

from pathgrid.embed import core, graph, solve


def edges(spark, rows):
    return spark.createDataFrame([(0, a, b, i, float(x), float(y)) for i, (a, b, x, y) in enumerate(rows)], "building_id int, src long, dst long, edge_id long, dx double, dy double")


SQUARE = {0: (0, 0), 1: (3, 0), 2: (3, 4), 3: (0, 4)}


def exact_rows(pairs, at=SQUARE):
    return [(a, b, at[a][0] - at[b][0], at[a][1] - at[b][1]) for a, b in pairs]


def placed(df):
    got = {r["node_id"]: np.array([r["x"], r["y"]]) for r in df.collect()}
    return {k: v - got[0] for k, v in got.items()}


def test_noise_free_vectors_are_recovered(spark):
    got = placed(solve.embed(edges(spark, exact_rows([(0, 1), (1, 2), (2, 3), (3, 0)])), tol=1e-12))
    assert all(np.allclose(got[k], SQUARE[k], atol=1e-3) for k in SQUARE)


def test_two_sided_graph_without_damping_never_settles(spark):
    e = edges(spark, exact_rows([(0, 1)]))
    assert not solve.embed(e, damping=1.0, max_iter=500).first()["converged"]
    got = placed(solve.embed(e))
    assert np.allclose(got[1], (3, 0), atol=1e-3)


def test_repeats_weigh_more_than_an_average_edge(spark):
    rows = [(0, 1, -1.0, 0.0)] * 3 + [(0, 1, -5.0, 0.0)] + [(1, 2, -1.0, 0.0), (2, 0, 2.5, 0.0)]
    many, one = placed(solve.embed(edges(spark, rows), "exact")), placed(solve.embed(edges(spark, rows), "exact", multi=False))
    assert abs(many[1][0] - one[1][0]) > 1e-3


@pytest.mark.parametrize("damping", [0.3, 0.5])
def test_fixed_point_is_least_squares(damping):
    rng = np.random.default_rng(1)
    i, j = rng.integers(0, 12, 60), rng.integers(0, 12, 60)
    keep = i != j
    i, j = np.concatenate([i[keep], np.arange(11)]), np.concatenate([j[keep], np.arange(1, 12)])
    s = rng.normal(size=(len(i), 2))
    net = core.network(np.concatenate([i, j]), np.concatenate([j, i]), np.ones(2 * len(i)), np.concatenate([s[:, 0], -s[:, 0]]), np.concatenate([s[:, 1], -s[:, 1]]))
    r = core.vector_spring(net, np.zeros((12, 2)), damping=damping, tol=1e-12, max_iter=20000)
    exact = core.exact_layout(net)
    assert np.allclose(r.p - r.p.mean(0), exact - exact.mean(0), atol=1e-3)


def test_spread_form_equals_packed(spark):
    rows = exact_rows([(0, 1), (1, 2), (2, 3), (3, 0), (0, 2)])
    rows[0] = (0, 1, -3.4, 0.3)
    a, b = placed(solve.embed(edges(spark, rows), tol=1e-12)), placed(solve.vector_spring_spread(edges(spark, rows), tol=1e-8))
    assert all(np.allclose(a[k], b[k], atol=1e-2) for k in a)


def test_statistics_lose_nothing(spark):
    rows = [(0, 1, -1.0, 0.5), (0, 1, -2.0, 0.25), (1, 0, 1.5, -0.5)]
    r = graph.edge_stats(graph.build_graph(edges(spark, rows))).where("src = 0").first()
    assert (r["n"], r["sx"], r["sy"]) == (3, -4.5, 1.25)


def test_parts_translation_and_triangles(spark):
    two = edges(spark, exact_rows([(0, 1), (1, 2), (2, 0)]) + [(10, 11, 1, 0), (11, 12, 1, 0), (12, 10, -9, 0)])
    g = graph.build_graph(two)
    parts = {r["node_id"]: r["part"] for r in graph.components(g).collect()}
    assert parts == {0: 0, 1: 0, 2: 0, 10: 10, 11: 10, 12: 10}
    assert graph.triangle_violations(g).first()["violations"] == 1
    fixed = graph.fix_translation(solve.embed(two).select("building_id", "node_id", "x", "y"), parts=graph.components(g))
    sums = {r["part"]: (r["sx"], r["sy"]) for r in fixed.groupBy("part").sum("x", "y").toDF("part", "sx", "sy").collect()}
    assert all(abs(v) < 1e-6 for s in sums.values() for v in s)


def test_force_points_at_the_target_for_vectors_only(spark):
    import pyspark.sql.functions as F

    s = graph.length_stats(graph.build_graph(edges(spark, exact_rows([(2, 1), (2, 3)]))))
    now = spark.createDataFrame([(0, k, float(v[0]), float(v[1])) for k, v in SQUARE.items() if k != 2] + [(0, 2, 1.0, 1.0)], "building_id int, node_id long, x double, y double")
    v, w = graph.force_at(s, now, 2).first(), graph.force_at(s, now, 2, "scalar").first()
    assert (round(v["fx"], 9), round(v["fy"], 9)) == (2.0, 3.0)
    assert abs(w["fx"] * 3 - w["fy"] * 2) > 1e-3
    assert F is not None


def test_warm_start_needs_few_steps(spark):
    e = edges(spark, exact_rows([(0, 1), (1, 2), (2, 3)]))
    cold = solve.embed(e, tol=1e-9)
    warm = solve.embed(e, tol=1e-9, prev=cold)
    assert warm.first()["iterations"] < cold.first()["iterations"]


def test_order_of_methods_on_near_edges():
    rng = np.random.default_rng(5)
    p = rng.random((60, 2)) * 100
    d = np.hypot(*(p[:, None] - p[None]).transpose(2, 0, 1))
    i = np.repeat(np.arange(60), 4)
    j = np.argsort(d, 1)[:, 1:9][np.arange(60)[:, None], rng.integers(0, 8, (60, 4))].ravel()
    t = np.radians(rng.uniform(-30, 30, len(i)))
    v = p[i] - p[j]
    m = np.stack([v[:, 0] * np.cos(t) - v[:, 1] * np.sin(t), v[:, 0] * np.sin(t) + v[:, 1] * np.cos(t)], 1) * rng.uniform(0.9, 1.1, len(i))[:, None]
    net = core.network(np.concatenate([i, j]), np.concatenate([j, i]), np.ones(2 * len(i)), np.concatenate([m[:, 0], -m[:, 0]]), np.concatenate([m[:, 1], -m[:, 1]]))
    a = core.vector_spring(net, np.zeros((60, 2)))
    b = core.scalar_spring(net, core.spread_start(net.nodes), max_iter=3000)
    assert a.iterations < b.iterations
    assert core.global_energy_ratio(a.p, p[net.nodes]) < core.global_energy_ratio(b.p, p[net.nodes])
