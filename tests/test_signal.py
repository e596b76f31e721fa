import datetime as dt

from pathgrid import signal, views
from pathgrid.embed import graph  # noqa: F401
from pathgrid.streaming import Peaks

BASE = dt.datetime(2024, 1, 1)


def series(spark, values, walk=1, emitter="a"):
    rows = [(0, walk, i, BASE + dt.timedelta(seconds=i), emitter, "b", int(v * 100), i + 1) for i, v in enumerate(values)]
    return spark.createDataFrame(rows, "building_id int, walk_id long, scan_id long, ts timestamp, emitter string, heard string, rss_c long, seq int")


def points(df, threshold=5.0, kernel="triangle"):
    return [(r["peak_seq"], round(r["peak_dbm"], 4)) for r in signal.turning_points(signal.spans(signal.trend(signal.smooth(df, kernel))), threshold).orderBy("peak_seq").collect()]


def test_counts_match_the_survey(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet")
    spans = signal.spans(signal.trend(signal.smooth(views.scans(events))))
    assert [signal.turning_points(spans, t).count() for t in (0, 1, 2, 5)] == [131, 88, 64, 35]
    directed = signal.with_directions(signal.turning_points(spans), views.steps(events))
    turned = signal.reject_uturns(directed)
    assert (directed.count(), turned.count(), signal.steady_gate(turned).count()) == (35, 31, 27)


def test_single_peak_plateau_and_ends(spark):
    assert points(series(spark, [-80, -70, -60, -70, -80]), kernel="none") == [(3, -60.0)]
    assert points(series(spark, [-80, -60, -60, -80]), kernel="none") == [(2, -60.0)]  # earliest of the plateau
    assert points(series(spark, [-80, -70, -60]), kernel="none") == []  # never falls
    assert points(series(spark, [-70]), kernel="none") == []
    assert points(series(spark, []).limit(0), kernel="none") == []


def test_gain_shift_changes_nothing(spark):
    values = [-80, -78, -70, -61, -66, -75, -82, -70, -60, -72, -85]
    a = points(series(spark, values), 2.0)
    b = points(series(spark, [v - 6 for v in values]), 2.0)
    assert [p for p, _ in a] == [p for p, _ in b]
    assert all(abs(x + -6 - y) < 1e-9 for (_, x), (_, y) in zip(a, b, strict=True))


def test_drop_edge_needs_the_whole_window(spark):
    assert signal.smooth(series(spark, range(-90, -75)), edge="drop").count() == 15 - 8


def test_streaming_peaks_equal_batch(spark, sf):
    events = spark.read.parquet(f"{sf}/events.parquet")
    scans = views.scans(events)
    batch = {(r["walk_id"], r["peak_seq"]) for r in signal.turning_points(signal.spans(signal.trend(signal.smooth(scans)))).collect()}
    by_walk = {}
    for r in scans.orderBy("walk_id", "seq").collect():
        by_walk.setdefault(r["walk_id"], []).append(r["rss_c"])
    online = set()
    for walk, values in by_walk.items():
        p = Peaks()
        found = [x for v in values for x in p.add(v)] + p.finish()
        online |= {(walk, f[0]) for f in found}
    assert online == batch


def test_one_exchange_for_the_readings(spark, sf):
    scans = views.scans(spark.read.parquet(f"{sf}/events.parquet")).repartition("walk_id")
    plan = signal.turning_points(signal.spans(signal.trend(signal.smooth(scans))))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") <= 2  # one for the numbering of the view, one by walk


def test_angles_next_to_zero_round_as_in_the_twins(spark):
    """A mean heading a rounding error below 0 is 360 in DuckDB's form; a remainder would give 0."""
    from pathgrid.functions import norm_deg, rounded

    row = spark.range(1).selectExpr("-1e-15D AS a", "1e-15D AS b", "-90D AS c", "725D AS d").select(*[rounded(norm_deg(c), 4).alias(c) for c in "abcd"]).first()
    assert tuple(row) == (360.0, 0.0, 270.0, 5.0)
