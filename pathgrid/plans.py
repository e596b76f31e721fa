"""Registered queries of the engine, each with its SQL twin where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pathgrid import cluster, locate, mapgen, mapping, metrics, motion, registry, signal, views, world
from pathgrid.embed import graph, solve
from pathgrid.functions import rounded
from pathgrid.oracles import deg, r6, sql
from pathgrid.runtime import checkpointed, ship, table

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, final: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = lambda spark, sf_dir: f(ship(spark), sf_dir)
        if final is not None:
            SQL[name] = sql(final)
        return f

    return add


def us(c: str, name: str | None = None) -> F.Column:
    return F.unix_micros(c).alias(name or c)


def events(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "events")


# --- inputs the other queries share ---------------------------------------------------------------------


def scans(spark: SparkSession, sf: str) -> DataFrame:
    return views.scans(events(spark, sf))


def steps(spark: SparkSession, sf: str) -> DataFrame:
    return views.steps(events(spark, sf))


def spans(spark: SparkSession, sf: str) -> DataFrame:
    return signal.spans(signal.trend(signal.smooth(scans(spark, sf))))


def sightings(spark: SparkSession, sf: str) -> DataFrame:
    return signal.detect_sightings(scans(spark, sf), steps(spark, sf))


def track(spark: SparkSession, sf: str) -> DataFrame:
    return motion.dead_reckon(motion.stride(steps(spark, sf)))


def noded(spark: SparkSession, sf: str) -> DataFrame:
    """Sightings with a coarse node: emitter and quadrant of the direction in (the SQL twins need one that is exact)."""
    found = sightings(spark, sf).withColumn("node_id", (F.col("walk_id") % 5) * 4 + F.floor(F.col("d_in") / 90))
    return checkpointed(motion.at_sightings(found, track(spark, sf)))  # used several times by what follows


def node_coords(own: DataFrame) -> DataFrame:
    return own.groupBy("building_id", "node_id").agg(F.avg("x_dr").alias("x"), F.avg("y_dr").alias("y"))


def marked_track(spark: SparkSession, sf: str, own: DataFrame | None = None) -> DataFrame:
    marks = (noded(spark, sf) if own is None else own).select("walk_id", "seq_w", "node_id")
    return track(spark, sf).join(marks, ["walk_id", "seq_w"], "left").select("building_id", "walk_id", "seq_w", "ts", "x_dr", "y_dr", "node_id")


def calibrated(spark: SparkSession, sf: str) -> DataFrame:
    own = noded(spark, sf)
    return mapgen.calibrate(mapgen.snippets(marked_track(spark, sf, own)), node_coords(own))


def edges(spark: SparkSession, sf: str, n: int = 4, variant: str = "near") -> DataFrame:
    return views.spring_edges(table(spark, sf, "supplier"), table(spark, sf, "lineitem"), n, variant)


def stats(spark: SparkSession, sf: str) -> DataFrame:
    return graph.edge_stats(graph.build_graph(edges(spark, sf)))


def truth(spark: SparkSession, sf: str) -> DataFrame:
    return views.spring_nodes(table(spark, sf, "supplier"))


def start_positions(spark: SparkSession, sf: str) -> DataFrame:
    return truth(spark, sf).select("building_id", "node_id", ((F.col("node_id") * 37) % 101).cast("double").alias("x"), ((F.col("node_id") * 53) % 97).cast("double").alias("y"))


def fingerprint_sightings(spark: SparkSession, sf: str) -> DataFrame:
    fp = views.fingerprints(table(spark, sf, "embeddings"))
    return fp.select(F.lit(0).alias("building_id"), "emitter", F.col("fp_id").alias("sighting_id"), "neigh", F.col("master_peak").alias("peak_dbm"), "x", "y")


# --- views ----------------------------------------------------------------------------------------------


@query("view_scans", "SELECT building_id, walk_id, scan_id, epoch_us(ts) AS ts, emitter, heard, rss_c, seq FROM scans")
def _(spark, sf):
    return scans(spark, sf).select("building_id", "walk_id", "scan_id", us("ts"), "emitter", "heard", "rss_c", "seq")


@query("view_steps", f"SELECT building_id, walk_id, scan_id, seq_w, n_steps, {r6('cadence_hz')} AS cadence_hz, {r6('heading_deg')} AS heading_deg, mag_jump, motion FROM steps")
def _(spark, sf):
    return steps(spark, sf).select("building_id", "walk_id", "scan_id", "seq_w", "n_steps", rounded("cadence_hz").alias("cadence_hz"), rounded("heading_deg").alias("heading_deg"), "mag_jump", "motion")


@query("view_spring_nodes", f"SELECT building_id, node_id, {r6('x')} AS x, {r6('y')} AS y FROM spring_nodes")
def _(spark, sf):
    return truth(spark, sf).select("building_id", "node_id", rounded("x").alias("x"), rounded("y").alias("y"))


@query("view_spring_edges", f"SELECT building_id, src, dst, edge_id, {r6('dx')} AS dx, {r6('dy')} AS dy FROM edges")
def _(spark, sf):
    return edges(spark, sf).select("building_id", "src", "dst", "edge_id", rounded("dx").alias("dx"), rounded("dy").alias("dy"))


@query("view_spring_edges_any", f"SELECT building_id, src, dst, edge_id, {r6('dx')} AS dx, {r6('dy')} AS dy FROM edges_any")
def _(spark, sf):
    return edges(spark, sf, variant="any").select("building_id", "src", "dst", "edge_id", rounded("dx").alias("dx"), rounded("dy").alias("dy"))


@query("view_floor", f"SELECT CAST(0 AS INTEGER) AS building_id, CAST(n_nationkey AS BIGINT) AS anchor_id, {r6('n_nationkey % 5 * CAST(260 AS DOUBLE) / 28')} AS x, {r6('n_nationkey // 5 * CAST(260 AS DOUBLE) / 28')} AS y FROM nation")
def _(spark, sf):
    return world.anchors(table(spark, sf, "nation")).select("building_id", "anchor_id", rounded("x").alias("x"), rounded("y").alias("y"))


@query("view_corridors", "SELECT CAST(n_nationkey AS BIGINT) AS a, CAST(n_nationkey + 1 AS BIGINT) AS b FROM nation WHERE n_nationkey % 5 < 4 UNION ALL SELECT CAST(n_nationkey AS BIGINT), CAST(n_nationkey + 5 AS BIGINT) FROM nation WHERE n_nationkey % 5 IN (0, 4) AND n_nationkey < 20")
def _(spark, sf):
    return world.segments(table(spark, sf, "nation"))


@query("view_fingerprints", f"SELECT fp_id, emitter, dim, {r6('v')} AS v FROM fp_neigh")
def _(spark, sf):
    fp = views.fingerprints(table(spark, sf, "embeddings"))
    return fp.select("fp_id", "emitter", F.explode("neigh")).select("fp_id", "emitter", F.substring("key", 3, 9).cast("int").alias("dim"), rounded("value").alias("v"))


# --- signal ---------------------------------------------------------------------------------------------

for _kernel, _cte in (("triangle", "smoothed"), ("cosine", "smoothed_cosine"), ("raised_cosine", "smoothed_raised")):

    def _smooth(spark, sf, kernel=_kernel):
        return signal.smooth(scans(spark, sf), kernel).select("walk_id", "emitter", "seq", "num", "den")

    query(f"rss_smooth_{_kernel}", f"SELECT walk_id, emitter, seq, num, den FROM {_cte}")(_smooth)


@query("rss_smooth_whole_window", "SELECT walk_id, emitter, seq, num, den FROM smoothed WHERE den = 50")
def _(spark, sf):
    return signal.smooth(scans(spark, sf), edge="drop").select("walk_id", "emitter", "seq", "num", "den")


@query("rss_trend", "SELECT walk_id, emitter, seq, sign FROM trended")
def _(spark, sf):
    return signal.trend(signal.smooth(scans(spark, sf))).select("walk_id", "emitter", "seq", "sign")


@query("rss_spans", f"SELECT walk_id, emitter, span_id, sign, first_seq, last_seq, {r6('valley', 4)} AS valley, {r6('last_level', 4)} AS last_level FROM spans")
def _(spark, sf):
    return spans(spark, sf).select("walk_id", "emitter", "span_id", "sign", "first_seq", "last_seq", rounded("valley", 4).alias("valley"), rounded("last_level", 4).alias("last_level"))


_POINT = ["walk_id", "emitter", "peak_seq", "scan_id"]


@query("turning_points_5db", f"SELECT walk_id, emitter, peak_seq, scan_id, {r6('peak_dbm')} AS peak_dbm, {r6('rise_dbm')} AS rise_dbm, {r6('fall_dbm')} AS fall_dbm FROM points")
def _(spark, sf):
    return signal.turning_points(spans(spark, sf), 5.0).select(*_POINT, *[rounded(c).alias(c) for c in ("peak_dbm", "rise_dbm", "fall_dbm")])


@query("turning_points_sweep", "SELECT CAST(t.t AS DOUBLE) AS min_change_dbm, count(*) AS points FROM all_points p JOIN (VALUES (0.0), (1.0), (2.0), (5.0)) t(t) ON p.rise_dbm >= t.t AND p.fall_dbm >= t.t GROUP BY 1")
def _(spark, sf):
    each = signal.turning_points(spans(spark, sf), 0.0)
    marks = each.withColumn("min_change_dbm", F.explode(F.array(*[F.lit(float(t)) for t in (0, 1, 2, 5)])))
    return marks.where((F.col("rise_dbm") >= F.col("min_change_dbm")) & (F.col("fall_dbm") >= F.col("min_change_dbm"))).groupBy("min_change_dbm").agg(F.count(F.lit(1)).alias("points"))


@query("raw_peak_baseline", "SELECT walk_id, emitter, min(seq) AS peak_seq, rss_c FROM (SELECT *, max(rss_c) OVER (PARTITION BY walk_id, emitter) AS m FROM scans) WHERE rss_c = m GROUP BY walk_id, emitter, rss_c")
def _(spark, sf):
    return signal.raw_peak_sightings(scans(spark, sf))


@query("raw_peak_neighbours", """WITH p AS (SELECT walk_id, emitter, min(seq) AS peak_seq FROM (SELECT *, max(rss_c) OVER (PARTITION BY walk_id, emitter) AS m FROM scans) WHERE rss_c = m GROUP BY walk_id, emitter)
SELECT p.walk_id, p.emitter, p.peak_seq, s.heard AS nb, arg_max(s.rss_c, s.seq) AS rss_c FROM p JOIN scans s ON s.walk_id = p.walk_id AND s.seq BETWEEN p.peak_seq - 4 AND p.peak_seq + 4 AND s.seq <> p.peak_seq AND s.heard <> p.emitter GROUP BY p.walk_id, p.emitter, p.peak_seq, s.heard""")
def _(spark, sf):
    return signal.face_value_neighbours(scans(spark, sf))


_DIRECTED = f"walk_id, emitter, peak_seq, {r6('d_in', 4)} AS d_in, {r6('d_out', 4)} AS d_out, {r6('r_in', 4)} AS r_in, {r6('r_out', 4)} AS r_out"


def _directed(df: DataFrame) -> DataFrame:
    return df.select("walk_id", "emitter", "peak_seq", *[rounded(c, 4).alias(c) for c in ("d_in", "d_out", "r_in", "r_out")])


@query("directions", f"SELECT {_DIRECTED} FROM directed")
def _(spark, sf):
    return _directed(signal.with_directions(signal.turning_points(spans(spark, sf)), steps(spark, sf)))


@query("uturn_rejected", f"SELECT {_DIRECTED} FROM no_uturn")
def _(spark, sf):
    return _directed(signal.reject_uturns(signal.with_directions(signal.turning_points(spans(spark, sf)), steps(spark, sf))))


@query("steady_gate", f"SELECT {_DIRECTED} FROM sightings")
def _(spark, sf):
    return _directed(signal.steady_gate(signal.reject_uturns(signal.with_directions(signal.turning_points(spans(spark, sf)), steps(spark, sf)))))


@query("neighbour_sets", f"SELECT sighting_id, nb, {r6('diff')} AS diff FROM neighbours")
def _(spark, sf):
    return sightings(spark, sf).select("sighting_id", F.explode("neigh").alias("nb", "v")).select("sighting_id", "nb", rounded("v").alias("diff"))


@query("sightings", f"SELECT s.building_id, s.sighting_id, s.emitter, {r6('s.d_in', 4)} AS d_in, {r6('s.d_out', 4)} AS d_out, {r6('s.peak_dbm')} AS peak_dbm, count(n.nb) AS n_neigh FROM sightings s LEFT JOIN neighbours n ON n.sighting_id = s.sighting_id GROUP BY ALL")
def _(spark, sf):
    return sightings(spark, sf).select("building_id", "sighting_id", "emitter", rounded("d_in", 4).alias("d_in"), rounded("d_out", 4).alias("d_out"), rounded("peak_dbm").alias("peak_dbm"), F.size("neigh").cast("long").alias("n_neigh"))


@query("detection_gate", "SELECT walk_id, scan_id, rss_c FROM scans s WHERE EXISTS (SELECT 1 FROM steps t WHERE t.walk_id = s.walk_id AND t.scan_id = s.scan_id AND t.motion = 'walking')")
def _(spark, sf):
    return signal.detection_gate(scans(spark, sf), steps(spark, sf)).select("walk_id", "scan_id", "rss_c")


@query("functional_sightings", """SELECT r.walk_id, r.run, r.motion, min(s.emitter) AS emitter, epoch_us(min(r.ts)) AS start_ts, epoch_us(max(r.ts)) AS end_ts, count(*) AS n FROM (
  SELECT *, CAST(sum(c) OVER (PARTITION BY walk_id ORDER BY seq_w) AS BIGINT) AS run FROM (SELECT *, CASE WHEN motion = lag(motion) OVER (PARTITION BY walk_id ORDER BY seq_w) THEN 0 ELSE 1 END AS c FROM steps)) r
  JOIN scans s ON s.walk_id = r.walk_id AND s.scan_id = r.scan_id WHERE r.motion <> 'walking' GROUP BY r.walk_id, r.run, r.motion""")
def _(spark, sf):
    return signal.functional_sightings(steps(spark, sf), scans(spark, sf)).select("walk_id", "run", "motion", "emitter", us("start_ts"), us("end_ts"), "n")


# --- motion ---------------------------------------------------------------------------------------------


@query("walking_spans", """SELECT walk_id, run, min(seq_w) AS first_seq, max(seq_w) AS last_seq, CAST(sum(n_steps) AS BIGINT) AS n_steps FROM (
  SELECT *, CAST(sum(c) OVER (PARTITION BY walk_id ORDER BY seq_w) AS BIGINT) AS run FROM (SELECT *, CASE WHEN (motion = 'walking') = (lag(motion) OVER (PARTITION BY walk_id ORDER BY seq_w) = 'walking') THEN 0 ELSE 1 END AS c FROM steps)) WHERE motion = 'walking' GROUP BY ALL""")
def _(spark, sf):
    return motion.walking_spans(steps(spark, sf))


@query("stride_fit", f"SELECT walk_id, {r6('regr_slope(y, cadence_hz)', 4)} AS slope, {r6('regr_intercept(y, cadence_hz)', 4)} AS intercept, count(*) AS n FROM (SELECT walk_id, cadence_hz, CAST(0.35 AS DOUBLE) * cadence_hz + CAST(0.05 AS DOUBLE) + (n_steps - 10) / CAST(1000 AS DOUBLE) AS y FROM steps) GROUP BY walk_id")
def _(spark, sf):
    train = steps(spark, sf).withColumn("stride_m", F.lit(0.35) * F.col("cadence_hz") + 0.05 + (F.col("n_steps") - 10) / F.lit(1000.0))
    return motion.fit_stride(train).select("walk_id", rounded("slope", 4).alias("slope"), rounded("intercept", 4).alias("intercept"), "n")


@query("heading_clean", f"SELECT walk_id, seq_w, {r6('coalesce(CASE WHEN mag_jump THEN last_value(CASE WHEN NOT mag_jump THEN heading_deg END IGNORE NULLS) OVER (PARTITION BY walk_id ORDER BY seq_w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) ELSE heading_deg END, heading_deg)')} AS heading FROM steps")
def _(spark, sf):
    return motion.clean_heading(steps(spark, sf)).select("walk_id", "seq_w", rounded("heading_clean").alias("heading"))


_WRAP = lambda x: f"(CASE WHEN ({deg(x)}) > 180 THEN ({deg(x)}) - 360 ELSE ({deg(x)}) END)"


@query("heading_fused", f"""SELECT walk_id, seq_w, {r6(deg('h'), 4)} AS heading_fused, {r6('v', 4)} AS heading_var FROM (WITH RECURSIVE f(walk_id, seq_w, h, v, mag) AS (
  SELECT walk_id, seq_w, {deg('heading_deg')}, CAST(25 AS DOUBLE), heading_deg FROM steps WHERE seq_w = 1 UNION ALL
  SELECT walk_id, seq_w, CASE WHEN mag_jump THEN ph ELSE ph + pv / (pv + 25) * {_WRAP('heading_deg - ph')} END, CASE WHEN mag_jump THEN pv ELSE (1 - pv / (pv + 25)) * pv END, heading_deg FROM (
    SELECT s.walk_id, s.seq_w, s.heading_deg, s.mag_jump, f.h + {_WRAP('s.heading_deg - f.mag')} + (s.scan_id % 3 - 1) AS ph, f.v + 4 AS pv FROM f JOIN steps s ON s.walk_id = f.walk_id AND s.seq_w = f.seq_w + 1)) SELECT * FROM f)""")
def _(spark, sf):
    return motion.fuse_heading(steps(spark, sf)).select("walk_id", "seq_w", rounded("heading_fused", 4).alias("heading_fused"), rounded("heading_var", 4).alias("heading_var"))


@query("dead_reckoning", f"SELECT walk_id, seq_w, {r6('x_dr', 4)} AS x_dr, {r6('y_dr', 4)} AS y_dr FROM tracked")
def _(spark, sf):
    return track(spark, sf).select("walk_id", "seq_w", rounded("x_dr", 4).alias("x_dr"), rounded("y_dr", 4).alias("y_dr"))


@query("landmark_displacements", f"SELECT building_id, walk_id, src, dst, edge_id, {r6('dx', 4)} AS dx, {r6('dy', 4)} AS dy, n_bursts FROM displaced")
def _(spark, sf):
    found = sightings(spark, sf).withColumn("node_id", (F.col("walk_id") % 5) * 4 + F.floor(F.col("d_in") / 90))
    return motion.displacements(found, track(spark, sf)).select("building_id", "walk_id", "src", "dst", "edge_id", rounded("dx", 4).alias("dx"), rounded("dy", 4).alias("dy"), "n_bursts")


def user_pairs(spark: SparkSession, sf: str) -> DataFrame:
    """Steps of users over node pairs, carried by orders: user and pair from keys, steps from the line sizes."""
    li, o = table(spark, sf, "lineitem"), table(spark, sf, "orders")
    j = li.join(o, li["l_orderkey"] == o["o_orderkey"])
    return j.select((F.col("o_custkey") % 23).alias("user_id"), (F.col("l_partkey") % 7).alias("src"), (F.col("l_partkey") % 7 + 1 + F.col("l_suppkey") % 3).alias("dst"), ((F.col("l_quantity") + 50) * (60 + F.col("o_custkey") % 23)).alias("steps"))


_PAIRS = "SELECT o_custkey % 23 AS user_id, least(l_partkey % 7, l_partkey % 7 + 1 + l_suppkey % 3) AS a, greatest(l_partkey % 7, l_partkey % 7 + 1 + l_suppkey % 3) AS b, avg((l_quantity + 50) * (60 + o_custkey % 23)) AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"


@query("stride_theta_direct", f"WITH m AS ({_PAIRS}) SELECT u.user_id, v.user_id AS other, {r6('avg(v.s / u.s)')} AS ratio, count(*) AS n FROM m u JOIN m v ON u.a = v.a AND u.b = v.b AND u.user_id <> v.user_id GROUP BY ALL")
def _(spark, sf):
    return motion.stride_ratios(user_pairs(spark, sf)).select("user_id", "other", rounded("ratio").alias("ratio"), "n")


@query("stride_theta_chain", f"""WITH m AS ({_PAIRS}), ratios AS (SELECT u.user_id, v.user_id AS other, avg(v.s / u.s) AS ratio FROM m u JOIN m v ON u.a = v.a AND u.b = v.b AND u.user_id <> v.user_id GROUP BY ALL)
SELECT user_id, {r6('theta')} AS theta, hops FROM (WITH RECURSIVE f(user_id, theta, hops, known) AS (SELECT CAST(0 AS BIGINT), CAST(1 AS DOUBLE), 0, [CAST(0 AS BIGINT)] UNION ALL
  SELECT user_id, theta, hops, list_concat(any_value(known) OVER (), list(user_id) OVER ()) FROM (
    SELECT r.user_id, avg(r.ratio * f.theta) AS theta, any_value(f.hops) + 1 AS hops, any_value(f.known) AS known FROM f JOIN ratios r ON r.other = f.user_id WHERE NOT list_contains(f.known, r.user_id) GROUP BY r.user_id)) SELECT user_id, theta, hops FROM f)""")
def _(spark, sf):
    return motion.normalize_strides(user_pairs(spark, sf), 0).select("user_id", rounded("theta").alias("theta"), "hops")


@query("stride_theta_least_squares")
def _(spark, sf):
    return motion.normalize_strides(user_pairs(spark, sf), 0, "lsq").select("user_id", rounded("theta").alias("theta"))


@query("stride_scale", f"WITH m AS ({_PAIRS}), t AS (SELECT u.user_id, avg(v.s / u.s) AS theta FROM m u JOIN m v ON u.a = v.a AND u.b = v.b AND v.user_id = 0 AND u.user_id <> 0 GROUP BY ALL UNION ALL SELECT 0, CAST(1 AS DOUBLE)) SELECT {r6('avg(theta)')} AS mean_theta, count(*) AS users, {r6('CAST(0.7 AS DOUBLE) / avg(theta)')} AS unit_m FROM t")
def _(spark, sf):
    out = motion.scale_to_demographic(motion.normalize_strides(user_pairs(spark, sf), 0))
    return out.select(rounded("mean_theta").alias("mean_theta"), "users", rounded("unit_m").alias("unit_m"))


# --- registry and clustering ----------------------------------------------------------------------------


@query("emitter_age", "SELECT building_id, emitter, epoch_us(min(ts)) AS first_seen, epoch_us(max(ts)) AS last_seen, count(*) AS n, (epoch_us(max(ts)) - epoch_us(min(ts))) // 1000000 AS age_s FROM scans GROUP BY ALL")
def _(spark, sf):
    return registry.emitter_ages(scans(spark, sf)).select("building_id", "emitter", us("first_seen"), us("last_seen"), "n", "age_s")


@query("enrolled_sightings", "SELECT s.sighting_id, s.emitter FROM sightings s JOIN (SELECT building_id, emitter, min(ts) AS f FROM scans GROUP BY ALL) r ON r.building_id = s.building_id AND r.emitter = s.emitter WHERE epoch_us(s.peak_ts) - epoch_us(r.f) >= 86400000000")
def _(spark, sf):
    old, _young = registry.enrol(sightings(spark, sf), registry.emitter_ages(scans(spark, sf)))
    return old.select("sighting_id", "emitter")


_SETS = "SELECT s.building_id, s.emitter, s.sighting_id, s.peak_ts, coalesce(list(n.nb) FILTER (WHERE n.nb IS NOT NULL), []) AS ks FROM sightings s LEFT JOIN neighbours n ON n.sighting_id = s.sighting_id GROUP BY ALL"


@query("relocation_flags", f"""SELECT building_id, emitter, sighting_id, moved, CAST(sum(moved) OVER (PARTITION BY building_id, emitter ORDER BY peak_ts, sighting_id) AS BIGINT) AS version FROM (
  SELECT *, CASE WHEN before IS NOT NULL AND len(ks) > 0 AND len(before) > 0 AND len(list_intersect(ks, before)) / CAST(greatest(len(list_distinct(list_concat(ks, before))), 1) AS DOUBLE) < 0.2 THEN 1 ELSE 0 END AS moved FROM (
    SELECT *, lag(ks) OVER (PARTITION BY building_id, emitter ORDER BY peak_ts, sighting_id) AS before FROM ({_SETS})))""")
def _(spark, sf):
    return registry.check_relocation(sightings(spark, sf)).select("building_id", "emitter", "sighting_id", "moved", "version")


def _groups_sql(angle: str, keys: str, name: str, source: str) -> str:
    return f"""SELECT *, CASE WHEN low_{name} + 360 - high_{name} <= 20 AND n_{name} = last_{name} THEN 0 ELSE n_{name} END AS {name} FROM (
      SELECT *, max(n_{name}) OVER (PARTITION BY {keys}) AS last_{name}, min({angle}) OVER (PARTITION BY {keys}) AS low_{name}, max({angle}) OVER (PARTITION BY {keys}) AS high_{name} FROM (
        SELECT *, sum(f_{name}) OVER (PARTITION BY {keys} ORDER BY {angle}, sighting_id) AS n_{name} FROM (
          SELECT *, CASE WHEN {angle} - lag({angle}) OVER (PARTITION BY {keys} ORDER BY {angle}, sighting_id) > 20 THEN 1 ELSE 0 END AS f_{name} FROM {source})))"""


@query("direction_groups", f"SELECT sighting_id, emitter, gi || ':' || go AS dir_group FROM (SELECT sighting_id, emitter, CAST(gi AS INTEGER) AS gi, CAST(go AS INTEGER) AS go FROM ({_groups_sql('d_out', 'building_id, emitter, gi', 'go', '(' + _groups_sql('d_in', 'building_id, emitter', 'gi', '(SELECT * FROM sightings)') + ')')}))")
def _(spark, sf):
    return cluster.direction_groups(sightings(spark, sf)).select("sighting_id", "emitter", "dir_group")


_FP_PAIRS = """SELECT p.emitter, p.a_id, p.b_id, sqrt(sum(pow(coalesce(x.v, p.ma + 100) - coalesce(y.v, p.mb + 100), 2)) / count(*)) AS dist FROM (
  SELECT a.emitter, a.fp_id AS a_id, b.fp_id AS b_id, a.master_peak AS ma, b.master_peak AS mb FROM fp a JOIN fp b ON a.emitter = b.emitter AND a.fp_id < b.fp_id) p
  JOIN range(0, 64) g(dim) ON true LEFT JOIN fp_neigh x ON x.fp_id = p.a_id AND x.dim = g.dim LEFT JOIN fp_neigh y ON y.fp_id = p.b_id AND y.dim = g.dim WHERE x.v IS NOT NULL OR y.v IS NOT NULL GROUP BY ALL"""


@query("neighbour_distance_pairs", f"SELECT emitter, a_id, b_id, {r6('dist', 4)} AS dist FROM ({_FP_PAIRS})")
def _(spark, sf):
    return cluster.neighbour_distance_pairs(fingerprint_sightings(spark, sf)).select("emitter", "a_id", "b_id", rounded("dist", 4).alias("dist"))


@query("first_merge", f"SELECT emitter, {r6('min(dist)', 4)} AS dist FROM ({_FP_PAIRS}) GROUP BY emitter")
def _(spark, sf):
    return cluster.closest_pairs(fingerprint_sightings(spark, sf)).select("emitter", rounded("dist", 4).alias("dist"))


@query("clusters")
def _(spark, sf):
    return cluster.cluster(fingerprint_sightings(spark, sf), block=("building_id", "emitter")).select("emitter", "sighting_id", "node_id")


@query("clusters_of_sightings")
def _(spark, sf):
    return cluster.identify(sightings(spark, sf)).select("building_id", "emitter", "sighting_id", "dir_group", "node_id")


@query("enrolled_nodes")
def _(spark, sf):
    return cluster.enrol_clusters(cluster.identify(sightings(spark, sf)))


@query("identity_by_emitter", "SELECT sighting_id, min(sighting_id) OVER (PARTITION BY building_id, emitter) AS node_id FROM sightings")
def _(spark, sf):
    return cluster.identify(sightings(spark, sf), "emitter").select("sighting_id", "node_id")


# --- embedding ------------------------------------------------------------------------------------------


@query("edge_stats", f"SELECT building_id, src, dst, n, {r6('sx', 4)} AS sx, {r6('sy', 4)} AS sy, {r6('sxx', 4)} AS sxx FROM edge_stats")
def _(spark, sf):
    return stats(spark, sf).select("building_id", "src", "dst", "n", *[rounded(c, 4).alias(c) for c in ("sx", "sy", "sxx")])


@query("edge_average", f"SELECT building_id, src, dst, {r6('avg(dx)', 4)} AS dx, {r6('avg(dy)', 4)} AS dy, count(*) AS n FROM graph GROUP BY ALL")
def _(spark, sf):
    return graph.average_edges(graph.build_graph(edges(spark, sf))).select("building_id", "src", "dst", rounded("dx", 4).alias("dx"), rounded("dy", 4).alias("dy"), "n")


for _k in (1, 5, 20):

    def _springs(spark, sf, k=_k):
        s = stats(spark, sf)
        entries, c = (checkpointed(x) for x in solve.affine_table(s))
        return solve.spread_steps(entries, c, solve.origin(s), k).select("building_id", "node_id", rounded("x", 4).alias("x"), rounded("y", 4).alias("y"))

    query(f"vector_spring_{_k}", f"SELECT building_id, node_id, {r6('x', 4)} AS x, {r6('y', 4)} AS y FROM vs{_k}")(_springs)


@query("vector_spring_settled")
def _(spark, sf):
    return solve.plan(edges(spark, sf))


@query("vector_spring_spread")
def _(spark, sf):
    return solve.vector_spring_spread(edges(spark, sf, 10, "any"))


#: The least-squares layout is the fixed point of the damped steps; the twin takes 3,000 of them.
@query("exact_layout", f"""SELECT building_id, node_id, {r6('x - avg(x) OVER (PARTITION BY building_id)', 2)} AS x, {r6('y - avg(y) OVER (PARTITION BY building_id)', 2)} AS y FROM (WITH RECURSIVE steps_to(building_id, node_id, x, y, k) AS (
  SELECT building_id, node_id, x, y, 0 FROM vs0 UNION ALL
  SELECT e.building_id, e.node_id, sum(e.a * p.x) + any_value(c.cx), sum(e.a * p.y) + any_value(c.cy), any_value(p.k) + 1 FROM steps_to p JOIN affine e ON e.building_id = p.building_id AND e.nb = p.node_id JOIN affine_c c ON c.building_id = e.building_id AND c.node_id = e.node_id
  WHERE p.k < 3000 GROUP BY e.building_id, e.node_id) SELECT * FROM steps_to WHERE k = 3000)""")
def _(spark, sf):
    placed = graph.fix_translation(solve.embed(edges(spark, sf), "exact"))
    return placed.select("building_id", "node_id", rounded("x", 2).alias("x"), rounded("y", 2).alias("y"))


@query("scalar_spring_settled")
def _(spark, sf):
    return solve.embed(edges(spark, sf, 10), "scalar", init="random", max_iter=500_000)


@query("anchor_free_phases")
def _(spark, sf):
    """What each phase of the anchor-free baseline gives: its polar start, springs from a scattered start, and both."""
    e, out = checkpointed(edges(spark, sf, 10)), None
    for name, options in (("start only", {"phase": "first"}), ("springs only", {"phase": "second", "init": "random"}), ("both", {})):
        c = checkpointed(solve.embed(e, "anchor_free", max_iter=500_000, **options))
        g = metrics.ger(c, truth(spark, sf)).join(c.groupBy("building_id").agg(F.max("iterations").alias("iterations")), "building_id").select(F.lit(name).alias("phases"), "building_id", "iterations", "ger")
        out = g if out is None else out.union(g)
    return out


@query("anchor_free_settled")
def _(spark, sf):
    return solve.embed(edges(spark, sf, 10), "anchor_free", max_iter=500_000)


for _k in (1, 5):

    def _scalars(spark, sf, k=_k):
        s = graph.length_stats(graph.build_graph(edges(spark, sf)))
        s = checkpointed(s.select("building_id", "src", "dst", "n", "slen"))
        p = start_positions(spark, sf)
        for _ in range(k):
            p = checkpointed(solve.scalar_step(s, p))  # both ends of an edge refer to the positions
        return p.select("building_id", "node_id", rounded("x", 4).alias("x"), rounded("y", 4).alias("y"))

    query(f"scalar_spring_{_k}", f"SELECT building_id, node_id, {r6('x', 4)} AS x, {r6('y', 4)} AS y FROM ss{_k}")(_scalars)


@query("anchor_free_hops", """SELECT CAST(node_id // 100 AS INTEGER) AS building_id, node_id, min(h) AS hops FROM (
  WITH RECURSIVE e AS (SELECT DISTINCT src, dst FROM graph), s AS (SELECT min(src) AS s FROM graph GROUP BY building_id), r(node_id, h) AS (SELECT s, 0 FROM s UNION SELECT e.dst, r.h + 1 FROM r JOIN e ON e.src = r.node_id WHERE r.h < 100) SELECT * FROM r) GROUP BY node_id""")
def _(spark, sf):
    return graph.hops(graph.build_graph(edges(spark, sf)))


_ENERGY_AT = "SELECT e.building_id, e.n, e.sxx, e.sx, e.sy, p.x - q.x AS ux, p.y - q.y AS uy FROM edge_stats e JOIN start_positions p ON p.node_id = e.src JOIN start_positions q ON q.node_id = e.dst"


@query("energy", f"SELECT building_id, {r6('sum(pow(sx - n * ux, 2) + pow(sy - n * uy, 2))', 2)} AS energy, {r6('sum(sxx - 2 * (ux * sx + uy * sy) + n * (ux * ux + uy * uy)) / 2', 2)} AS edge_energy, CAST(sum(n) / 2 AS DOUBLE) AS n_edges FROM ({_ENERGY_AT}) GROUP BY building_id")
def _(spark, sf):
    return graph.energy(stats(spark, sf), start_positions(spark, sf)).select("building_id", rounded("energy", 2).alias("energy"), rounded("edge_energy", 2).alias("edge_energy"), F.col("n_edges").cast("double").alias("n_edges"))


@query("node_energy", f"SELECT e.building_id, e.src AS node_id, {r6('sum(pow(e.sx - e.n * (p.x - q.x), 2) + pow(e.sy - e.n * (p.y - q.y), 2))', 2)} AS energy FROM edge_stats e JOIN start_positions p ON p.node_id = e.src JOIN start_positions q ON q.node_id = e.dst GROUP BY ALL")
def _(spark, sf):
    return graph.node_energy(stats(spark, sf), start_positions(spark, sf)).select("building_id", "node_id", rounded("energy", 2).alias("energy"))


@query("translation_fix", f"SELECT s.building_id, s.node_id, {r6('s.x + a.sx', 4)} AS x, {r6('s.y + a.sy', 4)} AS y FROM start_positions s JOIN (SELECT s.building_id, n.x - s.x AS sx, n.y - s.y AS sy FROM start_positions s JOIN spring_nodes n ON n.node_id = s.node_id WHERE s.node_id % 100 = 0) a ON a.building_id = s.building_id")
def _(spark, sf):
    anchor = truth(spark, sf).where("node_id % 100 = 0").select("building_id", "node_id", F.col("x").alias("ax"), F.col("y").alias("ay"))
    return graph.fix_translation(start_positions(spark, sf), anchor).select("building_id", "node_id", rounded("x", 4).alias("x"), rounded("y", 4).alias("y"))


@query("components", """SELECT CAST(node_id // 100 AS INTEGER) AS building_id, node_id, min(part) AS part FROM (
  WITH RECURSIVE e AS (SELECT DISTINCT src, dst FROM graph), r(node_id, part) AS (SELECT DISTINCT src, src FROM e UNION SELECT e.dst, r.part FROM r JOIN e ON e.src = r.node_id) SELECT * FROM r) GROUP BY node_id""")
def _(spark, sf):
    return graph.components(graph.build_graph(edges(spark, sf)))


_MEANS = "SELECT building_id, src, dst, avg(sqrt(dx * dx + dy * dy)) AS l FROM graph GROUP BY ALL"


@query("triangle_violations", f"WITH m AS ({_MEANS}) SELECT a.building_id, count(*) AS triangles, CAST(sum(CASE WHEN a.l > b.l + c.l OR b.l > a.l + c.l OR c.l > a.l + b.l THEN 1 ELSE 0 END) AS BIGINT) AS violations FROM m a JOIN m b ON a.dst = b.src AND b.src < b.dst JOIN m c ON c.src = a.src AND c.dst = b.dst WHERE a.src < a.dst GROUP BY ALL")
def _(spark, sf):
    return graph.triangle_violations(graph.build_graph(edges(spark, sf)))


@query("topk_edges", f"SELECT building_id, src, dst, {r6('length', 4)} AS length, rank FROM (SELECT *, CAST(row_number() OVER (PARTITION BY building_id, src ORDER BY length, dst, dx, dy) AS INTEGER) AS rank FROM (SELECT *, sqrt(dx * dx + dy * dy) AS length FROM graph)) WHERE rank <= 3")
def _(spark, sf):
    return graph.top_edges(graph.build_graph(edges(spark, sf))).select("building_id", "src", "dst", rounded("length", 4).alias("length"), "rank")


@query("ger_of_start", f"SELECT p.building_id, {r6('sqrt(avg(pow((sqrt(pow(a.x - b.x, 2) + pow(a.y - b.y, 2)) - t) / t, 2)))', 4)} AS ger, count(*) AS pairs FROM (SELECT an.building_id, sqrt(pow(an.x - bn.x, 2) + pow(an.y - bn.y, 2)) AS t, an.node_id AS i, bn.node_id AS j FROM spring_nodes an JOIN spring_nodes bn ON an.building_id = bn.building_id AND an.node_id < bn.node_id) p JOIN start_positions a ON a.node_id = p.i JOIN start_positions b ON b.node_id = p.j WHERE t > 0 GROUP BY p.building_id")
def _(spark, sf):
    return metrics.ger(start_positions(spark, sf), truth(spark, sf)).select("building_id", rounded("ger", 4).alias("ger"), "pairs")


def placed_landmarks(spark: SparkSession, sf: str, min_members: int = cluster.MIN_MEMBERS) -> DataFrame:
    """Readings and steps to sightings, nodes, displacements and coordinates with the centroid of each part at the
    origin. Nodes are clusters by emitter, directions and neighbours, whatever ``min_members``."""
    ship(spark)
    cfg = mapping.MapConfig(min_members=min_members, min_age_s=0)
    return mapping.place(mapping.identify_nodes(sightings(spark, sf), cfg), track(spark, sf), cfg)


@query("placed_landmarks")
def _(spark, sf):
    return placed_landmarks(spark, sf)


# --- map ------------------------------------------------------------------------------------------------


@query("snippets", f"SELECT building_id, walk_id, snippet, seq_w, src, dst, {r6('x_dr', 4)} AS x_dr, {r6('y_dr', 4)} AS y_dr FROM snippets")
def _(spark, sf):
    return mapgen.snippets(marked_track(spark, sf)).select("building_id", "walk_id", "snippet", "seq_w", "src", "dst", rounded("x_dr", 4).alias("x_dr"), rounded("y_dr", 4).alias("y_dr"))


@query("calibrated", f"SELECT building_id, walk_id, snippet, seq_w, {r6('x', 3)} AS x, {r6('y', 3)} AS y FROM calibrated")
def _(spark, sf):
    return calibrated(spark, sf).select("building_id", "walk_id", "snippet", "seq_w", rounded("x", 3).alias("x"), rounded("y", 3).alias("y"))


def _cells(spark: SparkSession, sf: str) -> DataFrame:
    return mapgen.expand(calibrated(spark, sf), cell=2.0, half_width=2.0)


def _overlaid(spark: SparkSession, sf: str) -> DataFrame:
    return checkpointed(mapgen.overlay(_cells(spark, sf)))  # shrinking reads it twice


@query("raster_expand", f"SELECT building_id, walk_id, snippet, ix, iy, {r6('w', 4)} AS w FROM cells WHERE w > 0.0001")
def _(spark, sf):
    return _cells(spark, sf).where("w > 0.0001").select("building_id", "walk_id", "snippet", "ix", "iy", rounded("w", 4).alias("w"))


@query("raster_overlay", f"SELECT building_id, ix, iy, {r6('w', 4)} AS w FROM overlaid WHERE w > 0.0001")
def _(spark, sf):
    return mapgen.overlay(_cells(spark, sf)).where("w > 0.0001").select("building_id", "ix", "iy", rounded("w", 4).alias("w"))


@query("raster_shrink", f"SELECT building_id, ix, iy, {r6('w', 4)} AS w FROM shrunk WHERE w > 0.0001")
def _(spark, sf):
    return mapgen.shrink(_overlaid(spark, sf), radius=2).where("w > 0.0001").select("building_id", "ix", "iy", rounded("w", 4).alias("w"))


@query("raster_final", "SELECT building_id, ix, iy FROM final_cells")
def _(spark, sf):
    return mapgen.smooth_edges(mapgen.drop_isolated(mapgen.shrink(_overlaid(spark, sf), radius=2))).select(F.col("building_id"), F.col("ix").cast("int").alias("ix"), F.col("iy").cast("int").alias("iy"))


_TURNS = f"SELECT *, {deg('degrees(atan2(x1 - x0, y1 - y0))')} AS h FROM moves WHERE sqrt(pow(x1 - x0, 2) + pow(y1 - y0, 2)) > 0.000000001"


@query("turn_vertices", f"SELECT building_id, walk_id, snippet, seq_w, {r6('x0', 3)} AS x, {r6('y0', 3)} AS y FROM (SELECT *, {deg('h - lag(h) OVER (PARTITION BY walk_id, snippet ORDER BY seq_w)')} AS t FROM ({_TURNS})) WHERE least(t, 360 - t) >= 30")
def _(spark, sf):
    return mapgen.turn_vertices(calibrated(spark, sf)).select("building_id", "walk_id", "snippet", "seq_w", rounded("x", 3).alias("x"), rounded("y", 3).alias("y"))


@query("vector_map", f"""SELECT building_id, walk_id, snippet, max(src) AS src, max(dst) AS dst, string_agg(round(x, 2) + CAST(0 AS DOUBLE) || ' ' || (round(y, 2) + CAST(0 AS DOUBLE)), ';' ORDER BY seq_w) AS polyline, count(*) AS points FROM (
  SELECT building_id, walk_id, snippet, CAST(seq_w AS DOUBLE) AS seq_w, x, y, src, dst FROM (SELECT *, min(seq_w) OVER p AS a, max(seq_w) OVER p AS b FROM calibrated WINDOW p AS (PARTITION BY walk_id, snippet)) WHERE seq_w = a OR seq_w = b
  UNION ALL SELECT building_id, walk_id, snippet, seq_w - CAST(0.5 AS DOUBLE), x0, y0, NULL, NULL FROM (SELECT *, {deg('h - lag(h) OVER (PARTITION BY walk_id, snippet ORDER BY seq_w)')} AS t FROM ({_TURNS})) WHERE least(t, 360 - t) >= 30) GROUP BY ALL""")
def _(spark, sf):
    lines = mapgen.vectorize(calibrated(spark, sf))
    show = F.array_join(F.transform("polyline", lambda p: F.concat_ws(" ", rounded(p["x"], 2).cast("string"), rounded(p["y"], 2).cast("string"))), ";")
    return lines.select("building_id", "walk_id", "snippet", "src", "dst", show.alias("polyline"), F.size("polyline").cast("long").alias("points"))


@query("path_width", f"SELECT building_id, node_id, {r6('4 * coalesce(stddev_samp(x_dr * cos(radians(d_in)) - y_dr * sin(radians(d_in))), 0)', 3)} AS width, count(*) AS n FROM noded GROUP BY ALL")
def _(spark, sf):
    return mapgen.path_width(noded(spark, sf)).select("building_id", "node_id", rounded("width", 3).alias("width"), "n")


@query("open_area_flag", f"""SELECT building_id, count(*) AS cells, {r6('avg(CASE WHEN r < CAST(0.5 AS DOUBLE) THEN CAST(1 AS DOUBLE) ELSE CAST(0 AS DOUBLE) END)')} AS open_share FROM (
  SELECT building_id, floor(x1 / 10) AS ix, floor(y1 / 10) AS iy, count(*) AS n, sqrt(pow(avg(sin(2 * atan2(x1 - x0, y1 - y0))), 2) + pow(avg(cos(2 * atan2(x1 - x0, y1 - y0))), 2)) AS r FROM moves GROUP BY ALL) WHERE n >= 4 GROUP BY building_id""")
def _(spark, sf):
    return mapgen.open_area_flag(calibrated(spark, sf), cell=10.0).select("building_id", "cells", rounded("open_share").alias("open_share"))


# --- locating -------------------------------------------------------------------------------------------


@query("radio_map", f"SELECT walk_id, t, scan_id, {r6('coalesce(bx + f * (ax - bx), bx, ax)', 3)} AS x, {r6('coalesce(b_y + f * (a_y - b_y), b_y, a_y)', 3)} AS y FROM (SELECT *, CASE WHEN at_ - bt > 0 THEN (t - bt) / CAST(at_ - bt AS DOUBLE) ELSE 0 END AS f FROM ("
  "SELECT s.walk_id, epoch_us(s.ts) + 500000 AS t, s.scan_id, b.t AS bt, b.x AS bx, b.y AS b_y, a.t AS at_, a.x AS ax, a.y AS a_y FROM scans s ASOF LEFT JOIN (SELECT walk_id, t, min(x) AS x, min(y) AS y FROM cal_points GROUP BY ALL) b ON b.walk_id = s.walk_id AND b.t <= epoch_us(s.ts) + 500000 "
  "ASOF LEFT JOIN (SELECT walk_id, t, min(x) AS x, min(y) AS y FROM cal_points GROUP BY ALL) a ON a.walk_id = s.walk_id AND a.t >= epoch_us(s.ts) + 500000))".replace("cal_points", "(SELECT walk_id, epoch_us(ts) AS t, x, y FROM calibrated)"))
def _(spark, sf):
    points = calibrated(spark, sf).groupBy("walk_id", F.unix_micros("ts").alias("t")).agg(F.min("x").alias("x"), F.min("y").alias("y"))
    q = scans(spark, sf).select("walk_id", (F.unix_micros("ts") + 500_000).alias("t"), "scan_id")
    return locate.radio_map(q, points).select("walk_id", "t", "scan_id", rounded("x", 3).alias("x"), rounded("y", 3).alias("y"))


@query("locate_landmark", f"""SELECT walk_id, seq_w, {r6('nx + x_dr - mx', 3)} AS x, {r6('ny + y_dr - my', 3)} AS y, CAST(seq_w - ms AS INTEGER) AS since FROM (
  SELECT t.*, last_value(CASE WHEN c.x IS NOT NULL THEN c.x END IGNORE NULLS) OVER w AS nx, last_value(CASE WHEN c.x IS NOT NULL THEN c.y END IGNORE NULLS) OVER w AS ny,
    last_value(CASE WHEN c.x IS NOT NULL THEN t.x_dr END IGNORE NULLS) OVER w AS mx, last_value(CASE WHEN c.x IS NOT NULL THEN t.y_dr END IGNORE NULLS) OVER w AS my, last_value(CASE WHEN c.x IS NOT NULL THEN t.seq_w END IGNORE NULLS) OVER w AS ms
  FROM track t LEFT JOIN node_coords c ON c.building_id = t.building_id AND c.node_id = t.node_id WINDOW w AS (PARTITION BY t.walk_id ORDER BY t.seq_w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW))""")
def _(spark, sf):
    own = noded(spark, sf)
    return locate.locate_by_landmark(marked_track(spark, sf, own), node_coords(own)).select("walk_id", "seq_w", rounded("x", 3).alias("x"), rounded("y", 3).alias("y"), "since")


def _fp_sets(spark: SparkSession, sf: str) -> tuple[DataFrame, DataFrame]:
    fp = fingerprint_sightings(spark, sf)
    heard = F.transform_values("neigh", lambda k, v: F.greatest(F.lit(-99.0), F.lit(-70.0) + v))
    even = (F.col("sighting_id") % 2) == 0
    radio = fp.where(even).select("building_id", F.col("sighting_id").alias("point_id"), "x", "y", heard.alias("readings"))
    return fp.where(~even).select("building_id", F.col("sighting_id").alias("probe_id"), heard.alias("readings")), radio


def _fp_sql(k: int) -> str:
    v = "greatest(CAST(-99 AS DOUBLE), CAST(-70 AS DOUBLE) + v) + 100"
    return f"""SELECT probe_id, {r6('avg(x)', 4)} AS x, {r6('avg(y)', 4)} AS y FROM (SELECT *, row_number() OVER (PARTITION BY probe_id ORDER BY round(d2, 6), point_id) AS rank FROM (
      SELECT p.fp_id AS probe_id, q.fp_id AS point_id, any_value(q.x) AS x, any_value(q.y) AS y, any_value(pn.n) + any_value(qn.n) - 2 * sum(p.v * q.v) AS d2
      FROM (SELECT fp_id, dim, {v} AS v FROM fp_neigh WHERE fp_id % 2 = 1) p JOIN (SELECT fp_id, dim, x, y, {v} AS v FROM fp_neigh WHERE fp_id % 2 = 0) q ON q.dim = p.dim
      JOIN (SELECT fp_id, sum(pow({v}, 2)) AS n FROM fp_neigh GROUP BY ALL) pn ON pn.fp_id = p.fp_id JOIN (SELECT fp_id, sum(pow({v}, 2)) AS n FROM fp_neigh GROUP BY ALL) qn ON qn.fp_id = q.fp_id GROUP BY ALL)) WHERE rank <= {k} GROUP BY probe_id"""


for _k in (1, 3):

    def _nearest(spark, sf, k=_k):
        probes, radio = _fp_sets(spark, sf)
        return locate.locate_by_fingerprint(probes, radio, k).select("probe_id", rounded("x", 4).alias("x"), rounded("y", 4).alias("y"))

    query(f"locate_fingerprint_k{_k}", _fp_sql(_k))(_nearest)


# --- measures -------------------------------------------------------------------------------------------


@query("deviation_cdf", "SELECT deviation, CAST(sum(n) OVER (ORDER BY deviation) AS DOUBLE) / sum(n) OVER () AS share FROM (SELECT round(deviation, 1) + CAST(0 AS DOUBLE) AS deviation, count(*) AS n FROM (SELECT sqrt(pow(x_dr - avg(x_dr) OVER (PARTITION BY building_id, node_id), 2) + pow(y_dr - avg(y_dr) OVER (PARTITION BY building_id, node_id), 2)) AS deviation FROM noded) GROUP BY 1)")
def _(spark, sf):
    dev = metrics.landmark_deviation(noded(spark, sf), ("building_id", "node_id"), "x_dr", "y_dr")
    return metrics.cdf(dev.select(rounded("deviation", 1).alias("deviation")), "deviation")


@query("center_offset", f"SELECT a.node_id, a.s AS setting_a, b.s AS setting_b, {r6('sqrt(pow(a.x - b.x, 2) + pow(a.y - b.y, 2))', 3)} AS offset_m FROM (SELECT node_id, walk_id % 3 AS s, avg(x_dr) AS x, avg(y_dr) AS y FROM noded GROUP BY ALL) a JOIN (SELECT node_id, walk_id % 3 AS s, avg(x_dr) AS x, avg(y_dr) AS y FROM noded GROUP BY ALL) b ON a.node_id = b.node_id AND a.s < b.s")
def _(spark, sf):
    own = noded(spark, sf).withColumn("setting", F.col("walk_id") % 3)
    return metrics.center_offset(own, "setting", x="x_dr", y="y_dr").select("node_id", "setting_a", "setting_b", rounded("offset", 3).alias("offset_m"))


@query("center_offset_cdf", "SELECT offset_m, CAST(sum(n) OVER (ORDER BY offset_m) AS DOUBLE) / sum(n) OVER () AS share FROM (SELECT round(o, 1) + CAST(0 AS DOUBLE) AS offset_m, count(*) AS n FROM (SELECT sqrt(pow(a.x - b.x, 2) + pow(a.y - b.y, 2)) AS o FROM (SELECT node_id, walk_id % 3 AS s, avg(x_dr) AS x, avg(y_dr) AS y FROM noded GROUP BY ALL) a JOIN (SELECT node_id, walk_id % 3 AS s, avg(x_dr) AS x, avg(y_dr) AS y FROM noded GROUP BY ALL) b ON a.node_id = b.node_id AND a.s < b.s) GROUP BY 1)")
def _(spark, sf):
    own = noded(spark, sf).withColumn("setting", F.col("walk_id") % 3)
    return metrics.cdf(metrics.center_offset(own, "setting", x="x_dr", y="y_dr").select(rounded("offset", 1).alias("offset_m")), "offset_m")


_GDM = "SELECT a.node_id AS a, b.node_id AS b, abs(sqrt(pow(s.x - t.x, 2) + pow(s.y - t.y, 2)) - sqrt(pow(a.x - b.x, 2) + pow(a.y - b.y, 2))) AS gdm FROM spring_nodes a JOIN spring_nodes b ON a.building_id = b.building_id AND a.node_id < b.node_id JOIN start_positions s ON s.node_id = a.node_id JOIN start_positions t ON t.node_id = b.node_id"


@query("gdm", f"SELECT a, b, {r6('gdm', 4)} AS gdm FROM ({_GDM})")
def _(spark, sf):
    return metrics.gdm(start_positions(spark, sf), truth(spark, sf), "node_id").select("a", "b", rounded("gdm", 4).alias("gdm"))


@query("gdm_percentiles", f"SELECT {r6('quantile_cont(gdm, 0.5)', 3)} AS p50, {r6('quantile_cont(gdm, 0.9)', 3)} AS p90, {r6('max(gdm)', 3)} AS max, count(*) AS n FROM ({_GDM})")
def _(spark, sf):
    p = metrics.percentiles(metrics.gdm(start_positions(spark, sf), truth(spark, sf), "node_id"), "gdm")
    return p.select(rounded("p50", 3).alias("p50"), rounded("p90", 3).alias("p90"), rounded("max", 3).alias("max"), "n")


def _sdm_sql(align: str) -> str:
    where = "" if align == "centroid" else f"WHERE s.node_id = {align}"
    at = lambda c: f"CASE WHEN s <= l1 THEN p{c} + coalesce(s / nullif(l1, 0), 0) * (m{c} - p{c}) ELSE m{c} + coalesce((s - l1) / nullif(l2, 0), 0) * (q{c} - m{c}) END + s{c} - (pt{c} + i / CAST(9 AS DOUBLE) * (qt{c} - pt{c}))"
    return f"""SELECT building_id, a, b, CAST(i AS INTEGER) AS i, {r6(f"sqrt(pow({at('x')}, 2) + pow({at('y')}, 2))", 4)} AS sdm FROM (SELECT *, i * (l1 + l2) / CAST(9 AS DOUBLE) AS s FROM (
      SELECT *, sqrt(pow(mx - px, 2) + pow(my - py, 2)) AS l1, sqrt(pow(qx - mx, 2) + pow(qy - my, 2)) AS l2 FROM (
      SELECT p.building_id, p.node_id AS a, q.node_id AS b, p.x AS px, p.y AS py, q.x AS qx, q.y AS qy, (p.x + q.x) / 2 + 3 AS mx, (p.y + q.y) / 2 - 2 AS my, pt.x AS ptx, pt.y AS pty, qt.x AS qtx, qt.y AS qty, sh.sx, sh.sy FROM start_positions p JOIN start_positions q ON q.building_id = p.building_id AND q.node_id = p.node_id + 1
        JOIN spring_nodes pt ON pt.node_id = p.node_id JOIN spring_nodes qt ON qt.node_id = q.node_id JOIN (SELECT s.building_id, avg(n.x - s.x) AS sx, avg(n.y - s.y) AS sy FROM start_positions s JOIN spring_nodes n ON n.node_id = s.node_id {where} GROUP BY s.building_id) sh ON sh.building_id = p.building_id)), range(0, 10) t(i))"""


def _lines(nodes: DataFrame, bend: bool) -> DataFrame:
    """A path from each node to the one of the next number, with a bend in its middle if asked for."""
    a, b = nodes.alias("a"), nodes.alias("b")
    ends = a.join(b, (F.col("a.building_id") == F.col("b.building_id")) & (F.col("b.node_id") == F.col("a.node_id") + 1))
    middle = F.array(F.struct(((F.col("a.x") + F.col("b.x")) / 2 + 3).alias("x"), ((F.col("a.y") + F.col("b.y")) / 2 - 2).alias("y")))
    end = lambda s: F.array(F.struct(F.col(f"{s}.x").alias("x"), F.col(f"{s}.y").alias("y")))
    return ends.select("a.building_id", F.col("a.node_id").alias("a"), F.col("b.node_id").alias("b"), F.concat(end("a"), *([middle] if bend else []), end("b")).alias("polyline"))


for _name, _align in (("centroid", "centroid"), ("anchor", 0)):

    def _sdm(spark, sf, align=_align):
        nodes, placed = truth(spark, sf), start_positions(spark, sf)
        shift = metrics.alignment(placed, nodes, align, "node_id")
        return metrics.sdm(_lines(placed, True), _lines(nodes, False), shift).select("building_id", "a", "b", "i", rounded("sdm", 4).alias("sdm"))

    query(f"sdm_{_name}", _sdm_sql(str(_align)))(_sdm)


@query("ger_vectors", f"SELECT p.building_id, {r6('sqrt(avg((pow((a.x - b.x) - dx, 2) + pow((a.y - b.y) - dy, 2)) / (dx * dx + dy * dy)))', 4)} AS ger, count(*) AS pairs FROM (SELECT an.building_id, an.x - bn.x AS dx, an.y - bn.y AS dy, an.node_id AS i, bn.node_id AS j FROM spring_nodes an JOIN spring_nodes bn ON an.building_id = bn.building_id AND an.node_id < bn.node_id) p JOIN start_positions a ON a.node_id = p.i JOIN start_positions b ON b.node_id = p.j WHERE dx * dx + dy * dy > 0 GROUP BY p.building_id")
def _(spark, sf):
    return metrics.ger(start_positions(spark, sf), truth(spark, sf), "vector").select("building_id", rounded("ger", 4).alias("ger"), "pairs")


@query("measurements_needed", "SELECT building_id, count(*) AS nodes, count(*) AS vectors, 3 * count(*) - 6 AS distances FROM spring_nodes GROUP BY building_id")
def _(spark, sf):
    n = truth(spark, sf).groupBy("building_id").agg(F.count(F.lit(1)).alias("nodes"))
    return n.select("building_id", "nodes", *graph.measurements_needed("nodes"))


@query("coverage", f"SELECT building_id, count(*) AS walks, CAST(sum(bursts) AS BIGINT) AS bursts, CAST(sum(steps) AS BIGINT) AS steps, {r6('sum(minutes)', 3)} AS minutes FROM (SELECT building_id, walk_id, count(*) AS bursts, sum(n_steps) AS steps, (epoch_us(max(ts)) - epoch_us(min(ts))) / CAST(60000000 AS DOUBLE) AS minutes FROM steps GROUP BY ALL) GROUP BY building_id")
def _(spark, sf):
    return metrics.coverage(steps(spark, sf)).select("building_id", "walks", "bursts", "steps", rounded("minutes", 3).alias("minutes"))


@query("landmarks_per_emitter", "SELECT building_id, emitter, count(DISTINCT node_id) AS nodes FROM noded GROUP BY ALL")
def _(spark, sf):
    return metrics.landmarks_per_emitter(noded(spark, sf).select("building_id", "emitter", "node_id").distinct())


@query("upload_volume")
def _(spark, sf):
    return metrics.upload_volume(sightings(spark, sf), steps(spark, sf))


@query("relocation_epochs", """WITH e AS (SELECT DISTINCT building_id, emitter, epoch_us(peak_ts) // 604800000000 AS epoch FROM sightings), p AS (SELECT building_id, emitter, epoch_us(peak_ts) // 604800000000 AS epoch, list(DISTINCT nb) AS ks FROM neighbours GROUP BY ALL),
k AS (SELECT *, last_value(ks IGNORE NULLS) OVER (PARTITION BY building_id, emitter ORDER BY epoch ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM e LEFT JOIN p USING (building_id, emitter, epoch)),
v AS (SELECT building_id, emitter, epoch, CAST(sum(CASE WHEN ks IS NOT NULL AND before IS NOT NULL AND len(list_intersect(ks, before)) / CAST(len(list_distinct(list_concat(ks, before))) AS DOUBLE) < CAST(0.6 AS DOUBLE) THEN 1 ELSE 0 END) OVER (PARTITION BY building_id, emitter ORDER BY epoch) AS BIGINT) AS version FROM k)
SELECT s.building_id, s.emitter, s.sighting_id, v.version FROM sightings s JOIN v ON v.building_id = s.building_id AND v.emitter = s.emitter AND v.epoch = epoch_us(s.peak_ts) // 604800000000""")
def _(spark, sf):
    return registry.epoch_versions(sightings(spark, sf), 604_800, 0.6).select("building_id", "emitter", "sighting_id", "version")


def built(spark: SparkSession, sf: str) -> mapping.Built:
    """The whole chain on the events: enrolment, versions, clusters, springs, calibration, raster, radio map."""
    return mapping.build_map(scans(spark, sf), steps(spark, sf), mapping.MapConfig(min_age_s=3600, cell=2.0, half_width=2.0, radius=2))


@query("map_of_events")
def _(spark, sf):
    """Readings and steps to the pathway raster."""
    return built(spark, sf).raster


@query("map_snippets")
def _(spark, sf):
    """Calibrated snippets between real nodes."""
    return built(spark, sf).calibrated.select("building_id", "walk_id", "snippet", "seq_w", "src", "dst", "x", "y")


@query("map_radio")
def _(spark, sf):
    """The radio map of the real nodes' calibrated walks."""
    return built(spark, sf).radio


@query("map_located")
def _(spark, sf):
    """Positions by the last real landmark and the displacement since."""
    b = built(spark, sf)
    marks = b.sightings.join(b.track.select("walk_id", "scan_id", "seq_w"), ["walk_id", "scan_id"]).groupBy("walk_id", "seq_w").agg(F.min("node_id").alias("node_id"))
    return locate.locate_by_landmark(b.track.join(marks, ["walk_id", "seq_w"], "left"), b.coords).where(F.col("x").isNotNull()).select("building_id", "walk_id", "seq_w", "x", "y", "since")


@query("loc_error", f"SELECT probe_id, {r6('sqrt(pow(e.x - t.x, 2) + pow(e.y - t.y, 2))', 1)} AS error FROM ({_fp_sql(1)}) e JOIN fp t ON t.fp_id = e.probe_id")
def _(spark, sf):
    probes, radio = _fp_sets(spark, sf)
    real = fingerprint_sightings(spark, sf).select(F.col("sighting_id").alias("probe_id"), F.col("x").alias("true_x"), F.col("y").alias("true_y"))
    found = locate.locate_by_fingerprint(probes, radio).withColumns({c: rounded(c, 4) for c in ("x", "y")})  # places are rounded as locate_fingerprint_k1 returns them
    return metrics.loc_error(found.join(real, "probe_id")).select("probe_id", rounded("error", 1).alias("error"))

