"""The experiment workloads on the given tables.

The world's buildings grow with the supplier table and every experiment reads all of them; figures are pooled over
buildings. Variants of an experiment run side by side as buildings of one plan. Results are rows of (param, metric,
value). Accuracy claims come from the world with ground truth; ``events`` carries operators only.

Truth enters only where it is measured against: nodes are placed and tracks calibrated without it, only the largest
connected part of a building counts, and a map's anchors are where its calibrated walks are at the times their walkers
passed them. Variants of one experiment are scored on the anchors and sample points that all of them have.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pathgrid import cluster, locate, mapgen, mapping, metrics, motion, signal, views, walks, world
from pathgrid.embed import core, graph, solve
from pathgrid.plans import query
from pathgrid.runtime import checkpointed, table

VARIANTS = 100  # building ids of variants: building * VARIANTS + variant
CFG = mapping.MapConfig(min_age_s=0, relocation=False, functional=False, tol=1e-9)


@dataclass
class Survey:
    """What one pass over steps and sightings gives."""

    sightings: DataFrame
    coords: DataFrame
    calibrated: DataFrame
    anchors: DataFrame
    samples: DataFrame
    parts: DataFrame


def tables(spark: SparkSession, sf: str) -> dict[str, DataFrame]:
    return {t: table(spark, sf, t) for t in ("nation", "customer", "supplier", "orders", "lineitem")}


def aps(spark: SparkSession, sf: str) -> DataFrame:
    return world.emitters(table(spark, sf, "supplier"))


def rounds(spark: SparkSession, sf: str, noise: float = 1.0, side_m: float = 0.0, mode: str = "walk") -> DataFrame:
    """Records of all complete rounds of all buildings; ``round`` numbers them within a building."""
    s = world.walk_steps(world.rounds(table(spark, sf, "supplier")), noise, side_m, mode)
    return s.withColumn("round", (F.col("walk_id") % world.ROUNDS).cast("int"))


def crowd(spark: SparkSession, sf: str, noise: float = 1.0) -> DataFrame:
    """Records of all partial walks of at least two moves (orders)."""
    t = tables(spark, sf)
    return world.walk_steps(world.legs(t["orders"], t["lineitem"], t["customer"], t["supplier"]).where("n_legs >= 2"), noise).withColumn("walk_id", F.col("walk_id") + F.lit(1_000_000_000)).withColumn("scan_id", F.col("walk_id") * 1000 + F.col("seq_w"))


def sightings_of(steps: DataFrame, sweeps: DataFrame, cfg: signal.DetectionConfig = signal.DetectionConfig()) -> DataFrame:
    """Sightings with the record they were made at, from readings as rows; the id is that of the sweep and the emitter.

    ``walks.sightings`` finds the same without these rows.
    """
    found = signal.detect_sightings(sweeps, steps, cfg, half_window=1, key="emitter")
    at = steps.select("scan_id", "user_id", "device", "placement", "seq_w", "true_x", "true_y", "ts")
    number = F.regexp_extract("emitter", "[0-9]+", 0).cast("long") * 2 + F.col("emitter").endswith("above").cast("long")
    return found.join(at.withColumnRenamed("ts", "walk_ts"), "scan_id").withColumn("sighting_id", F.col("scan_id") * 64 + number)


def whole_walks(steps: DataFrame) -> DataFrame:
    """The same records with those of a walk together, where joins or unions may have parted them."""
    return steps.repartition("walk_id").sortWithinPartitions("walk_id", "seq_w")


def base(spark: SparkSession, sf: str, steps: DataFrame, sensitivity_dbm: float | tuple[float, ...] | None = None) -> tuple[DataFrame, DataFrame]:
    """Steps and sightings. Sightings are kept; steps, many times the table they come from, are made again where they are
    read, and their readings never become rows."""
    return steps, checkpointed(walks.sightings(steps, aps(spark, sf), sensitivity_dbm))


def variants(df: DataFrame, members: DataFrame) -> DataFrame:
    """The rows once for each variant their walk is a member of (walk_id, variant), as a building of its own."""
    return numbered(df.join(members, "walk_id"))


def numbered(df: DataFrame) -> DataFrame:
    """Rows of variants (a column says which) with building, walk and other ids of their variant."""
    out = df
    for c in ("building_id", "walk_id", "scan_id", "sighting_id"):
        if c in df.columns:
            out = out.withColumn(c, F.col(c) * VARIANTS + F.col("variant"))
    return out.drop("variant")


def members_where(steps: DataFrame, cases: dict[int, F.Column]) -> DataFrame:
    """walk_id, variant: the walks of which each condition holds."""
    walks = steps.groupBy("walk_id", "building_id").agg(*[F.first(c).alias(c) for c in steps.columns if c in ("round", "user_id", "device", "part")], F.count(F.lit(1)).alias("records"))
    each = F.explode(F.filter(F.array(*[F.when(c, F.lit(v)) for v, c in cases.items()]), lambda v: v.isNotNull()))
    return walks.select("walk_id", each.alias("variant"))


def passages(calibrated: DataFrame, samples: int = 10) -> tuple[DataFrame, DataFrame]:
    """Where the calibrated walks are when their walker passes an anchor (building_id, anchor_id, x, y), and when
    they have walked each even share of a corridor (building_id, a, b, i, x, y)."""
    w = Window.partitionBy("walk_id", "snippet").orderBy("seq_w")
    cell = F.lit(world.CELL_M)
    before = calibrated.select("building_id", "leg", "a", "b", "leg_m", "x", "y", *[F.lag(c).over(w).alias(f"p_{c}") for c in ("leg", "a", "b", "leg_m", "x", "y", "seq_w")], "seq_w")
    pairs = before.where((F.col("seq_w") == F.col("p_seq_w") + 1) & F.col("leg").isin(F.col("p_leg"), F.col("p_leg") + 1))
    crossing = F.col("leg") != F.col("p_leg")
    gap = F.when(crossing, cell - F.col("p_leg_m") + F.col("leg_m")).otherwise(F.col("leg_m") - F.col("p_leg_m"))
    here = lambda f: ((F.col("p_x") + f * (F.col("x") - F.col("p_x"))).alias("x"), (F.col("p_y") + f * (F.col("y") - F.col("p_y"))).alias("y"))
    at = pairs.withColumn("gap", gap).where("gap > 0")
    anchors = at.where(crossing).select("building_id", F.col("a").cast("long").alias("anchor_id"), *here((cell - F.col("p_leg_m")) / F.col("gap")))
    point = lambda i: (i + 0.5) / samples * cell
    every = F.sequence(F.lit(0), F.lit(samples - 1))
    late = F.filter(every, lambda i: (point(i) < F.col("leg_m")) & (crossing | (point(i) >= F.col("p_leg_m"))))
    early = F.when(crossing, F.filter(every, lambda i: point(i) >= F.col("p_leg_m"))).otherwise(F.expr("CAST(array() AS array<int>)"))
    f_late = lambda i: F.when(crossing, cell - F.col("p_leg_m") + point(i)).otherwise(point(i) - F.col("p_leg_m")) / F.col("gap")
    f_early = lambda i: (point(i) - F.col("p_leg_m")) / F.col("gap")
    one = F.transform(late, lambda i: F.struct(F.col("a"), F.col("b"), i.alias("i"), f_late(i).alias("f")))
    two = F.transform(early, lambda i: F.struct(F.col("p_a").alias("a"), F.col("p_b").alias("b"), i.alias("i"), f_early(i).alias("f")))
    found = at.select("building_id", "p_x", "x", "p_y", "y", F.explode(F.concat(one, two)).alias("s"))
    back = F.col("s.a") > F.col("s.b")
    points = found.select("building_id", F.least("s.a", "s.b").cast("long").alias("a"), F.greatest("s.a", "s.b").cast("long").alias("b"), F.when(back, samples - 1 - F.col("s.i")).otherwise(F.col("s.i")).alias("i"), *here(F.col("s.f")))
    return anchors, points


def survey(steps: DataFrame, found: DataFrame, cfg: mapping.MapConfig = CFG, model: DataFrame | None = None, factor: int = 1) -> Survey:
    """Identification, placement and calibration for every building of the input, without any truth.

    ``found`` may hold variants (see ``variants``; ``factor`` is then ``VARIANTS``): the steps are those of all of them, and
    are walked once, not once for each variant, and the neighbours of their sightings, one copy for each variant, are not kept.
    """
    slim = ("building_id", "walk_id", "scan_id", "seq_w", "user_id") if factor > 1 else None
    own = checkpointed(mapping.identify_nodes(found, cfg, keep=slim))
    walk, mode = F.expr(f"walk_id div {factor}"), cfg.stride
    at_walk = own.withColumn("walk_id", walk)

    def reached(*columns: str) -> DataFrame:
        at = walks.positions(steps, at_walk, model, mode).select(F.col("walk_id").alias("__w"), F.col("seq_w").alias("__s"), *columns)
        return own.select("building_id", "walk_id", "scan_id", "seq_w", "node_id", "user_id").join(at, (walk == F.col("__w")) & (F.col("seq_w") == F.col("__s"))).drop("__w", "__s")

    if mode == "normalised":
        mode = "count"
        theta = mapping.factors_of(reached(F.col("n_sum").alias("__n")))
        mode, model = "users", checkpointed(theta.select("user_id", (F.col("theta") * motion.DEMOGRAPHIC_STRIDE).alias("stride_m")))
    nodes = checkpointed(mapping.place(own, reached("x_dr", "y_dr").select("walk_id", "scan_id", "seq_w", "x_dr", "y_dr").distinct(), cfg))
    coords = checkpointed(mapping.largest_part(nodes))
    marks = checkpointed(own.join(coords.select("building_id", "node_id", "x", "y"), ["building_id", "node_id"]).select("walk_id", "seq_w", "node_id", "x", "y"))
    passed = checkpointed(walks.passages(steps, marks, model, mode, factor, cfg.calibration))
    anchors = passed.where("b < 0").select("building_id", F.col("a").alias("anchor_id"), "x", "y")
    points = passed.where("b >= 0").select("building_id", "a", "b", "i", "x", "y")
    return Survey(own, coords, walks.calibrated(steps, marks, model, mode, factor, cfg.calibration), anchors, points, nodes)


def trained(steps: DataFrame) -> DataFrame:
    """The stride model of each user, fitted on known strides."""
    return checkpointed(motion.fit_stride(world.stride_training(steps), ("user_id",)))


def rows(df: DataFrame, param: F.Column, values: dict[str, str]) -> DataFrame:
    """Measures as (param, metric, value) rows."""
    pairs = F.explode(F.array(*[F.struct(F.lit(k).alias("metric"), F.col(c).cast("double").alias("value")) for k, c in values.items()]))
    return df.select(param.cast("string").alias("param"), pairs.alias("m")).select("param", "m.metric", "m.value")


def real_anchors(spark: SparkSession, sf: str, buildings: DataFrame) -> DataFrame:
    """The 25 true anchors of each building."""
    truth = world.anchors(table(spark, sf, "nation")).drop("building_id")
    return buildings.select("building_id").distinct().crossJoin(F.broadcast(truth))


def shared(df: DataFrame, keys: tuple[str, ...], n: int) -> DataFrame:
    """Rows whose keys all n variants of the building have."""
    known = df.withColumn("__base", F.expr(f"building_id div {VARIANTS}"))
    all_ = known.groupBy("__base", *keys).agg(F.countDistinct("building_id").alias("__n")).where(F.col("__n") == n)
    return known.join(all_.drop("__n"), ["__base", *keys], "left_semi").drop("__base")


def accuracy(spark: SparkSession, sf: str, s: Survey, names: dict[int, str], align: str | int = "centroid", common: bool = True) -> DataFrame:
    """Discrepancies of anchors and corridors of each variant, and how much of the map there is.

    Variants are scored on the anchors and points all of them have, or (not ``common``) each on its own.
    """
    of = F.col("building_id") % VARIANTS
    label = F.element_at(F.create_map(*[x for k, v in names.items() for x in (F.lit(k), F.lit(v))]), F.col("variant").cast("int"))
    anchors, points = (checkpointed(shared(s.anchors, ("anchor_id",), len(names))), shared(s.samples, ("a", "b", "i"), len(names))) if common else (s.anchors, s.samples)
    real = real_anchors(spark, sf, anchors)
    shift = checkpointed(metrics.alignment(anchors, real, align))
    gdm = metrics.gdm(anchors, real).withColumn("variant", of)
    sdm = metrics.sdm_points(points, F.broadcast(world.true_samples(table(spark, sf, "nation"))), shift).withColumn("variant", of)
    g, d = metrics.percentiles(gdm, "gdm", ("variant",)), metrics.percentiles(sdm, "sdm", ("variant",))
    size = lambda df, name: df.groupBy("building_id").agg(F.count(F.lit(1)).alias("n")).withColumn("variant", of).groupBy("variant").agg(F.avg("n").alias(name), F.count(F.lit(1)).alias("buildings"))
    share = s.parts.groupBy("building_id").agg(F.count(F.lit(1)).alias("all")).join(s.coords.groupBy("building_id").agg(F.count(F.lit(1)).alias("main")), "building_id").withColumn("variant", of).groupBy("variant").agg((F.sum("main") / F.sum("all")).alias("share"))
    out = rows(g, label, {"gdm_p50": "p50", "gdm_p90": "p90", "gdm_max": "max"}).union(rows(d, label, {"sdm_p50": "p50", "sdm_p90": "p90", "sdm_max": "max"}))
    out = out.union(rows(size(s.coords, "nodes"), label, {"nodes": "nodes", "buildings": "buildings"})).union(rows(size(s.anchors, "anchors"), label, {"anchors": "anchors"}))
    return out.union(rows(size(anchors, "n"), label, {"common_anchors": "n"})).union(rows(share, label, {"nodes_in_largest_part": "share"}))


def compare(spark: SparkSession, sf: str, steps: DataFrame, found: DataFrame, cases: dict[int, tuple[str, F.Column]], model: DataFrame | None = None) -> DataFrame:
    """Accuracy of maps from different walks of the same surveys."""
    members = checkpointed(members_where(steps, {k: c for k, (_, c) in cases.items()}))
    return accuracy(spark, sf, survey(steps, variants(found, members), CFG, model if model is not None else trained(steps), VARIANTS), {k: n for k, (n, _) in cases.items()})


# --- harness --------------------------------------------------------------------------------------------


def one_minute_snippets(steps: DataFrame, seconds: int = 60) -> DataFrame:
    """Walks cut every minute: adds ``part`` and numbers (walk, part) anew, sweeps included."""
    first = F.min(F.unix_micros("ts")).over(Window.partitionBy("walk_id"))
    part = F.floor((F.unix_micros("ts") - first) / (seconds * 1_000_000))
    cut = steps.withColumn("part", part).withColumn("walk_id", F.lit(100_000_000) + F.col("walk_id") * 100 + F.col("part"))
    return cut.withColumn("scan_id", F.col("walk_id") * 1000 + F.col("seq_w"))


def draw(steps: DataFrame, amounts: dict[int, int], first_seed: int = 0) -> DataFrame:
    """walk_id, variant: for each variant so many walks of each building, a repeatable draw (least hashes)."""
    walks = steps.select("building_id", "walk_id").distinct().withColumn("variant", F.explode(F.array(*[F.lit(v) for v in amounts])))
    place = F.row_number().over(Window.partitionBy("building_id", "variant").orderBy(F.xxhash64("walk_id", F.col("variant") + first_seed), "walk_id"))
    most = F.element_at(F.create_map(*[F.lit(x) for kv in amounts.items() for x in kv]), F.col("variant"))
    return walks.withColumn("__k", place).where(F.col("__k") <= most).select("walk_id", "variant")


def complete_rounds(steps: DataFrame) -> DataFrame:
    """Adds ``whole_rounds``: how often each walk has covered every corridor that any walk of its building covers."""
    seg = steps.select("building_id", "walk_id", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), "leg").distinct()
    n = seg.select("building_id", "a", "b").distinct().groupBy("building_id").agg(F.count(F.lit(1)).alias("all"))
    visits = seg.groupBy("building_id", "walk_id", "a", "b").agg(F.count(F.lit(1)).alias("v"))
    per = visits.groupBy("building_id", "walk_id").agg(F.count(F.lit(1)).alias("covered"), F.min("v").alias("least")).join(n, "building_id")
    whole = per.select("walk_id", F.when(F.col("covered") == F.col("all"), F.col("least")).otherwise(0).alias("whole_rounds"))
    return steps.join(whole, "walk_id")


def first_minutes(steps: DataFrame, minutes: float) -> DataFrame:
    """Whole walks of each building, in the order of a hash, until so many minutes have been walked."""
    per = steps.groupBy("building_id", "walk_id").agg((F.count(F.lit(1)) * world.SCAN_S / 60).alias("__m"))
    total = per.withColumn("__t", F.sum("__m").over(Window.partitionBy("building_id").orderBy(F.xxhash64("walk_id"), "walk_id")))
    return steps.join(total.where(F.col("__t") <= minutes).select("walk_id"), "walk_id", "left_semi")


def blank_emitters(found: DataFrame, shares: dict[int, float]) -> DataFrame:
    """Sightings once for each variant that keeps their emitter, without the neighbours it does not keep.

    A share of the emitters of each building stays, by a hash rank: a row of the rank table is one of its tens of emitters.
    """
    known = found.select("building_id", "emitter").union(found.select("building_id", F.explode(F.map_keys("neigh")))).distinct()
    rank = F.percent_rank().over(Window.partitionBy("building_id").orderBy(F.xxhash64("building_id", "emitter"), "emitter"))
    cases = F.array(*[F.struct(F.lit(v).alias("variant"), F.lit(float(s)).alias("share")) for v, s in shares.items()])
    kept = known.withColumn("__r", rank).withColumn("c", F.explode(cases)).where(F.col("__r") <= F.col("c.share"))
    sets = kept.groupBy("building_id", F.col("c.variant").alias("variant")).agg(F.collect_set("emitter").alias("kept"))
    each = found.join(sets, "building_id").where(F.array_contains("kept", F.col("emitter")))
    return each.withColumn("neigh", F.map_filter("neigh", lambda k, _: F.array_contains("kept", k))).drop("kept")


# --- workloads ------------------------------------------------------------------------------------------


@query("exp_rss_curves", "SELECT hour(ts) AS hour, walk_id % 3 AS phone, count(*) AS readings, CAST(sum(num) AS BIGINT) AS smoothed, CAST(sum(rss_c) AS BIGINT) AS raw, max(rss_c) AS top_c FROM smoothed GROUP BY ALL")
def _(spark, sf):
    """Raw and smoothed curves by time of day and phone, summed up."""
    s = signal.smooth(views.scans(table(spark, sf, "events")))
    return s.groupBy(F.hour("ts").cast("long").alias("hour"), (F.col("walk_id") % 3).alias("phone")).agg(F.count(F.lit(1)).alias("readings"), F.sum("num").alias("smoothed"), F.sum("rss_c").alias("raw"), F.max("rss_c").alias("top_c"))


SETTINGS = ("device", "placement", "hour", "mode")


def _stability(spark: SparkSession, sf: str) -> DataFrame:
    """Sightings of nodes in five rounds of each building, in three modes of collecting, with their settings."""
    few = lambda m: rounds(spark, sf, mode=m).where("round % 6 = 0").drop("round")
    modes = {0: "walk", 1: "slow", 2: "stop"}
    steps = None
    for i, m in modes.items():
        one = few(m).withColumn("mode", F.lit(m)).withColumn("walk_id", F.col("walk_id") * 10 + i).withColumn("scan_id", F.col("walk_id") * 1000 + F.col("seq_w"))
        steps = one if steps is None else steps.unionByName(one)
    steps, found = base(spark, sf, steps)
    own = mapping.identify_nodes(found, CFG)
    return checkpointed(own.withColumn("hour", (F.hour("walk_ts").cast("int") / 6).cast("int").cast("string")).withColumn("mode", F.element_at(F.create_map(*[x for k, v in modes.items() for x in (F.lit(k), F.lit(v))]), (F.col("walk_id") % 10).cast("int"))))


@query("exp_landmark_stability")
def _(spark, sf):
    """Deviation of sightings from their landmark by phone, placement, time of day and mode; shares within 1.5 and 2.5 m."""
    own = _stability(spark, sf)
    out = None
    for setting in SETTINGS:
        d = metrics.landmark_deviation(own, ("building_id", "node_id", setting))
        part = d.groupBy(F.lit(setting).alias("by"), F.col(setting).alias("setting")).agg(F.count(F.lit(1)).alias("n"), F.avg("deviation").alias("mean"), F.percentile("deviation", 0.9).alias("p90"), F.avg((F.col("deviation") <= 1.5).cast("double")).alias("within_1_5"), F.avg((F.col("deviation") <= 2.5).cast("double")).alias("within_2_5"))
        out = part if out is None else out.union(part)
    return out


@query("exp_center_offset")
def _(spark, sf):
    """Offsets between the centres of one landmark in two settings of a kind."""
    own = _stability(spark, sf)
    out = None
    for setting in SETTINGS:
        o = metrics.center_offset(own, setting)
        part = o.groupBy(F.lit(setting).alias("by")).agg(F.count(F.lit(1)).alias("n"), F.avg("offset").alias("mean"), F.avg((F.col("offset") <= 1.5).cast("double")).alias("within_1_5"), F.avg((F.col("offset") <= 2.5).cast("double")).alias("within_2_5"))
        out = part if out is None else out.union(part)
    return out


def _force_sql(kind: str) -> str:
    if kind == "vector":
        f = lambda c: f"sum(e.s{c} - e.n * (p.{c} - q.{c})) / sum(e.n)"
        src = "edge_stats"
    else:
        d = "sqrt(pow(p.x - q.x, 2) + pow(p.y - q.y, 2))"
        f = lambda c: f"CAST(0.25 AS DOUBLE) * sum(CASE WHEN {d} > 0 THEN (e.slen - e.n * {d}) / {d} * (p.{c} - q.{c}) ELSE 0 END) / sum(e.n)"
        src = "length_stats"
    return f"SELECT e.building_id, e.src AS node_id, round({f('x')}, 4) + CAST(0 AS DOUBLE) AS fx, round({f('y')}, 4) + CAST(0 AS DOUBLE) AS fy FROM {src} e JOIN start_positions p ON p.node_id = e.src JOIN start_positions q ON q.node_id = e.dst WHERE e.src = 3 GROUP BY ALL"


for _kind in ("vector", "scalar"):

    def _force(spark, sf, kind=_kind):
        """Net force at node 3 in one adjustment step."""
        from pathgrid import plans

        s = graph.length_stats(graph.build_graph(plans.edges(spark, sf)))
        return graph.force_at(s, plans.start_positions(spark, sf), 3, kind).select("building_id", "node_id", (F.round("fx", 4) + 0.0).alias("fx"), (F.round("fy", 4) + 0.0).alias("fy"))

    query(f"exp_force_{_kind}", _force_sql(_kind))(_force)


@query("exp_snapshots")
def _(spark, sf):
    """Global energy ratio after 1, 30 and 100 steps of each embedder, from scattered starts."""
    from pathgrid import plans

    out = None
    real = plans.truth(spark, sf)
    e = plans.edges(spark, sf, 10)
    for method in ("vector", "scalar", "anchor_free"):
        snaps = solve.snapshots(e, method, (1, 30, 100))
        for it in (1, 30, 100):
            one = metrics.ger(snaps.where(F.col("iter") == it), real).select(F.lit(method).alias("method"), F.lit(it).alias("iter"), "ger")
            out = one if out is None else out.union(one)
    return out


def _table_row(rows_: pd.DataFrame) -> pd.DataFrame:
    """All three embedders on one measured graph, against the truth in the same rows."""
    first = rows_.iloc[0]
    net = core.network(rows_["src"].to_numpy(), rows_["dst"].to_numpy(), rows_["n"], rows_["sx"], rows_["sy"], rows_["sxx"], rows_["slen"])
    at = dict(zip(rows_["src"], zip(rows_["tx"], rows_["ty"], strict=True), strict=True))
    truth = np.array([at[v] for v in net.nodes])
    out = []
    for method, run in (("vector", lambda: core.vector_spring(net, np.zeros_like(truth), max_iter=MOST_STEPS)), ("scalar", lambda: core.scalar_spring(net, core.spread_start(net.nodes, int(first["rep"]) + 1), max_iter=MOST_STEPS)), ("anchor_free", lambda: core.anchor_free(net, max_iter=MOST_STEPS))):
        r = run()
        out.append((int(first["n_nodes"]), first["variant"], int(first["n_edges"]), float(first["noise"]), int(first["rep"]), method, r.iterations, r.converged, core.global_energy_ratio(r.p, truth)))
    return pd.DataFrame(out, columns=["n_nodes", "variant", "n_edges", "noise", "rep", "method", "iterations", "converged", "ger"])


MOST_STEPS = 500_000  # more than any printed count; a run that reaches it says so


@query("exp_embedding_table")
def _(spark, sf):
    """Iterations and global energy ratio of the three embedders by nodes (100; 200 where there are so many suppliers),
    edges of a node and kind of neighbours: ten repetitions on successive lines with the stated noise, three with a tenth
    of it. One stop rule: the normalised energy changes by less than a millionth; ``stopped`` is the share of runs that did."""
    t = tables(spark, sf)
    suppliers = t["supplier"].count()
    graphs = None
    for size in (100, 200):
        if size > 100 and suppliers < size:
            continue
        nodes = views.spring_nodes(t["supplier"], size)
        real = nodes.select(F.col("node_id").alias("src"), F.col("x").alias("tx"), F.col("y").alias("ty"))
        for kind, noises, reps in (("near", (1.0,), 10), ("near", (0.1,), 3), ("any", (1.0,), 10)):
            runs = views.spring_runs(t["supplier"], t["lineitem"], (4, 6, 8, 10), kind, size, reps, noises).where("building_id = 0")
            part = runs.join(real, "src").select(F.lit(size).alias("size"), F.lit(kind).alias("variant"), "n_edges", "noise", "rep", "src", "dst", "dx", "dy", "tx", "ty")
            back = runs.join(real.withColumnRenamed("src", "dst"), "dst").select(F.lit(size).alias("size"), F.lit(kind).alias("variant"), "n_edges", "noise", "rep", F.col("dst").alias("src"), F.col("src").alias("dst"), (-F.col("dx")).alias("dx"), (-F.col("dy")).alias("dy"), "tx", "ty")
            both = part.union(back)
            graphs = both if graphs is None else graphs.union(both)
    keys = ("size", "variant", "n_edges", "noise", "rep")
    length = F.hypot("dx", "dy")
    stats = graphs.groupBy(*keys, "src", "dst").agg(F.count(F.lit(1)).alias("n"), F.sum("dx").alias("sx"), F.sum("dy").alias("sy"), F.sum(length * length).alias("sxx"), F.sum(length).alias("slen"), F.first("tx").alias("tx"), F.first("ty").alias("ty")).withColumnRenamed("size", "n_nodes")
    each = stats.groupBy("n_nodes", *keys[1:]).applyInPandas(_table_row, "n_nodes int, variant string, n_edges int, noise double, rep int, method string, iterations long, converged boolean, ger double")
    return each.groupBy("n_nodes", "variant", "n_edges", "noise", "method").agg(F.avg("iterations").alias("iterations"), F.avg("ger").alias("ger"), F.avg(F.col("converged").cast("double")).alias("stopped"), F.count(F.lit(1)).alias("reps"))


@query("ger_table")
def _(spark, sf):
    """The table laid out by method: steps and ratio beside each other for each number of edges."""
    from pathgrid import plans

    long = plans.QUERIES["exp_embedding_table"](spark, sf)
    return long.groupBy("n_nodes", "variant", "noise", "n_edges").pivot("method", ["vector", "scalar", "anchor_free"]).agg(F.round(F.first("iterations")).alias("steps"), F.round(F.first("ger"), 4).alias("ger"))


@query("exp_map_growth")
def _(spark, sf):
    """The map after growing amounts of walking: rounds, and the minutes they take; and the raster of each amount."""
    steps, found = base(spark, sf, rounds(spark, sf))
    cases = {i: (f"{r} rounds", F.col("round") < r) for i, r in enumerate((4, 8, 20))}
    members = checkpointed(members_where(steps, {k: c for k, (_, c) in cases.items()}))
    own = survey(steps, variants(found, members), CFG, trained(steps), VARIANTS)
    names = {k: n for k, (n, _) in cases.items()}
    label = F.element_at(F.create_map(*[x for k, v in names.items() for x in (F.lit(k), F.lit(v))]), (F.col("building_id") % VARIANTS).cast("int"))
    cells = mapgen.final_raster(own.calibrated, cell=0.5, radius=4).withColumn("label", label)
    drawn = cells.groupBy("label").agg((F.count(F.lit(1)) / F.countDistinct("building_id") * 0.25).alias("area"))
    records = steps.groupBy("walk_id", "building_id").agg(F.count(F.lit(1)).alias("n"))
    minutes = variants(records, members).withColumn("label", label).groupBy("label").agg((F.sum("n") / F.countDistinct("building_id") * world.SCAN_S / 60).alias("minutes"))
    return accuracy(spark, sf, own, names).union(rows(drawn, F.col("label"), {"map_m2": "area"})).union(rows(minutes, F.col("label"), {"minutes": "minutes"}))


def only_area(steps: DataFrame, inside: F.Column) -> DataFrame:
    """The parts of walks inside an area, each as a walk of its own."""
    w = Window.partitionBy("walk_id").orderBy("seq_w")
    cut = steps.where(inside).withColumn("__c", F.when(F.col("seq_w") - F.lag("seq_w").over(w) == 1, 0).otherwise(1)).withColumn("__n", F.sum("__c").over(w))
    own = cut.withColumn("walk_id", F.col("walk_id") * 100 + F.col("__n")).drop("__c", "__n")
    return own.withColumn("scan_id", F.col("walk_id") * 1000 + F.col("seq_w"))


@query("exp_map_irregular")
def _(spark, sf):
    """Ten rounds with one phone in an irregular part of the floor; with calibration and with raw tracks overlaid."""
    area = (F.col("true_y") <= 2.2 * world.CELL_M) | (F.col("true_x") <= 0.2 * world.CELL_M)
    one = rounds(spark, sf).where("round < 10").withColumn("device", F.lit("one phone")).withColumn("gain", F.lit(0.0))
    steps, found = base(spark, sf, only_area(one, area))
    members = members_where(steps, {0: F.lit(True)})
    f, model = variants(found, members), trained(steps)
    out = accuracy(spark, sf, survey(steps, f, CFG, model, VARIANTS), {0: "calibrated"})
    return out.union(accuracy(spark, sf, survey(steps, f, replace(CFG, calibration="none"), model, VARIANTS), {0: "raw tracks"}))


@query("exp_gdm_snippets")
def _(spark, sf):
    """Random one-minute snippets: ten draws of growing numbers of each building's."""
    steps, found = base(spark, sf, one_minute_snippets(rounds(spark, sf)))
    amounts = {60: 0, 120: 10}  # the first variant of each; the hash of a draw is that of its number plus the amount
    members = None
    for k, first in amounts.items():
        some = draw(steps, dict.fromkeys(range(first, first + 10), k), k - first)
        members = some if members is None else members.union(some)
    own, out = survey(steps, variants(found, checkpointed(members)), CFG, trained(steps), VARIANTS), None
    for k, first in amounts.items():
        names = {first + d: f"{k} snippets, draw {d}" for d in range(10)}
        part = checkpointed(accuracy(spark, sf, only(own, names), names))
        mean = part.groupBy(F.concat(F.lit(f"{k} snippets, mean of draws")).alias("param"), "metric").agg(F.avg("value").alias("value"))
        out = part.union(mean) if out is None else out.union(part).union(mean)
    return out


@query("exp_gdm_rounds")
def _(spark, sf):
    """Complete rounds against random snippets of the same total time; every round used covers all corridors."""
    s = rounds(spark, sf)
    whole = complete_rounds(s).where("whole_rounds >= 1").drop("whole_rounds")
    cut = one_minute_snippets(s).drop("part")
    steps, found = base(spark, sf, whole_walks(whole).unionByName(cut))
    ours = steps.where("walk_id < 100000000")
    minutes = ours.where("round = 0").groupBy("building_id").agg(F.count(F.lit(1)).alias("n")).agg(F.avg("n")).first()[0] * world.SCAN_S / 60
    sizes = (5, 10, 20)
    members = members_where(ours, {i: F.col("round") < r for i, r in enumerate(sizes)}).union(draw(steps.where("walk_id >= 100000000"), {len(sizes) + i: round(r * minutes) for i, r in enumerate(sizes)}))
    members = checkpointed(members)
    names = {i: f"{r} rounds" for i, r in enumerate(sizes)} | {len(sizes) + i: f"snippets of {r} rounds' time" for i, r in enumerate(sizes)}
    return accuracy(spark, sf, survey(steps, variants(found, members), CFG, trained(steps), VARIANTS), names)


@query("exp_sdm_alignments")
def _(spark, sf):
    """Shape discrepancy at five alignments with 100 one-minute snippets, and at the best one with growing data."""
    steps, found = base(spark, sf, one_minute_snippets(rounds(spark, sf)))
    amounts = {0: 100, 1: 50, 2: 75, 3: 150}
    members = checkpointed(draw(steps, amounts))
    own = survey(steps, variants(found, members), CFG, trained(steps), VARIANTS)
    real = world.true_samples(table(spark, sf, "nation"))
    one = own.anchors.where(F.col("building_id") % VARIANTS == 0)
    at, out = real_anchors(spark, sf, own.anchors), None
    for name, align in (("A", 0), ("B", 4), ("C", 20), ("D", 24), ("centroid", "centroid")):
        d = metrics.sdm_points(own.samples, real, metrics.alignment(one, at, align))
        p = metrics.percentiles(d, "sdm").select(F.lit(f"100 snippets, {name}").alias("case"), "p50", "p90", "max", "n")
        out = p if out is None else out.union(p)
    grown = metrics.sdm_points(own.samples, real, metrics.alignment(own.anchors, at)).withColumn("case", F.concat(F.element_at(F.create_map(*[F.lit(x) for kv in amounts.items() for x in kv]), (F.col("building_id") % VARIANTS).cast("int")).cast("string"), F.lit(" snippets")))
    return out.union(metrics.percentiles(grown, "sdm", ("case",)).select("case", "p50", "p90", "max", "n"))


def only(s: Survey, some: dict[int, str]) -> Survey:
    """Some variants of a survey."""
    of = lambda df: df.where((F.col("building_id") % VARIANTS).isin(*some))
    return Survey(of(s.sightings), of(s.coords), of(s.calibrated), of(s.anchors), of(s.samples), of(s.parts))


def scaled(s: Survey, truth: DataFrame) -> Survey:
    """Anchors and sample points stretched by the factor that fits each building best."""
    both = s.anchors.join(truth.select("building_id", "anchor_id", F.col("x").alias("tx"), F.col("y").alias("ty")), ["building_id", "anchor_id"])
    factor = both.groupBy("building_id").agg(((F.covar_pop("x", "tx") + F.covar_pop("y", "ty")) / (F.var_pop("x") + F.var_pop("y"))).alias("__f"))
    grow = lambda df: df.join(factor, "building_id").withColumn("x", F.col("x") * F.col("__f")).withColumn("y", F.col("y") * F.col("__f")).drop("__f")
    return replace(s, anchors=grow(s.anchors), samples=grow(s.samples))


@query("exp_step_count_only")
def _(spark, sf):
    """Only directions and step counts: best fit, every stride 0.7 m, and strides normalised between users so that the
    average user's is 0.7 m; against the trained stride model."""
    steps, found = base(spark, sf, rounds(spark, sf))
    members = checkpointed(members_where(steps, {0: F.lit(True)}))
    f = checkpointed(variants(found, members))
    out = accuracy(spark, sf, survey(steps, f, CFG, trained(steps), VARIANTS), {0: "trained stride"})
    out = out.union(accuracy(spark, sf, survey(steps, f, replace(CFG, stride="constant"), None, VARIANTS), {0: "0.7 m"}))
    counted = survey(steps, f, replace(CFG, stride="normalised"), None, VARIANTS)
    out = out.union(accuracy(spark, sf, counted, {0: "normalised, mean 0.7 m"}))
    return out.union(accuracy(spark, sf, scaled(counted, real_anchors(spark, sf, counted.anchors)), {0: "normalised, best fit"}))


@query("exp_ap_density")
def _(spark, sf):
    """Accuracy with 100, 80, 60, 40 and 20 per cent of the emitters: the others vanish as landmarks and as neighbours."""
    steps, found = base(spark, sf, rounds(spark, sf))
    shares = {i: s / 100 for i, s in enumerate((100, 80, 60, 40, 20))}
    kept = blank_emitters(found, shares)
    seen = kept.withColumn("building_id", F.col("building_id") * VARIANTS + F.col("variant"))
    for c in ("walk_id", "scan_id", "sighting_id"):
        seen = seen.withColumn(c, F.col(c) * VARIANTS + F.col("variant"))
    own = survey(steps, checkpointed(seen.drop("variant")), CFG, trained(steps), VARIANTS)
    return accuracy(spark, sf, own, {v: f"{round(s * 100)} %" for v, s in shares.items()})


@query("exp_agility")
def _(spark, sf):
    """Accuracy by rounds, that is visits of each corridor."""
    steps, found = base(spark, sf, rounds(spark, sf))
    return compare(spark, sf, steps, found, {i: (f"{r} rounds", F.col("round") < r) for i, r in enumerate((4, 5, 6, 8, 10, 20))})


@query("exp_localization")
def _(spark, sf):
    """Landmark plus displacement against the nearest fingerprint, on a round of each building that made no part of its map.

    Both are scored on the probes that both can answer; ``coverage`` is the share of all probes each answers. The map is
    shifted to the building by the centroid of its anchors.
    """
    steps, found = base(spark, sf, rounds(spark, sf))
    held = F.col("walk_id") % world.ROUNDS == world.ROUNDS - 1
    model = trained(steps.where(~held))
    own = survey(steps.where(~held), found.where(~held), CFG, model)
    shift = checkpointed(metrics.alignment(own.anchors, real_anchors(spark, sf, own.anchors)))
    track = mapping.dead_reckoned(steps.where(held), CFG, model)
    marks = locate.match_landmarks(found.where(held), own.sightings, own.coords)
    marked = track.join(marks, ["walk_id", "seq_w"], "left")
    probes = steps.where(held).select("building_id", F.col("scan_id").alias("probe_id"), "true_x", "true_y").join(shift.select("building_id"), "building_id", "left_semi")
    by_mark = locate.locate_by_landmark(marked, own.coords).where(F.col("x").isNotNull()).select("building_id", F.col("scan_id").alias("probe_id"), "x", "y")
    # readings are made where they are read; the placed records look up their own among those of their walk, which stay in place
    own_ids = (F.col("walk_id") == F.col("__w")) & (F.col("scan_id") - F.col("point_id") == 0)
    placed = checkpointed(own.calibrated.groupBy(F.col("walk_id").alias("__w"), F.col("scan_id").alias("point_id")).agg(F.avg("x").alias("x"), F.avg("y").alias("y")))
    radio = walks.readings(steps.where(~held).join(placed, own_ids), aps(spark, sf), ("building_id", "point_id", "x", "y"))
    asked = walks.readings(steps.where(held).withColumn("probe_id", F.col("scan_id")), aps(spark, sf), ("building_id", "probe_id"))
    by_print = locate.locate_by_fingerprint(asked, radio).select("building_id", "probe_id", "x", "y")
    both = by_mark.select("*", F.lit("landmark").alias("method")).union(by_print.select("*", F.lit("fingerprint").alias("method")))
    real = both.join(shift, "building_id").withColumn("x", F.col("x") + F.col("sx")).withColumn("y", F.col("y") + F.col("sy")).join(probes.drop("building_id"), "probe_id")
    answered = checkpointed(metrics.loc_error(real).withColumn("__n", F.count(F.lit(1)).over(Window.partitionBy("probe_id"))))
    total = probes.agg(F.count(F.lit(1)).alias("probes"))
    common = answered.where("__n = 2").groupBy("method").agg(F.avg("error").alias("mean"), F.percentile("error", 0.9).alias("p90"), F.count(F.lit(1)).alias("n"))
    cover = answered.groupBy("method").agg(F.count(F.lit(1)).alias("answered")).crossJoin(F.broadcast(total)).select("method", (F.col("answered") / F.col("probes")).alias("coverage"))
    return common.join(cover, "method")


@query("exp_coverage")
def _(spark, sf):
    """Data of each building: rounds, whole rounds, minutes, corridors, and least and mean visits of a corridor."""
    steps = complete_rounds(rounds(spark, sf))
    per = steps.groupBy("building_id").agg(F.countDistinct("walk_id").alias("rounds"), F.countDistinct(F.when(F.col("whole_rounds") > 0, F.col("walk_id"))).alias("whole_rounds"), F.round(F.count(F.lit(1)) * world.SCAN_S / 60, 3).alias("minutes"))
    legs = steps.select("building_id", "walk_id", "leg", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct().groupBy("building_id", "a", "b").agg(F.count(F.lit(1)).alias("v"))
    return per.join(legs.groupBy("building_id").agg(F.count(F.lit(1)).alias("corridors"), F.min("v").alias("least_visits"), F.round(F.avg("v"), 3).alias("mean_visits")), "building_id")


@query("exp_upload_volume")
def _(spark, sf):
    """Bytes for 100 steps in the world, where steps are many."""
    steps, found = base(spark, sf, rounds(spark, sf))
    return metrics.upload_volume(found, steps.groupBy("walk_id", "leg").agg(F.sum("n_steps").alias("n_steps")))


@query("exp_dedicated_vs_crowd")
def _(spark, sf):
    """Few walkers with whole rounds against a crowd with short partial walks (the orders), at equal minutes."""
    calm = first_minutes(rounds(spark, sf).drop("round"), 50)
    others = first_minutes(crowd(spark, sf), 50)
    steps, found = base(spark, sf, whole_walks(calm.unionByName(others)))
    return compare(spark, sf, steps, found, {0: ("dedicated", F.col("walk_id") < 1_000_000_000), 1: ("crowd", F.col("walk_id") >= 1_000_000_000)})


@query("exp_wide_path")
def _(spark, sf):
    """Walkers off the middle of wide paths: width estimates grow and accuracy falls."""
    narrow, wide = rounds(spark, sf), rounds(spark, sf, side_m=2.0)
    wide = wide.withColumn("walk_id", F.col("walk_id") + F.lit(1_000_000_000)).withColumn("scan_id", F.col("walk_id") * 1000 + F.col("seq_w"))
    steps, found = base(spark, sf, narrow.unionByName(wide))
    members = checkpointed(members_where(steps, {0: F.col("walk_id") < 1_000_000_000, 1: F.col("walk_id") >= 1_000_000_000}))
    own = survey(steps, variants(found, members), CFG, trained(steps), VARIANTS)
    at = own.sightings.join(own.calibrated.groupBy("scan_id").agg(F.avg("x").alias("x"), F.avg("y").alias("y")), "scan_id")
    w = mapgen.path_width(at, "true_x", "true_y").withColumn("label", F.when(F.col("building_id") % VARIANTS == 0, "narrow").otherwise("wide")).groupBy("label").agg(F.avg("width").alias("width"))
    return accuracy(spark, sf, own, {0: "narrow", 1: "wide"}).union(rows(w, F.col("label"), {"width": "width"}))


@query("exp_floors")
def _(spark, sf):
    """Two floors joined by stairs: parts of the graph and distances between anchors of both floors, with the stairs as
    a node and without. A displacement is not measured across stairs, so without that node the floors fall apart."""
    steps = checkpointed(world.two_floors(rounds(spark, sf).where("round < 12").drop("round")))
    sweeps = checkpointed(world.sweeps(steps, aps(spark, sf)))
    found = checkpointed(walks.sightings(whole_walks(steps), aps(spark, sf), walking_only=True))
    own = checkpointed(mapping.identify_nodes(found, CFG).select("building_id", "walk_id", "scan_id", "node_id"))
    stairs = mapping.functional_nodes(steps, sweeps)
    track = checkpointed(mapping.dead_reckoned(steps, CFG, trained(steps)))
    run = F.sum((F.col("motion") != "walking").cast("int")).over(Window.partitionBy("walk_id").orderBy("seq_w"))
    out = None
    for name, nodes in (("stairs as a node", own.unionByName(stairs)), ("without", own)):
        part = steps.withColumn("__r", run).select("scan_id", "__r")
        if name == "without":  # the walk ends at the stairs
            cut = lambda df: df.join(part, "scan_id").withColumn("walk_id", F.col("walk_id") * 10 + F.least(F.col("__r"), F.lit(9))).drop("__r")
            nodes, moves = cut(nodes), cut(track)
        else:
            moves = track
        coords = checkpointed(mapping.place(nodes, moves, CFG))
        cal = mapping.calibrated_track(checkpointed(nodes), moves, mapping.largest_part(coords), CFG)
        anchors = cal.where(F.col("leg_m") < 2.0).groupBy("building_id", "floor", F.col("a").alias("anchor_id")).agg(F.avg("x").alias("x"), F.avg("y").alias("y"))
        floors = anchors.groupBy("building_id").agg(F.countDistinct("floor").alias("f")).agg(F.avg("f").alias("floors"))
        n = coords.groupBy("building_id").agg(F.countDistinct("part").alias("p"), F.count(F.lit(1)).alias("n")).agg(F.avg("p").alias("parts"), F.avg("n").alias("nodes"))
        a, b = anchors.where("floor = 0").alias("a"), anchors.where("floor = 1").alias("b")
        apart = a.join(b, ["building_id", "anchor_id"]).select(F.hypot(F.col("a.x") - F.col("b.x"), F.col("a.y") - F.col("b.y")).alias("d")).agg(F.percentile("d", 0.9).alias("apart_p90"))
        row = n.crossJoin(floors).crossJoin(apart).select(F.lit(name).alias("case"), "parts", "nodes", "floors", "apart_p90")
        out = row if out is None else out.union(row)
    return out


@query("transit_records", "SELECT motion, count(*) AS records FROM steps GROUP BY motion")
def _(spark, sf):
    """Transit states, which leave detection."""
    return views.steps(table(spark, sf, "events")).groupBy("motion").agg(F.count(F.lit(1)).alias("records"))


@query("exp_kernels")
def _(spark, sf):
    """Turning points by smoothing kernel against where walkers really passed an emitter closest."""
    steps = checkpointed(rounds(spark, sf).where("round < 7"))
    sweeps = checkpointed(world.sweeps(steps, aps(spark, sf)))
    side = F.lit((world.SIDE - 1) * world.CELL_M)
    ex, ey = F.pmod(F.col("ex") + F.col("building_id") % 1000 * 7.3, side), F.pmod(F.col("ey") + F.col("building_id") % 1000 * 4.1, side)
    d = steps.crossJoin(F.broadcast(aps(spark, sf))).withColumn("d", F.hypot(F.col("true_x") - ex, F.col("true_y") - ey))
    w = Window.partitionBy("walk_id", "emitter").orderBy("seq_w")
    near = d.withColumn("l", F.lag("d", 3).over(w)).withColumn("r", F.lead("d", 3).over(w)).withColumn("a", F.lag("d").over(w)).withColumn("b", F.lead("d").over(w))
    heard = sweeps.select("walk_id", "emitter", F.col("seq").alias("seq_w"))
    truth = checkpointed(near.where("d <= a AND d < b AND l - d > 1 AND r - d > 1").join(heard, ["walk_id", "emitter", "seq_w"], "left_semi").select("walk_id", "emitter", F.col("seq_w").alias("true_seq")))
    out = None
    for kernel in ("triangle", "cosine", "raised_cosine", "none"):
        points = signal.turning_points(signal.spans(signal.trend(signal.smooth(sweeps, kernel))), 2.0)
        part = metrics.detection_pr(checkpointed(points.select("walk_id", "emitter", "peak_seq")), truth).select(F.lit(kernel).alias("kernel"), "points", "truth", "precision", "recall")
        out = part if out is None else out.union(part)
    return out


@query("exp_identity_ablation")
def _(spark, sf):
    """Pair F1 of landmark identity by emitter, by emitter and directions, and with neighbours (directions grouped, or
    compared pair by pair). Truth: sightings of an emitter within one 3 m cell made in the same true directions."""
    _, found = base(spark, sf, rounds(spark, sf))
    cell = F.concat_ws(":", "building_id", "emitter", F.round(F.col("true_x") / 3).cast("int"), F.round(F.col("true_y") / 3).cast("int"), F.round(F.col("d_in") / 90).cast("int") % 4, F.round(F.col("d_out") / 90).cast("int") % 4)
    out = None
    for name, identity, mode in (("emitter", "emitter", "link"), ("direction", "direction", "link"), ("full", "full", "link"), ("full, pairs of directions", "full", "pair")):
        q = metrics.cluster_quality(checkpointed(cluster.identify(found, identity, mode=mode).withColumn("true_id", cell))).select(F.lit(name).alias("identity"), "purity", "precision", "recall", "f1")
        out = q if out is None else out.union(q)
    return out


@query("exp_sensitivity")
def _(spark, sf):
    """Accuracy by what the world's receivers hear, which the tables do not fix, and with a fifth of the stated noise.

    The settings are scored each on its own anchors. Those of one noise are walked side by side.
    """
    out = None
    for noise, levels in ((1.0, (-72.0, world.SENSITIVITY_DBM, -86.0, -100.0)), (0.2, (world.SENSITIVITY_DBM,))):
        steps, found = base(spark, sf, rounds(spark, sf, noise), levels)
        own = survey(steps, numbered(found), CFG, trained(steps), VARIANTS)
        part = accuracy(spark, sf, own, {i: f"{dbm:.0f} dBm, noise {noise}" for i, dbm in enumerate(levels)}, common=False)
        out = part if out is None else out.union(part)
    return out


@query("exp_drift")
def _(spark, sf):
    """Error of a track without landmarks by distance walked, against the calibrated walks of the same records."""
    steps, found = base(spark, sf, rounds(spark, sf))
    model = trained(steps)
    own = survey(steps, found, CFG, model)
    drift = motion.drift_profile(mapping.dead_reckoned(steps.select("walk_id", "seq_w", "user_id", "cadence_hz", "n_steps", "heading_deg", "true_x", "true_y"), CFG, model))
    shift = metrics.alignment(own.anchors, real_anchors(spark, sf, own.anchors))
    cal = own.calibrated.join(shift, "building_id").withColumn("error", F.hypot(F.col("x") + F.col("sx") - F.col("true_x"), F.col("y") + F.col("sy") - F.col("true_y"))).groupBy("walk_id", "seq_w").agg(F.avg("error").alias("mapped"))
    both = drift.join(cal, ["walk_id", "seq_w"]).withColumn("metres", F.floor(F.col("walked") / 50) * 50)
    return both.groupBy("metres").agg(F.avg("error").alias("track_error"), F.avg("mapped").alias("map_error"), F.count(F.lit(1)).alias("n"))


@query("exp_embedding_ablation")
def _(spark, sf):
    """Repeated edges against averages, step by mean against sum, damping, and warm against cold start."""
    from pathgrid import plans

    real = plans.truth(spark, sf)
    e = checkpointed(plans.edges(spark, sf, 8))
    cold = checkpointed(solve.embed(e))
    cases = {
        "mean step, all edges": cold,
        "average edges": solve.embed(e, multi=False),
        "sum step": solve.embed(e, step="sum", max_iter=200),
        "no damping": solve.embed(e, damping=1.0, max_iter=2000),
        "sequential sweep": solve.embed(e, sweep="sequential", max_iter=3000),
        "warm start": solve.embed(e, prev=cold),
        "exact": solve.embed(e, "exact"),
    }
    out = None
    for name, coords in cases.items():
        c = checkpointed(coords)
        g = metrics.ger(c, real)
        part = c.groupBy("building_id").agg(F.max("iterations").alias("iterations"), F.max(F.col("converged").cast("int")).alias("converged")).join(g, "building_id").select(F.lit(name).alias("case"), "iterations", "converged", "ger")
        out = part if out is None else out.union(part)
    return out
