"""From readings and steps to a finished map, and its renewal when data arrive."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathgrid import cluster, locate, mapgen, motion, registry, signal
from pathgrid.embed import graph, solve
from pathgrid.runtime import checkpointed


@dataclass(frozen=True)
class MapConfig:
    """Every choice of the chain. ``stride``: linear (with or without a fitted model), constant, count, or
    ``normalised`` (step counts with factors between users, scaled to the demographic stride)."""

    detection: signal.DetectionConfig = field(default_factory=signal.DetectionConfig)
    min_age_s: int = 86_400
    relocation: bool = True
    identity: str = "full"
    directions: str = "link"
    cut_dbm: float = cluster.CUT_DBM
    min_members: int = cluster.MIN_MEMBERS
    stride: str = "linear"
    functional: bool = True
    damping: float = 0.5
    tol: float = 1e-6
    calibration: str = "similarity"
    cell: float = 0.25
    half_width: float = 1.0
    keep_share: float = 0.3
    radius: int = 8


@dataclass
class Built:
    """The levels of a map; each is a table keyed by building."""

    sightings: DataFrame
    track: DataFrame
    coords: DataFrame
    calibrated: DataFrame
    raster: DataFrame
    radio: DataFrame | None = None


def identify_nodes(sightings: DataFrame, cfg: MapConfig = MapConfig(), ages: DataFrame | None = None, keep: tuple[str, ...] | None = None) -> DataFrame:
    """Sightings of enrolled nodes: of emitters old enough, told apart by version, grouped, and met often enough.

    ``keep``: the columns of the result besides ``node_id``; neighbours then need not be kept after the grouping.
    """
    kept = sightings
    if ages is not None and cfg.min_age_s > 0:
        kept, _aside = registry.enrol(kept, ages, cfg.min_age_s)
    if cfg.relocation:
        kept = registry.epoch_versions(kept)
    if keep is None:
        labelled = checkpointed(cluster.identify(kept, cfg.identity, cfg.cut_dbm, cfg.directions))
        return cluster.assign_nodes(labelled, cluster.enrol_clusters(labelled, cfg.min_members))
    more = tuple(dict.fromkeys(("building_id", *keep, "emitter", "d_in", "d_out", "sighting_id")))
    labelled = checkpointed(cluster.identify(kept, cfg.identity, cfg.cut_dbm, cfg.directions, keep=more))
    return cluster.assign_nodes(labelled, cluster.enrol_clusters(labelled, cfg.min_members)).select(*keep, "node_id")


def functional_nodes(steps: DataFrame, scans: DataFrame, min_members: int = cluster.MIN_MEMBERS) -> DataFrame:
    """Places of lifts, escalators and stairs as sightings of nodes: building_id, walk_id, scan_id, node_id.

    A place is told from others of its kind by its covering emitter. Its ids are below zero.
    """
    w = Window.partitionBy("walk_id").orderBy("seq_w")
    change = F.when(F.col("motion") == F.lag("motion").over(w), 0).otherwise(1)
    runs = steps.withColumn("__c", change).withColumn("run", F.sum("__c").over(w)).where(F.col("motion") != "walking")
    heard = runs.join(scans.select("walk_id", "scan_id", "emitter", "rss_c"), ["walk_id", "scan_id"])
    found = heard.groupBy("building_id", "walk_id", "run", "motion").agg(F.max_by("emitter", F.struct("rss_c", "emitter")).alias("emitter"), F.min("scan_id").alias("scan_id"))
    place = Window.partitionBy("building_id", "motion", "emitter")
    ids = found.withColumn("node_id", -1 - F.min("scan_id").over(place)).withColumn("__n", F.count(F.lit(1)).over(place))
    return ids.where(F.col("__n") >= min_members).select("building_id", "walk_id", "scan_id", "node_id")


def measure(own: DataFrame, track: DataFrame) -> DataFrame:
    """Measured vectors between successive nodes of a walk: p_src - p_dst."""
    moves = motion.displacements(own.select("building_id", "walk_id", "scan_id", "node_id"), track)
    return moves.select("building_id", F.col("dst").alias("src"), F.col("src").alias("dst"), "dx", "dy")


def place(own: DataFrame, track: DataFrame, cfg: MapConfig = MapConfig(), prev: DataFrame | None = None) -> DataFrame:
    """building_id, node_id, part, x, y: nodes placed by the vector springs, the centroid of each part at the origin."""
    measured = checkpointed(measure(own, track))
    coords = solve.plan(measured, prev, damping=cfg.damping, tol=cfg.tol)
    return graph.fix_translation(coords, parts=graph.components(measured))


def largest_part(coords: DataFrame) -> DataFrame:
    """The nodes of the part of most nodes of each building (ties: the least id): parts have no common origin."""
    size = coords.groupBy("building_id", "part").agg(F.count(F.lit(1)).alias("n"))
    best = size.groupBy("building_id").agg(F.max(F.struct("n", (-F.col("part")).alias("p"))).alias("m")).select("building_id", (-F.col("m.p")).alias("part"))
    return coords.join(best, ["building_id", "part"], "left_semi")


def dead_reckoned(steps: DataFrame, cfg: MapConfig, model: DataFrame | None = None, own: DataFrame | None = None) -> DataFrame:
    """The track by the configured stride."""
    if cfg.stride != "normalised":
        return motion.dead_reckon(motion.stride(steps, model, cfg.stride))
    counts = motion.dead_reckon(motion.stride(steps, mode="count"))
    strided = steps.join(user_factors(own, counts).select("user_id", (F.col("theta") * motion.DEMOGRAPHIC_STRIDE).alias("stride_m")), "user_id", "left").withColumn("stride_m", F.coalesce("stride_m", F.lit(motion.DEMOGRAPHIC_STRIDE)))
    return motion.dead_reckon(strided)


def user_factors(own: DataFrame, counted: DataFrame) -> DataFrame:
    """Stride factors of the users from step counts between the nodes they share (``counted``: user_id, n_steps).

    Users of all buildings form one network; in each connected part of it the factors are divided by their mean, so
    that 1 is the average user.
    """
    w = Window.partitionBy("walk_id").orderBy("seq_w")
    walked = counted.withColumn("__n", F.sum("n_steps").over(w)).select("walk_id", "scan_id", "seq_w", "user_id", "__n")
    return factors_of(own.select("building_id", "walk_id", "scan_id", "node_id").join(walked, ["walk_id", "scan_id"]))


def factors_of(at: DataFrame) -> DataFrame:
    """The same from sightings of nodes with the steps of their walk so far: walk_id, scan_id, seq_w, node_id, user_id, __n."""
    s = Window.partitionBy("walk_id").orderBy("seq_w", "scan_id", "node_id")
    pairs = at.withColumn("src", F.lag("node_id").over(s)).withColumn("steps", F.col("__n") - F.lag("__n").over(s)).where(F.col("src").isNotNull() & (F.col("steps") > 0))
    theta = motion.normalize_strides(pairs.select("user_id", "src", F.col("node_id").alias("dst"), "steps"), method="lsq", robust=True)
    return theta.withColumn("theta", F.col("theta") / F.avg("theta").over(Window.partitionBy("part")))


def calibrated_track(own: DataFrame, track: DataFrame, coords: DataFrame, cfg: MapConfig = MapConfig()) -> DataFrame:
    """Snippets between nodes without U-turns, on the placed nodes; all columns of the track are kept."""
    marks = own.join(track.select("walk_id", "scan_id", "seq_w"), ["walk_id", "scan_id"]) if "seq_w" not in own.columns else own
    marks = marks.join(coords.select("building_id", "node_id"), ["building_id", "node_id"], "left_semi").groupBy("walk_id", "seq_w").agg(F.min("node_id").alias("node_id"))
    marked = track.join(marks, ["walk_id", "seq_w"], "left")
    return mapgen.calibrate(mapgen.drop_uturn_snippets(mapgen.snippets(marked)), coords, cfg.calibration)


def radio_points(scans: DataFrame, calibrated: DataFrame) -> DataFrame:
    """The readings at the interpolated position of their walk: scan_id, walk_id, t, x, y, emitter, rss_c."""
    points = calibrated.groupBy("walk_id", F.unix_micros("ts").alias("t")).agg(F.avg("x").alias("x"), F.avg("y").alias("y"))
    covered = points.groupBy("walk_id").agg(F.min("t").alias("__a"), F.max("t").alias("__b"))
    q = scans.select("building_id", "walk_id", F.unix_micros("ts").alias("t"), "scan_id", "emitter", "rss_c").join(covered, "walk_id").where(F.col("t").between(F.col("__a"), F.col("__b"))).drop("__a", "__b")
    return locate.radio_map(q, points)


def build_map(scans: DataFrame, steps: DataFrame, cfg: MapConfig = MapConfig(), model: DataFrame | None = None, prev: DataFrame | None = None, sightings: DataFrame | None = None) -> Built:
    """Readings and steps to the pathway raster and the radio map, for every building of the input.

    ``model`` is a fitted stride model, ``prev`` earlier coordinates to start from, ``sightings`` those already
    detected (on the phones, say).
    """
    moving = signal.detection_gate(scans, steps)
    seen = checkpointed(sightings if sightings is not None else signal.detect_sightings(moving, steps, cfg.detection))
    own = checkpointed(identify_nodes(seen, cfg, registry.emitter_ages(scans) if cfg.min_age_s else None))
    nodes = own.select("building_id", "walk_id", "scan_id", "node_id")
    if cfg.functional:
        nodes = checkpointed(nodes.unionByName(functional_nodes(steps, scans, cfg.min_members)))
    track = checkpointed(dead_reckoned(steps, cfg, model, nodes))
    coords = checkpointed(place(nodes, track, cfg, prev))
    calibrated = checkpointed(calibrated_track(nodes, track, largest_part(coords), cfg))
    raster = mapgen.final_raster(calibrated, cfg.cell, cfg.half_width, cfg.keep_share, cfg.radius)
    return Built(own, track, coords, calibrated, raster, radio_points(scans, calibrated))


def update_map(prev: Built, scans: DataFrame, steps: DataFrame, new_scans: DataFrame, cfg: MapConfig = MapConfig(), model: DataFrame | None = None) -> Built:
    """The map after more data: only buildings with new readings are built again, from their old coordinates.

    ``scans`` and ``steps`` hold all data, ``new_scans`` what arrived. A cluster keeps its id while its least
    sighting stays in it, so known nodes start where they were.
    """
    changed = checkpointed(new_scans.select("building_id").distinct())
    fresh = build_map(scans.join(changed, "building_id", "left_semi"), steps.join(changed, "building_id", "left_semi"), cfg, model, prev.coords.join(changed, "building_id", "left_semi"))

    def merged(old: DataFrame | None, new: DataFrame | None) -> DataFrame | None:
        return None if old is None or new is None else old.join(changed, "building_id", "left_anti").unionByName(new)

    return Built(*(merged(getattr(prev, n), getattr(fresh, n)) for n in ("sightings", "track", "coords", "calibrated", "raster", "radio")))
