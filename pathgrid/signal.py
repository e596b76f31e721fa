"""From radio readings to turning points and sightings.

All steps keep the partitioning by walk: one exchange for the readings, one for the steps, and one sort for
each series.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathgrid.functions import ang_diff, circ_mean, resultant

#: Integer weights from the centre outwards, so that smoothed values compare exactly.
KERNELS = {
    "triangle": [10, 8, 6, 4, 2],
    "cosine": [round(1000 * math.cos(math.pi * k / 10)) for k in range(5)],
    "raised_cosine": [round(500 * (1 + math.cos(math.pi * k / 5))) for k in range(5)],
    "none": [1],
}


@dataclass(frozen=True)
class DetectionConfig:
    kernel: str = "triangle"
    edge: str = "renorm"
    min_change_dbm: float = 5.0
    min_peak_dbm: float | None = None
    uturn_tolerance: float = 30.0
    min_resultant: float = 0.6
    max_cadence_sd: float | None = None
    walking_only: bool = False
    inner_uturns: bool = False
    max_jump_dbm: float | None = None
    scan_lag_s: float = 0.0


def series() -> Window:
    return Window.partitionBy("walk_id", "emitter").orderBy("seq")


def smooth(scans: DataFrame, kernel: str = "triangle", edge: str = "renorm") -> DataFrame:
    """Adds ``num`` and ``den``: the smoothed strength is num / den hundredths of a dBm.

    ``edge``: ``renorm`` divides by the weights of the readings that exist, ``drop`` needs all of them.
    """
    weights, w = KERNELS[kernel], series()
    shifted = [F.col("rss_c")] + [s(F.col("rss_c"), k).over(w) for k in range(1, len(weights)) for s in (F.lag, F.lead)]
    factor = [weights[0]] + [weights[k] for k in range(1, len(weights)) for _ in range(2)]
    num = sum((F.coalesce(c, F.lit(0)) * f for c, f in zip(shifted, factor, strict=True)), F.lit(0))
    den = sum((F.when(c.isNotNull(), f).otherwise(0) for c, f in zip(shifted, factor, strict=True)), F.lit(0))
    out = scans.withColumn("num", num.cast("long")).withColumn("den", den.cast("long"))
    return out.where(F.col("den") == sum(factor)) if edge == "drop" else out


def trend(smoothed: DataFrame) -> DataFrame:
    """Adds ``sign`` of the difference to the reading before (null at the first), without division."""
    w = series()
    before = F.lag("num").over(w) * F.col("den")
    return smoothed.withColumn("sign", F.signum(F.col("num") * F.lag("den").over(w) - before).cast("int"))


def spans(trended: DataFrame) -> DataFrame:
    """Maximal runs of one sign, one row each; a zero difference joins the run before it.

    first_seq and last_seq are the readings whose differences make the run; valley_num / valley_den is the
    reading before it. ``top_seq`` is its earliest highest reading.
    """
    w = series()
    level = F.col("num") / F.col("den")
    marked = (
        trended.withColumn("eff", F.last(F.when(F.col("sign") != 0, F.col("sign")), ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0)))
        .withColumn("level", level)
        .withColumn("before", F.lag(level).over(w))
        .withColumn("before_ts", F.lag("ts").over(w))
        .where(F.col("eff").isNotNull())
    )
    change = F.when(F.col("eff") != F.lag("eff").over(w), 1).otherwise(0)
    numbered = marked.withColumn("__change", change).withColumn("span_id", F.sum("__change").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.groupBy("walk_id", "emitter", "building_id", "span_id").agg(
        F.first("eff").alias("sign"), F.min("seq").alias("first_seq"), F.max("seq").alias("last_seq"),
        F.min_by("before", "seq").alias("valley"), F.max_by("level", "seq").alias("last_level"),
        F.min_by("before_ts", "seq").alias("start_ts"), F.max("ts").alias("end_ts"),
        F.max(F.struct(F.col("level"), (-F.col("seq")).alias("s"), "ts", "scan_id")).alias("top"),
    )


def turning_points(span_rows: DataFrame, min_change_dbm: float = 5.0, min_peak_dbm: float | None = None) -> DataFrame:
    """A rising run followed by a falling one, both of at least the threshold."""
    w = Window.partitionBy("walk_id", "emitter").orderBy("span_id")
    nxt = span_rows.withColumn("fall_sign", F.lead("sign").over(w)).withColumn("fall_last", F.lead("last_level").over(w)).withColumn("fall_end_ts", F.lead("end_ts").over(w)).withColumn("fall_end_seq", F.lead("last_seq").over(w))
    peaks = nxt.where((F.col("sign") == 1) & (F.col("fall_sign") == -1)).select(
        "building_id", "walk_id", "emitter", (-F.col("top.s")).alias("peak_seq"), F.col("top.ts").alias("peak_ts"), F.col("top.scan_id").alias("scan_id"),
        (F.col("top.level") / 100).alias("peak_dbm"), ((F.col("top.level") - F.col("valley")) / 100).alias("rise_dbm"), ((F.col("top.level") - F.col("fall_last")) / 100).alias("fall_dbm"),
        F.col("start_ts").alias("rise_start"), F.col("fall_end_ts").alias("fall_end"), (F.col("first_seq") - 1).alias("rise_seq"), F.col("fall_end_seq").alias("fall_seq"),
    )
    kept = peaks.where((F.col("rise_dbm") >= min_change_dbm) & (F.col("fall_dbm") >= min_change_dbm))
    return kept if min_peak_dbm is None else kept.where(F.col("peak_dbm") >= min_peak_dbm)


def raw_peak_sightings(scans: DataFrame) -> DataFrame:
    """Baseline: the strongest raw reading of a series, ties to the earliest."""
    return scans.groupBy("walk_id", "emitter").agg(F.max(F.struct("rss_c", (-F.col("seq")).alias("s"))).alias("m")).select("walk_id", "emitter", (-F.col("m.s")).alias("peak_seq"), F.col("m.rss_c").alias("rss_c"))


def face_value_neighbours(scans: DataFrame, half_window: int = 4, key: str = "heard") -> DataFrame:
    """The neighbour set of the same baseline: the latest strength of each other emitter heard near the raw peak."""
    p = raw_peak_sightings(scans).select(F.col("walk_id").alias("__w"), F.col("emitter").alias("__e"), "peak_seq")
    s = scans.select("walk_id", "seq", F.col(key).alias("nb"), "rss_c")
    near = p.join(s, (F.col("__w") == F.col("walk_id")) & F.col("seq").between(F.col("peak_seq") - half_window, F.col("peak_seq") + half_window) & (F.col("seq") != F.col("peak_seq")) & (F.col("nb") != F.col("__e")))
    return near.groupBy("walk_id", F.col("__e").alias("emitter"), "peak_seq", "nb").agg(F.max_by("rss_c", "seq").alias("rss_c"))


def with_directions(points: DataFrame, steps: DataFrame) -> DataFrame:
    """Adds mean heading in and out, their resultants, and whether all of it was walked.

    Steps are joined on the walk and the time span of the rise or the fall. Both sides are partitioned by
    walk, and a walk lasts minutes, so the band is a filter within a small key.
    """
    s = steps.select(F.col("walk_id").alias("__w"), F.col("ts").alias("__t"), "heading_deg", "cadence_hz", "motion")
    both = points.join(s, (F.col("walk_id") == F.col("__w")) & (F.col("__t") >= F.col("rise_start")) & (F.col("__t") <= F.col("fall_end")))
    rising, falling = F.col("__t") <= F.col("peak_ts"), F.col("__t") >= F.col("peak_ts")  # the peak belongs to both

    def of(part: Column, f) -> Column:
        return f(F.when(part, F.col("heading_deg")))

    return both.groupBy(*points.columns).agg(
        of(rising, circ_mean).alias("d_in"), of(falling, circ_mean).alias("d_out"), of(rising, resultant).alias("r_in"), of(falling, resultant).alias("r_out"),
        F.coalesce(F.stddev_samp("cadence_hz"), F.lit(0.0)).alias("cadence_sd"), F.min((F.col("motion") == "walking").cast("int")).alias("all_walking"),
    )


def reject_uturns(points: DataFrame, tolerance: float = 30.0) -> DataFrame:
    """Drops points whose directions in and out are nearly opposite."""
    return points.where(F.abs(ang_diff("d_out", "d_in")) <= 180.0 - tolerance)


def reject_inner_uturns(points: DataFrame, steps: DataFrame, tolerance: float = 30.0) -> DataFrame:
    """Drops points with a U-turn anywhere inside their rise or fall: a step nearly opposite to the one before it."""
    w = Window.partitionBy("walk_id").orderBy("seq_w")
    turns = steps.withColumn("__u", F.abs(ang_diff("heading_deg", F.lag("heading_deg").over(w))) > 180.0 - tolerance).where("__u").select(F.col("walk_id").alias("__w"), F.col("ts").alias("__t"))
    inside = (F.col("walk_id") == F.col("__w")) & (F.col("__t") > F.col("rise_start")) & (F.col("__t") <= F.col("fall_end"))
    return points.join(turns, inside, "left_anti")


def reject_placement_changes(points: DataFrame, scans: DataFrame, max_jump_dbm: float = 10.0) -> DataFrame:
    """Drops points during whose rise or fall all emitters jump together, as when the phone is put elsewhere.

    The jump of a sweep is the median change of its emitters since the sweep before; one emitter alone says nothing.
    """
    w = Window.partitionBy("walk_id", "emitter").orderBy("seq")
    change = scans.withColumn("__d", F.col("rss_c") - F.lag("rss_c").over(w)).withColumn("__s", F.lag("seq").over(w)).where(F.col("__s") == F.col("seq") - 1)
    sweep = change.groupBy("walk_id", "ts").agg(F.median("__d").alias("__m"), F.countDistinct("emitter").alias("__n"))
    jumps = sweep.where((F.col("__n") >= 2) & (F.abs("__m") > max_jump_dbm * 100)).select(F.col("walk_id").alias("__w"), F.col("ts").alias("__t"))
    inside = (F.col("walk_id") == F.col("__w")) & (F.col("__t") > F.col("rise_start")) & (F.col("__t") <= F.col("fall_end"))
    return points.join(jumps, inside, "left_anti")


def steady_gate(points: DataFrame, min_resultant: float = 0.6, max_cadence_sd: float | None = None, walking_only: bool = False) -> DataFrame:
    """Keeps points met at steady headings (and cadence, and while walking, if asked for)."""
    ok = (F.col("r_in") >= min_resultant) & (F.col("r_out") >= min_resultant)
    if max_cadence_sd is not None:
        ok = ok & (F.col("cadence_sd") <= max_cadence_sd)
    if walking_only:
        ok = ok & (F.col("all_walking") == 1)
    return points.where(ok)


def with_neighbours(points: DataFrame, scans: DataFrame, half_window: int = 4, key: str = "heard") -> DataFrame:
    """Adds ``neigh``: for each other emitter heard near the peak, master strength less its latest one, in dBm.

    Differences cancel the receiver's gain. A point is looked up at each reading number of its window, so a walk's readings
    are not compared with all its points, and its columns go along, so points are made once.
    """
    own = points.columns
    around = F.explode(F.array(*[F.lit(k) for k in range(-half_window, half_window + 1) if k]))
    at = points.select(*own, around.alias("__k")).withColumn("__at", F.col("peak_seq") + F.col("__k")).drop("__k")
    s = scans.select(F.col("walk_id").alias("__w"), F.col("seq").alias("__s"), F.col(key).alias("__e"), F.col("rss_c").alias("__r"))
    near = at.join(s, (F.col("walk_id") == F.col("__w")) & (F.col("__at") == F.col("__s")) & (F.col("__e") != F.col("emitter")), "left")
    latest = near.groupBy(*own, "__e").agg(F.max_by("__r", "__s").alias("__r"))
    gap = F.when(F.col("__e").isNotNull(), F.struct("__e", (F.col("peak_dbm") - F.col("__r") / 100).alias("v")))
    return latest.groupBy(*own).agg(F.map_from_entries(F.array_sort(F.collect_list(gap))).alias("neigh"))


def detection_gate(scans: DataFrame, steps: DataFrame, associated: DataFrame | None = None) -> DataFrame:
    """Readings taken while walking and, if given, by devices not associated with an emitter."""
    walking = steps.where(F.col("motion") == "walking").select("walk_id", "scan_id")
    kept = scans.join(walking, ["walk_id", "scan_id"], "left_semi")
    return kept if associated is None else kept.join(associated.select("walk_id").distinct(), "walk_id", "left_anti")


def shift_for_latency(scans: DataFrame, scan_lag_s: float = 1.5) -> DataFrame:
    """A sweep ends some time after a reading was taken: moves times back."""
    return scans.withColumn("ts", F.col("ts") - F.make_dt_interval(secs=F.lit(scan_lag_s)))


def detect_sightings(scans: DataFrame, steps: DataFrame, cfg: DetectionConfig = DetectionConfig(), half_window: int = 4, key: str = "heard") -> DataFrame:
    """Readings and steps to sightings: emitter, directions, neighbours and peak.

    ``half_window`` and ``key`` say which readings are neighbours (see ``with_neighbours``).
    """
    readings, moves = scans.repartition("walk_id"), steps.repartition("walk_id")
    if cfg.scan_lag_s:
        readings = shift_for_latency(readings, cfg.scan_lag_s)
    points = turning_points(spans(trend(smooth(readings, cfg.kernel, cfg.edge))), cfg.min_change_dbm, cfg.min_peak_dbm)
    if cfg.inner_uturns:
        points = reject_inner_uturns(points, moves, cfg.uturn_tolerance)
    if cfg.max_jump_dbm is not None:
        points = reject_placement_changes(points, readings, cfg.max_jump_dbm)
    steady = steady_gate(reject_uturns(with_directions(points, moves), cfg.uturn_tolerance), cfg.min_resultant, cfg.max_cadence_sd, cfg.walking_only)
    return with_neighbours(steady, scans, half_window, key).withColumn("sighting_id", F.col("scan_id"))


def functional_sightings(steps: DataFrame, scans: DataFrame) -> DataFrame:
    """Lifts, escalators and stairs as places: one row for each run of a transit state, told apart by its emitter."""
    w = Window.partitionBy("walk_id").orderBy("seq_w")
    change = F.when(F.col("motion") == F.lag("motion").over(w), 0).otherwise(1)
    runs = steps.withColumn("__c", change).withColumn("run", F.sum("__c").over(w)).where(F.col("motion") != "walking")
    heard = scans.select("walk_id", "scan_id", "emitter")
    return runs.join(heard, ["walk_id", "scan_id"]).groupBy("walk_id", "run", "motion").agg(F.min("emitter").alias("emitter"), F.min("ts").alias("start_ts"), F.max("ts").alias("end_ts"), F.count(F.lit(1)).alias("n"))
