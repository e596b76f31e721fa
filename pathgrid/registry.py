"""Which emitters may be used: ageing of new ones, relocation of old ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def emitter_ages(scans: DataFrame) -> DataFrame:
    """First and last time each emitter of a building was heard, and the age between."""
    return scans.groupBy("building_id", "emitter").agg(F.min("ts").alias("first_seen"), F.max("ts").alias("last_seen"), F.count(F.lit(1)).alias("n")).withColumn("age_s", F.expr("(unix_micros(last_seen) - unix_micros(first_seen)) div 1000000"))


def enrol(sightings: DataFrame, registry: DataFrame, min_age_s: int = 86_400) -> tuple[DataFrame, DataFrame]:
    """Sightings of emitters that were old enough at the time, and those kept aside until then."""
    known = registry.select("building_id", "emitter", "first_seen")
    both = sightings.join(known, ["building_id", "emitter"], "left")
    old = F.coalesce(F.unix_micros("peak_ts") - F.unix_micros("first_seen") >= F.lit(min_age_s * 1_000_000), F.lit(False))
    return both.where(old).drop("first_seen"), both.where(~old).drop("first_seen")


def check_relocation(sightings: DataFrame, min_overlap: float = 0.2, max_dbm: float | None = None) -> DataFrame:
    """Adds ``version``: rises when an emitter's neighbour set stops fitting the one before it.

    It stops fitting when the overlap (Jaccard) is under ``min_overlap`` or, if ``max_dbm`` is given, the neighbour
    distance is over it. Two landmarks of one emitter may differ as much, so for the distance the directions must
    agree: the one before is then that of the same direction group.
    """
    from pathgrid.cluster import neighbour_distance

    w = Window.partitionBy("building_id", "emitter").orderBy("peak_ts", "sighting_id")
    keys = F.map_keys("neigh")
    before = F.lag(keys).over(w)
    overlap = F.size(F.array_intersect(keys, before)) / F.greatest(F.size(F.array_union(keys, before)), F.lit(1))
    known = before.isNotNull() & (F.size(keys) > 0) & (F.size(before) > 0)
    moved = known & (overlap < min_overlap)
    if max_dbm is not None:
        same = Window.partitionBy("building_id", "emitter", F.round(F.col("d_in") / 90).cast("int") % 4, F.round(F.col("d_out") / 90).cast("int") % 4).orderBy("peak_ts", "sighting_id")
        far = neighbour_distance(F.col("neigh"), F.lag("neigh").over(same), F.col("peak_dbm"), F.lag("peak_dbm").over(same)) > max_dbm
        moved = moved | (known & F.coalesce(far, F.lit(False)))
    out = sightings.withColumn("moved", F.when(moved, 1).otherwise(0))
    return out.withColumn("version", F.sum("moved").over(w))


def epoch_versions(sightings: DataFrame, epoch_s: int = 86_400, min_overlap: float = 0.2, max_dbm: float | None = None) -> DataFrame:
    """Adds ``version``, which rises when an emitter's neighbours of one epoch do not fit those of the epoch before.

    An epoch's profile is the mean strength difference to every neighbour of any of the emitter's landmarks, so
    several landmarks of one emitter do not look like a move. It does not fit if the sets overlap (Jaccard) less than
    ``min_overlap`` or, if ``max_dbm`` is given, their neighbour distance is larger.
    """
    from pathgrid.cluster import neighbour_distance

    keys = ["building_id", "emitter", "__epoch"]
    dated = sightings.withColumn("__epoch", F.floor(F.unix_micros("peak_ts") / F.lit(epoch_s * 1_000_000)))
    each = dated.select(*keys, F.explode("neigh").alias("k", "v")).groupBy(*keys, "k").agg(F.avg("v").alias("v"))
    profile = each.groupBy(*keys).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("k", "v")))).alias("p"))
    epochs = dated.groupBy(*keys).agg(F.avg("peak_dbm").alias("peak")).join(profile, keys, "left")
    w = Window.partitionBy("building_id", "emitter").orderBy("__epoch")
    known = F.last(F.when(F.col("p").isNotNull(), F.struct("p", "peak")), ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, -1))
    both = epochs.withColumn("__k", known)
    now, before = F.map_keys("p"), F.map_keys("__k.p")
    moved = F.size(F.array_intersect(now, before)) / F.greatest(F.size(F.array_union(now, before)), F.lit(1)) < min_overlap
    if max_dbm is not None:
        moved = moved | (neighbour_distance(F.col("p"), F.col("__k.p"), F.col("peak"), F.col("__k.peak")) > max_dbm)
    flagged = both.withColumn("__m", F.coalesce(moved, F.lit(False)).cast("int"))
    versions = flagged.withColumn("version", F.sum("__m").over(w)).select(*keys, "version")
    return dated.join(versions, keys).drop("__epoch")
