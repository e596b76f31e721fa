"""Radio maps and locating users on the finished map."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

MISSING_DBM = -100.0


def as_of_positions(queries: DataFrame, points: DataFrame, key: str = "walk_id", time: str = "t") -> DataFrame:
    """Adds x, y interpolated in time between the calibrated points of a walk before and after each query.

    Union and two windows: linear in the rows, no range join. ``queries``: key, time and more columns;
    ``points``: key, time, x, y. Before the first or after the last point the nearest one counts.
    """
    extra = [c for c in queries.columns if c not in (key, time)]
    q = queries.select(key, time, *extra).withColumn("__q", F.lit(1)).withColumn("__p", F.lit(None).cast("struct<t:double,x:double,y:double>"))
    p = points.select(key, time, *[F.lit(None).cast(queries.schema[c].dataType).alias(c) for c in extra], F.lit(0).alias("__q"), F.struct(F.col(time).cast("double").alias("t"), F.col("x").alias("x"), F.col("y").alias("y")).alias("__p"))
    w = Window.partitionBy(key).orderBy(time, "__q")
    both = q.unionByName(p).withColumn("__b", F.last("__p", ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0))).withColumn("__a", F.first("__p", ignorenulls=True).over(w.rowsBetween(0, Window.unboundedFollowing)))
    gap = F.col("__a.t") - F.col("__b.t")
    f = F.when(gap > 0, (F.col(time).cast("double") - F.col("__b.t")) / gap).otherwise(0.0)
    x = F.coalesce(F.col("__b.x") + f * (F.col("__a.x") - F.col("__b.x")), F.col("__b.x"), F.col("__a.x"))
    y = F.coalesce(F.col("__b.y") + f * (F.col("__a.y") - F.col("__b.y")), F.col("__b.y"), F.col("__a.y"))
    return both.where(F.col("__q") == 1).select(key, time, *extra, x.alias("x"), y.alias("y"))


def radio_map(scans: DataFrame, calibrated: DataFrame, time: str = "t") -> DataFrame:
    """Placed readings: each scan at the position of its walk at its time."""
    return as_of_positions(scans, calibrated, "walk_id", time)


def place_annotations(annotations: DataFrame, calibrated: DataFrame, time: str = "t") -> DataFrame:
    """Positions of what users noted on the way (walk_id, time, label)."""
    return as_of_positions(annotations, calibrated, "walk_id", time)


def locate_by_landmark(track: DataFrame, coords: DataFrame) -> DataFrame:
    """The last landmark's coordinate plus the displacement walked since.

    ``track``: building_id, walk_id, seq_w, x_dr, y_dr, node_id (null off landmarks). Rows before a walk's
    first landmark have no position.
    """
    known = coords.select("building_id", "node_id", F.col("x").alias("__nx"), F.col("y").alias("__ny"))
    at = track.join(known, ["building_id", "node_id"], "left")
    w = Window.partitionBy("walk_id").orderBy("seq_w").rowsBetween(Window.unboundedPreceding, 0)
    mark = F.last(F.when(F.col("__nx").isNotNull(), F.struct("__nx", "__ny", "x_dr", "y_dr", "seq_w")), ignorenulls=True).over(w)
    m = at.withColumn("__m", mark)
    return m.withColumn("x", F.col("__m.__nx") + F.col("x_dr") - F.col("__m.x_dr")).withColumn("y", F.col("__m.__ny") + F.col("y_dr") - F.col("__m.y_dr")).withColumn("since", F.col("seq_w") - F.col("__m.seq_w")).drop("__m", "__nx", "__ny")


def match_landmarks(sightings: DataFrame, members: DataFrame, coords: DataFrame, tol_deg: float = 20.0, cut_dbm: float = 15.0) -> DataFrame:
    """walk_id, seq_w, node_id: the placed node that each new sighting fits, the nearest by its neighbours.

    ``members``: sightings of the nodes. A node is represented by its mean directions and neighbour profile; a
    sighting is compared with the nodes of its emitter in its building only.
    """
    from pathgrid.cluster import neighbour_distance
    from pathgrid.functions import ang_diff, circ_mean

    own = members.join(coords.select("building_id", "node_id"), ["building_id", "node_id"], "left_semi")
    profile = own.select("building_id", "emitter", "node_id", F.explode("neigh").alias("k", "v")).groupBy("building_id", "emitter", "node_id", "k").agg(F.avg("v").alias("v"))
    profile = profile.groupBy("building_id", "emitter", "node_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("k", "v")))).alias("__neigh"))
    nodes = own.groupBy("building_id", "emitter", "node_id").agg(F.avg("peak_dbm").alias("__peak"), circ_mean("d_in").alias("__in"), circ_mean("d_out").alias("__out")).join(profile, ["building_id", "emitter", "node_id"])
    match = sightings.join(nodes, ["building_id", "emitter"]).where((F.abs(ang_diff("d_in", "__in")) <= tol_deg) & (F.abs(ang_diff("d_out", "__out")) <= tol_deg))
    best = match.withColumn("dist", neighbour_distance(F.col("neigh"), F.col("__neigh"), F.col("peak_dbm"), F.col("__peak"))).where(F.col("dist") < cut_dbm)
    return best.groupBy("walk_id", "seq_w").agg(F.min_by("node_id", F.struct("dist", "node_id")).alias("node_id"))


def locate_by_fingerprint(probes: DataFrame, radio: DataFrame, k: int = 1, missing_dbm: float = MISSING_DBM, rows: int = 2048) -> DataFrame:
    """Baseline: mean position of the k map points nearest in signal space.

    ``probes``: building_id, probe_id, readings (map of dBm); ``radio``: building_id, point_id, x, y, readings.
    With m the missing level, the squared distance is |p|^2 + |q|^2 - 2 sum p q over shared emitters, strengths counted
    from m. Points that share none cannot be compared better than by their norms, and are only used if fewer than k
    share one: then the weakest points of the building, 2k of them, are candidates too.

    Every probe meets every point of its building, without a row for any pair: both are dealt to parts of about ``rows``,
    every part of the probes meets every part of the points in one Arrow group, which keeps the k nearest of each probe.
    """
    norm = F.aggregate(F.map_values("readings"), F.lit(0.0), lambda s, v: s + (v - missing_dbm) * (v - missing_dbm))

    def dealt(df: DataFrame, key: str, part: str, other: DataFrame, cross: str) -> DataFrame:
        parts = lambda d, name: d.groupBy("building_id").agg(F.ceil(F.count(F.lit(1)) / rows).alias(name))
        both = df.join(parts(df, "__own"), "building_id").join(parts(other, "__other"), "building_id")
        return both.withColumn(part, F.pmod(F.xxhash64(key), F.col("__own"))).withColumn(cross, F.explode(F.expr("sequence(0L, __other - 1)"))).drop("__own", "__other")

    def run(p: pd.DataFrame, q: pd.DataFrame) -> pd.DataFrame:
        number: dict[str, int] = {}
        for m in [*p["readings"].map(dict), *q["heard"].map(dict)]:
            for e in m:
                number.setdefault(e, len(number))

        def strengths(maps: pd.Series) -> tuple[np.ndarray, np.ndarray]:
            v, has = np.zeros((len(maps), len(number))), np.zeros((len(maps), len(number)), np.float32)
            for i, m in enumerate(maps):
                at = [number[e] for e in m]
                v[i, at], has[i, at] = np.fromiter(m.values(), float, len(m)) - missing_dbm, 1
            return v, has

        q = q.sort_values("point_id", kind="stable")
        (a, heard), (b, there) = strengths(p["readings"].map(dict)), strengths(q["heard"].map(dict))
        pn, qn, ids, found = p["pn"].to_numpy(float), q["qn"].to_numpy(float), p["probe_id"].to_numpy(), []
        for begin in range(0, len(p), 256):
            some = slice(begin, begin + 256)
            d2 = np.where(heard[some] @ there.T > 0, pn[some, None] + qn - 2 * (a[some] @ b.T), np.inf)
            shown = np.round(d2, 6)
            if k < len(q):  # all points as near as the k-th stay, so that ties are broken by id
                last = np.partition(shown, k - 1, axis=1)[:, k - 1]
                near, point = np.nonzero((shown <= last[:, None]) & np.isfinite(shown))
            else:
                near, point = np.nonzero(np.isfinite(shown))
            order = np.lexsort((point, shown[near, point], near))
            near, point = near[order], point[order]
            take = np.arange(len(near)) - np.searchsorted(near, near) < k
            near, point = near[take], point[take]
            found.append(pd.DataFrame({"probe_id": ids[some][near], "point_id": q["point_id"].to_numpy()[point], "d2": d2[near, point], "x": q["x"].to_numpy(float)[point], "y": q["y"].to_numpy(float)[point]}))
        out = pd.concat(found) if found else pd.DataFrame(columns=["probe_id", "point_id", "d2", "x", "y"])
        out.insert(0, "building_id", p["building_id"].iloc[0] if len(p) else None)
        return out

    heard = F.col("readings").isNotNull() & (F.size("readings") > 0)
    p = dealt(probes.where(heard).select("building_id", "probe_id", norm.alias("pn"), "readings"), "probe_id", "__i", radio.where(heard), "__j")
    q = dealt(radio.where(heard).select("building_id", "point_id", norm.alias("qn"), "x", "y", "readings"), "point_id", "__j", probes.where(heard), "__i")
    kinds = {c: dict(d.dtypes)[c] for d, c in ((probes, "building_id"), (probes, "probe_id"), (radio, "point_id"))}
    schema = ", ".join(f"{c} {t}" for c, t in kinds.items()) + ", d2 double, x double, y double"
    keys = ("building_id", "__i", "__j")
    q = q.select(*[F.col(c).alias(f"q_{c}") for c in keys], "point_id", "qn", "x", "y", F.col("readings").alias("heard"))  # may share its lineage with p
    near = p.groupBy(*keys).cogroup(q.groupBy(*[f"q_{c}" for c in keys])).applyInPandas(run, schema)
    rank = F.row_number().over(Window.partitionBy("building_id", "probe_id").orderBy(F.round("d2", 6), "point_id"))
    near = near.withColumn("rank", rank).where(F.col("rank") <= k).drop("rank")
    few = probes.select("building_id", "probe_id", norm.alias("pn")).join(near.groupBy("building_id", "probe_id").agg(F.count(F.lit(1)).alias("n")), ["building_id", "probe_id"], "left").where(F.coalesce("n", F.lit(0)) < k)
    weak = Window.partitionBy("building_id").orderBy("qn", "point_id")
    quiet = radio.select("building_id", "point_id", "x", "y", norm.alias("qn")).withColumn("__k", F.row_number().over(weak)).where(F.col("__k") <= 2 * k)
    apart = few.join(quiet, "building_id").join(near.select("building_id", "probe_id", "point_id"), ["building_id", "probe_id", "point_id"], "left_anti")
    near = near.unionByName(apart.select("building_id", "probe_id", "point_id", (F.col("pn") + F.col("qn")).alias("d2"), "x", "y"))
    return near.withColumn("rank", rank).where(F.col("rank") <= k).groupBy("building_id", "probe_id").agg(F.avg("x").alias("x"), F.avg("y").alias("y"), F.min("d2").alias("d2"))
