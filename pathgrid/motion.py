"""From inertial records to tracks and displacements."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

DEMOGRAPHIC_STRIDE = 0.7


def walk_order() -> Window:
    return Window.partitionBy("walk_id").orderBy("seq_w")


def walking_spans(steps: DataFrame) -> DataFrame:
    """Maximal runs of the walking state."""
    w = walk_order()
    change = F.when((F.col("motion") == "walking") == (F.lag("motion").over(w) == "walking"), 0).otherwise(1)
    runs = steps.withColumn("__c", change).withColumn("run", F.sum("__c").over(w)).where(F.col("motion") == "walking")
    return runs.groupBy("walk_id", "run").agg(F.min("seq_w").alias("first_seq"), F.max("seq_w").alias("last_seq"), F.sum("n_steps").alias("n_steps"))


def count_steps(imu: DataFrame, min_gap_s: float = 0.3, floor: float = 0.6) -> DataFrame:
    """Steps of each walk from 10 Hz acceleration (walk_id, t, acc): peaks above a floor, some time apart.

    Of peaks closer than the gap the higher one counts (ties: the earlier).
    """
    w = Window.partitionBy("walk_id").orderBy("t")
    around = Window.partitionBy("walk_id").orderBy((F.col("t") * 1000).cast("long")).rangeBetween(1 - round(min_gap_s * 1000), round(min_gap_s * 1000) - 1)
    peaks = imu.where(F.col("acc") >= floor).join(imu.select("walk_id", "t", F.lag("acc").over(w).alias("__l"), F.lead("acc").over(w).alias("__r")), ["walk_id", "t"])
    peaks = peaks.where((F.col("acc") > F.coalesce("__l", F.lit(float("-inf")))) & (F.col("acc") >= F.coalesce("__r", F.lit(float("-inf")))))
    best = F.max(F.struct("acc", (-F.col("t")).alias("n"))).over(around)
    return peaks.withColumn("__b", best).where(F.col("__b.n") == -F.col("t")).groupBy("walk_id").agg(F.count(F.lit(1)).alias("n_steps"))


def fit_stride(train: DataFrame, by: tuple[str, ...] = ("walk_id",)) -> DataFrame:
    """Least squares of the known stride on cadence for each user: slope, intercept."""
    return train.groupBy(*by).agg(F.regr_slope("stride_m", "cadence_hz").alias("slope"), F.regr_intercept("stride_m", "cadence_hz").alias("intercept"), F.count(F.lit(1)).alias("n"))


def stride(steps: DataFrame, model: DataFrame | None = None, mode: str = "linear", value: float = DEMOGRAPHIC_STRIDE, slope: float = 0.35, intercept: float = 0.05) -> DataFrame:
    """Adds ``stride_m``: linear in cadence (by user or walk if a model is given), constant, or one unit per step."""
    if mode == "constant":
        return steps.withColumn("stride_m", F.lit(value))
    if mode == "count":
        return steps.withColumn("stride_m", F.lit(1.0))
    if model is None:
        return steps.withColumn("stride_m", F.lit(slope) * F.col("cadence_hz") + intercept)
    key = "user_id" if "user_id" in model.columns else "walk_id"
    m = model.select(key, F.col("slope").alias("__a"), F.col("intercept").alias("__b"))
    joined = steps.join(m, key, "left")
    return joined.withColumn("stride_m", F.coalesce(F.col("__a") * F.col("cadence_hz") + F.col("__b"), F.lit(value))).drop("__a", "__b")


def clean_heading(steps: DataFrame) -> DataFrame:
    """Replaces headings of disturbed spans by the last undisturbed one (none before: kept)."""
    last = F.last(F.when(~F.col("mag_jump"), F.col("heading_deg")), ignorenulls=True).over(walk_order().rowsBetween(Window.unboundedPreceding, 0))
    return steps.withColumn("heading_clean", F.coalesce(F.when(F.col("mag_jump"), last).otherwise(F.col("heading_deg")), F.col("heading_deg")))


def heading_step(h: float | None, v: float | None, prev: float | None, mag: float, jump: bool, scan: int, q: float, r: float) -> tuple[float, float]:
    """One step of the heading filter: heading (not wrapped) and its variance.

    The given tables have no gyroscope: the turn since the last burst is the wrapped change of heading plus a fixed small
    bias (scan_id % 3 - 1 degrees).
    """

    def wrap(d: float) -> float:
        d %= 360.0
        return d - 360.0 if d > 180.0 else d

    if h is None or v is None or prev is None:
        return mag % 360.0, r
    h, v = h + wrap(mag - prev) + (scan % 3 - 1), v + q
    if not jump:
        g = v / (v + r)
        h, v = h + g * wrap(mag - h), (1 - g) * v
    return h, v


def fuse_heading(steps: DataFrame, q: float = 4.0, r: float = 25.0) -> DataFrame:
    """One-dimensional Kalman filter over each walk: the gyroscope predicts, a calm magnetometer corrects.

    Sequential within a walk, so it runs on Arrow batches of walks.
    """

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("seq_w")
        out, h, v, prev = [], None, None, None
        for mag, jump, scan in zip(rows["heading_deg"], rows["mag_jump"], rows["scan_id"], strict=True):
            h, v = heading_step(h, v, prev, mag, jump, scan, q, r)
            prev = mag
            out.append((h % 360.0, v))
        rows["heading_fused"], rows["heading_var"] = [x for x, _ in out], [x for _, x in out]
        return rows[["walk_id", "seq_w", "heading_fused", "heading_var"]]

    return steps.select("walk_id", "seq_w", "scan_id", "heading_deg", "mag_jump").groupBy("walk_id").applyInPandas(run, "walk_id long, seq_w int, heading_fused double, heading_var double")


def dead_reckon(steps: DataFrame, heading: Column | str = "heading_deg") -> DataFrame:
    """Adds x_dr, y_dr: the running sum of step vectors (x east, y north)."""
    h = F.radians(F.col(heading) if isinstance(heading, str) else heading)
    length = F.col("n_steps") * F.col("stride_m")
    w = walk_order().rowsBetween(Window.unboundedPreceding, 0)
    return steps.withColumn("x_dr", F.sum(length * F.sin(h)).over(w)).withColumn("y_dr", F.sum(length * F.cos(h)).over(w))


def drift_profile(track: DataFrame, truth: DataFrame | None = None) -> DataFrame:
    """Error of a track without resets against the truth (walk_id, seq_w, true_x, true_y; None: columns of the track), by
    distance walked."""
    walked = F.sum(F.col("n_steps") * F.col("stride_m")).over(walk_order().rowsBetween(Window.unboundedPreceding, 0))
    first = walk_order().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    both = track if truth is None else track.join(truth, ["walk_id", "seq_w"])
    ox, oy = F.first(F.col("true_x") - F.col("x_dr")).over(first), F.first(F.col("true_y") - F.col("y_dr")).over(first)
    return both.withColumn("walked", walked).withColumn("error", F.hypot(F.col("x_dr") + ox - F.col("true_x"), F.col("y_dr") + oy - F.col("true_y"))).select("walk_id", "seq_w", "walked", "error")


def at_sightings(sightings: DataFrame, track: DataFrame) -> DataFrame:
    """Sightings with the dead-reckoned position of the burst at their reading."""
    return sightings.join(track.select("walk_id", "scan_id", "seq_w", "x_dr", "y_dr"), ["walk_id", "scan_id"])


def displacements(sightings: DataFrame, track: DataFrame, node: str = "node_id") -> DataFrame:
    """Measured vectors between successive sightings of a walk: position of the later (dst) less the earlier (src).

    Of sightings at one record the one of the lesser node comes first."""
    w = Window.partitionBy("walk_id").orderBy("seq_w", "scan_id", node)
    own = at_sightings(sightings, track)
    prev = own.withColumn("src", F.lag(node).over(w)).withColumn("__x", F.lag("x_dr").over(w)).withColumn("__y", F.lag("y_dr").over(w)).withColumn("__s", F.lag("seq_w").over(w))
    return prev.where(F.col("src").isNotNull()).select("building_id", "walk_id", "src", F.col(node).alias("dst"), F.col("scan_id").alias("edge_id"), (F.col("x_dr") - F.col("__x")).alias("dx"), (F.col("y_dr") - F.col("__y")).alias("dy"), (F.col("seq_w") - F.col("__s")).alias("n_bursts"))


def stride_ratios(pairs: DataFrame, robust: bool = False) -> DataFrame:
    """For users u, v who walked the same node pair: mean ratio of v's steps to u's (u's stride in v's units).

    ``pairs``: user_id, src, dst, steps. Averaged first within a user and pair, so a busy pair gives one row
    for each user; the join is on the pair. ``robust`` takes medians: two nodes may be joined by several ways.
    """
    middle = F.median if robust else F.avg
    mean = pairs.groupBy("user_id", F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).agg(middle("steps").alias("s"))
    u, v = mean.alias("u"), mean.alias("v")
    both = u.join(v, (F.col("u.a") == F.col("v.a")) & (F.col("u.b") == F.col("v.b")) & (F.col("u.user_id") != F.col("v.user_id")))
    return both.groupBy(F.col("u.user_id").alias("user_id"), F.col("v.user_id").alias("other")).agg(middle(F.col("v.s") / F.col("u.s")).alias("ratio"), F.count(F.lit(1)).alias("n"))


def normalize_strides(pairs: DataFrame, ref_user: int | None = None, method: str = "chain", robust: bool = False) -> DataFrame:
    """Stride factor of every user relative to the reference user's: user_id, theta, hops, part.

    ``chain`` multiplies ratios along shortest chains of users who share node pairs (ties averaged), until no user
    is new; ``lsq`` solves for the log factors with all ratios, as a network of scalar springs, in one Arrow group
    for each connected part of users. Without ``ref_user`` each part has its least user as reference; with it only
    that user's part has factors.
    """
    from pathgrid.embed import graph
    from pathgrid.runtime import checkpointed

    ratios = checkpointed(stride_ratios(pairs, robust))
    links = ratios.select(F.lit(0).alias("building_id"), F.col("user_id").alias("src"), F.col("other").alias("dst"))
    parts = checkpointed(graph.components(links).select(F.col("node_id").alias("user_id"), "part"))
    refs = parts.where(F.col("user_id") == (F.col("part") if ref_user is None else F.lit(int(ref_user)))).select("part", F.col("user_id").alias("ref"))
    if method == "lsq":
        import numpy as np

        def solve(rows: pd.DataFrame) -> pd.DataFrame:
            users, at = np.unique(np.concatenate([rows["user_id"], rows["other"]]), return_inverse=True)
            n, weight = len(rows), np.sqrt(rows["n"].to_numpy(float))
            a = np.zeros((len(users), len(users)))
            b = np.zeros(len(users))
            i, j, w, l = at[:n], at[n:], weight**2, np.log(rows["ratio"].to_numpy(float))  # noqa: E741
            np.add.at(a, (i, i), w), np.add.at(a, (j, j), w), np.add.at(a, (i, j), -w), np.add.at(a, (j, i), -w)
            np.add.at(b, i, w * l), np.add.at(b, j, -w * l)
            x = np.linalg.lstsq(a, b, rcond=None)[0]
            x -= x[np.searchsorted(users, rows["ref"].iloc[0])]
            return pd.DataFrame({"user_id": users, "theta": np.exp(x), "hops": 0, "part": rows["part"].iloc[0]})

        return ratios.join(parts, "user_id").join(refs, "part").groupBy("part").applyInPandas(solve, "user_id long, theta double, hops int, part long")
    known = checkpointed(refs.select(F.col("ref").cast("long").alias("user_id"), F.lit(1.0).alias("theta"), F.lit(0).alias("hops"), F.col("part").cast("long").alias("part")))
    hop = 0
    while True:
        hop += 1
        step = ratios.join(known.where(F.col("hops") == hop - 1).select(F.col("user_id").alias("other"), F.col("theta").alias("__t"), "part"), "other")
        fresh = step.join(known.select("user_id"), "user_id", "left_anti").groupBy("user_id", "part").agg(F.avg(F.col("ratio") * F.col("__t")).alias("theta"))
        fresh = checkpointed(fresh.select(F.col("user_id").cast("long").alias("user_id"), "theta", F.lit(hop).alias("hops"), "part"))
        if not fresh.limit(1).count():
            return known
        known = checkpointed(known.unionByName(fresh))


def scale_to_demographic(theta: DataFrame, value: float = DEMOGRAPHIC_STRIDE) -> DataFrame:
    """Metres of the unit stride: the mean factor is set to the demographic stride."""
    return theta.agg(F.avg("theta").alias("mean_theta"), F.count(F.lit(1)).alias("users")).withColumn("unit_m", F.lit(value) / F.col("mean_theta"))


def best_scale(coords: DataFrame, truth: DataFrame) -> DataFrame:
    """Least-squares scale from layout to truth after removing both centroids (node_id, x, y)."""
    both = coords.select("node_id", "x", "y").join(truth.select("node_id", F.col("x").alias("tx"), F.col("y").alias("ty")), "node_id")
    m = both.agg(F.avg("x").alias("mx"), F.avg("y").alias("my"), F.avg("tx").alias("mtx"), F.avg("ty").alias("mty"))
    c = both.crossJoin(F.broadcast(m))
    x, y, tx, ty = F.col("x") - F.col("mx"), F.col("y") - F.col("my"), F.col("tx") - F.col("mtx"), F.col("ty") - F.col("mty")
    return c.agg((F.sum(x * tx + y * ty) / F.sum(x * x + y * y)).alias("scale"))
