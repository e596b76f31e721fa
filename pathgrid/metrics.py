"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

def landmark_deviation(sightings: DataFrame, by: tuple[str, ...] = ("node_id",), x: str = "true_x", y: str = "true_y") -> DataFrame:
    """Distance of each sighting to the centre of its node (in each setting, if ``by`` names one)."""
    w = Window.partitionBy(*by)
    return sightings.withColumn("deviation", F.hypot(F.col(x) - F.avg(x).over(w), F.col(y) - F.avg(y).over(w)))


def center_offset(sightings: DataFrame, setting: str, node: str = "node_id", x: str = "true_x", y: str = "true_y") -> DataFrame:
    """Distance between the centres of one node in two settings."""
    c = sightings.groupBy(node, setting).agg(F.avg(x).alias("x"), F.avg(y).alias("y"))
    a, b = c.alias("a"), c.alias("b")
    both = a.join(b, (F.col(f"a.{node}") == F.col(f"b.{node}")) & (F.col(f"a.{setting}") < F.col(f"b.{setting}")))
    return both.select(F.col(f"a.{node}").alias(node), F.col(f"a.{setting}").alias("setting_a"), F.col(f"b.{setting}").alias("setting_b"), F.hypot(F.col("a.x") - F.col("b.x"), F.col("a.y") - F.col("b.y")).alias("offset"))


def _pairs(coords: DataFrame, truth: DataFrame, key: str) -> DataFrame:
    both = coords.select("building_id", key, "x", "y").join(truth.select("building_id", key, F.col("x").alias("tx"), F.col("y").alias("ty")), ["building_id", key])
    a, b = both.alias("a"), both.alias("b")
    return a.join(b, (F.col("a.building_id") == F.col("b.building_id")) & (F.col(f"a.{key}") < F.col(f"b.{key}")))


def _sampled_pairs(coords: DataFrame, truth: DataFrame, partners: int) -> DataFrame:
    """Each node with ``partners`` others of its building, those that follow it in orders by different hashes."""
    both = coords.select("building_id", "node_id", "x", "y").join(truth.select("building_id", "node_id", F.col("x").alias("tx"), F.col("y").alias("ty")), ["building_id", "node_id"])
    rounds = both.withColumn("__r", F.explode(F.sequence(F.lit(1), F.lit(partners)))).withColumn("a", F.struct("building_id", "node_id", "x", "y", "tx", "ty"))
    w = Window.partitionBy("building_id", "__r").orderBy(F.xxhash64("node_id", "__r"), "node_id")
    return rounds.withColumn("b", F.lead("a").over(w)).where(F.col("b").isNotNull()).select("a", "b")


def ger(coords: DataFrame, truth: DataFrame, mode: str = "scalar", partners: int | None = None) -> DataFrame:
    """Global energy ratio of each building; pairs at true distance 0 are left out.

    ``partners``: for buildings of very many nodes, so many random partners of each node instead of all pairs.
    """
    p = _pairs(coords, truth, "node_id") if partners is None else _sampled_pairs(coords, truth, partners)
    dqx, dqy = F.col("a.x") - F.col("b.x"), F.col("a.y") - F.col("b.y")
    dpx, dpy = F.col("a.tx") - F.col("b.tx"), F.col("a.ty") - F.col("b.ty")
    true = F.hypot(dpx, dpy)
    err = F.hypot(dqx, dqy) - true if mode == "scalar" else F.hypot(dqx - dpx, dqy - dpy)
    return p.withColumn("__t", true).where(F.col("__t") > 0).groupBy(F.col("a.building_id").alias("building_id")).agg(F.sqrt(F.avg(F.pow(err / F.col("__t"), F.lit(2)))).alias("ger"), F.count(F.lit(1)).alias("pairs"))


def gdm(anchors: DataFrame, truth: DataFrame, key: str = "anchor_id") -> DataFrame:
    """Graph discrepancy: difference of inferred and real distance of every anchor pair."""
    p = _pairs(anchors, truth, key)
    d = F.hypot(F.col("a.x") - F.col("b.x"), F.col("a.y") - F.col("b.y")) - F.hypot(F.col("a.tx") - F.col("b.tx"), F.col("a.ty") - F.col("b.ty"))
    return p.select(F.col("a.building_id").alias("building_id"), F.col(f"a.{key}").alias("a"), F.col(f"b.{key}").alias("b"), F.abs(d).alias("gdm"))


def alignment(anchors: DataFrame, truth: DataFrame, align: str | int = "centroid", key: str = "anchor_id") -> DataFrame:
    """One shift (building_id, sx, sy) from inferred to real: at an anchor, or at the centroid of all of them."""
    both = anchors.select("building_id", key, "x", "y").join(truth.select("building_id", key, F.col("x").alias("tx"), F.col("y").alias("ty")), ["building_id", key])
    at = both if align == "centroid" else both.where(F.col(key) == align)
    return at.groupBy("building_id").agg(F.avg(F.col("tx") - F.col("x")).alias("sx"), F.avg(F.col("ty") - F.col("y")).alias("sy"))


def sample_polyline(line: str = "polyline", samples: int = 10) -> Column:
    """Even sample points by length of an array of points (x, y): array of (i, x, y)."""
    along = f"""aggregate(sequence(1, size({line})), array(0D), (c, k) -> IF(k = 1, c, concat(c, array(element_at(c, -1) +
      sqrt(pow({line}[k - 1].x - {line}[k - 2].x, 2) + pow({line}[k - 1].y - {line}[k - 2].y, 2))))))"""
    at = f"""transform(sequence(0, {samples - 1}), i -> transform(array(least(greatest(1, size({line}) - 1), size(filter(c, v -> v <= i * element_at(c, -1) / {max(1, samples - 1)}D)))), j ->
      transform(array(coalesce(try_divide(i * element_at(c, -1) / {max(1, samples - 1)}D - c[j - 1], coalesce(get(c, j), c[j - 1]) - c[j - 1]), 0D)), f ->
        named_struct('i', i, 'x', {line}[j - 1].x + f * (coalesce(get({line}, j).x, {line}[j - 1].x) - {line}[j - 1].x), 'y', {line}[j - 1].y + f * (coalesce(get({line}, j).y, {line}[j - 1].y) - {line}[j - 1].y)))[0])[0])"""
    return F.expr(f"transform(array({along}), c -> {at})[0]")


def sdm_points(points: DataFrame, truth: DataFrame, shift: DataFrame) -> DataFrame:
    """Shape discrepancy: distance of matching sample points (a, b, i, x, y) after one shift of each building."""
    keys = [c for c in ("building_id", "a", "b", "i") if c in truth.columns]
    both = points.join(truth.withColumnsRenamed({"x": "tx", "y": "ty"}), keys).join(shift, "building_id")
    return both.select("building_id", "a", "b", "i", F.hypot(F.col("x") + F.col("sx") - F.col("tx"), F.col("y") + F.col("sy") - F.col("ty")).alias("sdm"))


def sdm(paths: DataFrame, truth: DataFrame, shift: DataFrame, samples: int = 10) -> DataFrame:
    """The same of inferred and real polylines (building_id, a, b, polyline), each sampled evenly by length."""

    def points(lines: DataFrame) -> DataFrame:
        keys = [c for c in ("building_id", "a", "b") if c in lines.columns]
        return lines.select(*keys, F.inline(sample_polyline("polyline", samples)))

    return sdm_points(points(paths), points(truth), shift)


def cdf(df: DataFrame, value: str, by: tuple[str, ...] = ()) -> DataFrame:
    """Share of values at most each distinct value; aggregated first, so a window holds distinct values only."""
    counts = df.groupBy(*by, value).agg(F.count(F.lit(1)).alias("__n"))
    w = Window.partitionBy(*by) if by else Window.partitionBy(F.lit(0))
    upto = w.orderBy(value).rowsBetween(Window.unboundedPreceding, 0)
    return counts.withColumn("share", F.sum("__n").over(upto) / F.sum("__n").over(w)).drop("__n")


def percentiles(df: DataFrame, value: str, by: tuple[str, ...] = (), at: tuple[float, ...] = (0.5, 0.7, 0.75, 0.9, 0.95), exact: bool = True) -> DataFrame:
    """Percentiles, mean, maximum and count; ``exact=False`` for very large inputs."""
    f = (lambda p: F.percentile(value, p)) if exact else (lambda p: F.percentile_approx(value, p, 10_000))
    return df.groupBy(*by).agg(*[f(p).alias(f"p{round(p * 100)}") for p in at], F.avg(value).alias("mean"), F.max(value).alias("max"), F.count(F.lit(1)).alias("n"))


def loc_error(estimates: DataFrame) -> DataFrame:
    """Adds ``error`` to rows with x, y, true_x, true_y."""
    return estimates.withColumn("error", F.hypot(F.col("x") - F.col("true_x"), F.col("y") - F.col("true_y")))


def coverage(steps: DataFrame) -> DataFrame:
    """Walks, bursts, steps and minutes of each building."""
    per = steps.groupBy("building_id", "walk_id").agg(F.count(F.lit(1)).alias("bursts"), F.sum("n_steps").alias("steps"), ((F.unix_micros(F.max("ts")) - F.unix_micros(F.min("ts"))) / 60_000_000).alias("minutes"))
    return per.groupBy("building_id").agg(F.count(F.lit(1)).alias("walks"), F.sum("bursts").alias("bursts"), F.sum("steps").alias("steps"), F.sum("minutes").alias("minutes"))


def upload_volume(sightings: DataFrame, steps: DataFrame) -> DataFrame:
    """Bytes for 100 steps of what a phone sends: sightings and one turn record for each change of direction."""
    sent = sightings.groupBy("walk_id").agg(F.sum(F.length(F.to_json(F.struct("emitter", "d_in", "d_out", "peak_dbm", "neigh")))).alias("bytes"))
    turns = steps.groupBy("walk_id").agg(F.sum("n_steps").alias("steps"), (F.count(F.lit(1)) * 12).alias("turn_bytes"))
    both = turns.join(sent, "walk_id", "left")
    return both.agg(F.sum("steps").alias("steps"), F.sum(F.coalesce("bytes", F.lit(0)) + F.col("turn_bytes")).alias("bytes")).withColumn("bytes_per_100_steps", F.col("bytes") / F.col("steps") * 100)


def landmarks_per_emitter(nodes: DataFrame) -> DataFrame:
    return nodes.groupBy("building_id", "emitter").agg(F.count(F.lit(1)).alias("nodes"))


def detection_pr(points: DataFrame, truth: DataFrame, tolerance: int = 2) -> DataFrame:
    """Precision and recall of turning points (walk_id, emitter, peak_seq) against truth (walk_id, emitter, true_seq)."""
    t = truth.select("walk_id", "emitter", "true_seq").distinct()
    hit = points.select("walk_id", "emitter", "peak_seq").join(t, ["walk_id", "emitter"]).where(F.abs(F.col("peak_seq") - F.col("true_seq")) <= tolerance)
    n_p, n_t = points.agg(F.count(F.lit(1)).alias("points")), t.agg(F.count(F.lit(1)).alias("truth"))
    hits = hit.agg(F.countDistinct("walk_id", "emitter", "peak_seq").alias("hit_points"), F.countDistinct("walk_id", "emitter", "true_seq").alias("hit_truth"))
    return n_p.crossJoin(n_t).crossJoin(hits).select("*", (F.col("hit_points") / F.col("points")).alias("precision"), (F.col("hit_truth") / F.col("truth")).alias("recall"))


def cluster_quality(labelled: DataFrame, label: str = "node_id", truth: str = "true_id") -> DataFrame:
    """Purity, and precision, recall and F1 of pairs, from the counts of each (label, truth) cell."""
    cell = labelled.groupBy(label, truth).agg(F.count(F.lit(1)).alias("n"))
    pairs = lambda n: F.col(n) * (F.col(n) - 1) / 2
    a = cell.agg(F.sum(pairs("n")).alias("tp"), F.sum("n").alias("total"))
    b = cell.groupBy(label).agg(F.sum("n").alias("n"), F.max("n").alias("top")).agg(F.sum(pairs("n")).alias("said"), F.sum("top").alias("top"))
    c = cell.groupBy(truth).agg(F.sum("n").alias("n")).agg(F.sum(pairs("n")).alias("real"))
    out = a.crossJoin(b).crossJoin(c)
    return out.select((F.col("top") / F.col("total")).alias("purity"), (F.col("tp") / F.greatest("said", F.lit(1))).alias("precision"), (F.col("tp") / F.greatest("real", F.lit(1))).alias("recall"), (2 * F.col("tp") / F.greatest(F.col("said") + F.col("real"), F.lit(1))).alias("f1"))
