"""Measurement graphs: statistics, alternatives, parts, checks."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from pathgrid.runtime import checkpointed


def build_graph(edges: DataFrame, multi: bool = True) -> DataFrame:
    """Every measurement from both ends: src, dst, dx, dy with (dx, dy) measuring p_src - p_dst.

    Repeats are kept, so a pair measured more often weighs more. ``multi=False`` is the alternative with one
    average measurement for each unordered pair.
    """
    base = edges.select("building_id", "src", "dst", "dx", "dy").where(F.col("src") != F.col("dst"))
    back = base.select("building_id", F.col("dst").alias("src"), F.col("src").alias("dst"), (-F.col("dx")).alias("dx"), (-F.col("dy")).alias("dy"))
    both = base.unionByName(back)
    return both if multi else both.groupBy("building_id", "src", "dst").agg(F.avg("dx").alias("dx"), F.avg("dy").alias("dy"))


def edge_stats(graph: DataFrame) -> DataFrame:
    """Lossless compression of a pair's measurements: n, sums, and sum of squares."""
    return graph.groupBy("building_id", "src", "dst").agg(
        F.count(F.lit(1)).alias("n"), F.sum("dx").alias("sx"), F.sum("dy").alias("sy"), F.sum(F.col("dx") * F.col("dx") + F.col("dy") * F.col("dy")).alias("sxx")
    )


def as_lengths(graph: DataFrame) -> DataFrame:
    """The magnitudes of the measured vectors, for methods that use distances only."""
    return graph.withColumn("length", F.hypot("dx", "dy"))


def energy(stats: DataFrame, coords: DataFrame) -> DataFrame:
    """Of each building: energy of summed residuals (each pair from both ends), that for each edge, and the
    edge energy that the update really lowers."""
    p, q = coords.select("building_id", F.col("node_id").alias("src"), F.col("x").alias("px"), F.col("y").alias("py")), coords.select("building_id", F.col("node_id").alias("dst"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    both = stats.join(p, ["building_id", "src"]).join(q, ["building_id", "dst"])
    ux, uy = F.col("px") - F.col("qx"), F.col("py") - F.col("qy")
    ex, ey = F.col("sx") - F.col("n") * ux, F.col("sy") - F.col("n") * uy
    pair = ex * ex + ey * ey
    edge = F.col("sxx") - 2 * (ux * F.col("sx") + uy * F.col("sy")) + F.col("n") * (ux * ux + uy * uy)
    return both.groupBy("building_id").agg(F.sum(pair).alias("energy"), (F.sum(pair) / (F.sum("n") / 2)).alias("mean_energy"), (F.sum(edge) / 2).alias("edge_energy"), (F.sum("n") / 2).alias("n_edges"))


def node_energy(stats: DataFrame, coords: DataFrame) -> DataFrame:
    """Residual energy of each node."""
    p, q = coords.select("building_id", F.col("node_id").alias("src"), F.col("x").alias("px"), F.col("y").alias("py")), coords.select("building_id", F.col("node_id").alias("dst"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    both = stats.join(p, ["building_id", "src"]).join(q, ["building_id", "dst"])
    ex, ey = F.col("sx") - F.col("n") * (F.col("px") - F.col("qx")), F.col("sy") - F.col("n") * (F.col("py") - F.col("qy"))
    return both.groupBy("building_id", F.col("src").alias("node_id")).agg(F.sum(ex * ex + ey * ey).alias("energy"))


def force_at(stats: DataFrame, coords: DataFrame, node: int, kind: str = "vector", delta: float = 0.25) -> DataFrame:
    """Net force on one node for its current position: mean residual vector, or the scalar springs' push."""
    own = stats.where(F.col("src") == node)
    p, q = coords.select("building_id", F.col("node_id").alias("src"), F.col("x").alias("px"), F.col("y").alias("py")), coords.select("building_id", F.col("node_id").alias("dst"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    both = own.join(p, ["building_id", "src"]).join(q, ["building_id", "dst"])
    ux, uy = F.col("px") - F.col("qx"), F.col("py") - F.col("qy")
    if kind == "vector":
        fx, fy, scale = F.col("sx") - F.col("n") * ux, F.col("sy") - F.col("n") * uy, F.lit(1.0)
    else:
        d = F.hypot(ux, uy)
        stretch = F.when(d > 0, (F.col("slen") - F.col("n") * d) / d).otherwise(0.0)
        fx, fy, scale = stretch * ux, stretch * uy, F.lit(delta)
    return both.groupBy("building_id", F.col("src").alias("node_id")).agg((F.first(scale) * F.sum(fx) / F.sum("n")).alias("fx"), (F.first(scale) * F.sum(fy) / F.sum("n")).alias("fy"))


def length_stats(graph: DataFrame) -> DataFrame:
    """edge_stats with the sum of measured lengths."""
    return as_lengths(graph).groupBy("building_id", "src", "dst").agg(F.count(F.lit(1)).alias("n"), F.sum("dx").alias("sx"), F.sum("dy").alias("sy"), F.sum("length").alias("slen"))


def fix_translation(coords: DataFrame, anchor: DataFrame | None = None, parts: DataFrame | None = None) -> DataFrame:
    """One shift for each connected part (building if no parts are given).

    ``anchor`` (building_id, node_id, ax, ay): known positions, whose mean offset is removed; a part without
    one, or all if there is none, gets its centroid at the origin.
    """
    placed = coords.withColumn("part", F.lit(0)) if parts is None else coords.join(parts.select("building_id", "node_id", "part"), ["building_id", "node_id"])
    if anchor is None:
        shift = placed.groupBy("building_id", "part").agg((-F.avg("x")).alias("sx"), (-F.avg("y")).alias("sy"))
    else:
        both = placed.join(anchor, ["building_id", "node_id"], "left")
        known = F.count("ax") > 0
        shift = both.groupBy("building_id", "part").agg(F.when(known, F.avg(F.col("ax") - F.when(F.col("ax").isNotNull(), F.col("x")))).otherwise(-F.avg("x")).alias("sx"), F.when(known, F.avg(F.col("ay") - F.when(F.col("ay").isNotNull(), F.col("y")))).otherwise(-F.avg("y")).alias("sy"))
    return placed.join(shift, ["building_id", "part"]).select("building_id", "node_id", "part", (F.col("x") + F.col("sx")).alias("x"), (F.col("y") + F.col("sy")).alias("y"))


#: Pairs up to which the parts of a building are found in one task.
PACKED_PAIRS = 2_000_000


def components(graph: DataFrame, most_rounds: int = 60, packed_pairs: int = PACKED_PAIRS) -> DataFrame:
    """building_id, node_id, part (least node of its connected part), by least labels with pointer jumping.

    A building whose pairs fit a task is one Arrow group, all buildings in parallel; a larger one is spread over joins.
    """
    pairs = checkpointed(graph.select("building_id", "src", "dst").union(graph.select("building_id", F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct())
    large = checkpointed(pairs.groupBy("building_id").agg(F.count(F.lit(1)).alias("__n")).where(F.col("__n") > packed_pairs).select("building_id"))
    if not large.limit(1).count():
        return _packed_components(pairs)
    spread = _spread_components(checkpointed(pairs.join(large, "building_id", "left_semi")), most_rounds)
    return _packed_components(pairs.join(large, "building_id", "left_anti")).unionByName(spread)


def _packed_components(pairs: DataFrame) -> DataFrame:
    types = dict(pairs.dtypes)

    def run(own: pd.DataFrame) -> pd.DataFrame:
        nodes, at = np.unique(np.concatenate([own["src"].to_numpy(), own["dst"].to_numpy()]), return_inverse=True)
        i, j = at[: len(own)], at[len(own) :]
        part = np.arange(len(nodes))
        while True:
            near = part.copy()
            np.minimum.at(near, i, part[j])
            near = near[near]
            if (near == part).all():
                return pd.DataFrame({"building_id": own["building_id"].iloc[0], "node_id": nodes, "part": nodes[part]})
            part = near

    tasks = int(pairs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return pairs.repartition(tasks, "building_id").groupBy("building_id").applyInPandas(run, f"building_id {types['building_id']}, node_id {types['src']}, part {types['src']}")


def _spread_components(pairs: DataFrame, most_rounds: int) -> DataFrame:
    labels = checkpointed(pairs.groupBy("building_id", "src").agg(F.min("dst").alias("m")).select("building_id", F.col("src").alias("node_id"), F.least("src", "m").alias("part")))
    for _ in range(most_rounds):
        heard = pairs.join(labels.select("building_id", F.col("node_id").alias("dst"), "part"), ["building_id", "dst"]).groupBy("building_id", "src").agg(F.min("part").alias("heard"))
        near = labels.join(heard.withColumnRenamed("src", "node_id"), ["building_id", "node_id"]).select("building_id", "node_id", F.col("part").alias("old"), F.least("part", "heard").alias("near"))
        up = labels.select("building_id", F.col("node_id").alias("near"), F.col("part").alias("up"))
        new = checkpointed(near.join(up, ["building_id", "near"], "left").select("building_id", "node_id", F.least("near", F.coalesce("up", "near")).alias("part"), "old"))
        changed = new.where(F.col("part") != F.col("old")).limit(1).count()
        labels = new.select("building_id", "node_id", "part")
        if not changed:
            return labels
    raise RuntimeError("components did not settle")


def triangle_violations(graph: DataFrame) -> DataFrame:
    """Of each building: node triples measured on all sides, and how many break the triangle inequality."""
    mean = as_lengths(graph).groupBy("building_id", "src", "dst").agg(F.avg("length").alias("l"))
    e = mean.where(F.col("src") < F.col("dst"))
    ab, bc, ac = e.alias("ab"), e.alias("bc"), e.alias("ac")
    tri = ab.join(bc, (F.col("ab.building_id") == F.col("bc.building_id")) & (F.col("ab.dst") == F.col("bc.src"))).join(ac, (F.col("ac.building_id") == F.col("ab.building_id")) & (F.col("ac.src") == F.col("ab.src")) & (F.col("ac.dst") == F.col("bc.dst")))
    x, y, z = F.col("ab.l"), F.col("bc.l"), F.col("ac.l")
    broken = (x > y + z) | (y > x + z) | (z > x + y)
    return tri.groupBy(F.col("ab.building_id").alias("building_id")).agg(F.count(F.lit(1)).alias("triangles"), F.sum(broken.cast("long")).alias("violations"))


def measurements_needed(n: str | Column) -> tuple[Column, Column]:
    """How many measurements place ``n`` nodes (an anchor counted as one of them): vectors, distances."""
    n = F.col(n) if isinstance(n, str) else n
    return n.alias("vectors"), (3 * n - 6).alias("distances")


def hops(graph: DataFrame, starts: DataFrame | None = None) -> DataFrame:
    """building_id, node_id, hops from the start node of each building (the least id if none is given), by frontier
    joins until no node is new. Nodes that cannot be reached have no row."""
    pairs = checkpointed(graph.select("building_id", "src", "dst").distinct())
    first = starts if starts is not None else pairs.groupBy("building_id").agg(F.min("src").alias("node_id"))
    known = checkpointed(first.select("building_id", "node_id", F.lit(0).alias("hops")))
    hop, front = 0, known
    while True:
        hop += 1
        reach = pairs.join(front.select("building_id", F.col("node_id").alias("src")), ["building_id", "src"]).select("building_id", F.col("dst").alias("node_id")).distinct()
        front = checkpointed(reach.join(known.select("building_id", "node_id"), ["building_id", "node_id"], "left_anti").withColumn("hops", F.lit(hop)))
        if not front.limit(1).count():
            return known
        known = checkpointed(known.unionByName(front))


def average_edges(graph: DataFrame) -> DataFrame:
    """One mean vector for each ordered pair."""
    return graph.groupBy("building_id", "src", "dst").agg(F.avg("dx").alias("dx"), F.avg("dy").alias("dy"), F.count(F.lit(1)).alias("n"))


def top_edges(graph: DataFrame, k: int = 3) -> DataFrame:
    """The k shortest measurements of each node."""
    w = Window.partitionBy("building_id", "src").orderBy("length", "dst", "dx", "dy")
    return as_lengths(graph).withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)
