"""Connected components of an edge table, with bounded work per task."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgrid.runtime import checkpointed


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """node, root (least node of its component) for every node of the undirected edges ``a``, ``b``.

    Each round every node takes the least label among its neighbours' and its own, then the label of that
    label (pointer jumping), so rounds grow with the logarithm of a path's length. Labels are checkpointed
    each round; a round moves two rows for an edge. Nodes of many edges are pre-aggregated on the map side.
    """
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where(F.col("a") != F.col("b")).distinct()
    both = checkpointed(both)
    labels = checkpointed(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("node"), F.least("a", "m").alias("root")))
    for _ in range(most_rounds):
        heard = both.join(labels, both["b"] == labels["node"]).groupBy("a").agg(F.min("root").alias("heard"))
        near = labels.join(heard, labels["node"] == heard["a"]).select("node", F.least("root", "heard").alias("near"), F.col("root").alias("old"))
        up = labels.select(F.col("node").alias("__at"), F.col("root").alias("__up"))
        jumped = near.join(up, near["near"] == up["__at"], "left")
        new = checkpointed(jumped.select("node", F.least("near", F.coalesce("__up", "near")).alias("root"), "old"))
        changed = new.where(F.col("root") != F.col("old")).limit(1).count()
        labels = new.select("node", "root")
        if not changed:
            return labels
    raise RuntimeError("components did not settle")
