"""Embedders as DataFrame operators.

Packed: one Arrow group for each building, all buildings in parallel, one shuffle, no driver loop. Spread: one
graph too large for a task, as joins and aggregates over the pair statistics.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from pathgrid.embed import core, graph
from pathgrid.runtime import checkpointed

COORDS = "building_id int, node_id long, x double, y double, iterations int, converged boolean, energy double"
SNAPSHOTS = "building_id int, iter int, node_id long, x double, y double"
#: Rows of pair statistics up to which a building is solved in one task (about 100 bytes a row).
PACKED_PAIRS = 2_000_000


def pair_rows(edges: DataFrame, multi: bool = True) -> DataFrame:
    g = graph.as_lengths(graph.build_graph(edges, multi))
    return g.groupBy("building_id", "src", "dst").agg(F.count(F.lit(1)).alias("n"), F.sum("dx").alias("sx"), F.sum("dy").alias("sy"), F.sum(F.col("length") * F.col("length")).alias("sxx"), F.sum("length").alias("slen"))


def _network(rows: pd.DataFrame) -> core.Network:
    r = rows.sort_values(["src", "dst"])
    return core.network(r["src"].to_numpy(), r["dst"].to_numpy(), r["n"], r["sx"], r["sy"], r["sxx"], r["slen"])


def _start(net: core.Network, init: str, seed: int, warm: dict | None = None) -> np.ndarray:
    if init == "origin":
        return np.zeros((len(net.nodes), 2))
    return core.spread_start(net.nodes, seed)


def embed(edges: DataFrame, method: str = "vector", init: str = "origin", seed: int = 1, multi: bool = True, prev: DataFrame | None = None, **options) -> DataFrame:
    """COORDS of every building. ``method``: vector, scalar, anchor_free or exact; options go to the solver.

    ``prev`` (building_id, node_id, x, y) starts known nodes where they were; a new node starts at a known
    neighbour plus the mean measured displacement.
    """
    stats = pair_rows(edges, multi)

    def solve(rows: pd.DataFrame, known: pd.DataFrame | None) -> pd.DataFrame:
        net = _network(rows)
        p = _start(net, init, seed)
        if known is not None and len(known):
            at = {int(v): (x, y) for v, x, y in zip(known["node_id"], known["x"], known["y"], strict=True)}
            have = np.array([int(v) in at for v in net.nodes])
            p[have] = [at[int(v)] for v in net.nodes[have]]
            for _ in range(len(net.nodes)):
                edge = ~have[net.i] & have[net.j]
                if not edge.any():
                    break
                for e in np.flatnonzero(edge):
                    if not have[net.i[e]]:
                        p[net.i[e]] = p[net.j[e]] + net.s[e] / net.n[e]
                        have[net.i[e]] = True
        if method == "vector":
            r = core.vector_spring(net, p, **options)
        elif method == "scalar":
            r = core.scalar_spring(net, p, **options)
        elif method == "anchor_free":
            r = core.anchor_free(net, start=p, **options)
        else:
            r = core.Result(core.exact_layout(net), 0, True, [], {})
        e = net.mean_energy(r.p)
        return pd.DataFrame({"building_id": int(rows["building_id"].iloc[0]), "node_id": net.nodes, "x": r.p[:, 0], "y": r.p[:, 1], "iterations": r.iterations, "converged": r.converged, "energy": e})

    # a building is few bytes and much work, so buildings are dealt to a stated number of tasks, which Spark leaves as it is
    stats = stats.repartition(int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")), "building_id")
    if prev is None:
        return stats.groupBy("building_id").applyInPandas(lambda rows: solve(rows, None), COORDS)
    old = prev.select("building_id", "node_id", "x", "y")

    def solve_warm(rows: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        return solve(rows, known) if len(rows) else pd.DataFrame({c.split()[0]: [] for c in COORDS.split(", ")})

    return stats.groupBy("building_id").cogroup(old.groupBy("building_id")).applyInPandas(solve_warm, COORDS)


def snapshots(edges: DataFrame, method: str, iterations: tuple[int, ...], init: str = "random", seed: int = 1) -> DataFrame:
    """Coordinates after the chosen iterations."""

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        net = _network(rows)
        p = _start(net, init, seed)
        most = max(iterations)
        f = {"vector": core.vector_spring, "scalar": core.scalar_spring}.get(method)
        r = f(net, p, tol=0, max_iter=most, snapshots=iterations) if f else core.anchor_free(net, tol=-1, max_iter=most, snapshots=iterations)
        return pd.concat([pd.DataFrame({"building_id": int(rows["building_id"].iloc[0]), "iter": it, "node_id": net.nodes, "x": q[:, 0], "y": q[:, 1]}) for it, q in sorted(r.snapshots.items())])

    return pair_rows(edges).groupBy("building_id").applyInPandas(run, SNAPSHOTS)


# --- spread form ----------------------------------------------------------------------------------------


def affine_table(stats: DataFrame, damping: float = 0.5) -> tuple[DataFrame, DataFrame]:
    """The damped update as p = A p + c: entries (building_id, node_id, nb, a) with self-loops, and c.

    One step is then one join on the neighbour and one sum, and old coordinates are referenced once.
    """
    total = stats.groupBy("building_id", "src").agg(F.sum("n").alias("deg"), F.sum("sx").alias("cx"), F.sum("sy").alias("cy"))
    off = stats.join(total.select("building_id", "src", "deg"), ["building_id", "src"]).select("building_id", F.col("src").alias("node_id"), F.col("dst").alias("nb"), (F.lit(damping) * F.col("n") / F.col("deg")).alias("a"))
    loops = total.select("building_id", F.col("src").alias("node_id"), F.col("src").alias("nb"), F.lit(1.0 - damping).alias("a"))
    c = total.select("building_id", F.col("src").alias("node_id"), (F.lit(damping) * F.col("cx") / F.col("deg")).alias("cx"), (F.lit(damping) * F.col("cy") / F.col("deg")).alias("cy"))
    return off.unionByName(loops), c


def origin(stats: DataFrame) -> DataFrame:
    return stats.select("building_id", F.col("src").alias("node_id")).distinct().select("building_id", "node_id", F.lit(0.0).alias("x"), F.lit(0.0).alias("y"))


def spread_steps(entries: DataFrame, c: DataFrame, coords: DataFrame, steps: int) -> DataFrame:
    """``steps`` damped updates in one plan."""
    for _ in range(steps):
        moved = entries.join(coords.select("building_id", F.col("node_id").alias("nb"), "x", "y"), ["building_id", "nb"])
        sums = moved.groupBy("building_id", "node_id").agg(F.sum(F.col("a") * F.col("x")).alias("x"), F.sum(F.col("a") * F.col("y")).alias("y"))
        coords = sums.join(c, ["building_id", "node_id"]).select("building_id", "node_id", (F.col("x") + F.col("cx")).alias("x"), (F.col("y") + F.col("cy")).alias("y"))
    return coords


def vector_spring_spread(edges: DataFrame, damping: float = 0.5, tol: float = 1e-6, max_iter: int = 20_000, every: int = 10, start: DataFrame | None = None, multi: bool = True) -> DataFrame:
    """The vector-spring embedder for graphs of any size: ``every`` steps a job, cut through checkpoints.

    building_id, node_id, x, y, iterations, converged. The stop rule is that of the packed form: the normalised
    energy changes by less than ``tol`` in a step, and no node moves by more than ``max(1e-3, 1000 tol)``.
    Statistics are written once; buildings that have settled are left out of later jobs; only whether any is
    left reaches the driver.
    """
    stats = checkpointed(graph.edge_stats(graph.build_graph(edges, multi)))
    entries, c = (checkpointed(x) for x in affine_table(stats, damping))
    coords = origin(stats)
    if start is not None:
        known = start.select("building_id", "node_id", F.col("x").alias("__x"), F.col("y").alias("__y"))
        coords = coords.join(known, ["building_id", "node_id"], "left").select("building_id", "node_id", F.coalesce("__x", "x").alias("x"), F.coalesce("__y", "y").alias("y"))
    coords, done, taken = checkpointed(coords), None, 0
    own = ("building_id", "node_id", "x", "y")
    while True:
        taken += every
        before = checkpointed(spread_steps(entries, c, coords, every - 1)) if every > 1 else coords
        after = checkpointed(spread_steps(entries, c, before, 1).select(*own))
        both = after.join(before.select("building_id", "node_id", F.col("x").alias("ox"), F.col("y").alias("oy")), ["building_id", "node_id"])
        moved = both.groupBy("building_id").agg(F.max(F.greatest(F.abs(F.col("x") - F.col("ox")), F.abs(F.col("y") - F.col("oy")))).alias("moved"))
        change = graph.energy(stats, after).select("building_id", F.col("mean_energy").alias("e1")).join(graph.energy(stats, before).select("building_id", F.col("mean_energy").alias("e0")), "building_id")
        calm = moved.join(change, "building_id").where((F.col("moved") < max(1e-3, tol * 1e3)) & (F.abs(F.col("e1") - F.col("e0")) < tol))
        settled = checkpointed(calm.select("building_id"))
        ready = after.join(settled, "building_id", "left_semi").select(*own, F.lit(taken).alias("iterations"), F.lit(True).alias("converged"))
        done = ready if done is None else done.unionByName(ready)
        coords = checkpointed(after.join(settled, "building_id", "left_anti"))
        if not coords.limit(1).count():
            return done
        if taken >= max_iter:
            return done.unionByName(coords.select(*own, F.lit(taken).alias("iterations"), F.lit(False).alias("converged")))
        stats, entries, c = (x.join(settled, "building_id", "left_anti") for x in (stats, entries, c))


def plan(edges: DataFrame, prev: DataFrame | None = None, packed_pairs: int = PACKED_PAIRS, damping: float = 0.5, tol: float = 1e-6, max_iter: int = 20_000, multi: bool = True) -> DataFrame:
    """Packed for buildings whose statistics fit a task, spread for the others; chosen by counted pairs.

    Both forms take the same options and stop by the same rule: building_id, node_id, x, y, iterations, converged.
    """
    stats = graph.edge_stats(graph.build_graph(edges))
    size = checkpointed(stats.groupBy("building_id").agg(F.count(F.lit(1)).alias("pairs")))
    large = size.where(F.col("pairs") > packed_pairs).select("building_id")
    own = ("building_id", "node_id", "x", "y", "iterations", "converged")
    rest, known = edges, prev
    if large.limit(1).count():
        rest = edges.join(large, "building_id", "left_anti")
        known = None if prev is None else prev.join(large, "building_id", "left_anti")
    small = embed(rest, prev=known, damping=damping, tol=tol, max_iter=max_iter, multi=multi).select(*own)
    if rest is edges:
        return small
    spread = vector_spring_spread(edges.join(large, "building_id", "left_semi"), damping, tol, max_iter, start=prev, multi=multi)
    return small.unionByName(spread.select(*own))


# --- single steps of the scalar baseline, for inspection ------------------------------------------------


def scalar_step(stats: DataFrame, coords: DataFrame, delta: float = 0.25) -> DataFrame:
    """One synchronous step of the scalar springs (``stats`` with slen)."""
    p, q = coords.select("building_id", F.col("node_id").alias("src"), F.col("x").alias("px"), F.col("y").alias("py")), coords.select("building_id", F.col("node_id").alias("dst"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    both = stats.join(p, ["building_id", "src"]).join(q, ["building_id", "dst"])
    ux, uy = F.col("px") - F.col("qx"), F.col("py") - F.col("qy")
    d = F.sqrt(ux * ux + uy * uy)
    pull = F.when(d > 0, (F.col("slen") - F.col("n") * d) / d).otherwise(0.0)

    def moved(at: Column, u: Column) -> Column:
        return F.first(at) + F.lit(delta) * F.sum(pull * u) / F.sum("n")

    return both.groupBy("building_id", F.col("src").alias("node_id")).agg(moved(F.col("px"), ux).alias("x"), moved(F.col("py"), uy).alias("y"))
