"""How the given tables carry the engine's inputs: scans, steps, displacement graphs, fingerprints.

Each view is integer-exact and seed-free; its SQL twin stands in ``oracles``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

NODES_OF_BUILDING = 100
LINE_ORDER = ("l_orderkey", "l_partkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")


def scans(events: DataFrame, view: str = "master") -> DataFrame:
    """Radio readings. ``master``: one dense series for a walk; ``typed``: a series for each event type."""
    emitter = F.concat(F.lit("m"), (F.col("user_id") % 5).cast("string")) if view == "master" else F.col("event_type")
    base = events.select(
        F.expr("(user_id % 5) div 3").cast("int").alias("building_id"),
        F.col("user_id").alias("walk_id"),
        F.col("event_id").alias("scan_id"),
        F.col("ts").cast("timestamp").alias("ts"),
        emitter.alias("emitter"),
        F.col("event_type").alias("heard"),
        (F.lit(-10000) + F.expr("least(CAST(round(value * 100) AS BIGINT), 14000) div 2")).alias("rss_c"),
    )
    order = Window.partitionBy("walk_id", "emitter").orderBy("ts", "scan_id")
    return base.withColumn("seq", F.row_number().over(order))


def steps(events: DataFrame) -> DataFrame:
    """Inertial bursts: step counts, cadence, heading, disturbed magnetometer, motion state."""
    order = Window.partitionBy("walk_id").orderBy("ts", "scan_id")
    k = F.get_json_object("props", "$.k").cast("long")
    base = events.select(F.expr("(user_id % 5) div 3").cast("int").alias("building_id"), F.col("user_id").alias("walk_id"), F.col("event_id").alias("scan_id"), F.col("ts").cast("timestamp").alias("ts"), k.alias("k"))
    us = F.unix_micros("ts")
    out = base.withColumn("seq_w", F.row_number().over(order)).withColumn("__gap", us - F.lag(us).over(order))
    b = F.expr("(seq_w - 1) div 8")
    turn = (b * b * b + F.col("walk_id") * b) % 4
    return out.select(
        "building_id", "walk_id", "scan_id", "ts", "seq_w",
        F.coalesce(F.expr("1 + (__gap div 1000000) % 20"), F.lit(1)).cast("int").alias("n_steps"),
        (F.lit(1.4) + F.second("ts") / 100).alias("cadence_hz"),
        (F.lit(90.0) * turn + (F.col("k") - 50) * F.lit(0.3)).alias("heading_deg"),
        (F.col("k") >= 95).alias("mag_jump"),
        F.when(F.col("k") < 3, "elevator").when(F.col("k") == 3, "stairs").otherwise("walking").alias("motion"),
    )


def spring_nodes(supplier: DataFrame, size: int = NODES_OF_BUILDING) -> DataFrame:
    """True node positions in 100 by 100 squares; a building has ``size`` suppliers, successive by key."""
    return supplier.select(F.expr(f"CAST(s_suppkey div {size} AS INT)").alias("building_id"), F.col("s_suppkey").alias("node_id"), ((F.col("s_acctbal") + 1000) / 110).alias("x"), (((F.col("s_suppkey") * 6151) % 10007) / F.lit(100.07)).alias("y"))


def spring_edges(supplier: DataFrame, lineitem: DataFrame, n: int = 4, variant: str = "near", size: int = NODES_OF_BUILDING, noise: float = 1.0) -> DataFrame:
    """Noisy displacement measurements: ``n`` of each node, to near nodes or to any.

    ``noise`` scales both errors. Nodes are compared with those of their building only, of which there are ``size``.
    """
    runs = spring_runs(supplier, lineitem, (n,), variant, size, 1, (noise,))
    return runs.select("building_id", "src", "dst", (F.col("src") * 1000 + F.col("k")).alias("edge_id"), "dx", "dy")


def spring_runs(supplier: DataFrame, lineitem: DataFrame, edges: tuple[int, ...], variant: str = "near", size: int = NODES_OF_BUILDING, reps: int = 1, noises: tuple[float, ...] = (1.0,)) -> DataFrame:
    """The measurements of several experiments in one plan: n_edges, rep, noise, building_id, src, dst, k, dx, dy.

    Repetition r with n edges takes lines r * n + 1 to (r + 1) * n of each node. Lines are numbered once and
    nodes ranked once; the experiments are an explode of a numbered line.
    """
    nodes = spring_nodes(supplier, size)
    count = nodes.groupBy("building_id").agg(F.count(F.lit(1)).alias("n_nodes"))
    sized = nodes.join(count, "building_id").select("building_id", F.col("node_id").alias("l_suppkey"), F.col("x").alias("px"), F.col("y").alias("py"), "n_nodes")
    own = lineitem.select(*LINE_ORDER, "l_suppkey").join(sized, "l_suppkey")
    if variant == "any":
        own = own.withColumn("dst", F.col("building_id") * F.lit(size).cast("long") + F.col("l_partkey") % F.col("n_nodes")).where(F.col("dst") != F.col("l_suppkey"))
    most = reps * max(edges)
    place = F.row_number().over(Window.partitionBy("l_suppkey").orderBy(*LINE_ORDER))
    numbered = own.withColumn("k", place).where(F.col("k") <= most)
    runs = numbered.withColumn("n_edges", F.explode(F.array(*[F.lit(n) for n in edges]))).withColumn("rep", F.expr("CAST((k - 1) div n_edges AS INT)")).where(F.col("rep") < reps)
    runs = runs.withColumn("noise", F.explode(F.array(*[F.lit(float(x)) for x in noises])))
    to = nodes.select("building_id", F.col("node_id").alias("dst"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    if variant == "any":
        placed = runs.join(to, ["building_id", "dst"])
    else:
        a, b = nodes.alias("a"), to.alias("b")
        distance = F.pow(F.col("a.x") - F.col("b.qx"), 2) + F.pow(F.col("a.y") - F.col("b.qy"), 2)
        pairs = a.join(b, (F.col("a.building_id") == F.col("b.building_id")) & (F.col("a.node_id") != F.col("b.dst")))
        near = F.row_number().over(Window.partitionBy("l_suppkey").orderBy("d2", "dst"))
        ranks = pairs.select(F.col("a.node_id").alias("l_suppkey"), "b.dst", "b.qx", "b.qy", distance.alias("d2")).withColumn("rank", near).where(F.col("rank") <= 20)
        pool = F.least(F.when(F.col("n_edges") <= 8, 12).otherwise(20), F.col("n_nodes") - 1)
        placed = runs.where("n_nodes > 1").withColumn("rank", F.lit(1) + F.col("l_partkey") % pool).join(ranks.drop("d2"), ["l_suppkey", "rank"])
    turn = F.radians((F.col("l_discount") - 0.05) * 600 * F.col("noise"))
    scale = F.lit(1.0) + (F.col("l_tax") - 0.04) * 2.5 * F.col("noise")
    dx, dy = F.col("px") - F.col("qx"), F.col("py") - F.col("qy")
    return placed.select(
        "n_edges", "rep", "noise", "building_id", F.col("l_suppkey").alias("src"), "dst", "k",
        (scale * (dx * F.cos(turn) - dy * F.sin(turn))).alias("dx"), (scale * (dx * F.sin(turn) + dy * F.cos(turn))).alias("dy"),
    )


def fingerprints(embeddings: DataFrame) -> DataFrame:
    """Radio vectors: strength differences, neighbours of at least 10 dB, and the master's peak."""
    emb = F.transform("embedding", lambda v: v.cast("double"))
    neigh = F.expr("map_from_entries(filter(transform(__e, (v, i) -> named_struct('key', concat('ap', i), 'value', v * 100D)), s -> abs(s.value) >= 10D))")
    node = F.col("vec_id")
    return embeddings.withColumn("__e", emb).select(
        node.alias("fp_id"), F.concat(F.lit("ap"), F.col("label").cast("string")).alias("emitter"), F.transform("__e", lambda v: v * 100).alias("rss_diff"), neigh.alias("neigh"),
        (F.lit(-40.0) - node % 36).alias("master_peak"), ((node * 37) % 101 * F.lit(1.0)).alias("x"), (((node * 6151) % 10007) / F.lit(100.07)).alias("y"),
    )


def micros(c: Column | str) -> Column:
    return F.unix_micros(c)
