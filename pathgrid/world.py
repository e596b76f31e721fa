"""A building with ground truth, carried by the given tables.

Anchors are a five by five lattice (nation), joined by five corridors and the two outer columns. Suppliers walk
complete rounds; orders are partial walks of a crowd of customers, each line a move to the next anchor, never straight back.
Every 1.5 s of walking gives one record of motion and one sweep over the emitters (suppliers).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

PATH_M, SIDE = 260.0, 5
CELL_M = PATH_M / 28
STEP_HZ, SCAN_S = 1.8, 1.5
HEADINGS = (90.0, 0.0, 270.0, 180.0)  # east, north, west, south


def anchors(nation: DataFrame) -> DataFrame:
    k = F.col("n_nationkey")
    return nation.select(F.lit(0).alias("building_id"), k.cast("long").alias("anchor_id"), (k % SIDE * F.lit(CELL_M)).alias("x"), (F.floor(k / SIDE) * F.lit(CELL_M)).alias("y"))


def segments(nation: DataFrame) -> DataFrame:
    k = F.col("n_nationkey").cast("long")
    across = nation.where(F.col("n_nationkey") % SIDE < SIDE - 1).select(k.alias("a"), (k + 1).alias("b"))
    along = nation.where((F.col("n_nationkey") % SIDE).isin(0, SIDE - 1) & (F.col("n_nationkey") < SIDE * (SIDE - 1))).select(k.alias("a"), (k + SIDE).alias("b"))
    return across.union(along)


def emitters(supplier: DataFrame, most: int = 21) -> DataFrame:
    """The floor's emitters: the first suppliers, again at other places where the table has fewer."""
    k = F.col("s_suppkey")
    side = F.lit((SIDE - 1) * CELL_M)
    own = supplier.where(k < most).crossJoin(F.broadcast(supplier.where(k < most).agg(F.count(F.lit(1)).alias("__n"))))
    own = own.withColumn("__j", F.explode(F.sequence(F.lit(0), F.lit(most - 1)))).withColumn("emitter_no", k + F.col("__j") * F.col("__n")).where(F.col("emitter_no") < most)
    x, y = (F.col("s_acctbal") + 1000) / 11000 * side, (k * 6151) % 10007 / F.lit(10007.0) * side
    return own.select(F.concat(F.lit("ap"), F.col("emitter_no").cast("string")).alias("emitter"), "emitter_no", F.pmod(x + F.col("__j") * 11.7, side).alias("ex"), F.pmod(y + F.col("__j") * 17.3, side).alias("ey"))


def legs(orders: DataFrame, lineitem: DataFrame, customer: DataFrame, supplier: DataFrame) -> DataFrame:
    """One row for each move of a walk, with the walker and their phone, in one of the buildings of the rounds. An order has few lines, so its moves
    are a fold over a short array."""
    lines = lineitem.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey", "l_suppkey", "l_discount", "l_tax"))).alias("lines"))
    fold = f"""aggregate(lines, named_struct('at', CAST(o_orderkey % {SIDE * SIDE} AS INT), 'prev', -1, 'path', CAST(array() AS array<struct<a:int,b:int,dir:int,turn:double,len:double>>)),
      (s, l) -> transform(array(filter(array(0, 1, 2, 3), m -> (s.prev < 0 OR m != (s.prev + 2) % 4) AND
          CASE m WHEN 0 THEN s.at % {SIDE} < {SIDE - 1} WHEN 2 THEN s.at % {SIDE} > 0 WHEN 1 THEN s.at % {SIDE} IN (0, {SIDE - 1}) AND s.at < {SIDE * (SIDE - 1)} ELSE s.at % {SIDE} IN (0, {SIDE - 1}) AND s.at >= {SIDE} END)),
        f -> transform(array(f[CAST(l.l_partkey % size(f) AS INT)]), m -> transform(array(s.at + CASE m WHEN 0 THEN 1 WHEN 1 THEN {SIDE} WHEN 2 THEN -1 ELSE -{SIDE} END), b ->
          named_struct('at', b, 'prev', m, 'path', concat(s.path, array(named_struct('a', s.at, 'b', b, 'dir', m, 'turn', l.l_discount - 0.05D, 'len', l.l_tax - 0.04D)))))[0])[0])[0],
      s -> s.path)"""
    walks = orders.join(lines, "o_orderkey").join(customer.select("c_custkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    gain = F.expr("array(0D, -3D, -6D, 2D, 4D)[CAST(pmod(crc32(CAST(c_mktsegment AS BINARY)), 5) AS INT)]")
    loss = F.coalesce(F.try_to_number(F.substring("o_orderpriority", 1, 1), F.lit("9")).cast("double") - 1, F.lit(0.0)) * 2
    buildings = F.greatest(F.lit(1), F.lit(1) + F.col("__top") / ROUNDS).cast("int")
    walks = walks.crossJoin(F.broadcast(supplier.agg(F.max("s_suppkey").alias("__top")))).withColumn("building_id", F.pmod(F.xxhash64("o_orderkey"), buildings).cast("int"))
    return walks.withColumn("__path", F.expr(fold)).select(
        "building_id", F.col("o_orderkey").alias("walk_id"), F.col("o_custkey").alias("user_id"), F.col("c_mktsegment").alias("device"), F.col("o_orderpriority").alias("placement"),
        gain.alias("gain"), loss.alias("loss"), F.col("o_orderdate").cast("timestamp").alias("start_ts"), F.size("__path").alias("n_legs"), F.posexplode("__path").alias("leg", "m"),
    ).select("building_id", "walk_id", "user_id", "device", "placement", "gain", "loss", "start_ts", "n_legs", "leg", "m.*")


#: A closed tour of all corridors without a turn on the spot: headings by number, and how many corridors of each.
TOUR = ((0, 4), (1, 1), (2, 4), (1, 1), (0, 4), (1, 1), (2, 4), (1, 1), (0, 4), (3, 4), (2, 4), (1, 4), (0, 4), (3, 1), (2, 4), (3, 3))
ROUNDS, ROUNDS_OF_USER = 28, 4


def tour() -> list[tuple[int, int, int]]:
    """The tour's legs: from, to, heading."""
    out, at = [], 0
    for heading, n in TOUR:
        for _ in range(n):
            to = at + (1, SIDE, -1, -SIDE)[heading]
            out.append((at, to, heading))
            at = to
    return out


def rounds(supplier: DataFrame) -> DataFrame:
    """One complete round for each supplier, as legs: all corridors, begun anywhere on the tour.

    Successive suppliers make a building of ``ROUNDS`` rounds (about two and a half hours) by seven walkers of
    ``ROUNDS_OF_USER`` rounds each, so buildings grow with the table. Errors of heading and length differ by leg.

    The table is one small file, and a supplier makes hundreds of records: suppliers are dealt to all tasks, and legs come
    from a join, not an explode, which Spark takes for no growth, so that it would broadcast what is made of them. They
    are dealt by ``walk_id``, which stays: what works by walk need not exchange the records made of them.
    """
    spark = supplier.sparkSession
    k = F.col("s_suppkey").cast("long")
    supplier = supplier.withColumn("walk_id", k).repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "walk_id")
    legs_ = F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b"), F.lit(d).alias("dir")) for a, b, d in tour()])
    n = len(tour())
    phone = F.col("s_nationkey") % 5
    base = supplier.select(
        "walk_id", F.expr(f"CAST(s_suppkey div {ROUNDS} AS INT)").alias("building_id"), F.expr(f"s_suppkey div {ROUNDS_OF_USER}").alias("user_id"), F.concat(F.lit("phone "), phone.cast("string")).alias("device"),
        F.concat(F.lit("placement "), (k % 5).cast("string")).alias("placement"), F.element_at(F.array(*[F.lit(float(g)) for g in (0, -3, -6, 2, 4)]), phone.cast("int") + 1).alias("gain"), (k % 5 * F.lit(2.0)).alias("loss"),
        F.timestamp_seconds(F.lit(1_704_067_200) + k % ROUNDS * 7200).alias("start_ts"), F.lit(n).alias("n_legs"), F.pmod(F.xxhash64(k), F.lit(n)).cast("int").alias("__start"), legs_.alias("__tour"),
    )
    numbers = spark.range(0, n, 1, 1).select(F.col("id").cast("int").alias("leg"))
    each = base.crossJoin(F.broadcast(numbers)).withColumn("m", F.expr(f"__tour[(__start + leg) % {n}]"))
    error = lambda name: F.pmod(F.xxhash64("walk_id", "leg", F.lit(name)), F.lit(2001)) / 1000 - 1
    return each.select("building_id", "walk_id", "user_id", "device", "placement", "gain", "loss", "start_ts", "n_legs", "leg", "m.*", (error("turn") * 0.05).alias("turn"), (error("length") * 0.04).alias("len"))


def walk_steps(leg_rows: DataFrame, noise: float = 1.0, side_m: float = 0.0, mode: str = "walk") -> DataFrame:
    """Records of motion with the true position, its leg (a to b) and distance in it.

    ``noise`` scales errors of heading (30 degrees) and of the step count (10 per cent); ``side_m`` is how far walkers
    keep from the middle of a wide path. ``mode``: ``walk``, ``slow`` (half as fast) or ``stop`` (a sweep is taken
    standing at its place; while walking it ends ``SCAN_S`` after most of it was heard, so a place is blurred).
    """
    cadence = F.lit(STEP_HZ) + (F.col("walk_id") % 5 - 2) * 0.05
    stride = F.lit(0.60) + F.col("user_id") % 23 / 100 + (cadence - STEP_HZ) * 0.35
    advance = stride * cadence * SCAN_S * (0.5 if mode == "slow" else 1.0)
    r = F.explode(F.sequence(F.ceil(F.greatest(F.lit(1e-9), F.col("leg") * CELL_M / advance)).cast("int"), F.ceil((F.col("leg") + 1) * CELL_M / advance).cast("int") - 1))
    has = F.ceil((F.col("leg") + 1) * CELL_M / advance) - 1 >= F.ceil(F.greatest(F.lit(1e-9), F.col("leg") * CELL_M / advance))
    rows = leg_rows.where(has).withColumn("seq_w", r).withColumn("stride_true", stride).withColumn("leg_m", F.col("seq_w") * advance - F.col("leg") * CELL_M)
    heading = F.element_at(F.array(*[F.lit(h) for h in HEADINGS]), F.col("dir") + 1)
    ax, ay = F.col("a") % SIDE * F.lit(CELL_M), F.floor(F.col("a") / SIDE) * F.lit(CELL_M)
    h = F.radians(heading)
    side = (F.col("user_id") % 7 - 3) / 3 * side_m
    building = F.col("building_id") if "building_id" in leg_rows.columns else F.lit(0)
    return rows.select(
        building.alias("building_id"), "walk_id", "user_id", "device", "placement", "gain", "loss", "leg", "a", "b", "leg_m", (F.col("walk_id") * 1000 + F.col("seq_w")).alias("scan_id"),
        (F.col("start_ts") + F.make_dt_interval(secs=F.col("seq_w") * F.lit(SCAN_S))).alias("ts"), "seq_w", (cadence * SCAN_S * (1 + F.col("len") * 2.5 * noise)).alias("n_steps"), cadence.alias("cadence_hz"),
        (heading + F.col("turn") * 600 * noise).alias("heading_deg"), F.lit(False).alias("mag_jump"), F.lit("walking").alias("motion"), "stride_true", F.lit(0.0 if mode == "stop" else 1.0).alias("blur"),
        (ax + F.col("leg_m") * F.sin(h) + side * F.cos(h)).alias("true_x"), (ay + F.col("leg_m") * F.cos(h) - side * F.sin(h)).alias("true_y"), (advance * F.sin(h)).alias("move_x"), (advance * F.cos(h)).alias("move_y"),
    )


def stride_training(steps: DataFrame) -> DataFrame:
    """What users are trained with: the stride of each of their walks at its cadence, known to two per cent."""
    each = steps.groupBy("user_id", "walk_id").agg(F.first("cadence_hz").alias("cadence_hz"), F.first("stride_true").alias("s"))
    return each.select("user_id", "cadence_hz", (F.col("s") * (1 + (F.pmod(F.xxhash64("walk_id", F.lit("stride")), F.lit(2001)) / 1000 - 1) * 0.02)).alias("stride_m"))


def true_samples(nation: DataFrame, samples: int = 10) -> DataFrame:
    """Even sample points inside each corridor: a, b, i, x, y."""
    p = anchors(nation).select(F.col("anchor_id").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    q = anchors(nation).select(F.col("anchor_id").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"))
    t = (F.col("i") + 0.5) / samples
    ends = segments(nation).join(p, "a").join(q, "b").withColumn("i", F.explode(F.sequence(F.lit(0), F.lit(samples - 1))))
    return ends.select("a", "b", "i", (F.col("ax") + t * (F.col("bx") - F.col("ax"))).alias("x"), (F.col("ay") + t * (F.col("by") - F.col("ay"))).alias("y"))


def two_floors(steps: DataFrame) -> DataFrame:
    """Each walk goes on, after three records on stairs where it ended, as the same walk on the floor above.

    Adds ``floor``; the walk's tour is closed, so it starts there where it left.
    """
    from pyspark.sql import Window

    last = F.max("seq_w").over(Window.partitionBy("walk_id"))
    low = steps.withColumn("__last", last).withColumn("floor", F.lit(0))
    moved = lambda df, by: df.withColumn("seq_w", F.col("seq_w") + by).withColumn("scan_id", F.col("scan_id") + by).withColumn("ts", F.col("ts") + F.make_dt_interval(secs=by * F.lit(SCAN_S)))
    high = moved(low, F.col("__last") + 3).withColumn("floor", F.lit(1)).withColumn("leg", F.col("leg") + 100)
    end = low.where(F.col("seq_w") == F.col("__last")).withColumn("__k", F.explode(F.sequence(F.lit(1), F.lit(3))))
    stairs = moved(end, F.col("__k")).drop("__k").withColumn("motion", F.lit("stairs")).withColumn("n_steps", F.lit(0.0)).withColumn("leg", F.lit(99)).withColumn("floor", F.lit(0))
    return low.unionByName(stairs).unionByName(high).drop("__last")


#: Set by reach: on a floor of 60 m a receiver that hears down to -85 dBm reaches half its side at this loss; on this
#: floor of 37 m half the side is reached at -79 dBm.
SENSITIVITY_DBM = -79.0


def sweeps(steps: DataFrame, aps: DataFrame, jitter_db: float = 2.0, sensitivity_dbm: float | None = None) -> DataFrame:
    """Readings of every emitter (tens of rows, broadcast) at each record: log-distance loss, device, placement,
    jitter. Emitters whose signal arrives below the sensitivity are not heard."""
    floor = SENSITIVITY_DBM if sensitivity_dbm is None else sensitivity_dbm
    near = steps.crossJoin(F.broadcast(aps))
    side = F.lit((SIDE - 1) * CELL_M)  # each building has its emitters elsewhere
    ex, ey = F.pmod(F.col("ex") + F.col("building_id") % 1000 * 7.3, side), F.pmod(F.col("ey") + F.col("building_id") % 1000 * 4.1, side)
    late = (F.pmod(F.xxhash64("emitter_no", "walk_id"), F.lit(1001)) / 1000) * F.col("blur")  # heard before the sweep ended
    d = F.hypot(F.col("true_x") - late * F.col("move_x") - ex, F.col("true_y") - late * F.col("move_y") - ey)
    j = (F.pmod(F.xxhash64("walk_id", "seq_w", "emitter_no"), F.lit(2001)) / 1000 - 1) * jitter_db
    dbm = F.lit(-40.0) - 30 * F.log10(F.greatest(d, F.lit(1.0))) + F.col("gain") - F.col("loss") + j
    heard = near.withColumn("__dbm", dbm).where(F.col("__dbm") - F.col("gain") + F.col("loss") >= floor)
    name = F.concat("emitter", F.when(F.col("floor") > 0, F.lit("-above")).otherwise(F.lit(""))) if "floor" in steps.columns else F.col("emitter")
    return heard.withColumn("emitter", name).select("building_id", "walk_id", "scan_id", "ts", "emitter", "emitter_no", F.col("emitter").alias("heard"), F.greatest(F.lit(-10000), F.round(F.col("__dbm") * 100)).cast("long").alias("rss_c"), F.col("seq_w").alias("seq"))
