"""From tracks and placed nodes to a pathway map."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from pathgrid.functions import ang_diff, norm_deg


def snippets(track: DataFrame) -> DataFrame:
    """Parts of walks between two successive landmarks; open ends are dropped.

    ``track``: building_id, walk_id, seq_w, x_dr, y_dr, node_id (null off landmarks). A landmark's row ends
    one snippet and begins the next. Adds snippet (number within the walk), src and dst.
    """
    w = Window.partitionBy("walk_id").orderBy("seq_w")
    n = F.count("node_id").over(w.rowsBetween(Window.unboundedPreceding, 0))
    cut = track.withColumn("__n", n).withColumn("snippet", F.explode(F.when(F.col("node_id").isNotNull(), F.array(F.col("__n") - 1, F.col("__n"))).otherwise(F.array("__n"))))
    part = Window.partitionBy("walk_id", "snippet").orderBy("seq_w").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    ends = cut.withColumn("src", F.first("node_id").over(part)).withColumn("dst", F.last("node_id").over(part)).withColumn("__k", F.count("node_id").over(part))
    return ends.where((F.col("snippet") > 0) & (F.col("__k") == 2)).drop("__n", "__k")


def drop_uturn_snippets(snips: DataFrame, tolerance: float = 30.0, min_step: float = 1e-6) -> DataFrame:
    """Snippets in which no move is nearly opposite to the one before."""
    w = Window.partitionBy("walk_id", "snippet").orderBy("seq_w")
    dx, dy = F.col("x_dr") - F.lag("x_dr").over(w), F.col("y_dr") - F.lag("y_dr").over(w)
    moved = snips.withColumn("__h", F.when(F.hypot(dx, dy) > min_step, norm_deg(F.degrees(F.atan2(dx, dy)))))
    last = F.last("__h", ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, -1))
    flagged = moved.withColumn("__u", F.coalesce((F.abs(ang_diff("__h", last)) > 180 - tolerance).cast("int"), F.lit(0)))
    bad = flagged.groupBy("walk_id", "snippet").agg(F.max("__u").alias("__u")).where(F.col("__u") == 1)
    return snips.join(bad, ["walk_id", "snippet"], "left_anti")


def calibrate(snips: DataFrame, coords: DataFrame, mode: str = "similarity") -> DataFrame:
    """Adds x, y: the snippet stretched and turned (one complex ratio) so that its ends meet the placed nodes.

    ``spread`` shares the end residual along the walked length; ``none`` only shifts to the first node. A
    snippet without extent is spread.
    """
    part = Window.partitionBy("walk_id", "snippet").orderBy("seq_w")
    whole = part.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    step = F.hypot(F.col("x_dr") - F.lag("x_dr").over(part), F.col("y_dr") - F.lag("y_dr").over(part))
    s = snips.withColumn("__s", F.coalesce(step, F.lit(0.0))).withColumn("__walked", F.sum("__s").over(part.rowsBetween(Window.unboundedPreceding, 0)))
    for c in ("x", "y"):
        s = s.withColumn(f"__{c}0", F.first(f"{c}_dr").over(whole)).withColumn(f"__{c}1", F.last(f"{c}_dr").over(whole))
    s = s.withColumn("__total", F.max("__walked").over(whole)).withColumn("__i", F.row_number().over(part) - 1).withColumn("__m", F.count(F.lit(1)).over(whole) - 1)
    a = coords.select("building_id", F.col("node_id").alias("src"), F.col("x").alias("__ax"), F.col("y").alias("__ay"))
    b = coords.select("building_id", F.col("node_id").alias("dst"), F.col("x").alias("__bx"), F.col("y").alias("__by"))
    j = s.join(a, ["building_id", "src"]).join(b, ["building_id", "dst"])
    zx, zy = F.col("__x1") - F.col("__x0"), F.col("__y1") - F.col("__y0")
    px, py = F.col("__bx") - F.col("__ax"), F.col("__by") - F.col("__ay")
    n2 = zx * zx + zy * zy
    cr, ci = F.try_divide(px * zx + py * zy, n2), F.try_divide(py * zx - px * zy, n2)
    dx, dy = F.col("x_dr") - F.col("__x0"), F.col("y_dr") - F.col("__y0")
    t = F.when(F.col("__total") > 0, F.col("__walked") / F.col("__total")).otherwise(F.try_divide(F.col("__i"), F.col("__m").cast("double")))
    spread_x, spread_y = F.col("__ax") + dx + (px - zx) * t, F.col("__ay") + dy + (py - zy) * t
    if mode == "none":
        x, y = F.col("__ax") + dx, F.col("__ay") + dy
    elif mode == "spread":
        x, y = spread_x, spread_y
    else:
        x, y = F.when(n2 > 1e-12, F.col("__ax") + cr * dx - ci * dy).otherwise(spread_x), F.when(n2 > 1e-12, F.col("__ay") + ci * dx + cr * dy).otherwise(spread_y)
    return j.withColumn("x", x).withColumn("y", y).select(*snips.columns, "x", "y")


def segments(calibrated: DataFrame) -> DataFrame:
    """Moves between successive points of a snippet: x0, y0, x1, y1."""
    w = Window.partitionBy("walk_id", "snippet").orderBy("seq_w")
    out = calibrated.select("building_id", "walk_id", "snippet", "seq_w", F.lag("x").over(w).alias("x0"), F.lag("y").over(w).alias("y0"), F.col("x").alias("x1"), F.col("y").alias("y1"))
    return out.where(F.col("x0").isNotNull())


def expand(calibrated: DataFrame, cell: float = 0.25, half_width: float = 1.0, falloff: str = "linear") -> DataFrame:
    """Weighted cells under each snippet: building_id, walk_id, snippet, ix, iy, w.

    A segment covers cells within half the path width; the weight falls with the distance to its line; a
    snippet counts once for a cell, with the largest weight.
    """
    low = lambda a, b: F.floor((F.least(a, b) - half_width) / cell).cast("int")
    high = lambda a, b: F.floor((F.greatest(a, b) + half_width) / cell).cast("int")
    s = segments(calibrated)
    boxed = s.withColumn("ix", F.explode(F.sequence(low("x0", "x1"), high("x0", "x1")))).withColumn("iy", F.explode(F.sequence(low("y0", "y1"), high("y0", "y1"))))
    cx, cy = (F.col("ix") + 0.5) * cell, (F.col("iy") + 0.5) * cell
    vx, vy = F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")
    n2 = vx * vx + vy * vy
    t = F.when(n2 > 0, F.greatest(F.lit(0.0), F.least(F.lit(1.0), ((cx - F.col("x0")) * vx + (cy - F.col("y0")) * vy) / n2))).otherwise(0.0)
    d = F.sqrt(F.pow(cx - F.col("x0") - t * vx, 2) + F.pow(cy - F.col("y0") - t * vy, 2))
    w = 1 - d / half_width if falloff == "linear" else F.when(d < half_width, F.exp(-0.5 * F.pow(d / (half_width / 2), 2))).otherwise(0.0)
    return boxed.withColumn("w", w).where(F.col("w") > 0).groupBy("building_id", "walk_id", "snippet", "ix", "iy").agg(F.max("w").alias("w"))


def overlay(cells: DataFrame) -> DataFrame:
    """Weights of all snippets added up by cell."""
    return cells.groupBy("building_id", "ix", "iy").agg(F.sum("w").alias("w"))


def shrink(raster: DataFrame, pct: float = 0.3, radius: int = 8, local: bool = True) -> DataFrame:
    """Keeps cells of at least a share of the largest weight near them (within ``radius`` cells, a square).

    The square's maximum is taken along rows, then along columns (a range window over one column). ``local=False`` takes the largest weight of the building instead.
    """
    if not local:
        top = raster.groupBy("building_id").agg(F.max("w").alias("__top"))
        return raster.join(F.broadcast(top), "building_id").where(F.col("w") >= pct * F.col("__top")).drop("__top")
    # row maxima are also needed where a row has no cell of its own, so cells report to their row first
    spread = raster.select("building_id", "iy", F.explode(F.sequence(F.col("ix") - radius, F.col("ix") + radius)).alias("ix"), "w").groupBy("building_id", "ix", "iy").agg(F.max("w").alias("__r"))
    column = Window.partitionBy("building_id", "ix").orderBy("iy").rangeBetween(-radius, radius)
    top = spread.withColumn("__top", F.max("__r").over(column)).select("building_id", "ix", "iy", "__top")
    return raster.join(top, ["building_id", "ix", "iy"]).where(F.col("w") >= pct * F.col("__top")).drop("__top")


def _around(raster: DataFrame, own: bool) -> DataFrame:
    """Each cell reported to its 3 by 3 block: building_id, ix, iy, n (occupied cells), here (is it one)."""
    d = F.explode(F.sequence(F.lit(-1), F.lit(1)))
    out = raster.select("building_id", "ix", "iy", "w").withColumn("dx", d).withColumn("dy", d)
    if not own:
        out = out.where((F.col("dx") != 0) | (F.col("dy") != 0))
    here = F.max(((F.col("dx") == 0) & (F.col("dy") == 0)).cast("int"))
    return out.groupBy("building_id", (F.col("ix") + F.col("dx")).alias("ix"), (F.col("iy") + F.col("dy")).alias("iy")).agg(F.count(F.lit(1)).alias("n"), here.alias("here"), F.avg("w").alias("mean_w"))


def drop_isolated(raster: DataFrame, min_nb: int = 1) -> DataFrame:
    """Drops cells with fewer occupied neighbours than ``min_nb``."""
    near = _around(raster, own=False).where(F.col("n") >= min_nb).select("building_id", "ix", "iy")
    return raster.join(near, ["building_id", "ix", "iy"], "left_semi")


def smooth_edges(raster: DataFrame, passes: int = 1) -> DataFrame:
    """Majority rule in 3 by 3 blocks: a cell is occupied if at least five of the nine are.

    A cell that becomes occupied gets the mean weight of its block.
    """
    out = raster
    for _ in range(passes):
        votes = _around(out, own=True).where(F.col("n") >= 5)
        old = out.select("building_id", "ix", "iy", F.col("w").alias("__w"))
        out = votes.join(old, ["building_id", "ix", "iy"], "left").select("building_id", "ix", "iy", F.coalesce("__w", "mean_w").alias("w"))
    return out


def turn_vertices(calibrated: DataFrame, min_turn_deg: float = 30.0) -> DataFrame:
    """Points of a snippet at which the heading changes."""
    w = Window.partitionBy("walk_id", "snippet").orderBy("seq_w")
    s = segments(calibrated).where(F.hypot(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")) > 1e-9)
    h = s.withColumn("h", norm_deg(F.degrees(F.atan2(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")))))
    before = F.lag("h").over(w)
    return h.withColumn("turn", ang_diff("h", before)).where(F.abs(F.col("turn")) >= min_turn_deg).select("building_id", "walk_id", "snippet", "seq_w", F.col("x0").alias("x"), F.col("y0").alias("y"), "turn")


def vectorize(calibrated: DataFrame, min_turn_deg: float = 30.0) -> DataFrame:
    """One polyline for each snippet: its ends and its turns, in order."""
    part = Window.partitionBy("walk_id", "snippet")
    ends = calibrated.withColumn("__a", F.min("seq_w").over(part)).withColumn("__b", F.max("seq_w").over(part)).where((F.col("seq_w") == F.col("__a")) | (F.col("seq_w") == F.col("__b")))
    base = ends.select("building_id", "walk_id", "snippet", "seq_w", "x", "y", "src", "dst")
    turns = turn_vertices(calibrated, min_turn_deg).select("building_id", "walk_id", "snippet", (F.col("seq_w") - 0.5).alias("seq_w"), "x", "y", F.lit(None).cast("long").alias("src"), F.lit(None).cast("long").alias("dst"))
    both = base.withColumn("seq_w", F.col("seq_w").cast("double")).unionByName(turns)
    return both.groupBy("building_id", "walk_id", "snippet").agg(F.max("src").alias("src"), F.max("dst").alias("dst"), F.transform(F.array_sort(F.collect_list(F.struct("seq_w", "x", "y"))), lambda p: F.struct(p["x"].alias("x"), p["y"].alias("y"))).alias("polyline"))


def path_width(sightings: DataFrame, x: str = "x_dr", y: str = "y_dr") -> DataFrame:
    """Spread of a node's sightings across the walking direction, twice the standard deviation on each side."""
    d = F.radians("d_in")
    across = F.col(x) * F.cos(d) - F.col(y) * F.sin(d)
    return sightings.groupBy("building_id", "node_id").agg((4 * F.coalesce(F.stddev_samp(across), F.lit(0.0))).alias("width"), F.count(F.lit(1)).alias("n"))


def open_area_flag(calibrated: DataFrame, cell: float = 1.0, max_resultant: float = 0.5, min_moves: int = 4) -> DataFrame:
    """Share of visited cells where directions (as axes) disagree: maps of open areas are not reliable."""
    s = segments(calibrated)
    a = F.atan2(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0")) * 2
    here = s.groupBy("building_id", F.floor(F.col("x1") / cell).alias("ix"), F.floor(F.col("y1") / cell).alias("iy")).agg(F.count(F.lit(1)).alias("n"), F.hypot(F.avg(F.sin(a)), F.avg(F.cos(a))).alias("r"))
    busy = here.where(F.col("n") >= min_moves)
    return busy.groupBy("building_id").agg(F.count(F.lit(1)).alias("cells"), F.avg((F.col("r") < max_resultant).cast("double")).alias("open_share"))


def final_raster(calibrated: DataFrame, cell: float = 0.25, half_width: float = 1.0, pct: float = 0.3, radius: int = 8) -> DataFrame:
    return smooth_edges(drop_isolated(shrink(overlay(expand(calibrated, cell, half_width)), pct, radius)))


def pgm(raster: DataFrame, building_id: int, most_cells: int = 4_000_000) -> str:
    """A grey-map text of one building for eyes; refuses more cells than ``most_cells``."""
    own = raster.where(F.col("building_id") == building_id)
    box = own.agg(F.min("ix"), F.max("ix"), F.min("iy"), F.max("iy"), F.max("w")).first()
    if box[0] is None:
        return "P2\n0 0\n255\n"
    wide, high = box[1] - box[0] + 1, box[3] - box[2] + 1
    if wide * high > most_cells:
        raise ValueError("too many cells for one picture")
    grid = [[0] * wide for _ in range(high)]
    for r in own.select("ix", "iy", "w").toLocalIterator():
        grid[box[3] - r["iy"]][r["ix"] - box[0]] = int(255 * r["w"] / box[4])
    return f"P2\n{wide} {high}\n255\n" + "\n".join(" ".join(map(str, row)) for row in grid) + "\n"
