"""Detection over whole walks in Arrow batches: records of motion to sightings, without a row for any reading.

The readings of a record are what ``world.sweeps`` makes of it, held as one column for each emitter while a batch of walks is
looked at; the rest is that of ``signal.detect_sightings``. Walks need not be shuffled or sorted for it: their records
must lie together in one partition, as ``world.walk_steps`` makes them, and a walk that comes back is an error.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathgrid import motion, signal, world

NEEDED = ("building_id", "walk_id", "scan_id", "ts", "seq_w", "heading_deg", "motion", "gain", "loss", "blur", "true_x", "true_y", "move_x", "move_y", "user_id", "device", "placement")
SIGHTINGS = "building_id int, walk_id long, scan_id long, emitter string, peak_ts timestamp, peak_dbm double, d_in double, d_out double, neigh map<string,double>, sighting_id long, user_id long, device string, placement string, seq_w int, true_x double, true_y double, walk_ts timestamp"
CHUNK = 16_384  # records of whole walks looked at together


def _rotl(x: np.ndarray, r: int) -> np.ndarray:
    return (x << np.uint64(r)) | (x >> np.uint64(64 - r))


_P1, _P2, _P3, _P4, _P5 = (np.uint64(p) for p in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))


def xxhash64(*columns: np.ndarray, seed: int = 42) -> np.ndarray:
    """Spark's ``xxhash64`` of columns of 64 and 32 bit integers."""
    h = np.uint64(seed)
    with np.errstate(over="ignore"):
        for c in columns:
            if c.dtype == np.int32:
                h = h + _P5 + np.uint64(4)
                h = _rotl(h ^ (c.astype(np.int64).astype(np.uint64) & np.uint64(0xFFFFFFFF)) * _P1, 23) * _P2 + _P3
            else:
                h = h + _P5 + np.uint64(8)
                h = _rotl(h ^ _rotl(c.astype(np.uint64) * _P2, 31) * _P1, 27) * _P1 + _P4
            h = (h ^ (h >> np.uint64(33))) * _P2
            h = (h ^ (h >> np.uint64(29))) * _P3
            h = h ^ (h >> np.uint64(32))
    return h.astype(np.int64)


def _readings(c: dict, no: np.ndarray, ex: np.ndarray, ey: np.ndarray, jitter_db: float) -> tuple[np.ndarray, np.ndarray]:
    """Strength in hundredths of a dBm of each emitter (rows) at each record (columns), and the dBm that decide if it is heard."""
    side = (world.SIDE - 1) * world.CELL_M
    b = c["building_id"] % 1000
    x, y = (ex[:, None] + b * 7.3) % side, (ey[:, None] + b * 4.1) % side
    late = xxhash64(no[:, None], c["walk_id"]) % 1001 / 1000 * c["blur"]
    d = np.hypot(c["true_x"] - late * c["move_x"] - x, c["true_y"] - late * c["move_y"] - y)
    j = (xxhash64(c["walk_id"], c["seq_w"], no[:, None]) % 2001 / 1000 - 1) * jitter_db
    dbm = -40.0 - 30 * np.log10(np.maximum(d, 1.0)) + c["gain"] - c["loss"] + j
    rss = dbm * 100
    return np.maximum(-10000, np.trunc(rss + np.copysign(0.5, rss))).astype(np.int64), dbm - c["gain"] + c["loss"]


def _points(row: np.ndarray, at: np.ndarray, rss: np.ndarray, walk: np.ndarray, ts: np.ndarray, kernel: str, min_change_dbm: float) -> tuple[np.ndarray, ...]:
    """Turning points of series of readings (row: emitter, at: record, in this order): row, record of the peak, level,
    begin of the rise and end of the fall."""
    n, w = len(at), signal.KERNELS[kernel]
    key = row.astype(np.int64) * len(walk) + walk[at]
    num, den = rss * w[0], np.full(n, w[0], np.int64)
    for k in range(1, len(w)):
        same = key[k:] == key[:-k]
        num[k:] += np.where(same, rss[:-k], 0) * w[k]
        num[:-k] += np.where(same, rss[k:], 0) * w[k]
        den[k:] += same * w[k]
        den[:-k] += same * w[k]
    level = num / den
    begin = np.r_[True, key[1:] != key[:-1]]
    sign = np.zeros(n, np.int64)
    sign[1:] = np.sign(num[1:] * den[:-1] - num[:-1] * den[1:])
    sign[begin] = 0
    known = np.maximum.accumulate(np.where((sign != 0) | begin, np.arange(n), 0))  # a zero difference joins the run before it
    eff = sign[known]
    own = np.flatnonzero(eff != 0)
    if not len(own):
        return (own,) * 2 + (level[own], ts[own], ts[own])
    new = np.r_[True, (eff[own[1:]] != eff[own[:-1]]) | (key[own[1:]] != key[own[:-1]])]
    first = np.flatnonzero(new)
    last = np.r_[first[1:], len(own)] - 1
    top = np.maximum.reduceat(level[own], first)
    span = np.cumsum(new) - 1
    hit = np.flatnonzero(level[own] == top[span])
    peak = own[hit[np.searchsorted(span[hit], np.arange(len(first)))]]  # the earliest highest reading
    a, z = own[first], own[last]
    i = np.flatnonzero((eff[a[:-1]] == 1) & (eff[a[1:]] == -1) & (key[a[:-1]] == key[a[1:]]))
    rise, fall = (level[peak[i]] - level[a[i] - 1]) / 100, (level[peak[i]] - level[z[i + 1]]) / 100
    i = i[(rise >= min_change_dbm) & (fall >= min_change_dbm)]
    return row[peak[i]], at[peak[i]], level[peak[i]] / 100, ts[at[a[i] - 1]], ts[at[z[i + 1]]]


def _means(first: np.ndarray, last: np.ndarray, s: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Mean direction and resultant of the records from first up to before last; not a number where there is none."""
    n = last - first
    start = np.cumsum(n) - n
    every = np.repeat(first - start, n) + np.arange(n.sum())
    full = n > 0
    out = np.full((2, len(n)), np.nan)
    if full.any():
        for k, v in enumerate((s, c)):
            out[k, full] = np.add.reduceat(v[every], start[full]) / n[full]
    mean = np.degrees(np.arctan2(out[0], out[1]))
    return mean - 360.0 * np.floor(mean / 360.0), np.sqrt(out[0] ** 2 + out[1] ** 2)


def _chunk(t: pa.Table, aps: tuple, floors_dbm: tuple[float, ...], jitter_db: float, cfg: signal.DetectionConfig, walking_only: bool) -> list[pa.Table | None]:
    """The sightings of receivers that hear down to each of the levels."""
    numeric = [n for n in t.column_names if n not in ("device", "placement", "motion", "ts")]
    c = {n: t.column(n).to_numpy() for n in numeric}
    ts = t.column("ts").cast(pa.int64()).to_numpy()
    walk = np.unique(c["walk_id"], return_inverse=True)[1]
    order = np.lexsort((c["seq_w"], walk))
    c, ts, walk = {n: v[order] for n, v in c.items()}, ts[order], walk[order]
    rss, level = _readings(c, *aps, jitter_db)
    moves = np.flatnonzero(np.asarray(t.column("motion").to_pylist(), object)[order] == "walking") if walking_only else np.arange(len(ts))
    return [_found(t, c, ts, walk, order, aps[0], rss, level >= floor_dbm, moves, cfg) for floor_dbm in floors_dbm]


def _found(t: pa.Table, c: dict, ts: np.ndarray, walk: np.ndarray, order: np.ndarray, no: np.ndarray, rss: np.ndarray, heard: np.ndarray, moves: np.ndarray, cfg: signal.DetectionConfig) -> pa.Table | None:
    names = np.array([f"ap{k}" for k in no.tolist()])
    if "floor" in c:  # a floor has its emitters of its own
        above = c["floor"] > 0
        rss, heard, names = np.concatenate([rss, rss]), np.concatenate([heard & ~above, heard & above]), np.concatenate([names, np.char.add(names, "-above")])
    row, at = np.nonzero(heard)
    if not len(at):
        return None
    row, at, dbm, begin, end = _points(row, at, rss[row, at], walk, ts, cfg.kernel, cfg.min_change_dbm)
    # times within walks, made to rise over all walks of the chunk
    base = ts.min()
    wide = int(ts.max() - base) + 1
    clock, shift = walk[moves] * wide + ts[moves] - base, walk[at] * wide - base
    h = np.radians(c["heading_deg"][moves])
    s, co = np.sin(h), np.cos(h)
    lo, hi = np.searchsorted(clock, shift + begin), np.searchsorted(clock, shift + end, "right")
    d_in, r_in = _means(lo, np.searchsorted(clock, shift + ts[at], "right"), s, co)
    d_out, r_out = _means(np.searchsorted(clock, shift + ts[at]), hi, s, co)
    turn = d_out - d_in
    turn = np.abs((turn - 360.0 * np.floor(turn / 360.0) + 180.0) % 360.0 - 180.0)
    with np.errstate(invalid="ignore"):
        keep = (turn <= 180.0 - cfg.uturn_tolerance) & (r_in >= cfg.min_resultant) & (r_out >= cfg.min_resultant)
    row, at, dbm, d_in, d_out = (v[keep] for v in (row, at, dbm, d_in, d_out))
    # the latest strength of each other emitter one record before or after the peak
    n, near = len(ts), np.full((len(names), len(at)), np.nan)
    for step in (-1, 1):
        k = np.clip(at + step, 0, n - 1)
        there = (walk[k] == walk[at]) & (c["seq_w"][k] == c["seq_w"][at] + step)
        near = np.where(heard[:, k] & there, rss[:, k] / 100, near)
    near[row, np.arange(len(at))] = np.nan
    by_name = np.argsort(names)
    near = (dbm - near[by_name]).T
    has = ~np.isnan(near)
    offsets = np.r_[0, np.cumsum(has.sum(1))].astype(np.int32)
    keys = pa.DictionaryArray.from_arrays(np.nonzero(has)[1].astype(np.int32), pa.array(names[by_name].tolist())).cast(pa.string())
    neigh = pa.MapArray.from_arrays(pa.array(offsets), keys, pa.array(near[has]))
    source = t.take(pa.array(order[at]))
    emitter = pa.array(names[row].tolist(), pa.string())
    number = np.concatenate([no * 2, no * 2 + 1])[row]
    out = [pa.array(c["building_id"][at], pa.int32()), c["walk_id"][at], c["scan_id"][at], emitter, source.column("ts"), dbm, d_in, d_out, neigh, c["scan_id"][at] * 64 + number, c["user_id"][at], source.column("device"), source.column("placement"), pa.array(c["seq_w"][at], pa.int32()), c["true_x"][at], c["true_y"][at], source.column("ts")]
    return pa.table([pa.chunked_array([a]) if isinstance(a, pa.Array) else a if isinstance(a, pa.ChunkedArray) else pa.array(a) for a in out], names=[f.split()[0] for f in SIGHTINGS.split(", ")])


def sightings(steps: DataFrame, aps: DataFrame, sensitivity_dbm: float | tuple[float, ...] | None = None, jitter_db: float = 2.0, cfg: signal.DetectionConfig = signal.DetectionConfig(), walking_only: bool = False) -> DataFrame:
    """Sightings of all walks with the record they were made at: what ``signal.detect_sightings`` finds in the sweeps of the
    records, with the neighbours of one record before and after the peak.

    ``aps`` are the floor's tens of emitters. ``walking_only`` takes directions from records of walking only. Of several
    sensitivities, all are looked at in one pass over the records; ``variant`` is then the number of the one.
    """
    off = signal.DetectionConfig(kernel=cfg.kernel, min_change_dbm=cfg.min_change_dbm, uturn_tolerance=cfg.uturn_tolerance, min_resultant=cfg.min_resultant)
    if cfg != off:
        raise ValueError(f"not known here: {cfg}")
    several = isinstance(sensitivity_dbm, tuple)
    floors_dbm = sensitivity_dbm if several else (world.SENSITIVITY_DBM if sensitivity_dbm is None else sensitivity_dbm,)
    some = aps.select("emitter_no", "ex", "ey").orderBy("emitter_no").collect()
    own = (np.array([r[0] for r in some], np.int64), np.array([r[1] for r in some]), np.array([r[2] for r in some]))
    names = [*NEEDED, *(["floor"] if "floor" in steps.columns else [])]

    def of(t: pa.Table) -> pa.Table | None:
        found = [(k, x) for k, x in enumerate(_chunk(t, own, floors_dbm, jitter_db, cfg, walking_only)) if x is not None]
        if several:
            found = [(k, x.append_column("variant", pa.array(np.full(len(x), k, np.int32)))) for k, x in found]
        return pa.concat_tables(x for _, x in found) if found else None

    schema = SIGHTINGS + ", variant int" if several else SIGHTINGS
    return steps.select(*[F.col(c).cast("int").alias(c) if c == "floor" else c for c in names]).mapInArrow(lambda batches: _whole(batches, of), schema)


def readings(steps: DataFrame, aps: DataFrame, keep: tuple[str, ...], sensitivity_dbm: float | None = None, jitter_db: float = 2.0) -> DataFrame:
    """``keep`` and ``readings`` (map of dBm) of each record that hears an emitter: what ``world.sweeps`` has as rows."""
    floor_dbm = world.SENSITIVITY_DBM if sensitivity_dbm is None else sensitivity_dbm
    some = aps.select("emitter_no", "ex", "ey").collect()
    some.sort(key=lambda r: f"ap{r[0]}")
    no, ex, ey = np.array([r[0] for r in some], np.int64), np.array([r[1] for r in some]), np.array([r[2] for r in some])
    names = pa.array([f"ap{r[0]}" for r in some], pa.string())
    needed = ("building_id", "walk_id", "seq_w", "gain", "loss", "blur", "true_x", "true_y", "move_x", "move_y")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rss, level = _readings({n: b.column(n).to_numpy() for n in needed}, no, ex, ey, jitter_db)
            has = (level >= floor_dbm).T
            offsets = np.r_[0, np.cumsum(has.sum(1))].astype(np.int32)
            keys = pa.DictionaryArray.from_arrays(np.nonzero(has)[1].astype(np.int32), names).cast(pa.string())
            maps = pa.MapArray.from_arrays(pa.array(offsets), keys, pa.array(rss.T[has] / 100))
            out = pa.table([*(b.column(n) for n in keep), maps], names=[*keep, "readings"])
            yield from out.filter(pa.array(has.any(1))).combine_chunks().to_batches()

    every = steps.select(*dict.fromkeys([*needed, *keep]))
    kinds = dict(every.dtypes)
    return every.mapInArrow(run, ", ".join([*(f"{n} {kinds[n]}" for n in keep), "readings map<string,double>"]))


# --- tracks and passages --------------------------------------------------------------------------------

AT = "walk_id long, seq_w int, user_id long, x_dr double, y_dr double, n_sum double"
CALIBRATED = "building_id int, walk_id long, snippet long, scan_id long, seq_w int, leg int, a int, b int, leg_m double, src long, dst long, true_x double, true_y double, x double, y double"
PASSAGES = "building_id int, a long, b long, i int, x double, y double, n long"


def _whole(batches: Iterator[pa.RecordBatch], of) -> Iterator[pa.RecordBatch]:
    """Gives ``of`` tables of whole walks; a walk that comes back is an error."""
    held: list[pa.RecordBatch] = []
    ended: set[int] = set()

    def done(t: pa.Table) -> Iterator[pa.RecordBatch]:
        ids = t.column("walk_id").to_numpy()
        own = ids[np.r_[True, ids[1:] != ids[:-1]]].tolist()
        if len(set(own)) < len(own) or not ended.isdisjoint(own):
            raise ValueError("the records of a walk do not lie together")
        ended.update(own)
        found = of(t)
        yield from [] if found is None else found.combine_chunks().to_batches()

    for b in batches:
        held.append(b)
        if sum(len(x) for x in held) < CHUNK:
            continue
        t = pa.Table.from_batches(held)
        ids = t.column("walk_id").to_numpy()
        whole = len(ids) - int(np.argmax(ids[::-1] != ids[-1])) if ids[0] != ids[-1] else 0  # the last walk may go on
        held = t.slice(whole).to_batches()
        if whole:
            yield from done(t.slice(0, whole))
    if held and sum(len(x) for x in held):
        yield from done(pa.Table.from_batches(held))


def _by_walk(steps: DataFrame, marks: DataFrame, model: DataFrame | None, mode: str, columns: tuple[str, ...]) -> DataFrame:
    """Records with their stride and the ``mark`` of ``marks`` (walk_id, at, mark) at their number, walks together.

    Both joins are on the walk alone, by which the records are dealt, so that only the small sides are exchanged; a
    record looks its number up among the few marks of its walk.
    """
    every = steps.select("walk_id", "seq_w", "user_id", "cadence_hz", "n_steps", "heading_deg", *columns)
    if mode == "linear" and model is not None:
        of = steps.groupBy("walk_id").agg(F.first("user_id").alias("user_id")).join(model, "user_id").select("walk_id", F.col("slope").alias("__a"), F.col("intercept").alias("__b"))
        every = every.join(of, "walk_id", "left").withColumn("stride_m", F.coalesce(F.col("__a") * F.col("cadence_hz") + F.col("__b"), F.lit(motion.DEMOGRAPHIC_STRIDE)))
    elif mode == "users":
        of = steps.groupBy("walk_id").agg(F.first("user_id").alias("user_id")).join(model, "user_id").select("walk_id", F.col("stride_m").alias("__a"))
        every = every.join(of, "walk_id", "left").withColumn("stride_m", F.coalesce("__a", F.lit(motion.DEMOGRAPHIC_STRIDE)))
    else:
        every = motion.stride(every, None, mode)
    m = marks.select(F.col("walk_id").alias("__w"), "at", "mark")
    both = every.join(m, (F.col("walk_id") == F.col("__w")) & (F.col("at") - F.col("seq_w") == 0), "left")
    return both.select("walk_id", "seq_w", "user_id", "n_steps", "heading_deg", "stride_m", "mark", *columns)


def _reckoned(t: pa.Table, names: tuple[str, ...]) -> tuple[dict, np.ndarray, np.ndarray]:
    """Columns in the order of walks and records, with x_dr, y_dr and the steps so far; the order; where walks begin."""
    c = {n: t.column(n).to_numpy() for n in ("walk_id", "seq_w", "user_id", "n_steps", "heading_deg", "stride_m", *names)}
    order = np.lexsort((c["seq_w"], c["walk_id"]))
    c = {n: v[order] for n, v in c.items()}
    begin = np.r_[True, c["walk_id"][1:] != c["walk_id"][:-1]]
    first = np.flatnonzero(begin)
    h, length = np.radians(c["heading_deg"]), c["n_steps"] * c["stride_m"]
    for name, v in (("x_dr", length * np.sin(h)), ("y_dr", length * np.cos(h)), ("n_sum", c["n_steps"])):
        c[name] = np.concatenate([np.cumsum(v[a:z]) for a, z in zip(first, np.r_[first[1:], len(v)], strict=True)])
    return c, order, first


def positions(steps: DataFrame, own: DataFrame, model: DataFrame | None, mode: str) -> DataFrame:
    """AT: the dead-reckoned position of the records (walk_id, seq_w) of ``own``."""

    def of(t: pa.Table) -> pa.Table:
        c, order, _ = _reckoned(t, ())
        at = np.flatnonzero(t.column("mark").combine_chunks().is_valid().to_numpy(zero_copy_only=False)[order])
        return pa.table({n.split()[0]: c[n.split()[0]][at] for n in AT.split(", ")})

    marks = own.select("walk_id", F.col("seq_w").alias("at")).distinct().withColumn("mark", F.lit(1))
    return _by_walk(steps, marks, model, mode, ()).mapInArrow(lambda batches: _whole(batches, of), AT)


def _snippets(c: dict, record: np.ndarray, variant: np.ndarray, node: np.ndarray, at: np.ndarray, factor: int, calibration: str) -> dict | None:
    """Calibrated records between successive marks of a walk and variant, as ``mapgen.snippets``, ``drop_uturn_snippets`` and
    ``calibrate`` have them. ``record``, ``variant``, ``node``, ``at`` (x, y): the marks."""
    o = np.lexsort((record, c["walk_id"][record], variant))
    record, variant, node, at = record[o], variant[o], node[o], at[o]
    same = (variant[1:] == variant[:-1]) & (c["walk_id"][record[1:]] == c["walk_id"][record[:-1]])
    new = np.r_[True, ~same] if len(record) else np.zeros(0, bool)
    rank = np.arange(len(record)) - np.maximum.accumulate(np.where(new, np.arange(len(record)), 0))
    k = np.flatnonzero(same)
    if not len(k):
        return None

    def spread(k: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        n = record[k + 1] - record[k] + 1
        start = np.cumsum(n) - n
        return np.repeat(record[k] - start, n) + np.arange(n.sum()), np.repeat(np.arange(len(k)), n), start

    i, s, start = spread(k)
    dx, dy = np.diff(c["x_dr"][i], prepend=0.0), np.diff(c["y_dr"][i], prepend=0.0)
    dx[start], dy[start] = 0.0, 0.0
    moved = np.flatnonzero(np.hypot(dx, dy) > 1e-6)
    h = np.degrees(np.arctan2(dx[moved], dy[moved]))
    turn = np.diff(h, prepend=h[:1])
    turn = np.abs((turn - 360.0 * np.floor(turn / 360.0) + 180.0) % 360.0 - 180.0)
    turned = moved[1:][(turn[1:] > 150.0) & (s[moved[1:]] == s[moved[:-1]])]
    good = np.ones(len(k), bool)
    good[s[turned]] = False
    k = k[good]
    if not len(k):
        return None
    i, s, start = spread(k)
    ends = record[k], record[k + 1]
    rx, ry = c["x_dr"][i] - c["x_dr"][ends[0]][s], c["y_dr"][i] - c["y_dr"][ends[0]][s]
    ax, ay = at[k][s].T
    if calibration == "none":
        x, y = ax + rx, ay + ry
    else:
        zx, zy = (c[n][ends[1]] - c[n][ends[0]] for n in ("x_dr", "y_dr"))
        px, py = (at[k + 1] - at[k]).T
        n2 = zx * zx + zy * zy
        some = np.where(n2 > 1e-12, n2, 1.0)
        cr, ci = ((px * zx + py * zy) / some)[s], ((py * zx - px * zy) / some)[s]
        x, y = ax + cr * rx - ci * ry, ay + ci * rx + cr * ry
        flat = (n2 <= 1e-12)[s]
        if flat.any():  # no extent: the residual is shared along the walked length
            dx, dy = np.diff(c["x_dr"][i], prepend=0.0), np.diff(c["y_dr"][i], prepend=0.0)
            dx[start], dy[start] = 0.0, 0.0
            walked = np.cumsum(np.hypot(dx, dy))
            walked -= walked[start][s]
            last = np.r_[start[1:], len(i)] - 1
            total, m = walked[last][s], (last - start)[s]
            share = np.where(total > 1e-9, walked / np.where(total > 1e-9, total, 1.0), (np.arange(len(i)) - start[s]) / np.maximum(m, 1))
            x = np.where(flat, ax + rx + (px - zx)[s] * share, x)
            y = np.where(flat, ay + ry + (py - zy)[s] * share, y)
    v = variant[k][s]
    out = {n: c[n][i] for n in ("seq_w", "leg", "a", "b", "leg_m", "true_x", "true_y")}
    out |= {"building_id": c["building_id"][i] * factor + v, "walk_id": c["walk_id"][i] * factor + v, "scan_id": c["scan_id"][i] * factor + v, "snippet": (rank[k] + 1)[s], "src": node[k][s], "dst": node[k + 1][s], "x": x, "y": y}
    return out | {"__s": s}


def _passed(r: dict, samples: int) -> pa.Table:
    """Sums of the places where the snippets pass anchors (b and i are -1) and even shares of corridors, as ``experiments.passages``."""
    cell = world.CELL_M
    p, q = np.arange(len(r["x"]) - 1), np.arange(1, len(r["x"]))
    leg, before = r["leg"][q], r["leg"][p]
    pair = (r["__s"][q] == r["__s"][p]) & (r["seq_w"][q] == r["seq_w"][p] + 1) & ((leg == before) | (leg == before + 1))
    p, q = p[pair], q[pair]
    crossing = r["leg"][q] != r["leg"][p]
    m0, m1 = r["leg_m"][p], r["leg_m"][q]
    gap = np.where(crossing, cell - m0 + m1, m1 - m0)
    ok = gap > 0
    p, q, crossing, m0, m1, gap = p[ok], q[ok], crossing[ok], m0[ok], m1[ok], gap[ok]
    found = []

    def add(some: np.ndarray, a: np.ndarray, b: np.ndarray, i: np.ndarray, f: np.ndarray) -> None:
        x, y = (r[n][p[some]] + f * (r[n][q[some]] - r[n][p[some]]) for n in ("x", "y"))
        found.append(np.column_stack([r["building_id"][p[some]].astype(float), a, b, i, x, y]))

    c = np.flatnonzero(crossing)
    none = np.full(len(c), -1)
    add(c, r["a"][q[c]], none, none, (cell - m0[c]) / gap[c])
    point = (np.arange(samples) + 0.5) / samples * cell
    for after in (True, False):
        here = (point < m1[:, None]) & (crossing[:, None] | (point >= m0[:, None])) if after else crossing[:, None] & (point >= m0[:, None])
        some, i = np.nonzero(here)
        e = q[some] if after else p[some]
        f = ((cell * crossing[some] if after else 0.0) - m0[some] + point[i]) / gap[some]
        a, b = r["a"][e], r["b"][e]
        add(some, np.minimum(a, b), np.maximum(a, b), np.where(a > b, samples - 1 - i, i), f)
    every = np.concatenate(found)
    keys, of = np.unique(every[:, :4].astype(np.int64), axis=0, return_inverse=True)
    of = of.ravel()
    x, y = (np.bincount(of, every[:, j], len(keys)) for j in (4, 5))
    return pa.table({"building_id": pa.array(keys[:, 0], pa.int32()), "a": keys[:, 1], "b": keys[:, 2], "i": pa.array(keys[:, 3], pa.int32()), "x": x, "y": y, "n": np.bincount(of, minlength=len(keys))})


def _with_marks(steps: DataFrame, marks: DataFrame, model: DataFrame | None, mode: str, factor: int, calibration: str, of, schema: str) -> DataFrame:
    columns = ("building_id", "scan_id", "leg", "a", "b", "leg_m", "true_x", "true_y")

    def run(t: pa.Table) -> pa.Table | None:
        c, order, _ = _reckoned(t, columns)
        mark = t.column("mark").combine_chunks().take(pa.array(order))
        each = mark.flatten()
        if not len(each):
            return None
        n = np.nan_to_num(pc.list_value_length(mark).to_numpy(zero_copy_only=False).astype(float)).astype(np.int64)
        v, node, x, y = (each.field(k).to_numpy() for k in range(4))
        r = _snippets(c, np.repeat(np.arange(len(n)), n), v, node, np.column_stack([x, y]), factor, calibration)
        return None if r is None else of(r)

    grouped = marks.groupBy(F.expr(f"walk_id div {factor}").alias("walk_id"), F.col("seq_w").alias("at"), (F.col("walk_id") % factor).alias("v")).agg(F.min(F.struct("node_id", "x", "y")).alias("m"))
    grouped = grouped.groupBy("walk_id", "at").agg(F.collect_list(F.struct("v", F.col("m.node_id").alias("node_id"), F.col("m.x").alias("x"), F.col("m.y").alias("y"))).alias("mark"))
    return _by_walk(steps, grouped, model, mode, columns).mapInArrow(lambda batches: _whole(batches, run), schema)


def calibrated(steps: DataFrame, marks: DataFrame, model: DataFrame | None, mode: str, factor: int = 1, calibration: str = "similarity") -> DataFrame:
    """CALIBRATED: records between the placed nodes they pass (``marks``: walk_id, seq_w, node_id, x, y).

    With a ``factor``, walk ids of the marks are those of the steps times the factor plus a variant, and so are ids of the result.
    """

    def of(r: dict) -> pa.Table:
        names = [(f.split()[0], f.split()[1]) for f in CALIBRATED.split(", ")]
        kinds = {"int": pa.int32(), "long": pa.int64(), "double": pa.float64()}
        return pa.table({n: pa.array(r[n], kinds[k]) for n, k in names})

    return _with_marks(steps, marks, model, mode, factor, calibration, of, CALIBRATED)


def passages(steps: DataFrame, marks: DataFrame, model: DataFrame | None, mode: str, factor: int = 1, calibration: str = "similarity", samples: int = 10) -> DataFrame:
    """PASSAGES: mean places where the calibrated walks pass anchors (b and i are -1) and even shares of corridors."""
    parts = _with_marks(steps, marks, model, mode, factor, calibration, lambda r: _passed(r, samples), PASSAGES)
    return parts.groupBy("building_id", "a", "b", "i").agg((F.sum("x") / F.sum("n")).alias("x"), (F.sum("y") / F.sum("n")).alias("y"), F.sum("n").alias("n"))
