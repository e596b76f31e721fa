"""Grouping sightings of one landmark: direction groups, neighbour distance, average linkage."""

from __future__ import annotations

from collections.abc import Iterator
from copy import copy

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

CUT_DBM, MISSING_DBM, DIRECTION_TOLERANCE, MIN_MEMBERS = 15.0, -100.0, 20.0, 3


def _circular_groups(angle: str, keys: list[str], name: str, tol: float) -> tuple[Column, Column]:
    """Gap flag and group number of sorted angles of each key; the circle is cut at gaps over the tolerance."""
    w = Window.partitionBy(*keys).orderBy(angle, "sighting_id")
    return F.when(F.col(angle) - F.lag(angle).over(w) > tol, 1).otherwise(0), F.sum(f"__{name}").over(w)


def direction_groups(sightings: DataFrame, tol_deg: float = DIRECTION_TOLERANCE, keys: tuple[str, ...] = ("building_id", "emitter")) -> DataFrame:
    """Adds ``dir_group`` (text): sightings of an emitter linked by steps of at most the tolerance in both
    directions, first in d_in, then in d_out; groups that meet across 0 degrees are one. ``keys`` may add the
    emitter's version."""
    out, keys = sightings, list(keys)
    for angle, name in (("d_in", "gi"), ("d_out", "go")):
        flag, number = _circular_groups(angle, keys, name, tol_deg)
        out = out.withColumn(f"__{name}", flag).withColumn(f"__n{name}", number)
        every = Window.partitionBy(*keys)
        low, high, last = F.min(angle).over(every), F.max(angle).over(every), F.max(f"__n{name}").over(every)
        wraps = (low + 360 - high) <= tol_deg
        out = out.withColumn(name, F.when(wraps & (F.col(f"__n{name}") == last), 0).otherwise(F.col(f"__n{name}")).cast("int")).drop(f"__{name}", f"__n{name}")
        keys = [*keys, name]
    return out.withColumn("dir_group", F.concat_ws(":", F.col("gi").cast("string"), F.col("go").cast("string"))).drop("gi", "go")


def neighbour_distance(a: Column, b: Column, peak_a: Column, peak_b: Column, missing_dbm: float = MISSING_DBM, count_master: bool = False) -> Column:
    """Root mean square gap of two neighbour maps over the emitters of either; an emitter missing on one side
    counts there as if heard at the missing strength. ``count_master`` also counts the master, whose gap is 0."""
    gaps = F.map_values(F.map_zip_with(a, b, lambda _, x, y: F.pow(F.coalesce(x, peak_a - missing_dbm) - F.coalesce(y, peak_b - missing_dbm), F.lit(2))))
    total = F.aggregate(gaps, F.lit(0.0), lambda s, g: s + g)
    return F.when(F.size(gaps) > 0, F.sqrt(total / (F.size(gaps) + int(count_master)))).otherwise(0.0)


class Distances:
    """The same distance between sightings of a block, in NumPy, some rows at a time.

    With ``angles`` (d_in, d_out) pairs that differ by more than the tolerance in either are infinitely far.
    """

    def __init__(self, maps: list[dict[str, float]], peaks: np.ndarray, missing: float = MISSING_DBM, angles: np.ndarray | None = None, tol_deg: float = DIRECTION_TOLERANCE, count_master: bool = False) -> None:
        keys = sorted({k for m in maps for k in m})
        at = {k: i for i, k in enumerate(keys)}
        v, self.has = np.zeros((len(maps), len(keys))), np.zeros((len(maps), len(keys)), bool)
        for i, m in enumerate(maps):
            for k, x in m.items():
                v[i, at[k]], self.has[i, at[k]] = x, True
        self.filled = np.where(self.has, v, (peaks - missing)[:, None])
        self.angles, self.tol, self.more = angles, tol_deg, int(count_master)
        self.across = np.ascontiguousarray(self.filled.T), np.ascontiguousarray(self.has.T, float)

    def only(self, own: np.ndarray) -> Distances:
        """The distances among some of the sightings, numbered anew."""
        out = copy(self)
        out.filled, out.has, out.angles = self.filled[own], self.has[own], None if self.angles is None else self.angles[own]
        out.across = np.ascontiguousarray(out.filled.T), np.ascontiguousarray(out.has.T, float)
        return out

    def __len__(self) -> int:
        return len(self.filled)

    def rows(self, some: np.ndarray, to: np.ndarray | None = None) -> np.ndarray:
        """Distances of the given sightings to those of ``to`` (all)."""
        filled, has = self.across if to is None else (self.across[0][:, to], self.across[1][:, to])
        out = np.empty((len(some), has.shape[1]))
        step = max(1, 16_384 // max(1, has.shape[1]))  # so many rows at a time stay in the processor's cache
        for begin in range(0, len(some), step):
            few = some[begin : begin + step]
            n, total = np.zeros((len(few), has.shape[1])), np.zeros((len(few), has.shape[1]))
            for f, h, mine, heard in zip(filled, has, self.filled[few].T, self.has[few].T.astype(float), strict=True):
                gap, either = f - mine[:, None], np.maximum(h, heard[:, None])
                gap *= gap
                gap *= either
                total += gap
                n += either
            out[begin : begin + step] = np.where(n > 0, np.sqrt(total / np.maximum(n + self.more, 1)), 0.0)
        if self.angles is not None:
            for k, i in enumerate(some.tolist()):
                gap = np.abs((self.angles if to is None else self.angles[to]) - self.angles[i]) % 360
                out[k][(np.minimum(gap, 360 - gap) > self.tol).any(1)] = np.inf
        return out


def distance_matrix(maps: list[dict[str, float]], peaks: np.ndarray, missing: float = MISSING_DBM) -> np.ndarray:
    d = Distances(maps, peaks, missing)
    return d.rows(np.arange(len(d)))


def _chain(m: int, row, merge, cut: float) -> np.ndarray:
    """Bottom-up average linkage by nearest-neighbour chains: the least member of each cluster.

    ``row(x)`` gives cluster x's mean distances to all clusters (infinite to itself and to merged ones), ``merge(x,
    y)`` joins y to x. Average linkage never brings two clusters nearer than the nearer of them was, so a cluster
    without a neighbour below the cut is finished, and the joins made are those of the greedy order.
    """
    label, open_ = np.arange(m), np.ones(m, bool)
    chain: list[int] = []
    begin = 0
    while True:
        if not chain:
            while begin < m and not open_[begin]:
                begin += 1
            if begin == m:
                return label
            chain = [begin]
        x = chain[-1]
        d = row(x)
        y = int(d.argmin())
        if d[y] >= cut:
            open_[x] = False
            chain.pop()
            continue
        if len(chain) > 1 and d[chain[-2]] <= d[y]:
            y = chain[-2]
            x, y = min(x, y), max(x, y)
            merge(x, y)
            label[label == y] = x
            open_[y] = False
            chain = chain[:-2]
        else:
            chain.append(y)


def average_linkage(d: np.ndarray, cut: float = CUT_DBM, weight: np.ndarray | None = None) -> np.ndarray:
    """Cluster labels (least member of each) of average linkage stopped at the cut, from a whole matrix.

    ``weight``: how many equal sightings a row stands for.
    """
    m = len(d)
    dist, size = d.astype(float).copy(), np.ones(m) if weight is None else weight.astype(float)
    np.fill_diagonal(dist, np.inf)

    def merge(x: int, y: int) -> None:
        both = (size[x] * dist[x] + size[y] * dist[y]) / (size[x] + size[y])
        both[[x, y]] = np.inf
        dist[x], dist[:, x] = both, both
        dist[y], dist[:, y] = np.inf, np.inf
        size[x] += size[y]

    return _chain(m, lambda x: dist[x], merge, cut)


def average_linkage_lean(d: Distances, own: np.ndarray, cut: float = CUT_DBM, weight: np.ndarray | None = None, matrix_rows: int = 0) -> np.ndarray:
    """The same for a block whose matrix does not fit: distances of a cluster are computed when they are needed, until so
    few clusters are left that the matrix of their means does fit."""
    m, d = len(own), d.only(own)
    weight = np.ones(m) if weight is None else weight.astype(float)
    members = {i: [i] for i in range(m)}
    of, size = np.arange(m), weight.copy()
    left, means = np.arange(m), None  # once there is a matrix: its clusters, and the matrix

    def fresh(x: int) -> np.ndarray:
        total, mine = np.zeros(m), np.array(members[x])
        for begin in range(0, len(mine), 64):
            some = mine[begin : begin + 64]
            total += weight[some] @ d.rows(some)
        with np.errstate(invalid="ignore"):
            mean = np.bincount(of, total * weight, m) / np.maximum(size, 1) / size[x]
        return np.where((size > 0) & (np.arange(m) != x), mean, np.inf)

    def row(x: int) -> np.ndarray:
        nonlocal left, means
        if means is None and len(members) <= matrix_rows:
            left = np.array(sorted(members))
            means = np.array([fresh(c)[left] for c in left.tolist()])
        if means is None:
            return fresh(x)
        out = np.full(m, np.inf)
        out[left] = means[np.searchsorted(left, x)]
        return out

    def merge(x: int, y: int) -> None:
        if means is not None:
            i, j = np.searchsorted(left, (x, y))
            both = (size[x] * means[i] + size[y] * means[j]) / (size[x] + size[y])
            both[[i, j]] = np.inf
            means[i], means[:, i] = both, both
            means[j], means[:, j] = np.inf, np.inf
        members[x] += members.pop(y)
        of[of == y] = x
        size[x] += size[y]
        size[y] = 0

    return _chain(m, row, merge, cut)


def parts_below(d: Distances, cut: float) -> np.ndarray:
    """Connected parts of the graph of pairs below the cut: no average below it joins two of them."""
    part = np.full(len(d), -1)
    for i in range(len(d)):
        if part[i] >= 0:
            continue
        part[i] = i
        front = np.array([i])
        while len(front):
            found = []
            for begin in range(0, len(front), 256):
                rest = np.flatnonzero(part < 0)
                if not len(rest):
                    return part
                near = rest[(d.rows(front[begin : begin + 256], rest) < cut).any(0)]
                part[near] = i
                found.append(near)
            front = np.concatenate(found)
    return part


def cluster_block(maps: list[dict[str, float]], peaks: np.ndarray, ids: np.ndarray, cut: float = CUT_DBM, matrix_rows: int = 4_000, **options) -> np.ndarray:
    """Labels (the least sighting id of each cluster) of one block; exact for blocks of any size.

    Equal sightings, which are at distance 0, are one row with their number as its weight. The block is first cut into
    parts that no join below the cut connects. A part of at most ``matrix_rows`` rows keeps its distances in a matrix, a
    larger one computes them again when they are needed, until that many clusters are left.
    """
    order = np.argsort(ids, kind="stable")
    ids = ids[order]
    angles = options.pop("angles", None)
    kinds: dict = {}
    same = [(frozenset(maps[i].items()), float(peaks[i]), b"" if angles is None else angles[i].tobytes()) if cut > 0 else int(i) for i in order]
    of = np.array([kinds.setdefault(k, len(kinds)) for k in same], dtype=np.int64)
    _, first, weight = np.unique(of, return_index=True, return_counts=True)
    at = order[first]
    d = Distances([maps[i] for i in at], peaks[at], angles=None if angles is None else angles[at], **options)
    label = np.empty(len(at), np.int64)
    part = parts_below(d, cut) if len(at) > 1 else np.zeros(len(at), np.int64)
    for p in np.unique(part):
        own = np.flatnonzero(part == p)
        lab = average_linkage(d.rows(own, own), cut, weight[own]) if len(own) <= matrix_rows else average_linkage_lean(d, own, cut, weight[own], matrix_rows)
        label[own] = ids[first[own[lab]]]
    out = np.empty(len(ids), np.int64)
    out[order] = label[of]
    return out


def cluster(sightings: DataFrame, cut_dbm: float = CUT_DBM, block: tuple[str, ...] = ("building_id", "emitter", "dir_group"), pair_directions: bool = False, count_master: bool = False, keep: tuple[str, ...] | None = None) -> DataFrame:
    """Adds ``node_id`` (to the columns of ``keep``; all): the least sighting id of the cluster. Blocks come sorted in Arrow batches, many small ones in each, and
    a block is looked at when it is whole.

    ``pair_directions`` compares the directions of each pair inside the linkage instead of grouping them first.
    """

    names, own = list(block), list(sightings.columns if keep is None else keep)
    tasks = int(sightings.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def labelled(t: pa.Table, starts: np.ndarray) -> list[pa.RecordBatch]:
        maps, ids = _dicts(t.column("neigh").combine_chunks()), t.column("sighting_id").to_numpy()
        peaks = t.column("peak_dbm").to_numpy().astype(float)
        angles = np.column_stack([t.column(c).to_numpy() for c in ("d_in", "d_out")]).astype(float) if pair_directions else None
        node = ids.astype(np.int64).copy()
        for a, z in zip(starts[:-1].tolist(), starts[1:].tolist(), strict=True):
            if z - a > 1:
                node[a:z] = cluster_block(maps[a:z], peaks[a:z], ids[a:z].astype(np.int64), cut_dbm, angles=None if angles is None else angles[a:z], count_master=count_master)
        return t.select(own).append_column("node_id", pa.array(node, pa.int64())).combine_chunks().to_batches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        for b in batches:
            held.append(b)
            starts = _starts(held, names)
            if len(starts) > 1:  # the last block may go on
                t = pa.Table.from_batches(held)
                held = t.slice(int(starts[-1])).to_batches()
                yield from labelled(t.slice(0, int(starts[-1])), starts)
        if held and (t := pa.Table.from_batches(held)).num_rows:
            yield from labelled(t, np.r_[_starts(held, names), t.num_rows])

    sorted_ = sightings.repartition(tasks, *names).sortWithinPartitions(*names)
    return sorted_.mapInArrow(run, StructType([*(sightings.schema[c] for c in own), StructField("node_id", LongType())]))


def _dicts(maps: pa.MapArray) -> list[dict[str, float]]:
    """The maps of a column (null: empty)."""
    keys, items, at = maps.keys.to_pylist(), maps.items.to_pylist(), maps.offsets.to_pylist()
    return [dict(zip(keys[a:z], items[a:z], strict=True)) if ok else {} for a, z, ok in zip(at[:-1], at[1:], maps.is_valid().to_pylist(), strict=True)]


def _starts(batches: list[pa.RecordBatch], names: list[str]) -> np.ndarray:
    """Where the blocks of sorted rows begin."""
    t = pa.Table.from_batches(batches).select(names)
    new = np.zeros(t.num_rows, bool)
    new[:1] = True
    for c in t.columns:
        code = c.combine_chunks().dictionary_encode(null_encoding="encode").indices.to_numpy()
        new[1:] |= code[1:] != code[:-1]
    return np.flatnonzero(new)


def identify(sightings: DataFrame, identity: str = "full", cut_dbm: float = CUT_DBM, mode: str = "link", count_master: bool = False, keep: tuple[str, ...] | None = None) -> DataFrame:
    """Node ids by emitter only, by emitter and directions, or by all three parts of the identity; with the columns of
    ``keep`` (all and what is found on the way).

    A column ``version``, if there is one, tells the places of a moved emitter apart. ``mode``: directions are grouped
    by gaps (``link``, a group may span more than the tolerance) or compared pair by pair (``pair``).
    """
    keys = ("building_id", "emitter", *(["version"] if "version" in sightings.columns else []))
    if keep is not None:
        sightings = sightings.select(*dict.fromkeys([*keys, "sighting_id", "neigh", "peak_dbm", "d_in", "d_out", *keep]))
    if identity == "full":
        if mode == "pair":
            return cluster(sightings, cut_dbm, keys, True, count_master, keep)
        return cluster(direction_groups(sightings, keys=keys), cut_dbm, (*keys, "dir_group"), False, count_master, keep)
    grouped = sightings if identity == "emitter" else direction_groups(sightings, keys=keys)
    block = [*keys, *([] if identity == "emitter" else ["dir_group"])]
    labelled = grouped.withColumn("node_id", F.min("sighting_id").over(Window.partitionBy(*block)))
    return labelled if keep is None else labelled.select(*keep, "node_id")


def enrol_clusters(labelled: DataFrame, min_members: int = MIN_MEMBERS) -> DataFrame:
    """Nodes with enough members: building_id, node_id, emitter, mean directions and members."""
    from pathgrid.functions import circ_mean

    nodes = labelled.groupBy("building_id", "node_id").agg(F.min("emitter").alias("emitter"), circ_mean("d_in").alias("d_in"), circ_mean("d_out").alias("d_out"), F.count(F.lit(1)).alias("n_members"), F.array_sort(F.collect_list("sighting_id")).alias("members"))
    return nodes.where(F.col("n_members") >= min_members)


def assign_nodes(labelled: DataFrame, nodes: DataFrame) -> DataFrame:
    """Sightings of enrolled nodes."""
    return labelled.join(nodes.select("building_id", "node_id"), ["building_id", "node_id"], "left_semi")


def first_merge(pairs: DataFrame) -> DataFrame:
    """The closest pair of each block: the first join of the linkage."""
    best = F.min(F.struct("dist", "a_id", "b_id"))
    return pairs.groupBy("building_id", "emitter").agg(best.alias("m")).select("building_id", "emitter", F.col("m.a_id").alias("a_id"), F.col("m.b_id").alias("b_id"), F.col("m.dist").alias("dist"))


def _meetings(sightings: DataFrame, names: list[str], rows: int) -> DataFrame:
    """A block is dealt to parts of about ``rows`` sightings (``__h``); every two parts meet once (``__i``, ``__j``).

    Two parts are few bytes and much work, so meetings are dealt to a stated number of tasks, which Spark leaves as it is.
    """
    tasks = int(sightings.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    parts = sightings.groupBy(*names).agg(F.ceil(F.count(F.lit(1)) / rows).alias("__n"))
    placed = sightings.join(parts, names).withColumn("__h", F.pmod(F.xxhash64("sighting_id"), F.col("__n")))
    met = placed.withColumn("__x", F.explode(F.expr("sequence(0L, __n - 1)"))).select(*names, "sighting_id", "neigh", "peak_dbm", "__h", F.least("__h", "__x").alias("__i"), F.greatest("__h", "__x").alias("__j"))
    return met.repartition(tasks, *names, "__i", "__j")


def neighbour_distance_pairs(sightings: DataFrame, block: tuple[str, ...] = ("building_id", "emitter"), rows: int = 1024) -> DataFrame:
    """Distance of every pair of sightings within a block. Every two parts of a block meet in one Arrow group."""
    names = list(block)

    def run(own: pd.DataFrame) -> pd.DataFrame:
        ids, part = own["sighting_id"].to_numpy(np.int64), own["__h"].to_numpy(np.int64)
        d = Distances([dict(m) if m is not None else {} for m in own["neigh"]], own["peak_dbm"].to_numpy(float))
        i, j = own["__i"].iloc[0], own["__j"].iloc[0]
        left, right = np.flatnonzero(part == i), np.flatnonzero(part == j)
        dist = d.rows(left, right)
        x, y = np.nonzero(ids[left][:, None] < ids[right]) if i == j else np.nonzero(ids[left][:, None] != ids[right])
        a, b = ids[left[x]], ids[right[y]]
        out = pd.DataFrame({"a_id": np.minimum(a, b), "b_id": np.maximum(a, b), "dist": dist[x, y]})
        return out.assign(**{c: own[c].iloc[0] for c in names})[[*names, "a_id", "b_id", "dist"]]

    types = dict(sightings.dtypes)
    return _meetings(sightings, names, rows).groupBy(*names, "__i", "__j").applyInPandas(run, ", ".join([*(f"`{c}` {types[c]}" for c in names), "a_id long, b_id long, dist double"]))


def closest_pairs(sightings: DataFrame, block: tuple[str, ...] = ("building_id", "emitter"), rows: int = 1024) -> DataFrame:
    """What ``first_merge`` finds among all pairs of each block, without a row for any pair.

    Every two parts of a block meet in one Arrow group, which keeps its closest pair (ties: least ids).
    """
    names = list(block)

    def run(own: pd.DataFrame) -> pd.DataFrame:
        ids, part = own["sighting_id"].to_numpy(np.int64), own["__h"].to_numpy(np.int64)
        d = Distances([dict(m) if m is not None else {} for m in own["neigh"]], own["peak_dbm"].to_numpy(float))
        left, right = np.flatnonzero(part == own["__i"].iloc[0]), np.flatnonzero(part == own["__j"].iloc[0])
        best = None
        for begin in range(0, len(left), 64):
            some = left[begin : begin + 64]
            dist = np.where(ids[some][:, None] != ids[right], d.rows(some, right), np.inf)
            low = dist.min(initial=np.inf)
            for i, j in np.argwhere(dist == low).tolist() if low < np.inf and (best is None or low <= best[0]) else []:
                pair = (low, *sorted((int(ids[some[i]]), int(ids[right[j]]))))
                best = pair if best is None else min(best, pair)
        return pd.DataFrame([] if best is None else [(*(own[c].iloc[0] for c in names), *best)], columns=[*names, "dist", "a_id", "b_id"])

    types = dict(sightings.dtypes)
    found = _meetings(sightings, names, rows).groupBy(*names, "__i", "__j").applyInPandas(run, ", ".join([*(f"`{c}` {types[c]}" for c in names), "dist double", "a_id long", "b_id long"]))
    return found.groupBy(*names).agg(F.min(F.struct("dist", "a_id", "b_id")).alias("m")).select(*names, F.col("m.a_id").alias("a_id"), F.col("m.b_id").alias("b_id"), F.col("m.dist").alias("dist"))
