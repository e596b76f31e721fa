"""Streaming forms: ingest with watermarks, online turning points and dead reckoning, ageing, node updates."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from pathgrid.signal import KERNELS

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
POINTS = "walk_id long, emitter string, peak_seq long, peak_dbm double, rise_dbm double, fall_dbm double"
TRACK = "walk_id long, seq_w int, x_dr double, y_dr double"


def read_events(spark, path: str, files_per_trigger: int = 1) -> DataFrame:
    """A file stream of the events table. Spark's watermarks need a zoned timestamp, hence the cast."""
    stream = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def ingest(events: DataFrame, delay: str = "1 day") -> DataFrame:
    """Late uploads are waited for; an event sent twice counts once."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def readings_by_window(events: DataFrame, length: str = "1 hour", slide: str | None = None, delay: str = "1 day") -> DataFrame:
    """Tumbling (or sliding) windows: readings of each emitter."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    emitter = F.concat(F.lit("m"), (F.col("user_id") % 5).cast("string")).alias("emitter")
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), emitter).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "emitter", "n")


def walks_by_idle_gap(events: DataFrame, gap: str = "6 hours", delay: str = "1 day") -> DataFrame:
    """Session windows: a walk ends when its walker is idle."""
    return events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), F.col("user_id").alias("walk_id")).agg(F.count(F.lit(1)).alias("n")).select("walk_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n")


class Peaks:
    """Turning points of one growing series, each found as soon as it can be known.

    A point is smoothed once its four readings on both sides are there; the state is a ring of readings and
    the current and pending runs. ``finish`` smooths the tail as a batch would and closes the last run.
    """

    def __init__(self, state: dict | None = None, threshold: float = 5.0) -> None:
        s = state or {}
        self.ring = list(s.get("ring", []))  # the last nine readings
        self.seen = int(s.get("seen", 0))
        self.done = int(s.get("done", 0))  # smoothed points so far
        self.prev = s.get("prev")  # smoothed value before
        self.sign = int(s.get("sign", 0))
        self.valley, self.top, self.top_seq = s.get("valley"), s.get("top"), s.get("top_seq")
        self.pending = s.get("pending")  # (top, top_seq, rise) of a rising run under a falling one
        self.low = s.get("low")
        self.threshold = threshold

    def state(self) -> dict:
        return {k: getattr(self, k) for k in ("ring", "seen", "done", "prev", "sign", "valley", "top", "top_seq", "pending", "low")}

    def _close(self) -> list[tuple]:
        out = []
        if self.pending is not None and self.low is not None:
            top, seq, rise = self.pending
            if rise >= self.threshold and top - self.low >= self.threshold:
                out.append((seq, top, rise, top - self.low))
        self.pending = None
        return out

    def _point(self, value: float) -> list[tuple]:
        self.done += 1
        out: list[tuple] = []
        if self.prev is not None and value != self.prev:
            sign = 1 if value > self.prev else -1
            if sign != self.sign:
                if sign > 0:
                    out = self._close()
                    self.valley, self.top = self.prev, None
                elif self.sign > 0:
                    self.pending = (self.top, self.top_seq, self.top - self.valley)
                self.sign = sign
            if sign < 0:
                self.low = value
        if self.sign > 0 and (self.top is None or value > self.top):
            self.top, self.top_seq = value, self.done
        self.prev = value
        return out

    def _smooth(self, index: int) -> float:
        w = KERNELS["triangle"]
        first = self.seen - len(self.ring)
        num = den = 0
        for k in range(-4, 5):
            at = index + k - first
            if 0 <= at < len(self.ring) and index + k < self.seen:
                num, den = num + w[abs(k)] * self.ring[at], den + w[abs(k)]
        return num / den / 100

    def add(self, rss_c: int) -> list[tuple]:
        self.ring = [*self.ring, int(rss_c)][-9:]
        self.seen += 1
        return self._point(self._smooth(self.seen - 5)) if self.seen >= 5 else []

    def finish(self) -> list[tuple]:
        out: list[tuple] = []
        for index in range(self.done, self.seen):
            out += self._point(self._smooth(index))
        return out + self._close()


def _pack(p: Peaks) -> tuple:
    s = p.state()
    return (s["ring"], s["seen"], s["done"], s["prev"], s["sign"], s["valley"], s["top"], s["top_seq"], list(s["pending"]) if s["pending"] else None, s["low"])


_STATE = "ring array<long>, seen long, done long, prev double, sign int, valley double, top double, top_seq long, pending array<double>, low double"


def _unpack(t: tuple) -> dict:
    keys = ("ring", "seen", "done", "prev", "sign", "valley", "top", "top_seq", "pending", "low")
    s = dict(zip(keys, t, strict=True))
    if s["pending"] is not None and len(s["pending"]):
        top, seq, rise = s["pending"]
        s["pending"] = (top, int(seq), rise)
    else:
        s["pending"] = None
    return s


def online_turning_points(scans: DataFrame, threshold: float = 5.0, idle: str = "1 day") -> DataFrame:
    """Turning points of a stream of readings (walk_id, emitter, ts, scan_id, rss_c), four readings late; a series
    is closed by event time after ``idle`` without readings."""

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        p = Peaks(_unpack(state.get) if state.exists else None, threshold)
        if state.hasTimedOut:
            found = p.finish()
            state.remove()
        else:
            rows = pd.concat(list(batches)).sort_values(["ts", "scan_id"])
            found = [x for v in rows["rss_c"] for x in p.add(v)]
            state.update(_pack(p))
            latest = int(rows["ts"].max().timestamp() * 1000)
            state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + int(pd.Timedelta(idle).total_seconds() * 1000))
        yield pd.DataFrame([(key[0], key[1], seq, top, rise, fall) for seq, top, rise, fall in found], columns=["walk_id", "emitter", "peak_seq", "peak_dbm", "rise_dbm", "fall_dbm"])

    return scans.withWatermark("ts", "1 hour").groupBy("walk_id", "emitter").applyInPandasWithState(run, POINTS, _STATE, "append", GroupStateTimeout.EventTimeTimeout)


def online_dead_reckoning(steps: DataFrame) -> DataFrame:
    """Running positions of a stream of bursts (walk_id, ts, n_steps, stride_m, heading_deg)."""
    import math

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        x, y, seq = state.get if state.exists else (0.0, 0.0, 0)
        out = []
        for r in pd.concat(list(batches)).sort_values("ts").itertuples():
            h, d = math.radians(r.heading_deg), r.n_steps * r.stride_m
            x, y, seq = x + d * math.sin(h), y + d * math.cos(h), seq + 1
            out.append((key[0], seq, x, y))
        state.update((x, y, seq))
        yield pd.DataFrame(out, columns=["walk_id", "seq_w", "x_dr", "y_dr"])

    return steps.groupBy("walk_id").applyInPandasWithState(run, TRACK, "x double, y double, seq int", "append", GroupStateTimeout.NoTimeout)


def online_heading(steps: DataFrame, q: float = 4.0, r: float = 25.0) -> DataFrame:
    """The heading filter over a stream of bursts (walk_id, ts, scan_id, heading_deg, mag_jump): heading and variance of
    a walk are its state."""
    from pathgrid.motion import heading_step

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        h, v, prev, seq = state.get if state.exists else (None, None, None, 0)
        out = []
        for row in pd.concat(list(batches)).sort_values(["ts", "scan_id"]).itertuples():
            h, v = heading_step(h, v, prev, row.heading_deg, row.mag_jump, row.scan_id, q, r)
            prev, seq = row.heading_deg, seq + 1
            out.append((key[0], seq, h % 360.0, v))
        state.update((h, v, prev, seq))
        yield pd.DataFrame(out, columns=["walk_id", "seq_w", "heading_fused", "heading_var"])

    return steps.groupBy("walk_id").applyInPandasWithState(run, "walk_id long, seq_w int, heading_fused double, heading_var double", "h double, v double, prev double, seq int", "append", GroupStateTimeout.NoTimeout)


def online_locator(bursts: DataFrame, coords: DataFrame) -> DataFrame:
    """Positions of a stream of bursts (building_id, walk_id, ts, n_steps, stride_m, heading_deg, node_id): the last landmark's
    place, from a stream-static join with the map, plus what was walked since. Nothing before the first landmark."""
    import math

    marked = bursts.join(coords.select("building_id", "node_id", F.col("x").alias("nx"), F.col("y").alias("ny")), ["building_id", "node_id"], "left")

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        known, x, y, seq, since = state.get if state.exists else (False, 0.0, 0.0, 0, 0)
        out = []
        for row in pd.concat(list(batches)).sort_values("ts").itertuples():
            h, d = math.radians(row.heading_deg), row.n_steps * row.stride_m
            x, y, seq, since = x + d * math.sin(h), y + d * math.cos(h), seq + 1, since + 1
            if pd.notna(row.nx):
                known, x, y, since = True, float(row.nx), float(row.ny), 0
            if known:
                out.append((key[0], seq, x, y, since))
        state.update((known, x, y, seq, since))
        yield pd.DataFrame(out, columns=["walk_id", "seq_w", "x", "y", "since"])

    return marked.groupBy("walk_id").applyInPandasWithState(run, "walk_id long, seq_w int, x double, y double, since int", "known boolean, x double, y double, seq int, since int", "append", GroupStateTimeout.NoTimeout)


def aged_sightings(sightings: DataFrame, min_age_s: int = 86_400, idle: str = "30 days") -> DataFrame:
    """Sightings (building_id, emitter, sighting_id, peak_ts and more) of a stream, held back until their emitter is old
    enough, and then let go with their columns as JSON: building_id, emitter, sighting_id, payload.

    The parked ones are the state of an emitter; an emitter not heard of for ``idle`` takes its parked ones with it.
    """
    own = sightings.select("building_id", "emitter", "sighting_id", "peak_ts", F.to_json(F.struct(*sightings.columns)).alias("payload")).withWatermark("peak_ts", "1 day")

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        first, last, ids, payloads = state.get if state.exists else (None, None, [], [])
        ids, payloads = list(ids), list(payloads)
        columns = ["building_id", "emitter", "sighting_id", "payload"]
        if state.hasTimedOut:
            state.remove()
            return
        rows = pd.concat(list(batches))
        us = rows["peak_ts"].astype("datetime64[us]").astype("int64")
        first, last = min(int(us.min()), first if first is not None else int(us.min())), max(int(us.max()), last if last is not None else int(us.max()))
        ids, payloads = ids + rows["sighting_id"].astype("int64").tolist(), payloads + rows["payload"].tolist()
        out: list[tuple] = []
        if last - first >= min_age_s * 1_000_000:
            out, ids, payloads = [(key[0], key[1], i, p) for i, p in zip(ids, payloads, strict=True)], [], []
        state.update((first, last, ids, payloads))
        state.setTimeoutTimestamp(max(last // 1000, state.getCurrentWatermarkMs()) + int(pd.Timedelta(idle).total_seconds() * 1000))
        yield pd.DataFrame(out, columns=columns)

    return own.groupBy("building_id", "emitter").applyInPandasWithState(run, "building_id int, emitter string, sighting_id long, payload string", "first long, last long, ids array<long>, payloads array<string>", "append", GroupStateTimeout.EventTimeTimeout)


def use_rocksdb(spark) -> None:
    """Keeps the state of queries started from now on in RocksDB, on disk, instead of on the heap."""
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")


def scans_with_steps(scans: DataFrame, steps: DataFrame, seconds: int = 5) -> DataFrame:
    """Stream-stream join of readings and bursts of a walk within a few seconds of each other."""
    a = scans.withWatermark("ts", "1 day").select(F.col("walk_id").alias("w"), F.col("ts").alias("scan_ts"), "scan_id", "rss_c")
    b = steps.withWatermark("ts", "1 day").select("walk_id", F.col("ts").alias("step_ts"), "n_steps")
    return a.join(b, F.expr(f"w = walk_id AND step_ts BETWEEN scan_ts - INTERVAL {seconds} SECONDS AND scan_ts + INTERVAL {seconds} SECONDS")).drop("w")


def enrolled_only(sightings: DataFrame, registry: DataFrame, min_age_s: int = 86_400) -> DataFrame:
    """Stream-static join: sightings of emitters that are old enough."""
    return sightings.join(registry.select("building_id", "emitter", "first_seen"), ["building_id", "emitter"]).where(F.unix_micros("peak_ts") - F.unix_micros("first_seen") >= F.lit(min_age_s * 1_000_000))


def update_statistics(edges: DataFrame, path: str, checkpoint: str):
    """foreachBatch sink: pair statistics of each micro-batch, written under its number, so a repeated batch
    replaces itself; ``edge_statistics`` adds the batches up."""
    from pathgrid.embed import graph

    def write(batch: DataFrame, number: int) -> None:
        graph.edge_stats(graph.build_graph(batch)).write.mode("overwrite").parquet(f"{path}/batch={number}")

    return edges.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint)


def update_nodes(sightings: DataFrame, path: str, checkpoint: str, identity: str = "full"):
    """foreachBatch sink that keeps landmarks up to date: a micro-batch's sightings are written under its number, and
    the emitters it touches are clustered again with all their sightings so far. A repeated batch replaces itself."""
    from pathgrid import cluster

    def write(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.write.mode("overwrite").parquet(f"{path}/sightings/batch={number}")
        touched = spark.read.parquet(f"{path}/sightings/batch={number}").select("building_id", "emitter").distinct()
        known = spark.read.parquet(f"{path}/sightings").where(F.col("batch") <= number).drop("batch").join(touched, ["building_id", "emitter"], "left_semi")
        cluster.identify(known, identity).select("building_id", "emitter", "sighting_id", "node_id").write.mode("overwrite").parquet(f"{path}/nodes/batch={number}")

    return sightings.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint)


def current_nodes(spark, path: str) -> DataFrame:
    """The node of every sighting: for each emitter what its latest batch found."""
    rows = spark.read.parquet(f"{path}/nodes")
    latest = rows.groupBy("building_id", "emitter").agg(F.max("batch").alias("batch"))
    return rows.join(latest, ["building_id", "emitter", "batch"]).drop("batch")


def update_coords(spark, path: str, track: DataFrame, prev: DataFrame | None = None, cfg=None) -> DataFrame:
    """Coordinates of the current nodes, started from the previous ones."""
    from pathgrid import cluster, mapping

    cfg = cfg or mapping.MapConfig(min_age_s=0)
    sightings = spark.read.parquet(f"{path}/sightings").drop("batch")
    labelled = sightings.join(current_nodes(spark, path).select("sighting_id", "node_id"), "sighting_id")
    return mapping.place(cluster.assign_nodes(labelled, cluster.enrol_clusters(labelled, cfg.min_members)), track, cfg, prev)


def edge_statistics(spark, path: str) -> DataFrame:
    """The statistics of all batches: sums of sums."""
    return spark.read.parquet(path).groupBy("building_id", "src", "dst").agg(*[F.sum(c).alias(c) for c in ("n", "sx", "sy", "sxx")])


def late_rows(events: DataFrame, seen_until: DataFrame) -> DataFrame:
    """Rows older than what their walk was closed at (walk_id, closed_ts): for the side table of the nightly batch."""
    return events.join(seen_until, events["user_id"] == seen_until["walk_id"]).where(F.col("ts") < F.col("closed_ts")).drop("walk_id", "closed_ts")
