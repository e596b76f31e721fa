"""The engine from SQL: functions, table functions and views."""

from __future__ import annotations

import math
from collections.abc import Iterator

from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf

from pathgrid import views
from pathgrid.functions import register_sql_functions
from pathgrid.runtime import ship, table


class RasterCells:
    """Cells under one segment: ix, iy, w (1 on its line, 0 at half the path width)."""

    def eval(self, x0: float, y0: float, x1: float, y1: float, cell: float, half_width: float) -> Iterator[tuple]:
        vx, vy = x1 - x0, y1 - y0
        n2 = vx * vx + vy * vy
        for ix in range(math.floor((min(x0, x1) - half_width) / cell), math.floor((max(x0, x1) + half_width) / cell) + 1):
            for iy in range(math.floor((min(y0, y1) - half_width) / cell), math.floor((max(y0, y1) + half_width) / cell) + 1):
                cx, cy = (ix + 0.5) * cell, (iy + 0.5) * cell
                t = max(0.0, min(1.0, ((cx - x0) * vx + (cy - y0) * vy) / n2)) if n2 else 0.0
                w = 1 - math.hypot(cx - x0 - t * vx, cy - y0 - t * vy) / half_width
                if w > 0:
                    yield ix, iy, w


class SamplePolyline:
    """Even points along an array of points, by length: i, x, y."""

    def eval(self, points: list, samples: int) -> Iterator[tuple]:
        line = [(p["x"], p["y"]) for p in points or []]
        if not line:
            return
        along = [0.0]
        for (ax, ay), (bx, by) in zip(line, line[1:], strict=False):
            along.append(along[-1] + math.hypot(bx - ax, by - ay))
        k = 0
        for i in range(samples):
            s = along[-1] * i / max(1, samples - 1)
            while k < len(line) - 2 and along[k + 1] <= s:
                k += 1
            if len(line) == 1:
                yield i, *line[0]
                continue
            f = (s - along[k]) / (along[k + 1] - along[k]) if along[k + 1] > along[k] else 0.0
            yield i, line[k][0] + f * (line[k + 1][0] - line[k][0]), line[k][1] + f * (line[k + 1][1] - line[k][1])


class TurningPoints:
    """Of a table partitioned by walk and emitter and ordered by seq (walk_id, emitter, seq, rss_c): turning points."""

    def __init__(self) -> None:
        from pathgrid.streaming import Peaks

        self.peaks, self.key = Peaks(), None

    def eval(self, row: Row) -> Iterator[tuple]:
        self.key = (row["walk_id"], row["emitter"])
        for seq, top, rise, fall in self.peaks.add(row["rss_c"]):
            yield *self.key, seq, top, rise, fall

    def terminate(self) -> Iterator[tuple]:
        if self.key is not None:
            for seq, top, rise, fall in self.peaks.finish():
                yield *self.key, seq, top, rise, fall


TABLE_FUNCTIONS = {
    "pg_raster_cells": (RasterCells, "ix int, iy int, w double"),
    "pg_sample_polyline": (SamplePolyline, "i int, x double, y double"),
    "pg_turning_points": (TurningPoints, "walk_id long, emitter string, peak_seq long, peak_dbm double, rise_dbm double, fall_dbm double"),
}


def register(spark: SparkSession) -> None:
    """Scalar and table functions of the engine in this session."""
    register_sql_functions(ship(spark))
    for name, (cls, schema) in TABLE_FUNCTIONS.items():
        spark.udtf.register(name, udtf(cls, returnType=schema))


def register_views(spark: SparkSession, sf_dir: str) -> None:
    """pg_scans, pg_steps, pg_spring_nodes, pg_spring_edges, pg_fingerprints over the tables of a folder."""
    events, supplier = table(spark, sf_dir, "events"), table(spark, sf_dir, "supplier")
    found = {
        "pg_scans": views.scans(events),
        "pg_steps": views.steps(events),
        "pg_spring_nodes": views.spring_nodes(supplier),
        "pg_spring_edges": views.spring_edges(supplier, table(spark, sf_dir, "lineitem")),
        "pg_fingerprints": views.fingerprints(table(spark, sf_dir, "embeddings")),
    }
    for name, df in found.items():
        df.createOrReplaceTempView(name)
