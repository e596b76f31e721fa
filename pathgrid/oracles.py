"""SQL twins of the registered queries, for DuckDB.

``CTES`` holds named building blocks; ``sql`` puts those that a final select needs in front of it.
"""

from __future__ import annotations

import re

from pathgrid.signal import KERNELS

LINE_ORDER = "l_orderkey, l_partkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"


def d(x: float) -> str:
    return f"CAST({x!r} AS DOUBLE)"


def r6(x: str, digits: int = 6) -> str:
    return f"round({x}, {digits}) + CAST(0 AS DOUBLE)"


def deg(x: str) -> str:
    """Into [0, 360)."""
    return f"(({x}) - 360 * floor(({x}) / 360))"


def diff(a: str, b: str) -> str:
    m = deg(f"({a}) - ({b})")
    return f"(CASE WHEN {m} > 180 THEN {m} - 360 ELSE {m} END)"


def circ(x: str, where: str = "true") -> str:
    return deg(f"degrees(atan2(avg(sin(radians({x}))) FILTER (WHERE {where}), avg(cos(radians({x}))) FILTER (WHERE {where})))")


def result(x: str, where: str = "true") -> str:
    return f"sqrt(pow(avg(sin(radians({x}))) FILTER (WHERE {where}), 2) + pow(avg(cos(radians({x}))) FILTER (WHERE {where}), 2))"


def _smooth(kernel: str) -> str:
    w = KERNELS[kernel]
    terms = [("rss_c", w[0])] + [(f"{f}(rss_c, {k}) OVER s", w[k]) for k in range(1, len(w)) for f in ("lag", "lead")]
    num = " + ".join(f"coalesce({c}, 0) * {x}" for c, x in terms)
    den = " + ".join(f"CASE WHEN {c} IS NOT NULL THEN {x} ELSE 0 END" for c, x in terms)
    return f"SELECT *, CAST({num} AS BIGINT) AS num, CAST({den} AS BIGINT) AS den FROM scans WINDOW s AS (PARTITION BY walk_id, emitter ORDER BY seq)"


def _vector_steps(k: int) -> list[tuple[str, str]]:
    out = [("vs0", "SELECT DISTINCT building_id, src AS node_id, CAST(0 AS DOUBLE) AS x, CAST(0 AS DOUBLE) AS y FROM edge_stats")]
    for i in range(1, k + 1):
        out.append((f"vs{i}", f"""SELECT s.building_id, s.node_id, s.x + c.cx AS x, s.y + c.cy AS y FROM (
          SELECT e.building_id, e.node_id, sum(e.a * p.x) AS x, sum(e.a * p.y) AS y FROM affine e JOIN vs{i - 1} p ON e.building_id = p.building_id AND e.nb = p.node_id GROUP BY ALL) s
          JOIN affine_c c ON c.building_id = s.building_id AND c.node_id = s.node_id"""))
    return out


def _scalar_steps(k: int) -> list[tuple[str, str]]:
    out = [("ss0", "SELECT building_id, node_id, x, y FROM start_positions")]
    for i in range(1, k + 1):
        pull = "CASE WHEN sqrt(pow(p.x - q.x, 2) + pow(p.y - q.y, 2)) > 0 THEN (e.slen - e.n * sqrt(pow(p.x - q.x, 2) + pow(p.y - q.y, 2))) / sqrt(pow(p.x - q.x, 2) + pow(p.y - q.y, 2)) ELSE 0 END"
        out.append((f"ss{i}", f"""SELECT e.building_id, e.src AS node_id, any_value(p.x) + {d(0.25)} * sum({pull} * (p.x - q.x)) / sum(e.n) AS x, any_value(p.y) + {d(0.25)} * sum({pull} * (p.y - q.y)) / sum(e.n) AS y
          FROM length_stats e JOIN ss{i - 1} p ON e.building_id = p.building_id AND e.src = p.node_id JOIN ss{i - 1} q ON e.building_id = q.building_id AND e.dst = q.node_id GROUP BY e.building_id, e.src"""))
    return out


def _turned(src: str, dst: str, k: str) -> str:
    dx, dy, a, s = "(p.x - q.x)", "(p.y - q.y)", f"radians((l_discount - {d(0.05)}) * 600)", f"(1 + (l_tax - {d(0.04)}) * {d(2.5)})"
    return f"""p.building_id, {src} AS src, {dst} AS dst, {src} * 1000 + {k} AS edge_id,
      {s} * ({dx} * cos({a}) - {dy} * sin({a})) AS dx, {s} * ({dx} * sin({a}) + {dy} * cos({a})) AS dy"""


CTES: dict[str, str] = {
    "scans": "SELECT CAST((user_id % 5) // 3 AS INTEGER) AS building_id, user_id AS walk_id, event_id AS scan_id, ts, 'm' || (user_id % 5) AS emitter, event_type AS heard, -10000 + least(CAST(round(value * 100) AS BIGINT), 14000) // 2 AS rss_c, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INTEGER) AS seq FROM events",
    "steps0": "SELECT CAST((user_id % 5) // 3 AS INTEGER) AS building_id, user_id AS walk_id, event_id AS scan_id, ts, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS seq_w, epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS gap FROM events",
    "steps": f"""SELECT building_id, walk_id, scan_id, ts, CAST(seq_w AS INTEGER) AS seq_w, CAST(coalesce(1 + (gap // 1000000) % 20, 1) AS INTEGER) AS n_steps, {d(1.4)} + second(ts) / CAST(100 AS DOUBLE) AS cadence_hz,
      {d(90.0)} * ((((seq_w - 1) // 8) * ((seq_w - 1) // 8) * ((seq_w - 1) // 8) + walk_id * ((seq_w - 1) // 8)) % 4) + (k - 50) * {d(0.3)} AS heading_deg, k >= 95 AS mag_jump, CASE WHEN k < 3 THEN 'elevator' WHEN k = 3 THEN 'stairs' ELSE 'walking' END AS motion FROM steps0""",
    "smoothed": _smooth("triangle"),
    "smoothed_cosine": _smooth("cosine"),
    "smoothed_raised": _smooth("raised_cosine"),
    "trended": "SELECT *, CAST(sign(num * lag(den) OVER s - lag(num) OVER s * den) AS INTEGER) AS sign, num / CAST(den AS DOUBLE) AS level FROM smoothed WINDOW s AS (PARTITION BY walk_id, emitter ORDER BY seq)",
    "marked": """SELECT *, last_value(CASE WHEN sign <> 0 THEN sign END IGNORE NULLS) OVER (PARTITION BY walk_id, emitter ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS eff,
      lag(level) OVER s AS before, lag(ts) OVER s AS before_ts FROM trended WINDOW s AS (PARTITION BY walk_id, emitter ORDER BY seq)""",
    "numbered": "SELECT *, sum(ch) OVER (PARTITION BY walk_id, emitter ORDER BY seq) AS span_id FROM (SELECT *, CASE WHEN eff <> lag(eff) OVER (PARTITION BY walk_id, emitter ORDER BY seq) THEN 1 ELSE 0 END AS ch FROM marked WHERE eff IS NOT NULL)",
    "spans": """SELECT walk_id, emitter, building_id, CAST(span_id AS BIGINT) AS span_id, any_value(eff) AS sign, min(seq) AS first_seq, max(seq) AS last_seq, arg_min(before, seq) AS valley, arg_max(level, seq) AS last_level, arg_min(before_ts, seq) AS start_ts, max(ts) AS end_ts,
      max(level) AS top_level FROM numbered GROUP BY ALL""",
    "span_tops": "SELECT n.walk_id, n.emitter, CAST(n.span_id AS BIGINT) AS span_id, min(n.seq) AS peak_seq FROM numbered n JOIN spans s ON s.walk_id = n.walk_id AND s.emitter = n.emitter AND s.span_id = n.span_id AND n.level = s.top_level GROUP BY ALL",
    "all_points": """SELECT s.*, t.peak_seq, n.ts AS peak_ts, n.scan_id, s.top_level / 100 AS peak_dbm, (s.top_level - s.valley) / 100 AS rise_dbm, (s.top_level - s.fall_last) / 100 AS fall_dbm
      FROM (SELECT *, lead(sign) OVER w AS fall_sign, lead(last_level) OVER w AS fall_last, lead(end_ts) OVER w AS fall_end FROM spans WINDOW w AS (PARTITION BY walk_id, emitter ORDER BY span_id)) s
      JOIN span_tops t ON t.walk_id = s.walk_id AND t.emitter = s.emitter AND t.span_id = s.span_id JOIN numbered n ON n.walk_id = s.walk_id AND n.emitter = s.emitter AND n.seq = t.peak_seq WHERE s.sign = 1 AND s.fall_sign = -1""",
    "points": "SELECT * FROM all_points WHERE rise_dbm >= 5 AND fall_dbm >= 5",
    "directed": f"""SELECT p.building_id, p.walk_id, p.emitter, p.peak_seq, p.peak_ts, p.scan_id, p.peak_dbm, {circ('s.heading_deg', 's.ts <= p.peak_ts')} AS d_in, {circ('s.heading_deg', 's.ts >= p.peak_ts')} AS d_out,
      {result('s.heading_deg', 's.ts <= p.peak_ts')} AS r_in, {result('s.heading_deg', 's.ts >= p.peak_ts')} AS r_out, coalesce(stddev_samp(s.cadence_hz), 0) AS cadence_sd, min(CAST(s.motion = 'walking' AS INTEGER)) AS all_walking
      FROM points p JOIN steps s ON s.walk_id = p.walk_id AND s.ts >= p.start_ts AND s.ts <= p.fall_end GROUP BY p.building_id, p.walk_id, p.emitter, p.peak_seq, p.peak_ts, p.scan_id, p.peak_dbm""",
    "no_uturn": f"SELECT * FROM directed WHERE abs({diff('d_out', 'd_in')}) <= 150",
    "sightings": f"SELECT *, scan_id AS sighting_id FROM no_uturn WHERE r_in >= {d(0.6)} AND r_out >= {d(0.6)}",
    "neighbours": """SELECT g.walk_id, g.peak_seq, g.sighting_id, g.building_id, g.emitter, g.peak_dbm, g.peak_ts, s.heard AS nb, g.peak_dbm - arg_max(s.rss_c, s.seq) / CAST(100 AS DOUBLE) AS diff
      FROM sightings g JOIN scans s ON s.walk_id = g.walk_id AND s.seq BETWEEN g.peak_seq - 4 AND g.peak_seq + 4 AND s.seq <> g.peak_seq AND s.heard <> g.emitter GROUP BY g.walk_id, g.peak_seq, g.sighting_id, g.building_id, g.emitter, g.peak_dbm, g.peak_ts, s.heard""",
    "tracked": f"""SELECT *, sum(n_steps * stride_m * sin(radians(heading_deg))) OVER w AS x_dr, sum(n_steps * stride_m * cos(radians(heading_deg))) OVER w AS y_dr
      FROM (SELECT *, {d(0.35)} * cadence_hz + {d(0.05)} AS stride_m FROM steps) WINDOW w AS (PARTITION BY walk_id ORDER BY seq_w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)""",
    "noded": "SELECT g.*, t.seq_w, t.x_dr, t.y_dr, (g.walk_id % 5) * 4 + CAST(floor(g.d_in / 90) AS BIGINT) AS node_id FROM sightings g JOIN tracked t ON t.walk_id = g.walk_id AND t.scan_id = g.scan_id",
    "node_coords": "SELECT building_id, node_id, avg(x_dr) AS x, avg(y_dr) AS y FROM noded GROUP BY ALL",
    "displaced": """SELECT building_id, walk_id, src, node_id AS dst, scan_id AS edge_id, x_dr - px AS dx, y_dr - py AS dy, seq_w - ps AS n_bursts FROM (
      SELECT *, lag(node_id) OVER w AS src, lag(x_dr) OVER w AS px, lag(y_dr) OVER w AS py, lag(seq_w) OVER w AS ps FROM noded WINDOW w AS (PARTITION BY walk_id ORDER BY seq_w, scan_id)) WHERE src IS NOT NULL""",
    "spring_nodes": f"SELECT CAST(s_suppkey // 100 AS INTEGER) AS building_id, s_suppkey AS node_id, (s_acctbal + 1000) / 110 AS x, ((s_suppkey * 6151) % 10007) / {d(100.07)} AS y FROM supplier",
    "spring_ranked": f"SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY {LINE_ORDER}) AS k FROM lineitem",
    "spring_knn": "SELECT a.node_id AS src, b.node_id AS dst, row_number() OVER (PARTITION BY a.node_id ORDER BY pow(a.x - b.x, 2) + pow(a.y - b.y, 2), b.node_id) AS rank FROM spring_nodes a JOIN spring_nodes b ON a.building_id = b.building_id AND a.node_id <> b.node_id",
    "edges": f"""SELECT {_turned('l.l_suppkey', 'n.dst', 'l.k')} FROM spring_ranked l JOIN spring_knn n ON n.src = l.l_suppkey AND n.rank = 1 + l.l_partkey % least(12, (SELECT count(*) FROM spring_nodes s WHERE s.building_id = l.l_suppkey // 100) - 1)
      JOIN spring_nodes p ON p.node_id = l.l_suppkey JOIN spring_nodes q ON q.node_id = n.dst WHERE l.k <= 4""",
    "edges_any": f"""SELECT {_turned('l.l_suppkey', 'l.dst', 'l.k')} FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY {LINE_ORDER}) AS k FROM (
      SELECT *, l_suppkey // 100 * 100 + l_partkey % (SELECT count(*) FROM spring_nodes s WHERE s.building_id = l_suppkey // 100) AS dst FROM lineitem) WHERE dst <> l_suppkey) l JOIN spring_nodes p ON p.node_id = l.l_suppkey JOIN spring_nodes q ON q.node_id = l.dst WHERE l.k <= 4""",
    "graph": "SELECT building_id, src, dst, dx, dy FROM edges WHERE src <> dst UNION ALL SELECT building_id, dst, src, -dx, -dy FROM edges WHERE src <> dst",
    "edge_stats": "SELECT building_id, src, dst, count(*) AS n, sum(dx) AS sx, sum(dy) AS sy, sum(dx * dx + dy * dy) AS sxx FROM graph GROUP BY ALL",
    "length_stats": "SELECT building_id, src, dst, count(*) AS n, sum(sqrt(dx * dx + dy * dy)) AS slen FROM graph GROUP BY ALL",
    "degrees": "SELECT building_id, src, sum(n) AS deg, sum(sx) AS cx, sum(sy) AS cy FROM edge_stats GROUP BY ALL",
    "affine": f"SELECT e.building_id, e.src AS node_id, e.dst AS nb, {d(0.5)} * e.n / g.deg AS a FROM edge_stats e JOIN degrees g ON g.building_id = e.building_id AND g.src = e.src UNION ALL SELECT building_id, src, src, {d(0.5)} FROM degrees",
    "affine_c": f"SELECT building_id, src AS node_id, {d(0.5)} * cx / deg AS cx, {d(0.5)} * cy / deg AS cy FROM degrees",
    "start_positions": "SELECT building_id, node_id, CAST((node_id * 37) % 101 AS DOUBLE) AS x, CAST((node_id * 53) % 97 AS DOUBLE) AS y FROM spring_nodes",
    "fp": f"""SELECT vec_id AS fp_id, 'ap' || label AS emitter, {d(-40.0)} - vec_id % 36 AS master_peak, CAST((vec_id * 37) % 101 AS DOUBLE) AS x, ((vec_id * 6151) % 10007) / {d(100.07)} AS y, embedding FROM embeddings""",
    "fp_long": "SELECT f.fp_id, f.emitter, f.master_peak, f.x, f.y, CAST(i - 1 AS INTEGER) AS dim, CAST(f.embedding[i] AS DOUBLE) * 100 AS v FROM fp f, range(1, 65) t(i)",
    "fp_neigh": "SELECT * FROM fp_long WHERE abs(v) >= 10",
    "track": "SELECT t.building_id, t.walk_id, t.seq_w, t.ts, t.x_dr, t.y_dr, n.node_id FROM tracked t LEFT JOIN noded n ON n.walk_id = t.walk_id AND n.seq_w = t.seq_w",
    "cuts": "SELECT *, count(node_id) OVER (PARTITION BY walk_id ORDER BY seq_w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS n FROM track",
    "cut_rows": "SELECT *, n AS snippet FROM cuts UNION ALL SELECT *, n - 1 FROM cuts WHERE node_id IS NOT NULL",
    "snippets": """SELECT building_id, walk_id, snippet, seq_w, ts, x_dr, y_dr, src, dst FROM (SELECT *, first_value(node_id) OVER w AS src, last_value(node_id) OVER w AS dst, count(node_id) OVER w AS k FROM cut_rows
      WINDOW w AS (PARTITION BY walk_id, snippet ORDER BY seq_w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)) WHERE snippet > 0 AND k = 2""",
    "snip_ends": "SELECT *, first_value(x_dr) OVER w AS x0, last_value(x_dr) OVER w AS x1, first_value(y_dr) OVER w AS y0, last_value(y_dr) OVER w AS y1 FROM snippets WINDOW w AS (PARTITION BY walk_id, snippet ORDER BY seq_w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)",
    "calibrated": """SELECT s.building_id, s.walk_id, s.snippet, s.seq_w, s.ts, s.src, s.dst, a.x + cr * (x_dr - x0) - ci * (y_dr - y0) AS x, a.y + ci * (x_dr - x0) + cr * (y_dr - y0) AS y FROM (
      SELECT e.*, ((b.x - a.x) * (x1 - x0) + (b.y - a.y) * (y1 - y0)) / (pow(x1 - x0, 2) + pow(y1 - y0, 2)) AS cr, ((b.y - a.y) * (x1 - x0) - (b.x - a.x) * (y1 - y0)) / (pow(x1 - x0, 2) + pow(y1 - y0, 2)) AS ci
      FROM snip_ends e JOIN node_coords a ON a.building_id = e.building_id AND a.node_id = e.src JOIN node_coords b ON b.building_id = e.building_id AND b.node_id = e.dst) s JOIN node_coords a ON a.building_id = s.building_id AND a.node_id = s.src""",
    "moves": "SELECT * FROM (SELECT building_id, walk_id, snippet, seq_w, lag(x) OVER w AS x0, lag(y) OVER w AS y0, x AS x1, y AS y1 FROM calibrated WINDOW w AS (PARTITION BY walk_id, snippet ORDER BY seq_w)) WHERE x0 IS NOT NULL",
    "boxed": "SELECT m.*, CAST(ix AS INTEGER) AS ix, CAST(iy AS INTEGER) AS iy FROM moves m, unnest(range(CAST(floor((least(x0, x1) - 2) / 2) AS BIGINT), CAST(floor((greatest(x0, x1) + 2) / 2) AS BIGINT) + 1)) a(ix), unnest(range(CAST(floor((least(y0, y1) - 2) / 2) AS BIGINT), CAST(floor((greatest(y0, y1) + 2) / 2) AS BIGINT) + 1)) b(iy)",
    "weighted": """SELECT building_id, walk_id, snippet, ix, iy, 1 - sqrt(pow((ix + 0.5) * 2 - x0 - t * (x1 - x0), 2) + pow((iy + 0.5) * 2 - y0 - t * (y1 - y0), 2)) / 2 AS w FROM (
      SELECT *, CASE WHEN pow(x1 - x0, 2) + pow(y1 - y0, 2) > 0 THEN greatest(CAST(0 AS DOUBLE), least(CAST(1 AS DOUBLE), (((ix + 0.5) * 2 - x0) * (x1 - x0) + ((iy + 0.5) * 2 - y0) * (y1 - y0)) / (pow(x1 - x0, 2) + pow(y1 - y0, 2)))) ELSE 0 END AS t FROM boxed)""",
    "cells": "SELECT building_id, walk_id, snippet, ix, iy, max(w) AS w FROM weighted WHERE w > 0 GROUP BY ALL",
    "overlaid": "SELECT building_id, ix, iy, sum(w) AS w FROM cells GROUP BY ALL",
    "shrunk": """SELECT r.* FROM overlaid r WHERE r.w >= CAST(0.3 AS DOUBLE) * (SELECT max(o.w) FROM overlaid o WHERE o.building_id = r.building_id AND o.ix BETWEEN r.ix - 2 AND r.ix + 2 AND o.iy BETWEEN r.iy - 2 AND r.iy + 2)""",
    "connected": "SELECT r.* FROM shrunk r WHERE EXISTS (SELECT 1 FROM shrunk o WHERE o.building_id = r.building_id AND abs(o.ix - r.ix) <= 1 AND abs(o.iy - r.iy) <= 1 AND (o.ix <> r.ix OR o.iy <> r.iy))",
    "final_cells": """SELECT v.building_id, v.ix, v.iy FROM (SELECT building_id, ix + dx AS ix, iy + dy AS iy, count(*) AS n FROM connected, (VALUES (-1), (0), (1)) a(dx), (VALUES (-1), (0), (1)) b(dy) GROUP BY ALL) v WHERE n >= 5""",
}
CTES |= dict(_vector_steps(20)) | dict(_scalar_steps(5))


def sql(final: str) -> str:
    """``final`` with the building blocks it needs, each materialised once."""
    need: list[str] = []

    def visit(text: str) -> None:
        for name in re.findall(r"\b\w+\b", text):
            if name in CTES and name not in need and re.search(rf"\b(FROM|JOIN)\s+{name}\b|,\s*{name}\b", text):
                visit_name(name)

    def visit_name(name: str) -> None:
        for other in CTES:
            if other != name and other not in need and re.search(rf"\b(?:FROM|JOIN)\s+{other}\b", CTES[name]):
                visit_name(other)
        if name not in need:
            need.append(name)

    visit(final)
    if not need:
        return final
    blocks = "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({CTES[n]})" for n in need)
    return blocks + (",\n" + final[5:] if final.startswith("WITH ") else "\n" + final)
