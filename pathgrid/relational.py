"""The relational, join and window operators a user of the methods needs around them, as registered queries."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from pathgrid import metrics, signal
from pathgrid.functions import ang_diff, register_sql_functions, rounded
from pathgrid.plans import edges, query, scans, steps, us
from pathgrid.runtime import table


@query("join_asof", "SELECT s.walk_id, s.scan_id, epoch_us(p.ts) AS prev_ts FROM scans s ASOF LEFT JOIN (SELECT walk_id, ts FROM steps WHERE mag_jump) p ON p.walk_id = s.walk_id AND p.ts <= s.ts")
def _(spark, sf):
    """Last disturbed burst before each reading: union and one window."""
    a = scans(spark, sf).select("walk_id", "ts", "scan_id", F.lit(1).alias("q"), F.lit(None).cast("timestamp").alias("p"))
    b = steps(spark, sf).where("mag_jump").select("walk_id", "ts", F.lit(None).cast("long").alias("scan_id"), F.lit(0).alias("q"), F.col("ts").alias("p"))
    w = Window.partitionBy("walk_id").orderBy("ts", "q").rowsBetween(Window.unboundedPreceding, 0)
    return a.unionByName(b).withColumn("prev", F.last("p", ignorenulls=True).over(w)).where("q = 1").select("walk_id", "scan_id", us("prev", "prev_ts"))


@query("join_interval", "SELECT s.walk_id, s.scan_id, count(*) AS near FROM scans s JOIN steps t ON t.walk_id = s.walk_id AND t.ts BETWEEN s.ts - INTERVAL 6 HOUR AND s.ts + INTERVAL 6 HOUR GROUP BY ALL")
def _(spark, sf):
    """Bursts within six hours: equality on walk and time bucket, each burst in its own and both next buckets."""
    hours = 6 * 3600
    a = scans(spark, sf).withColumn("b", F.floor(F.unix_seconds("ts") / hours)).alias("a")
    b = steps(spark, sf).select("walk_id", "ts", F.explode(F.sequence(F.floor(F.unix_seconds("ts") / hours) - 1, F.floor(F.unix_seconds("ts") / hours) + 1)).alias("b")).alias("b")
    near = F.abs(F.unix_micros("a.ts") - F.unix_micros("b.ts")) <= hours * 1_000_000
    return a.join(b, (F.col("a.walk_id") == F.col("b.walk_id")) & (F.col("a.b") == F.col("b.b")) & near).groupBy(F.col("a.walk_id").alias("walk_id"), "scan_id").agg(F.count(F.lit(1)).alias("near"))


@query("cube_settings", "SELECT hour(ts) AS hour, heard, count(*) AS n, CAST(sum(rss_c) AS BIGINT) AS total_c FROM scans GROUP BY CUBE (hour(ts), heard)")
def _(spark, sf):
    return scans(spark, sf).cube(F.hour("ts").cast("long").alias("hour"), "heard").agg(F.count(F.lit(1)).alias("n"), F.sum("rss_c").alias("total_c"))


@query("rollup_settings", "SELECT building_id, emitter, count(*) AS n FROM scans GROUP BY ROLLUP (building_id, emitter)")
def _(spark, sf):
    return scans(spark, sf).rollup("building_id", "emitter").agg(F.count(F.lit(1)).alias("n"))


@query("grouping_sets", "SELECT building_id, heard, count(*) AS n FROM scans GROUP BY GROUPING SETS ((building_id), (heard), ())")
def _(spark, sf):
    scans(spark, sf).createOrReplaceTempView("pg_scans")
    return spark.sql("SELECT building_id, heard, count(*) AS n FROM pg_scans GROUP BY GROUPING SETS ((building_id), (heard), ())")


@query("pivot_heard", "SELECT walk_id, " + ", ".join(f"count(*) FILTER (WHERE hour(ts) // 6 = {i}) AS q{i}" for i in range(4)) + " FROM scans GROUP BY walk_id")
def _(spark, sf):
    p = scans(spark, sf).withColumn("q", F.floor(F.hour("ts") / 6).cast("int")).groupBy("walk_id").pivot("q", [0, 1, 2, 3]).agg(F.count(F.lit(1)))
    return p.select("walk_id", *[F.coalesce(F.col(str(i)), F.lit(0)).alias(f"q{i}") for i in range(4)])


@query("unpivot_peaks", "SELECT walk_id, 'rise' AS flank, round(rise_dbm, 4) + CAST(0 AS DOUBLE) AS dbm, peak_seq FROM points UNION ALL SELECT walk_id, 'fall', round(fall_dbm, 4) + CAST(0 AS DOUBLE), peak_seq FROM points")
def _(spark, sf):
    p = signal.turning_points(signal.spans(signal.trend(signal.smooth(scans(spark, sf)))))
    wide = p.select("walk_id", "peak_seq", F.col("rise_dbm").alias("rise"), F.col("fall_dbm").alias("fall"))
    return wide.unpivot(["walk_id", "peak_seq"], ["rise", "fall"], "flank", "dbm").select("walk_id", "flank", rounded("dbm", 4).alias("dbm"), "peak_seq")


@query("except_blanked", "SELECT DISTINCT emitter, heard FROM scans EXCEPT SELECT DISTINCT emitter, heard FROM scans WHERE emitter = 'm0'")
def _(spark, sf):
    own = scans(spark, sf).select("emitter", "heard")
    return own.distinct().exceptAll(own.where("emitter = 'm0'").distinct())


@query("intersect_emitters", "SELECT heard FROM scans WHERE walk_id % 2 = 0 INTERSECT SELECT heard FROM scans WHERE walk_id % 2 = 1")
def _(spark, sf):
    own = scans(spark, sf)
    return own.where("walk_id % 2 = 0").select("heard").intersect(own.where("walk_id % 2 = 1").select("heard"))


@query("orders_without_moves", "SELECT o_orderkey FROM orders o WHERE NOT EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey)")
def _(spark, sf):
    return table(spark, sf, "orders").join(table(spark, sf, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey")


@query("known_and_new_emitters", "SELECT coalesce(a.heard, b.heard) AS heard, a.n AS before, b.n AS after FROM (SELECT heard, count(*) AS n FROM scans WHERE day(ts) <= 15 GROUP BY heard) a FULL JOIN (SELECT heard, count(*) AS n FROM scans WHERE day(ts) > 15 GROUP BY heard) b ON a.heard = b.heard")
def _(spark, sf):
    own = scans(spark, sf)
    part = lambda c, n: own.where(c).groupBy("heard").agg(F.count(F.lit(1)).alias(n))
    return part(F.dayofmonth("ts") <= 15, "before").join(part(F.dayofmonth("ts") > 15, "after"), "heard", "full")


@query("json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("page_hosts", "SELECT host, count(*) AS n FROM (SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages) GROUP BY host")
def _(spark, sf):
    return table(spark, sf, "pages").select(F.coalesce(F.expr("try_parse_url(url, 'HOST')"), F.lit("")).alias("host")).groupBy("host").agg(F.count(F.lit(1)).alias("n"))


@query("session_walks", """SELECT walk_id, count(*) AS sessions FROM (SELECT walk_id, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY walk_id ORDER BY ts) < 21600000000 THEN 0 ELSE 1 END AS c FROM steps) WHERE c = 1 GROUP BY walk_id""")
def _(spark, sf):
    return steps(spark, sf).groupBy(F.session_window("ts", "6 hours").alias("w"), "walk_id").agg(F.count(F.lit(1)).alias("n")).groupBy("walk_id").agg(F.count(F.lit(1)).alias("sessions"))


@query("hourly_readings", "SELECT epoch_us(date_trunc('hour', ts)) AS hour, emitter, count(*) AS n FROM scans GROUP BY ALL")
def _(spark, sf):
    return scans(spark, sf).groupBy(F.window("ts", "1 hour").alias("w"), "emitter").agg(F.count(F.lit(1)).alias("n")).select(F.unix_micros("w.start").alias("hour"), "emitter", "n")


@query("ranking_windows", "SELECT walk_id, scan_id, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY walk_id ORDER BY rss_c, scan_id) AS q, round(cume_dist() OVER w, 6) + CAST(0 AS DOUBLE) AS cd, round(percent_rank() OVER w, 6) + CAST(0 AS DOUBLE) AS pr FROM scans WINDOW w AS (PARTITION BY walk_id ORDER BY rss_c)")
def _(spark, sf):
    w = Window.partitionBy("walk_id").orderBy("rss_c")
    out = scans(spark, sf)
    return out.select("walk_id", "scan_id", F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(Window.partitionBy("walk_id").orderBy("rss_c", "scan_id")).cast("long").alias("q"), rounded(F.cume_dist().over(w)).alias("cd"), rounded(F.percent_rank().over(w)).alias("pr"))


@query("lateral_strongest", "SELECT walk_id, scan_id, rss_c FROM (SELECT *, row_number() OVER (PARTITION BY walk_id ORDER BY rss_c DESC, scan_id) AS r FROM scans) WHERE r <= 2")
def _(spark, sf):
    w = Window.partitionBy("walk_id").orderBy(F.desc("rss_c"), "scan_id")
    return scans(spark, sf).withColumn("r", F.row_number().over(w)).where("r <= 2").select("walk_id", "scan_id", "rss_c")


@query("distinct_counts", "SELECT building_id, count(DISTINCT walk_id) AS walks, count(DISTINCT heard) AS heard FROM scans GROUP BY building_id")
def _(spark, sf):
    return scans(spark, sf).groupBy("building_id").agg(F.countDistinct("walk_id").alias("walks"), F.countDistinct("heard").alias("heard"))


@query("angle_functions", "SELECT walk_id, seq_w, round(h - 360 * floor(h / 360), 4) + CAST(0 AS DOUBLE) AS n, least(m, 360 - m) > 150 AS uturn FROM (SELECT *, heading_deg AS h, (heading_deg - b) - 360 * floor((heading_deg - b) / 360) AS m FROM (SELECT *, lag(heading_deg) OVER (PARTITION BY walk_id ORDER BY seq_w) AS b FROM steps))")
def _(spark, sf):
    register_sql_functions(spark)
    own = steps(spark, sf).withColumn("b", F.lag("heading_deg").over(Window.partitionBy("walk_id").orderBy("seq_w")))
    return own.select("walk_id", "seq_w", F.expr("round(pg_norm_deg(heading_deg), 4) + 0.0D").alias("n"), F.expr("pg_is_uturn(heading_deg, b)").alias("uturn"))


@query("sequence_of_turns", "SELECT conv_id, count(*) AS turns, string_agg(role, '>' ORDER BY turn) AS roles FROM conversations GROUP BY conv_id")
def _(spark, sf):
    c = table(spark, sf, "conversations")
    return c.groupBy("conv_id").agg(F.count(F.lit(1)).alias("turns"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("turn", "role"))), lambda s: s["role"]), ">").alias("roles"))


@query("label_precision", "SELECT count(*) AS n, CAST(sum(CASE WHEN quality = 1 AND toxic = 0 THEN 1 ELSE 0 END) AS BIGINT) AS tp FROM labels")
def _(spark, sf):
    return table(spark, sf, "labels").agg(F.count(F.lit(1)).alias("n"), F.sum(F.when((F.col("quality") == 1) & (F.col("toxic") == 0), 1).otherwise(0)).alias("tp"))


@query("wide_scans", "SELECT walk_id, count(DISTINCT heard) AS n FROM scans GROUP BY walk_id")
def _(spark, sf):
    """A walk's readings as a map (latest strength of each emitter heard)."""
    last = scans(spark, sf).groupBy("walk_id", "heard").agg(F.max_by("rss_c", "seq").alias("v"))
    return last.groupBy("walk_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("heard", "v")))).alias("m")).select("walk_id", F.size("m").cast("long").alias("n"))


@query("edges_share_near", "SELECT count(*) AS n FROM (SELECT src, dst FROM edges INTERSECT SELECT src, dst FROM edges_any)")
def _(spark, sf):
    return edges(spark, sf).select("src", "dst").intersect(edges(spark, sf, variant="any").select("src", "dst")).agg(F.count(F.lit(1)).alias("n"))


@query("turns_of_walks", "SELECT walk_id, seq_w, round(CASE WHEN m > 180 THEN m - 360 ELSE m END, 4) + CAST(0 AS DOUBLE) AS turn FROM (SELECT *, (heading_deg - b) - 360 * floor((heading_deg - b) / 360) AS m FROM (SELECT *, lag(heading_deg) OVER (PARTITION BY walk_id ORDER BY seq_w) AS b FROM steps)) WHERE b IS NOT NULL")
def _(spark, sf):
    b = F.lag("heading_deg").over(Window.partitionBy("walk_id").orderBy("seq_w"))
    return steps(spark, sf).withColumn("b", b).where("b IS NOT NULL").select("walk_id", "seq_w", rounded(ang_diff("heading_deg", "b"), 4).alias("turn"))


@query("annotations", "SELECT walk_id, round(avg(t), 0) AS mean_t FROM (SELECT walk_id, CAST(epoch_us(ts) // 1000000 AS DOUBLE) AS t FROM steps WHERE motion = 'stairs') GROUP BY walk_id")
def _(spark, sf):
    s = steps(spark, sf).where("motion = 'stairs'").select("walk_id", F.unix_seconds("ts").cast("double").alias("t"))
    return s.groupBy("walk_id").agg(F.round(F.avg("t"), 0).alias("mean_t"))


@query("cdf_of_strength", "SELECT rss, CAST(sum(n) OVER (ORDER BY rss) AS DOUBLE) / sum(n) OVER () AS share FROM (SELECT CAST(floor(rss_c / 100.0) AS BIGINT) AS rss, count(*) AS n FROM scans GROUP BY 1)")
def _(spark, sf):
    return metrics.cdf(scans(spark, sf).select(F.floor(F.col("rss_c") / 100).alias("rss")), "rss")


