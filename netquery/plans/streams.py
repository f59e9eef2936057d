"""Queries on sources, sinks and streams."""

from __future__ import annotations

import uuid

from pyspark.sql import functions as F

from netquery.plans import search
from netquery.plans.registry import query
from netquery.sources import grid
from netquery.sources.fixtures import GRID, fill, frame
from netquery.sources.shared import shared_dir
from netquery.streaming import events as ev


def stream(spark, sf):
    return ev.read_events(spark, f"{sf}/events.parquet")


def path(spark, name):
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


for fmt, options in (("csv", {"header": True}), ("json", {}), ("orc", {})):
    query(f"h01_{fmt}_roundtrip", fill("SELECT oid, px, py, noun FROM {poi} p"))(lambda spark, sf, fmt=fmt, options=options: grid.round_trip(frame(spark, sf, "poi").select("oid", "px", "py", "noun"), path(spark, fmt), fmt, **options))


@query("h01_text_lines", "SELECT p_name AS value, count(*) AS n FROM part GROUP BY p_name")
def text_lines(spark, sf):
    at = path(spark, "text")
    frame(spark, sf, "part").select("p_name").write.text(at)
    return spark.read.text(at).groupBy("value").agg(F.count("*").alias("n"))


@query("h02_grid_network", fill(f"""SELECT u, v, 1 + (7919 * least(u, v) + 104729 * greatest(u, v)) % 97 AS wt FROM (SELECT c_custkey AS u, c_custkey + dx + dy * w AS v FROM {{customer}} c1 CROSS JOIN {GRID} g
CROSS JOIN (VALUES (1, 0), (-1, 0), (0, 1), (0, -1)) s(dx, dy) WHERE c_custkey % w + dx BETWEEN 0 AND w - 1) e JOIN {{customer}} c2 ON c_custkey = v"""))
def h02(spark, sf):
    """The arcs of the generated grid whose ends are customers; the grid is as wide as theirs."""
    ids = frame(spark, sf, "customer").select("c_custkey")
    w = frame(spark, sf, "customer").agg(F.ceil(F.sqrt(F.count("*")))).first()[0]
    arcs = grid.grid_network(spark, w)
    for end in ("u", "v"):
        arcs = arcs.join(ids.withColumnRenamed("c_custkey", end), end)
    return arcs.select("u", "v", "wt")


@query("h03_by_cluster", f"WITH {search.MODEL}, {search.ATTACHED} SELECT oid, cid FROM po WHERE cid = 2")
def h03(spark, sf):
    """Objects written by cluster; one cluster's folder is read."""
    at = path(spark, "clusters")
    grid.write_by_cluster(search.attached(spark, sf, search.model(spark, sf)), at)
    return spark.read.parquet(at).filter("cid = 2").select("oid", "cid")


DAY = "INTERVAL 1 DAY"


@query("h30_tumbling", f"""SELECT epoch_us(w) AS start, event_type, count(*) AS n FROM (SELECT time_bucket({DAY}, ts) AS w, event_type FROM events) x
GROUP BY w, event_type HAVING w + {DAY} <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)""")
def h30(spark, sf):
    """Windows behind the watermark only, as append emits no others."""
    return ev.run_once(ev.tumbling(stream(spark, sf), "1 day", "1 hour")).select(F.unix_micros("start").alias("start"), "event_type", "n")


@query("h30_sliding", """SELECT epoch_us(w) AS start, count(*) AS n FROM (SELECT ts, unnest([time_bucket(INTERVAL 1 DAY, ts), time_bucket(INTERVAL 1 DAY, ts - INTERVAL 12 HOUR) + INTERVAL 12 HOUR]) AS w FROM events) x
GROUP BY w HAVING w + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)""")
def h30s(spark, sf):
    return ev.run_once(ev.sliding(stream(spark, sf), "1 day", "12 hours", "1 hour")).select(F.unix_micros("start").alias("start"), "n")


@query("h30_session", """WITH f AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events), g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM f)
SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM g GROUP BY user_id, g HAVING max(ts) + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)""")
def h30w(spark, sf):
    return ev.run_once(ev.sessions(stream(spark, sf), "6 hours", "1 hour")).select("user_id", F.unix_micros("start").alias("start"), "n")


@query("h32_last_position", "SELECT user_id, max(epoch_us(ts)) AS us, arg_max(event_id, (ts, event_id)) AS event_id FROM events GROUP BY user_id")
def h32(spark, sf):
    return ev.run_once(ev.last_position(stream(spark, sf)), "update").groupBy("user_id").agg(F.max(F.struct("us", "event_id")).alias("x")).select("user_id", "x.us", "x.event_id")


@query("h32_dedupe", "SELECT event_id FROM events")
def h32d(spark, sf):
    return ev.run_once(ev.deduped(stream(spark, sf), "1 hour").select("event_id"))


@query("h33_stream_static", "SELECT event_id, c_nationkey AS nation FROM events JOIN customer ON c_custkey = user_id")
def h33(spark, sf):
    places = frame(spark, sf, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_nationkey").alias("nation"))
    return ev.run_once(ev.enriched(stream(spark, sf), places).select("event_id", "nation"))


@query("h33_stream_stream", "WITH t AS (SELECT min(event_type) AS a, max(event_type) AS b FROM events) SELECT x.event_id AS a, y.event_id AS b FROM t, events x JOIN events y ON x.user_id = y.user_id AND y.ts BETWEEN x.ts AND x.ts + INTERVAL 600 MINUTE WHERE x.event_type = t.a AND y.event_type = t.b")
def h33s(spark, sf):
    a, b = frame(spark, sf, "events").agg(F.min("event_type"), F.max("event_type")).first()
    return ev.run_once(ev.followed(stream(spark, sf), a, b, 600, "1 hour"))


@query("h34_complete", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def h34(spark, sf):
    return ev.run_once(stream(spark, sf).groupBy("event_type").agg(F.count("*").alias("n")), "complete")
