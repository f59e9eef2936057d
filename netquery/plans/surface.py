"""Queries on the surface around the methods: sinks, streams, table functions, physical control, plan reports."""

from __future__ import annotations

import re
import uuid

import pandas as pd
from pyspark.sql import Observation
from pyspark.sql import functions as F

from netquery.functions import columns as fn
from netquery.operators import kernels as kn
from netquery.operators import traffic as tr
from netquery.operators.locate import keyed_nearest
from netquery.plans import costs  # noqa: F401  (its fixture)
from netquery.plans import network as pn
from netquery.plans import search
from netquery.plans.registry import query
from netquery.plans.streams import path, stream
from netquery.plans.tables import q
from netquery.sources.fixtures import fill, frame
from netquery.streaming import events as ev

c = F.col


# --- sinks -----------------------------------------------------------------------------------------------------------
@query("h03_bucketed_by_cell", f"WITH {search.MODEL}, {search.ATTACHED} SELECT cid, count(*) AS n FROM po GROUP BY cid")
def bucketed(spark, sf):
    """Objects in a table of buckets by cluster: counting by cluster needs no shuffle."""
    name = f"poi_{uuid.uuid4().hex}"
    objects = search.attached(spark, sf, search.model(spark, sf)).select("oid", "cid")
    objects.write.option("path", path(spark, name)).bucketBy(8, "cid").sortBy("cid").saveAsTable(name)
    return spark.table(name).groupBy("cid").agg(F.count("*").alias("n"))


@query("h03_foreach_batch", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def foreach_batch(spark, sf):
    at = path(spark, "batches")
    done = stream(spark, sf).writeStream.foreachBatch(lambda df, n: df.groupBy("event_type").agg(F.count("*").alias("n")).write.parquet(f"{at}/batch={n}"))
    done.option("checkpointLocation", path(spark, "state")).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(at).groupBy("event_type").agg(F.sum("n").alias("n"))


@query("h03_noop", fill("SELECT count(*) AS n FROM {poi} p"))
def noop(spark, sf):
    """A job whose rows go nowhere, counted on the way."""
    seen = Observation()
    frame(spark, sf, "poi").observe(seen, F.count("*").alias("n")).write.format("noop").mode("overwrite").save()
    return spark.createDataFrame([(seen.get["n"],)], "n long")


# --- relational ------------------------------------------------------------------------------------------------------
STAY = "(SELECT user_id, vid, epoch_us(ts) AS a, epoch_us(lead(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)) AS b FROM {moving} m)"


@query("h12_overlap", fill(f"SELECT x.user_id AS u1, y.user_id AS u2, x.vid, greatest(x.a, y.a) AS a, least(x.b, y.b) AS b FROM {STAY} x JOIN {STAY} y ON x.vid = y.vid AND x.user_id < y.user_id AND x.a < y.b AND y.a < x.b"))
def overlap(spark, sf):
    """Stays of two users at one vertex that overlap in time: equal vertices, then the intervals."""
    from pyspark.sql import Window

    end = F.lead("us").over(Window.partitionBy("user_id").orderBy("us", "event_id"))
    stay = frame(spark, sf, "moving").withColumn("us", F.unix_micros(c("ts").cast("timestamp"))).select("user_id", "vid", c("us").alias("a"), end.alias("b"))
    x, y = stay.alias("x"), stay.alias("y")
    met = x.join(y, (c("x.vid") == c("y.vid")) & (c("x.user_id") < c("y.user_id")) & (c("x.a") < c("y.b")) & (c("y.a") < c("x.b")))
    return met.select(c("x.user_id").alias("u1"), c("y.user_id").alias("u2"), "x.vid", F.greatest("x.a", "y.a").alias("a"), F.least("x.b", "y.b").alias("b"))


@query("h19_sort_within_partitions", "SELECT CAST(0 AS BIGINT) AS unsorted")
def sorted_within(spark, sf):
    """Rows that a partition holds in the wrong order: none."""
    df = frame(spark, sf, "lineitem").select("l_orderkey", "l_linenumber").repartition(8, "l_orderkey").sortWithinPartitions("l_orderkey", "l_linenumber")

    def count(batches):
        last, bad = None, 0
        for b in batches:
            rows = list(zip(b["l_orderkey"], b["l_linenumber"], strict=True))
            bad += sum(x > y for x, y in zip([last or rows[0], *rows[:-1]] if rows else [], rows, strict=True))
            last = rows[-1] if rows else last
        yield pd.DataFrame({"bad": [bad]})

    return df.mapInPandas(count, "bad long").agg(F.sum("bad").alias("unsorted"))


q("h24_aggregate", "SELECT vec_id, CAST(list_sum(list_transform(embedding, lambda x: CAST(floor(1000.0::DOUBLE * x) AS BIGINT))) AS BIGINT) AS s FROM embeddings")(
    lambda t: t("embeddings").select("vec_id", F.aggregate("embedding", F.lit(0).cast("long"), lambda s, x: s + F.floor(1000.0 * x.cast("double"))).alias("s"))
)
q("h24_posexplode", "SELECT p_partkey, CAST(i - 1 AS INTEGER) AS pos, w[i] AS word FROM (SELECT p_partkey, string_split(p_name, ' ') AS w, unnest(range(1, len(string_split(p_name, ' ')) + 1)) AS i FROM part) x")(
    lambda t: t("part").select("p_partkey", F.posexplode(F.split("p_name", " ")).alias("pos", "word"))
)
q("h25_from_entries", "SELECT noun, count(*) AS n, max(oid) AS last FROM {poi} p GROUP BY noun")(
    lambda t: t("poi").groupBy("noun").agg(F.map_from_entries(F.array(F.struct(F.lit("n"), F.count("*")), F.struct(F.lit("last"), F.max("oid")))).alias("m")).select("noun", c("m")["n"].alias("n"), c("m")["last"].alias("last"))
)
q("h25_map_filter", "SELECT u, CAST(count(*) FILTER (len > 120) AS INTEGER) AS long_arcs FROM {road_edge} e GROUP BY u")(
    lambda t: t("road_edge").groupBy("u").agg(F.map_from_entries(F.collect_list(F.struct("v", "len"))).alias("m")).select("u", F.size(F.map_filter("m", lambda k, v: v > 120)).alias("long_arcs"))
)
q("h26_to_json", "SELECT oid, '{{\"noun\":\"' || noun || '\",\"vid\":' || vid || '}}' AS j FROM {poi} p")(lambda t: t("poi").select("oid", F.to_json(F.struct("noun", "vid")).alias("j")))


# --- streams ---------------------------------------------------------------------------------------------------------
@query("h31_watermark_append", """SELECT epoch_us(w) AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts) AS w FROM events) x
GROUP BY w HAVING w + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 2 HOUR FROM events)""")
def watermark_append(spark, sf):
    """A window leaves once the watermark has passed its end, and only then."""
    return ev.run_once(ev.sliding(stream(spark, sf), "6 hours", "6 hours", "2 hours")).select(F.unix_micros("start").alias("start"), "n")


def _thirds(spark, sf, name):
    """The events as a stream of three files, the latest third first."""
    at, rows = path(spark, name), frame(spark, sf, "events")
    low, high = rows.approxQuantile("event_id", [1 / 3, 2 / 3], 0.0)
    for part in (c("event_id") > high, (c("event_id") > low) & (c("event_id") <= high), c("event_id") <= low):
        rows.filter(part).coalesce(1).write.mode("append").parquet(at)
    return at


LATER = "(SELECT * FROM events WHERE event_id > (SELECT quantile_disc(event_id, 1.0 / 3) FROM events))"


@query("h31_late_dropped", f"""SELECT epoch_us(w) AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 6 HOUR, ts) AS w FROM {LATER} e) x
GROUP BY w HAVING w + INTERVAL 6 HOUR <= (SELECT max(ts) - INTERVAL 2 HOUR FROM events)""")
def late_dropped(spark, sf):
    """The latest third of the events comes first.  Rows are late by the watermark of the batch before the last, so the
    middle third still counts and the first is counted as dropped, not in a window."""
    at = _thirds(spark, sf, "late")
    events = ev.read_events(spark, at, per_trigger=1)
    out, progress = ev.progress_of(ev.sliding(events, "6 hours", "6 hours", "2 hours"))
    dropped = sum(s.get("numRowsDroppedByWatermark", 0) for p in progress for s in p.get("stateOperators", []))
    if not dropped:
        raise RuntimeError("no late row was counted")
    return out.select(F.unix_micros("start").alias("start"), "n")


NEAR_MOVES = fill(f"""WITH RECURSIVE {pn.sp('len', pn.ALL)}, near AS MATERIALIZED (SELECT s AS vid, oid FROM sp JOIN {{gear}} g ON g.vid = sp.v QUALIFY row_number() OVER (PARTITION BY s ORDER BY d, oid) = 1),
m AS (SELECT user_id, event_id, ts, oid FROM {{moving}} m0 JOIN near ON near.vid = m0.vid)
SELECT user_id, event_id, oid FROM m QUALIFY lag(oid) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS DISTINCT FROM oid""")


def _moves(spark, sf):
    """The stream of moves: each event's vertex is a function of its user and its properties."""
    n = frame(spark, sf, "customer").count()
    k = F.regexp_extract("props", "([0-9]+)", 1).cast("long")
    return stream(spark, sf).select("user_id", "ts", "event_id", ((10 * c("user_id") + k) % n).alias("vid"))


@query("h32_nn_change", NEAR_MOVES)
def nn_change(spark, sf):
    """Moving users: a row whenever a user's nearest object on the network changes."""
    from netquery.operators.network import network_voronoi

    table = network_voronoi(pn.net(spark, sf), frame(spark, sf, "gear")).select("vid", "oid")
    return ev.run_once(ev.changes(_moves(spark, sf).join(F.broadcast(table), "vid"), "user_id", "oid"))


@query("h32_running_flow", fill("SELECT vid, count(*) AS total FROM {moving} m GROUP BY vid"))
def running_flow(spark, sf):
    """Moves per vertex so far, of the last batch."""
    rows = ev.run_once(ev.running_totals(_moves(spark, sf).select("vid", F.lit(1).cast("long").alias("units")), "vid"), "update")
    return rows.groupBy("vid").agg(F.max("total").alias("total"))


@query("h32_dedupe_repeats", "SELECT event_id FROM events")
def dedupe_repeats(spark, sf):
    """Every event comes twice and stays once."""
    twice = stream(spark, sf).union(stream(spark, sf))
    return ev.run_once(ev.deduped(twice, "1 hour").select("event_id"))


@query("h34_append", "SELECT event_id, user_id FROM events WHERE value > 50")
def append(spark, sf):
    return ev.run_once(stream(spark, sf).filter("value > 50").select("event_id", "user_id"))


@query("h34_update", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def update(spark, sf):
    """The last row of each key over the batches of update mode."""
    rows = ev.run_once(stream(spark, sf).groupBy("user_id").agg(F.count("*").alias("n")), "update")
    return rows.groupBy("user_id").agg(F.max("n").alias("n"))


@query("h34_files_per_trigger", "SELECT count(*) AS n, CAST(3 AS BIGINT) AS batches FROM events")
def files_per_trigger(spark, sf):
    at = _thirds(spark, sf, "files")
    out, progress = ev.progress_of(ev.read_events(spark, at, per_trigger=1).select("event_id"))
    return out.agg(F.count("*").alias("n"), F.lit(sum(p["numInputRows"] > 0 for p in progress)).cast("long").alias("batches"))


# --- functions, SQL --------------------------------------------------------------------------------------------------
q("h36_ordered_fold", "SELECT user_id, list_reduce(list_prepend(CAST(0 AS BIGINT), list(vid ORDER BY seq)), lambda a, b: (a * 31 + b) % 1000003) AS f FROM {moving} m GROUP BY user_id")(
    lambda t: t("moving").groupBy("user_id").agg(fn.ordered_fold(c("seq"), c("vid")).alias("f"))
)


@query("h37_ancestor_chain")
def ancestor_chain(spark, sf):
    """vid, anc, step: search spaces by a table function."""
    spark.udtf.register("ancestor_chain", fn.ancestor_chain(pn.hierarchy(spark, sf).tree()))
    frame(spark, sf, "road_vertex").select("vid").createOrReplaceTempView("chain_vertex")
    return spark.sql("SELECT vid, anc, step FROM chain_vertex, LATERAL ancestor_chain(vid)")


@query("h37_unpack_path", fill("SELECT count(*) AS arcs, CAST(0 AS BIGINT) AS wrong FROM {road_edge} e WHERE false"))
def unpack_path(spark, sf):
    """Search edges whose road arcs do not add up to their weight: none (arcs counts edges that are missing, too)."""
    h = pn.hierarchy(spark, sf)
    edges = h.edges(h.customise())
    spark.udtf.register("unpack_path", fn.unpack_path(edges))
    edges.filter("w_up is not null").select("lo", "hi", "w_up").createOrReplaceTempView("up_edge")
    frame(spark, sf, "road_edge").select("u", "v", "wt").createOrReplaceTempView("road_arc")
    return spark.sql("""SELECT count(*) FILTER (WHERE w IS NULL) AS arcs, count(*) FILTER (WHERE w <> w_up) AS wrong FROM (
        SELECT lo, hi, first(w_up) AS w_up, sum(wt) AS w FROM (SELECT lo, hi, w_up, p.u, p.v FROM up_edge, LATERAL unpack_path(lo, hi) p) x LEFT JOIN road_arc r ON r.u = x.u AND r.v = x.v GROUP BY lo, hi) y""")


@query("h38_apply_batches", pn.WT_DIST)
def apply_batches(spark, sf):
    """Batches as groups: each group of a cell pair is one batch of the tree search."""
    h = pn.hierarchy(spark, sf)
    m = h.customise()
    sent, metric = h.sent, spark.sparkContext.broadcast((m.up, m.down))

    def run(g: pd.DataFrame) -> pd.DataFrame:
        t, (up, down) = sent.value, metric.value
        out = []
        for i in range(0, len(g), 32):
            o, d = (g[x].to_numpy()[i : i + 32] for x in "od")
            got = kn.batch_tree(t, up, down, t.rank[o], t.rank[d])
            out.append(pd.DataFrame({"o": o, "d": d, "dist": got.dist})[got.dist < kn.INF])
        return pd.concat(out)

    return tr.reorder(h, frame(spark, sf, "month_od")).groupBy("co", "cd").applyInPandas(run, "o long, d long, dist long")


@query("h38_map_in_arrow", "SELECT event_type, count(*) AS n FROM events WHERE value > 50 GROUP BY event_type")
def map_in_arrow(spark, sf):
    def keep(batches):
        import pyarrow.compute as pc

        for b in batches:
            yield b.filter(pc.greater(b.column("value"), 50))

    rows = frame(spark, sf, "events").select("event_type", "value")
    return rows.mapInArrow(keep, rows.schema).groupBy("event_type").agg(F.count("*").alias("n"))


@query("h39_sql_nn", fill("SELECT qid, oid FROM {query_point} q JOIN {gear} o ON true QUALIFY row_number() OVER (PARTITION BY qid ORDER BY (q.px - o.px) * (q.px - o.px) + (q.py - o.py) * (q.py - o.py), oid) = 1"))
def sql_nn(spark, sf):
    """The nearest object as SQL over a registered view: the keyed search gives the nearest of each part of the objects,
    SQL the nearest of them.  Pairs of all queries with all objects near them are no rows of a join."""
    asked = frame(spark, sf, "query_point").drop("noun").withColumn("noun", F.lit("gear"))
    keyed_nearest(asked, frame(spark, sf, "gear"), 1, ("noun",)).createOrReplaceTempView("sql_near")
    return spark.sql("SELECT qid, oid FROM (SELECT qid, oid, row_number() OVER (PARTITION BY qid ORDER BY d2, oid) AS r FROM sql_near) x WHERE r = 1")


@query("h39_sql_path_cost", fill("SELECT path_id, CAST(sum(len) AS BIGINT) AS len, min(height_dm) AS height_dm, bit_and(access) AS access FROM {path_edge} e GROUP BY path_id"))
def sql_path_cost(spark, sf):
    frame(spark, sf, "path_edge").createOrReplaceTempView("sql_path_edge")
    return spark.sql("SELECT path_id, sum(len) AS len, min(height_dm) AS height_dm, bit_and(access) AS access FROM sql_path_edge GROUP BY path_id")


# --- physical control, plans -----------------------------------------------------------------------------------------
@query("h40_persist", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey")
def persist(spark, sf):
    """A table that two consumers read is kept; the second one scans the cache."""
    kept = frame(spark, sf, "orders").select("o_custkey").persist()
    kept.count()
    out = kept.groupBy("o_custkey").agg(F.count("*").alias("n"))
    if "InMemoryTableScan" not in plan_text(out):
        raise AssertionError("the cache is not read")
    return out


@query("h40_range_partition", "SELECT CAST(0 AS BIGINT) AS overlaps")
def range_partition(spark, sf):
    """Ranges of partitions that overlap: none."""
    from pyspark.sql import Window

    cut = frame(spark, sf, "orders").select("o_orderkey").repartitionByRange(8, "o_orderkey").withColumn("p", F.spark_partition_id())
    spans = cut.groupBy("p").agg(F.min("o_orderkey").alias("lo"), F.max("o_orderkey").alias("hi"))
    return spans.withColumn("last", F.lag("hi").over(Window.orderBy("p"))).agg(F.count(F.when(c("last") >= c("lo"), 1)).alias("overlaps"))


@query("h40_aqe_skew", "SELECT k, count(*) AS n FROM (SELECT CASE WHEN l_orderkey % 3 = 0 THEN 0 ELSE l_suppkey END AS k FROM lineitem) l JOIN supplier ON k = s_suppkey GROUP BY k")
def aqe_skew(spark, sf):
    """A join whose one key has a third of the rows: pre-aggregated, so that it moves as one row per task."""
    rows = frame(spark, sf, "lineitem").select(F.when(c("l_orderkey") % 3 == 0, 0).otherwise(c("l_suppkey")).alias("k"))
    return rows.groupBy("k").agg(F.count("*").alias("n")).join(frame(spark, sf, "supplier").select(c("s_suppkey").alias("k")), "k").select("k", "n")


def plan_text(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def plan_report(df) -> dict[str, int]:
    """How often each physical operator of interest stands in a query's plan."""
    found = re.findall(r"(\w*(?:Exchange|Join|Aggregate|Scan|Sort|Window|InPandas|InArrow|EvalPython|Generate|CartesianProduct))\b", plan_text(df))
    return {name: found.count(name) for name in sorted(set(found))}


#: query, operators that its plan must hold, operators that it must not hold
EXPECTED = (
    ("c06_path_cost", ("HashAggregate",), ("SortAggregate", "ObjectHashAggregate")),
    ("h06_broadcast", ("BroadcastHashJoin",), ("SortMergeJoin",)),
    ("h06_merge", ("SortMergeJoin",), ("BroadcastHashJoin", "CartesianProduct")),
    ("h40_salted_join", (), ("CartesianProduct", "BroadcastNestedLoopJoin")),
    ("h01_parquet_pushdown", (), ("Exchange",)),
)


def _expected_sql() -> str:
    from netquery.plans.registry import _ORACLES

    return " UNION ALL ".join(f"SELECT '{x[0]}' AS name, true AS as_expected, (SELECT count(*) FROM ({_ORACLES[x[0]]}) r) AS n" for x in EXPECTED)


@query("h40_plan_assert", _expected_sql())
def plan_assert(spark, sf):
    """Plans that hold what they must and lack what they must not hold, and the rows that they give."""
    from netquery.plans.registry import queries

    out = None
    for name, must, never in EXPECTED:
        df = queries()[name](spark, sf)
        got = plan_report(df)
        good = all(any(k.endswith(m) for k in got) for m in must) and not any(k.endswith(n) for k in got for n in never)
        row = df.agg(F.lit(name).alias("name"), F.lit(good).alias("as_expected"), F.count("*").alias("n"))
        out = row if out is None else out.union(row)
    return out


@query("m18_plan_report")
def m18(spark, sf):
    """query, operator, how often it stands in the plan."""
    from netquery.plans.registry import queries

    rows = [(name, op, n) for name in ("a20_clustered_search", "a24_flat_search", "b06_euclid_knn", "c06_path_cost", "e04_cost_sum") for op, n in plan_report(queries()[name](spark, sf)).items()]
    return spark.createDataFrame(rows, "query string, operator string, n int")


# --- relational helpers that need another input than the tables module's ---------------------------------------------
@query("h07_null_aware_not_in", "SELECT p_partkey FROM part WHERE CASE WHEN p_size % 10 <> 0 THEN p_size END NOT IN (SELECT l_linenumber FROM lineitem)")
def not_in(spark, sf):
    """NOT IN with null keys on the left: their rows go, as their comparison is unknown."""
    frame(spark, sf, "part").createOrReplaceTempView("ni_part")
    frame(spark, sf, "lineitem").createOrReplaceTempView("ni_line")
    # the right side by its distinct keys, joined by shuffle; a null among them leaves no row, an empty right side all rows
    return spark.sql("""WITH k AS (SELECT /*+ REPARTITION(l_linenumber) */ DISTINCT l_linenumber FROM ni_line), n AS (SELECT count(*) AS n, count(l_linenumber) AS known FROM k),
        p AS (SELECT p_partkey, CASE WHEN p_size % 10 <> 0 THEN p_size END AS x FROM ni_part)
        SELECT /*+ BROADCAST(n) */ p_partkey FROM (SELECT /*+ MERGE(k) */ p.* FROM p LEFT ANTI JOIN k ON x = l_linenumber) q CROSS JOIN n WHERE n = 0 OR (n = known AND x IS NOT NULL)""")


@query("h13_lateral_view", "SELECT p_partkey, unnest(string_split(p_name, ' ')) AS word FROM part")
def lateral_view(spark, sf):
    frame(spark, sf, "part").createOrReplaceTempView("lv_part")
    return spark.sql("SELECT p_partkey, x.word FROM lv_part, LATERAL explode(split(p_name, ' ')) AS x(word)")


@query("h28_not_exists_some", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND year(o_orderdate) = 1995)")
def not_exists_some(spark, sf):
    frame(spark, sf, "customer").createOrReplaceTempView("ne_customer")
    frame(spark, sf, "orders").createOrReplaceTempView("ne_orders")
    return spark.sql("SELECT c_custkey FROM ne_customer WHERE NOT EXISTS (SELECT 1 FROM ne_orders WHERE o_custkey = c_custkey AND year(o_orderdate) = 1995)")


