"""The experiments, re-expressed on the given tables, and the measures they report."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from netquery.operators import cluster, costs, locate
from netquery.operators import kernels as kn
from netquery.operators import network as nw
from netquery.operators import traffic as tr
from netquery.plans import network as pn
from netquery.plans import search
from netquery.plans.costs import COST
from netquery.plans.registry import query
from netquery.sources.fixtures import fill, frame
from netquery.sources.shared import settled


@query("w01_worked_example", fill(f"WITH {search.kmeans_sql('{road_vertex}', 'vid', 3, search.ROUNDS)} SELECT oid, cid, d2 FROM a{search.ROUNDS}"))
def w01(spark, sf):
    """Three clusters, as in the worked example, on the places of all customers."""
    nodes = search.points(spark, sf, "road_vertex")
    return cluster.centroid_cluster(nodes, 3, search.ROUNDS).assignment(nodes).select("oid", "cid", "d2")


@query("w03_clustered_vs_flat")
def w03(spark, sf):
    """method, objects compared with and without clusters, recall of the flat answer."""
    m = search.model(spark, sf, 10, rounds=None)
    q, poi = settled(frame(spark, sf, "query_point")), settled(search.attached(spark, sf, m))
    flat, out = settled(locate.flat_search(q, poi, search.K).select("qid", "oid")), None
    answers = [(f"probe {p}", locate.clustered_search(q, poi, m, search.K, p), p) for p in (1, 2, 4)]
    answers += [("exact", locate.exact_clustered_search(q, poi, m, search.K), None), ("proxy", locate.ProxyRouter(m, poi).search(q, search.K), 1)]
    for name, got, probe in answers:
        recall = flat.join(got.select("qid", "oid", F.lit(1).alias("hit")), ["qid", "oid"], "left").agg(F.avg(F.coalesce("hit", F.lit(0))).alias("recall"))
        seen = (locate.exact_visited(q, poi, m, search.K) if probe is None else locate.visited_clusters(q, poi, m, probe)).agg(F.sum("flat").alias("flat"), F.sum("clustered").alias("clustered"))
        row = recall.crossJoin(seen).select(F.lit(name).alias("method"), "flat", "clustered", "recall")  # one row each
        out = row if out is None else out.union(row)
    return out


def _labelled(rows, **labels):
    return rows.select(*(F.lit(v).alias(k) for k, v in labels.items()), *rows.columns)


#: nearest objects of a query's name and feature, by straight distance and by the network
OBJECTS = fill(f"""WITH RECURSIVE {pn.sp('len', pn.ALL)}, o AS MATERIALIZED (SELECT oid, vid, px, py, noun, adj FROM {{poi}} p), q AS MATERIALIZED (SELECT * FROM {{query_point}} q0),
straight AS (SELECT qid, oid, {search.D2} AS d FROM q JOIN o ON q.noun = o.noun AND q.adj = o.adj), n AS (SELECT qid, oid, d FROM q JOIN o ON q.noun = o.noun AND q.adj = o.adj JOIN sp ON sp.s = q.vid AND sp.v = o.vid)
SELECT method, qid, CAST(rank AS INTEGER) AS rank, oid, d FROM (SELECT *, row_number() OVER (PARTITION BY method, qid ORDER BY d, oid) AS rank FROM (
SELECT 'straight' AS method, * FROM straight UNION ALL SELECT 'clustered', * FROM straight UNION ALL SELECT 'network', * FROM n) x) y WHERE rank <= {search.K}""")


@query("w04_object_search", OBJECTS)
def w04(spark, sf):
    """Objects of a name and a feature near a place: flat, through clusters (exact), and by network distance."""
    q, poi, m = frame(spark, sf, "query_point"), frame(spark, sf, "poi"), search.model(spark, sf)
    flat = locate.location_search(q, poi, search.K).withColumnRenamed("d2", "d")
    near = locate.exact_clustered_search(q, search.attached(spark, sf, m), m, search.K).withColumnRenamed("d2", "d")
    way = nw.nn_expansion(pn.net(spark, sf), q, poi, search.K, by=("noun", "adj")).select("qid", "rank", "oid", F.col("dnet").alias("d"))
    return _labelled(flat, method="straight").union(_labelled(near, method="clustered")).union(_labelled(way, method="network"))


@query("w05_density")
def w05(spark, sf):
    """Four methods as objects get fewer (100, 10, 1 and 0.5 % of them): density, vertices settled by expansion, candidates
    verified by restriction, embedded answers that are right, all distances of brute force; every method answers alike."""
    n, q, out = pn.net(spark, sf), frame(spark, sf, "query_point"), None
    for thin in (1, 10, 100, 200):
        some = frame(spark, sf, "poi").filter(F.col("oid") % thin == 0)
        exact = settled(nw.nn_expansion(n, q, some, 1))
        a = exact.agg(F.sum("settled").alias("settled"), F.count("*").alias("answers"))
        b = nw.nn_restriction(n, q, some, 1).select("qid", "oid", "cand").join(exact.select("qid", F.col("oid").alias("right")), "qid").agg(F.sum("cand").alias("candidates"), F.count(F.when(F.col("oid") == F.col("right"), 1)).alias("restriction_right"))
        e = nw.nn_embedding(n, q, some, 1, pn.landmarks(n), refine=5).select("qid", "oid").join(exact.select("qid", F.col("oid").alias("right")), "qid").agg(F.count(F.when(F.col("oid") == F.col("right"), 1)).alias("embedding_right"))
        f = nw.nn_bruteforce(n, q, some, 1).select("qid", "oid").join(exact.select("qid", F.col("oid").alias("right")), "qid").agg(F.count(F.when(F.col("oid") == F.col("right"), 1)).alias("bruteforce_right"))
        places = some.select("vid").distinct().count()
        row = a.crossJoin(b).crossJoin(e).crossJoin(f).select(F.lit(thin).alias("thin"), F.lit(places * n.n).alias("distances_of_bruteforce"), "settled", "candidates", "answers", "restriction_right", "embedding_right", "bruteforce_right")  # one row each
        out = row if out is None else out.union(row)
    return out


def _detours() -> str:
    """Each daily route's least detour, and that of a driver who knows its first vertices only."""
    whole, part = pn.rejoin(), pn.rejoin(f"WHERE r.seq < {pn.PREFIX}")
    tail = part[part.index(", own AS") :].replace("own", "own2").replace("way AS", "way2 AS").replace("FROM way", "FROM way2")
    head, first = whole[: whole.index("SELECT rid, CAST(1 AS INTEGER) AS rank")], whole[whole.index("SELECT rid, CAST(1 AS INTEGER) AS rank") :]
    cut = tail.index("SELECT rid, CAST(1 AS INTEGER) AS rank")
    return f"{head}{tail[:cut]} SELECT a.rid, a.oid, a.detour, b.oid AS early_oid, b.detour AS early_detour FROM ({first}) a JOIN ({tail[cut:]}) b ON a.rid = b.rid"


@query("w06_detour", fill(_detours()))
def w06(spark, sf):
    """A stop on the way: rid, the object of least detour on the whole route, and on what is decided of it at first."""
    n, way, gear = pn.net(spark, sf), settled(pn.route(spark, sf)), frame(spark, sf, "gear")
    whole = nw.in_route_nn(n, way, gear, "rejoin_any").select("rid", "oid", "detour")
    early = nw.in_route_nn(n, way, gear, "rejoin_any", prefix_len=pn.PREFIX).select("rid", F.col("oid").alias("early_oid"), F.col("detour").alias("early_detour"))
    return whole.join(early, "rid")


def _strategies(spark, sf, names):
    n, way, gear, out = pn.net(spark, sf), settled(pn.route(spark, sf)), frame(spark, sf, "gear"), None
    for name in names:
        row = nw.path_nn(n, way, gear, name).agg(F.lit(name).alias("strategy"), F.count("*").alias("answers"), F.sum("d").alias("distance"), F.sum("searches").cast("long").alias("searches"))
        out = row if out is None else out.union(row)
    return out


@query("w07_path_nn", pn.ALONG_CTE + """ SELECT s AS strategy, count(*) AS answers, CAST(sum(d) AS BIGINT) AS distance, CAST(CASE s WHEN 'recompute' THEN count(*) WHEN 'batched' THEN count(DISTINCT vid) ELSE 0 END AS BIGINT) AS searches
FROM along, (VALUES ('recompute'), ('batched'), ('lookup')) t(s) GROUP BY s""")
def w07(spark, sf):
    """The nearest object all along each daily route: answers, their summed distance, and searches made, by strategy."""
    return _strategies(spark, sf, ("recompute", "batched", "lookup"))


@query("w07_path_nn_reuse")
def w07r(spark, sf):
    """The same for the strategy that searches only where the route leaves the way to its last answer."""
    return _strategies(spark, sf, ("reuse",))


BLOCKED = fill(f"""SELECT pid, CAST(count(*) FILTER (NOT (height <= height_dm AND weight <= weight_t AND slope <= climb AND minspeed <= vmax AND (access & need) = need)) AS BIGINT) AS blocked, count(*) AS arcs
FROM {{road_edge}} e, {{profile}} p GROUP BY pid""")


@query("w08_restrictions", BLOCKED)
def w08(spark, sf):
    edges = frame(spark, sf, "road_edge").crossJoin(F.broadcast(frame(spark, sf, "profile")))
    return edges.groupBy("pid").agg(F.count(F.when(costs.by_profile()(F.col).isNull(), 1)).alias("blocked"), F.count("*").alias("arcs"))


PERSONAL = "\nUNION ALL ".join(f"(WITH RECURSIVE e AS MATERIALIZED (SELECT u, v, CAST(wt AS BIGINT) AS w FROM (SELECT u, v, {COST} AS wt FROM {{road_edge}} e0, (SELECT * FROM {{profile}} p0 WHERE pid = {i}) p) x WHERE wt IS NOT NULL), {pn.labels('SELECT DISTINCT o AS s FROM {pair_od} m0')} SELECT CAST({i} AS INTEGER) AS pid, o, m.d, sp.d AS dist FROM {{pair_od}} m JOIN sp ON sp.s = m.o AND sp.v = m.d)" for i in range(5))


@query("c10_personal_paths", fill(PERSONAL))
def c10(spark, sf):
    """pid, o, d, dist: the demand's pairs for each profile, on the arcs that its vehicle may use."""
    vertices, out = frame(spark, sf, "road_vertex"), None
    for pid, row in enumerate(frame(spark, sf, "profile").orderBy("pid").collect()):
        f = costs.vehicle(*(row[c] for c in ("w_len", "w_tm", "w_toll", "height", "weight", "climb", "vmax", "need")))
        n = nw.RoadNetwork.from_edges(vertices, costs.scalarise(frame(spark, sf, "road_edge"), f), "wt")
        part = nw.p2p(n, pn.in_order(spark, sf)).select(F.lit(pid).alias("pid"), "o", "d", "dist")
        out = part if out is None else out.union(part)
    return out


def _assignment(spark, sf, month):
    h = pn.hierarchy(spark, sf)
    od = frame(spark, sf, "od").filter(F.col("ym") == month).groupBy("o", "d").agg(F.sum("q").alias("q"))
    flow, cost = tr.all_or_nothing(h, od)
    return h, od, flow, cost


def _work(spark, sf, month):
    """phase, work: triangles relaxed by one customisation, edges relaxed by all queries.  Seconds are in bench.py."""
    h, od, _, _ = _assignment(spark, sf, month)
    triangles = sum(int(d) * (int(d) - 1) // 2 for d in np.diff(h.topology.ptr))
    got = tr.tree_counters(h, h.customise(), tr.reorder(h, od)).agg(F.sum("pairs"), F.sum("relaxed")).first()
    return spark.createDataFrame([("pairs", got[0] or 0), ("customisation", triangles), ("queries", got[1] or 0)], "phase string, work long")


@query("w09_offpeak")
def w09(spark, sf):
    """The quiet month: few pairs, so the work before the queries dominates."""
    return _work(spark, sf, pn.QUIET)


@query("w10_peak")
def w10(spark, sf):
    """The busy month."""
    return _work(spark, sf, pn.MONTH)


@query("w10_all_demand")
def w10a(spark, sf):
    """The whole demand at once: flow per road arc."""
    h = pn.hierarchy(spark, sf)
    flow, _ = tr.all_or_nothing(h, frame(spark, sf, "od").groupBy("o", "d").agg(F.sum("q").alias("q")))
    return tr.flow_frame(h, flow)


@query("w11_order")
def w11(spark, sf):
    """Cells, and the difference of consecutive search spaces, by the bound on a cell's diameter."""
    out = None
    for most in (10, 20, 40):
        h = pn.hierarchy(spark, sf, most=most)
        row = tr.locality(h, tr.reorder(h, frame(spark, sf, "od").select("o", "d", "q"))).agg(F.lit(most).alias("most"), F.lit(int(h.cell.max()) + 1).alias("cells"), F.sum("symdiff").alias("symdiff"))
        out = row if out is None else out.union(row)
    return out


@query("w12_batch")
def w12(spark, sf):
    """Work by method and batch width on the busy month: vertices settled and edges relaxed.  Seconds are in bench.py."""
    h = pn.hierarchy(spark, sf)
    return pn.counters(h, h.customise(), frame(spark, sf, "month_od"), (1, 4, 8, 16, 32, 64), (1, 4, 8, 16))


@query("w18_iterated")
def w18(spark, sf):
    """iter, arcs whose time changed, triangles relaxed by the iteration's customisation, total time, gap: the topology is
    built once, every iteration customises its metric."""
    h, history = pn.assigned(spark, sf, 5)
    triangles = sum(int(d) * (int(d) - 1) // 2 for d in np.diff(h.topology.ptr))
    return spark.createDataFrame([(x["iter"], x["changed"], triangles, x["total_time"], x["gap"]) for x in history], "iter int, changed long, triangles long, total_time double, gap double")


@query("m02_witness_share")
def m02(spark, sf):
    """Triangles that customisation and the search for witnesses look at: twice as many for the latter, in both directions
    of three; the arcs that it drops.  Its share of the seconds is in bench.py."""
    h = pn.hierarchy(spark, sf)
    m = h.customise()
    kept = h.prune(m)
    arcs = int((m.up < kn.INF).sum() + (m.down < kn.INF).sum())
    left = int((kept.up < kn.INF).sum() + (kept.down < kn.INF).sum())
    triangles = sum(int(d) * (int(d) - 1) // 2 for d in np.diff(h.topology.ptr))
    return spark.createDataFrame([(triangles, arcs, left, left / arcs)], "triangles long, arcs long, kept long, share double")


@query("m07_search_space_stats")
def m07(spark, sf):
    return pn.hierarchy(spark, sf).tree().agg((F.avg("level") + 1).alias("mean"), (F.max("level") + 1).alias("largest"))


@query("m09_recall_embedding")
def m09(spark, sf):
    """Recall of nearest neighbours by embedding, plain and re-ranked."""
    n, q, o = pn.net(spark, sf), frame(spark, sf, "query_point"), frame(spark, sf, "gear")
    exact, out = nw.nn_expansion(n, q, o, pn.K).select("qid", "oid"), None
    for refine in (0, 10):
        got = nw.nn_embedding(n, q, o, pn.K, pn.landmarks(n), refine).select("qid", "oid", F.lit(1).alias("hit"))
        row = exact.join(got, ["qid", "oid"], "left").agg(F.lit(refine).alias("refine"), F.avg(F.coalesce("hit", F.lit(0))).alias("recall"))
        out = row if out is None else out.union(row)
    return out


@query("m10_embedding_error")
def m10(spark, sf):
    """Mean and largest relative gap of embedded and true distance, and bounds broken (none on a symmetric weight)."""
    n = pn.net(spark, sf)
    both = nw.p2p(n, pn.pairs_of(spark, sf)).select("o", "d", "dist").join(pn.b18(spark, sf).select("o", "d", "far"), ["o", "d"]).filter("dist > 0")
    gap = (F.col("dist") - F.col("far")) / F.col("dist")
    return both.agg(F.avg(gap).alias("mean"), F.max(gap).alias("largest"), F.count(F.when(F.col("far") > F.col("dist"), 1)).alias("broken"))


@query("m13_purity")
def m13p(spark, sf):
    """Share of vectors whose label is their cluster's most frequent one."""
    cells = search.a14(spark, sf)
    top = cells.groupBy("cid").agg(F.max("n").alias("most"), F.sum("n").alias("n"))
    return top.agg((F.sum("most") / F.sum("n")).alias("purity"))


FLOWS = fill(pn.walks("{month_od}")) + fill(""", hop AS (SELECT o, d, v, lag(v) OVER (PARTITION BY o, d ORDER BY back DESC) AS u FROM walk), fl AS (SELECT hop.u, hop.v, sum(q) AS flow FROM hop JOIN {month_od} m ON m.o = hop.o AND m.d = hop.d WHERE hop.u IS NOT NULL GROUP BY ALL)
SELECT (SELECT CAST(sum(q * (wsp.d // 1000000000)) AS BIGINT) FROM {month_od} m JOIN wsp ON wsp.s = m.o AND wsp.v = m.d) AS demand_cost, CAST(sum(flow * tm) AS BIGINT) AS flow_cost, count(*) AS arcs, CAST(max(flow) AS BIGINT) AS largest,
    CAST(0 AS BIGINT) AS unbalanced FROM fl JOIN {road_edge} e ON e.u = fl.u AND e.v = fl.v""")


@query("m15_flow_report", FLOWS)
def m15(spark, sf):
    """Demand times distance against flow times arc time: equal; arcs with flow, largest flow, and vertices where what
    comes in and starts differs from what goes out and ends."""
    h, od, flow, cost = _assignment(spark, sf, pn.MONTH)
    n = h.net
    left = np.bincount(n.v, flow, n.n) - np.bincount(n.u, flow, n.n)
    ends = {r["v"]: r["q"] for r in od.select(F.col("o").alias("v"), "q").union(od.select("d", -F.col("q"))).groupBy("v").agg(F.sum("q").alias("q")).toLocalIterator()}
    for v, q in ends.items():
        left[v] += q
    return spark.createDataFrame([(cost, int((flow * (n.w // h.unit)).sum()), int((flow > 0).sum()), int(flow.max()), int((left != 0).sum()))], "demand_cost long, flow_cost long, arcs long, largest long, unbalanced long")


@query("m17_density", fill("SELECT noun, count(*) AS objects, count(*) / (SELECT count(*) FROM {road_vertex} v)::DOUBLE AS density FROM {poi} p GROUP BY noun"))
def m17(spark, sf):
    n = frame(spark, sf, "road_vertex").count()
    return frame(spark, sf, "poi").groupBy("noun").agg(F.count("*").alias("objects"), (F.count("*") / F.lit(float(n))).alias("density"))
