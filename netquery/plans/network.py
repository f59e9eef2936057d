"""Queries on network nearest neighbours and on traffic assignment."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from netquery.operators import fronts as fr
from netquery.operators import kernels as kn
from netquery.operators import locate
from netquery.operators import network as nw
from netquery.operators import traffic as tr
from netquery.plans import search
from netquery.plans.registry import query
from netquery.sources import fixtures
from netquery.sources.fixtures import fill, frame
from netquery.sources.shared import settled

K, MONTH, QUIET = 3, 199507, 200108
fixtures.SQL["gear"] = "SELECT oid, px, py, vid, noun FROM {poi} p WHERE noun = 'gear'"
#: each user's moves of one day, from one to the next; a route is its legs joined by shortest paths
fixtures.SQL["leg"] = """
    SELECT user_id * 1000 + CAST(dayofyear(ts) AS BIGINT) AS rid, leg, o, d FROM (SELECT user_id, ts, vid AS o, lead(vid) OVER (PARTITION BY user_id, dayofyear(ts) ORDER BY ts, event_id) AS d,
        CAST(row_number() OVER (PARTITION BY user_id, dayofyear(ts) ORDER BY ts, event_id) AS BIGINT) AS leg FROM {moving} m) x WHERE d IS NOT NULL"""
#: the whole demand by pair, and that of the busy month
fixtures.SQL["pair_od"] = "SELECT o, d, CAST(sum(q) AS BIGINT) AS q FROM {od} x GROUP BY o, d"
fixtures.SQL["month_od"] = f"SELECT o, d, CAST(sum(q) AS BIGINT) AS q FROM {{od}} x WHERE ym = {MONTH} GROUP BY o, d"


def net(spark, sf, weight="len"):
    return nw.RoadNetwork.from_edges(frame(spark, sf, "road_vertex"), frame(spark, sf, "road_edge"), weight)


def route(spark, sf):
    """rid, seq, vid: the users' daily ways, on the unique shortest paths of ``wt``."""
    return nw.routes_of(net(spark, sf, "wt"), frame(spark, sf, "leg"))


def sp(weight: str, src: str, name: str = "sp", edge: str = "e", rev: bool = False) -> str:
    """CTEs for labels name(s, v, d) from src(s)."""
    a, b = ("v", "u") if rev else ("u", "v")
    return f"{edge} AS MATERIALIZED (SELECT {a} AS u, {b} AS v, {weight} AS w FROM {{road_edge}} r0), " + labels(src, name, edge)


def labels(src: str, name: str = "sp", edge: str = "e") -> str:
    """A CTE of labels name(s, v, d) from src(s) on edge(u, v, w)."""
    return f"""{name}(s, v, d) USING KEY (s, v) AS (SELECT s, s AS v, CAST(0 AS BIGINT) AS d FROM ({src}) s0 UNION
        (SELECT x.s, {edge}.v, min(x.d + w) FROM {name} x JOIN {edge} ON {edge}.u = x.v LEFT JOIN recurring.{name} r ON r.s = x.s AND r.v = {edge}.v WHERE r.d IS NULL OR x.d + w < r.d GROUP BY x.s, {edge}.v))"""


SINKS = "SELECT DISTINCT d AS s FROM {od} o0"
ALL = "SELECT vid AS s FROM {road_vertex} v0"
SITES = fill(f"WITH RECURSIVE {sp('tm', SINKS)} SELECT s, v, d FROM sp")
NEAREST = fill(f"""WITH RECURSIVE {sp('len', ALL)}, o AS MATERIALIZED (SELECT oid, vid FROM {{gear}} g)
SELECT s AS qid, CAST(row_number() OVER (PARTITION BY s ORDER BY d, oid) AS INTEGER) AS rank, oid, d AS dnet FROM sp JOIN o ON o.vid = sp.v QUALIFY rank <= {K}""")


def sinks(spark, sf):
    return frame(spark, sf, "od").select(F.col("d").alias("s")).distinct()


@query("b01_network", fill("SELECT u, v, len FROM {road_edge} e"))
def b01(spark, sf):
    n = net(spark, sf)
    return spark.createDataFrame(pd.DataFrame({"u": n.u, "v": n.v, "len": n.w}), "u long, v long, len long")


@query("b02_shortest_paths", SITES)
def b02(spark, sf):
    return nw.shortest_paths(net(spark, sf, "tm"), sinks(spark, sf))


TRADE = """WITH RECURSIVE e AS MATERIALIZED (SELECT u, v, 1000 // trips + 1 AS w FROM {trade_edge} t),
    sp(s, v, d) USING KEY (s, v) AS (SELECT s, s AS v, CAST(0 AS BIGINT) AS d FROM (SELECT DISTINCT u AS s FROM e) s0 UNION
    (SELECT x.s, e.v, min(x.d + w) FROM sp x JOIN e ON e.u = x.v LEFT JOIN recurring.sp r ON r.s = x.s AND r.v = e.v WHERE r.d IS NULL OR x.d + w < r.d GROUP BY x.s, e.v)) SELECT s, v, d FROM sp"""


@query("b03_frontier_paths", fill(TRADE))
def b03(spark, sf):
    """All nations' distances on the trade graph, a dense one of few hops, by joins."""
    edges = frame(spark, sf, "trade_edge").select("u", "v", (F.floor(1000 / F.col("trips")) + 1).cast("long").alias("wt"))
    return nw.frontier_paths(edges, edges.select(F.col("u").alias("s")))


def distances(weight: str, pairs: str) -> str:
    return fill(f"WITH RECURSIVE {sp(weight, f'SELECT DISTINCT o AS s FROM {pairs} m0')} SELECT o, m.d, sp.d AS dist FROM {pairs} m JOIN sp ON sp.s = m.o AND sp.v = m.d")


def pairs_of(spark, sf):
    """All pairs of the demand, dealt over as many tasks as the network's searches are worth."""
    return frame(spark, sf, "pair_od").repartition(4 * spark.sparkContext.defaultParallelism, "o")


@query("b04_p2p", distances("tm", "{pair_od}"))
def b04(spark, sf):
    return nw.p2p(net(spark, sf, "tm"), pairs_of(spark, sf))


def walks(pairs: str) -> str:
    """CTEs walk(o, d, v, back): the vertices of the pairs' shortest paths on wt, from the end."""
    return f"""WITH RECURSIVE {sp('wt', f'SELECT DISTINCT o AS s FROM {pairs} m0', 'wsp', 'we')},
pre AS MATERIALIZED (SELECT b.s, we.v, we.u FROM wsp a JOIN we ON we.u = a.v JOIN wsp b ON b.s = a.s AND b.v = we.v WHERE a.d + we.w = b.d),
walk(o, d, v, back) AS (SELECT o, d, d, 0 FROM (SELECT DISTINCT o, d FROM {pairs} m2) m1 UNION ALL SELECT o, w.d, p.u, back + 1 FROM walk w JOIN pre p ON p.s = w.o AND p.v = w.v WHERE w.v <> w.o)
"""


PATHS = fill(walks("{pair_od}"))
#: CTEs up to route(rid, seq, vid)
ROUTE = walks("{leg}") + """, steps AS (SELECT o, d, max(back) AS steps FROM walk GROUP BY o, d),
leg1 AS (SELECT l.*, coalesce(sum(steps) OVER (PARTITION BY rid ORDER BY leg ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM {leg} l JOIN steps ON steps.o = l.o AND steps.d = l.d),
route AS MATERIALIZED (SELECT DISTINCT rid, CAST(start + steps.steps - back AS BIGINT) AS seq, v AS vid FROM leg1 JOIN steps ON steps.o = leg1.o AND steps.d = leg1.d JOIN walk ON walk.o = leg1.o AND walk.d = leg1.d)"""


@query("b05_path_vertices", PATHS + "SELECT o, d, CAST(max(back) OVER (PARTITION BY o, d) - back AS BIGINT) AS seq, v AS vid FROM walk")
def b05(spark, sf):
    return nw.paths(net(spark, sf, "wt"), frame(spark, sf, "pair_od"))


@query("b06_euclid_knn", fill(f"SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY d2, oid) AS INTEGER) AS rank, oid, d2 FROM (SELECT qid, oid, (q.px - o.px) * (q.px - o.px) + (q.py - o.py) * (q.py - o.py) AS d2 FROM {{query_point}} q, {{gear}} o) x QUALIFY rank <= {K}"))
def b06(spark, sf):
    return nw.euclid_knn(frame(spark, sf, "query_point"), frame(spark, sf, "gear"), K)


@query("b07_euclid_range", fill("SELECT qid, oid, d2 FROM (SELECT qid, oid, (q.px - o.px) * (q.px - o.px) + (q.py - o.py) * (q.py - o.py) AS d2 FROM {query_point} q, {gear} o) x WHERE d2 <= 150 * 150"))
def b07(spark, sf):
    return nw.euclid_range(frame(spark, sf, "query_point"), frame(spark, sf, "gear"), 150)


@query("b07_network_range", fill(f"WITH RECURSIVE {sp('len', ALL)} SELECT s AS qid, oid, d AS dnet FROM sp JOIN {{gear}} o ON o.vid = sp.v WHERE d <= 400"))
def b07n(spark, sf):
    return nw.network_range(net(spark, sf), frame(spark, sf, "query_point"), frame(spark, sf, "gear"), 400)


@query("b08_nn_restriction", NEAREST)
def b08(spark, sf):
    return nw.nn_restriction(net(spark, sf), frame(spark, sf, "query_point"), frame(spark, sf, "gear"), K).select("qid", "rank", "oid", "dnet")


@query("b09_nn_restriction_rounds", NEAREST)
def b09(spark, sf):
    return nw.nn_restriction(net(spark, sf), frame(spark, sf, "query_point"), frame(spark, sf, "gear"), K, step=2 * K, grow=3).select("qid", "rank", "oid", "dnet")


@query("b10_nn_expansion", NEAREST)
def b10(spark, sf):
    return nw.nn_expansion(net(spark, sf), frame(spark, sf, "query_point"), frame(spark, sf, "gear"), K).select("qid", "rank", "oid", "dnet")


@query("b11_density")
def b11(spark, sf):
    """Vertices settled by expansion as objects get fewer: thin keeps one object in so many."""
    n, q, gear = net(spark, sf), frame(spark, sf, "query_point"), frame(spark, sf, "poi")
    out = None
    for thin in (1, 10, 100, 500):
        some = gear.filter(F.col("oid") % thin == 0)
        row = nw.nn_expansion(n, q, some, 1).agg(F.lit(thin).alias("thin"), F.sum("settled").alias("settled"), F.count("*").alias("answers"))
        out = row if out is None else out.union(row)
    return out


ROUTE_SRC = "SELECT DISTINCT vid AS s FROM route r1"
ROUTE_SP = ROUTE + f", {sp('len', ROUTE_SRC)}, {sp('len', ROUTE_SRC, 'sb', 'eb', True)}"
FIRST = "SELECT rid, CAST(1 AS INTEGER) AS rank, oid, CAST(detour AS BIGINT) AS detour FROM ({}) x QUALIFY row_number() OVER (PARTITION BY rid ORDER BY detour, oid) = 1"


@query("b12_in_route_same", fill(ROUTE_SP + """, turn AS (SELECT a.s AS vid, oid, a.d + b.d AS detour FROM sp a JOIN {gear} g ON g.vid = a.v JOIN sb b ON b.s = a.s AND b.v = a.v)
""" + FIRST.format("SELECT rid, oid, min(detour) AS detour FROM (SELECT DISTINCT rid, vid FROM route) r JOIN turn ON turn.vid = r.vid GROUP BY rid, oid")))
def b12(spark, sf):
    return nw.in_route_nn(net(spark, sf), route(spark, sf), frame(spark, sf, "gear"))


def rejoin(upto: str = "", forward: bool = False) -> str:
    there = "min(pre + sp.d) OVER (PARTITION BY rid, oid ORDER BY seq)" if forward else "min(pre + sp.d) OVER (PARTITION BY rid, oid)"
    return f"""{ROUTE_SP}, own AS (SELECT r.rid, r.seq, r.vid, coalesce(sum(l.len) OVER (PARTITION BY r.rid ORDER BY r.seq), 0) AS pre FROM route r LEFT JOIN route p ON p.rid = r.rid AND p.seq = r.seq - 1 LEFT JOIN {{road_edge}} l ON l.u = p.vid AND l.v = r.vid {upto}),
""" + "way AS (SELECT rid, oid, sb.d - pre AS back, " + there + " AS there FROM own JOIN sp ON sp.s = own.vid JOIN {gear} g ON g.vid = sp.v JOIN sb ON sb.s = own.vid AND sb.v = sp.v)" + FIRST.format("SELECT rid, oid, min(there + back) AS detour FROM way GROUP BY rid, oid")


PREFIX = 10


@query("b12_in_route_rejoin", fill(rejoin()))
def b12r(spark, sf):
    return nw.in_route_nn(net(spark, sf), route(spark, sf), frame(spark, sf, "gear"), "rejoin_any")


@query("b12_in_route_forward", fill(rejoin(forward=True)))
def b12f(spark, sf):
    return nw.in_route_nn(net(spark, sf), route(spark, sf), frame(spark, sf, "gear"), "rejoin_any", forward_only=True)


@query("b13_in_route_prefix", fill(rejoin(f"WHERE r.seq < {PREFIX}")))
def b13(spark, sf):
    return nw.in_route_nn(net(spark, sf), route(spark, sf), frame(spark, sf, "gear"), "rejoin_any", prefix_len=PREFIX)


ALONG_CTE = fill(f"{ROUTE}, {sp('len', ROUTE_SRC)}, near AS (SELECT s AS vid, oid, d FROM sp JOIN {{gear}} g ON g.vid = sp.v QUALIFY row_number() OVER (PARTITION BY s ORDER BY d, oid) = 1), along AS (SELECT rid, seq, r.vid, oid, d FROM route r JOIN near ON near.vid = r.vid)")
ALONG = ALONG_CTE + " SELECT * FROM along"


def along(spark, sf, strategy):
    return nw.path_nn(net(spark, sf), route(spark, sf), frame(spark, sf, "gear"), strategy)


for strategy in ("recompute", "reuse", "batched", "lookup"):
    query(f"b14_path_nn_{strategy}", ALONG)(lambda spark, sf, strategy=strategy: along(spark, sf, strategy).drop("searches"))


ANSWER = "(SELECT qid AS o, vid AS d, qid, a.oid, rank FROM (" + search.FLAT + ") a JOIN {poi} p0 ON p0.oid = a.oid WHERE rank = 1)"


@query("a25_route_to_answer", fill(walks(ANSWER) + "SELECT qid, rank, oid, CAST(max(back) OVER (PARTITION BY w.o, w.d) - back AS BIGINT) AS seq, v AS vid FROM " + ANSWER + " x JOIN walk w ON w.o = x.o AND w.d = x.d"))
def a25(spark, sf):
    """The way from each query's place to its nearest matching object."""
    q, poi = frame(spark, sf, "query_point"), frame(spark, sf, "poi")
    best = settled(locate.location_search(q, poi, search.K).filter("rank = 1").select("qid", "rank", "oid"))
    return nw.route_to_result(net(spark, sf, "wt"), best, q, poi)


FIVE = "(SELECT vid AS s, CAST(row_number() OVER (ORDER BY oid) - 1 AS BIGINT) AS cid FROM {poi} p0 ORDER BY oid LIMIT 5)"


@query("a13_network_assign", fill(f"WITH RECURSIVE {sp('len', 'SELECT DISTINCT s FROM ' + FIVE + ' f0', rev=True)} SELECT oid, cid, d FROM {{poi}} p JOIN sp ON sp.v = p.vid JOIN {FIVE} f ON f.s = sp.s QUALIFY row_number() OVER (PARTITION BY oid ORDER BY d, cid) = 1"))
def a13(spark, sf):
    """One assignment by network distance to the first five objects' vertices."""
    own, _ = nw.network_clusters(net(spark, sf), frame(spark, sf, "poi"), 5, rounds=1)
    return own.select("oid", "cid", "d")


@query("a13_network_clusters")
def a13c(spark, sf):
    """cid, vid of the centre, objects and their mean distance once no centre moves."""
    own, centres = nw.network_clusters(net(spark, sf), frame(spark, sf, "poi"), 5)
    return own.groupBy("cid").agg(F.count("*").alias("n"), F.avg("d").alias("mean")).join(F.broadcast(spark.createDataFrame(list(enumerate(centres)), "cid long, centre long")), "cid")


@query("b15_network_voronoi", fill(f"WITH RECURSIVE {sp('len', ALL)} SELECT s AS vid, oid, d FROM sp JOIN {{gear}} g ON g.vid = sp.v QUALIFY row_number() OVER (PARTITION BY s ORDER BY d, oid) = 1"))
def b15(spark, sf):
    return nw.network_voronoi(net(spark, sf), frame(spark, sf, "gear"))


@query("b16_nn_intervals", ALONG_CTE + """, t AS (SELECT *, CASE WHEN oid = lag(oid) OVER (PARTITION BY rid ORDER BY seq) THEN 0 ELSE 1 END AS fresh FROM along), g AS (SELECT *, sum(fresh) OVER (PARTITION BY rid ORDER BY seq) AS grp FROM t)
SELECT rid, min(seq) AS from_seq, max(seq) AS to_seq, any_value(oid) AS oid FROM g GROUP BY rid, grp""")
def b16(spark, sf):
    return nw.nn_intervals(along(spark, sf, "batched"))


MARKS = [0, 37, 700, 1400]


def landmarks(n):
    return [m % n.n for m in MARKS]


EMB = "SELECT m % (SELECT count(*) FROM customer) AS s FROM (VALUES (0), (37), (700), (1400)) t(m)"


@query("b17_embed", fill(f"WITH RECURSIVE {sp('len', EMB)} SELECT v AS vid, string_agg(CAST(d AS VARCHAR), ',' ORDER BY s) AS emb FROM sp GROUP BY v"))
def b17(spark, sf):
    n = net(spark, sf)
    return nw.embed(n, landmarks(n)).select("vid", F.array_join("emb", ",").alias("emb"))


@query("b18_emb_distance", fill(f"WITH RECURSIVE {sp('len', EMB)} SELECT o, m.d, max(abs(a.d - b.d)) AS far, CAST(sum(abs(a.d - b.d)) AS DOUBLE) AS near FROM {{pair_od}} m JOIN sp a ON a.v = m.o JOIN sp b ON b.v = m.d AND b.s = a.s GROUP BY o, m.d"))
def b18(spark, sf):
    n = net(spark, sf)
    e = nw.embed(n, landmarks(n))
    both = frame(spark, sf, "pair_od").join(e.select(F.col("vid").alias("o"), F.col("emb").alias("a")), "o").join(e.select(F.col("vid").alias("d"), F.col("emb").alias("b")), "d")
    return both.select("o", "d", nw.emb_distance(F.col("a"), F.col("b")).alias("far"), nw.emb_distance(F.col("a"), F.col("b"), 1).alias("near"))


@query("b19_nn_embedding")
def b19(spark, sf):
    n = net(spark, sf)
    return nw.nn_embedding(n, frame(spark, sf, "query_point"), frame(spark, sf, "gear"), K, landmarks(n))


@query("b19_nn_embedding_refined")
def b19r(spark, sf):
    n = net(spark, sf)
    return nw.nn_embedding(n, frame(spark, sf, "query_point"), frame(spark, sf, "gear"), K, landmarks(n), refine=5)


@query("b20_nn_bruteforce", NEAREST)
def b20(spark, sf):
    return nw.nn_bruteforce(net(spark, sf), frame(spark, sf, "query_point"), frame(spark, sf, "gear"), K).withColumnRenamed("d2", "dnet")


# --- hierarchy and assignment ----------------------------------------------------------------------------------------


WT_DIST = distances("wt", "{pair_od}")


def hierarchy(spark, sf, weight="wt", most=40):
    return tr.Hierarchy(net(spark, sf, weight), most=most, unit=10**9 if weight == "wt" else 1)


@query("d01_order")
def d01(spark, sf):
    return hierarchy(spark, sf).tree().select("vid", "rank", "depth")


@query("d02_elimination_tree")
def d02(spark, sf):
    return hierarchy(spark, sf).tree().select("vid", "parent", "level")


def search_graph(spark, sf, **how):
    return fr.search_graph(frame(spark, sf, "road_vertex"), frame(spark, sf, "road_edge"), "wt", **how)


@query("d03_customise")
def d03(spark, sf):
    return search_graph(spark, sf)


@query("d03_customise_sequential")
def d03s(spark, sf):
    return search_graph(spark, sf, tier=0)


@query("d04_prune_witness")
def d04(spark, sf):
    return search_graph(spark, sf, prune=True).filter("w_up is not null or w_down is not null")


def _pairs(f):
    def run(spark, sf):
        h = hierarchy(spark, sf)
        return f(h, h.customise(), pairs_of(spark, sf)).select("o", "d", "dist").filter("dist is not null")

    return run


query("d06_tree_query", WT_DIST)(_pairs(lambda h, m, od: tr.tree_pairs(h, m, od, k=1)))
query("d06_tree_query_pruned", WT_DIST)(_pairs(lambda h, m, od: tr.tree_pairs(h, h.prune(m), od, k=1)))
query("d07_hub_labels", WT_DIST)(_pairs(lambda h, m, od: tr.label_pairs(tr.hub_labels(h, m, od.select(F.col("o").alias("vid"))), tr.hub_labels(h, m, od.select(F.col("d").alias("vid")), False), od)))
query("d08_queue_query", WT_DIST)(_pairs(lambda h, m, od: tr.queue_pairs(h, m, od)))
query("d09_queue_query_stall", WT_DIST)(_pairs(lambda h, m, od: tr.queue_pairs(h, m, od, stall=True)))
for k in (4, 8, 16, 32, 64):
    query(f"d20_batch_tree_k{k}", WT_DIST)(_pairs(lambda h, m, od, k=k: tr.tree_pairs(h, m, tr.reorder(h, od), k=k)))


def in_order(spark, sf):
    return frame(spark, sf, "pair_od").repartitionByRange(4 * spark.sparkContext.defaultParallelism, "o", "d").sortWithinPartitions("o", "d")


for name, how in (("d15_batch_queue", {}), ("d16_batch_queue_improved", {"key": "improved"}), ("d17_batch_queue_no_stop", {"stop": False})):
    query(name, WT_DIST)(lambda spark, sf, how=how: nw.p2p(net(spark, sf, "wt"), in_order(spark, sf), 64, **how))


for k in (4, 8):  # 128-bit and 256-bit registers of 32-bit labels, on plain times
    query(f"d22_int32_lanes_k{k}", distances("tm", "{month_od}"))(lambda spark, sf, k=k: nw.p2p(net(spark, sf, "tm"), frame(spark, sf, "month_od").repartitionByRange("o", "d").sortWithinPartitions("o", "d"), k, dtype=np.int32))


@query("d10_search_space")
def d10(spark, sf):
    """Pairs whose tree distance differs from their search spaces' symmetric difference: none."""
    h = hierarchy(spark, sf)
    return tr.space_distances(h, frame(spark, sf, "pair_od"))


@query("d11_partition_tree")
def d11(spark, sf):
    return hierarchy(spark, sf).tree().select("vid", "cell")


@query("d13_reorder")
def d13(spark, sf):
    return tr.reorder(hierarchy(spark, sf), frame(spark, sf, "od")).select("o", "d", "q", "co", "cd")


@query("d19_merge_chains")
def d19(spark, sf):
    """Chains merged by the winner tree against distinct ancestors sorted by rank: merged, distinct, equal."""
    h = hierarchy(spark, sf)
    sent = h.sent
    od = tr.reorder(h, frame(spark, sf, "pair_od")).withColumn("part", F.spark_partition_id())
    batch = od.withColumn("b", F.floor((F.row_number().over(Window.partitionBy("part").orderBy("co", "cd", "o", "d")) - 1) / 8)).groupBy("part", "b").agg(F.collect_list("o").alias("s"))

    def merged(it):
        t = sent.value
        for b in it:
            yield pd.DataFrame({"part": b["part"], "b": b["b"], "s": b["s"], "m": [[int(t.vertex[r]) for r in kn.merge_chains(t.parent, t.rank[np.array(s)])] for s in b["s"]]})

    rows = batch.mapInPandas(merged, "part int, b long, s array<long>, m array<long>")
    ranks = h.tree().select(F.col("vid").alias("anc"), "rank")
    twin = rows.select("part", "b", F.explode("s").alias("vid")).join(h.search_spaces(), "vid").join(ranks, "anc").groupBy("part", "b").agg(F.transform(F.array_sort(F.collect_set(F.struct("rank", "anc"))), lambda x: x["anc"]).alias("t"))
    return rows.join(twin, ["part", "b"]).select("part", "b", F.size("m").alias("merged"), F.size("t").alias("distinct_ancestors"), (F.col("m") == F.col("t")).alias("equal"))


@query("d21_relax_block", fill("SELECT u, v, least(a0, b0 + wt) AS l0, least(a1, b1 + wt) AS l1 FROM (SELECT u, v, wt, 7 * v AS a0, 11 * v AS a1, u AS b0, 3 * u AS b1 FROM {road_edge} e) x"))
def d21(spark, sf):
    """One relaxation of two labels as array expressions: add, compare, packed minimum."""
    e = frame(spark, sf, "road_edge").select("u", "v", F.array(7 * F.col("v"), 11 * F.col("v")).alias("a"), F.array(F.col("u"), 3 * F.col("u")).alias("b"), "wt")
    lab = F.zip_with("a", "b", lambda a, b: F.least(a, b + F.col("wt")))
    return e.select("u", "v", lab[0].alias("l0"), lab[1].alias("l1"))


@query("d26_all_or_nothing", PATHS + ", leg AS (SELECT o, d, v, lag(v) OVER (PARTITION BY o, d ORDER BY back DESC) AS u FROM walk) SELECT u, leg.v, CAST(sum(q) AS BIGINT) AS flow FROM leg JOIN " + fill("{pair_od}") + " m ON m.o = leg.o AND m.d = leg.d WHERE u IS NOT NULL GROUP BY u, leg.v")
def d26(spark, sf):
    h = hierarchy(spark, sf)
    flow, _ = tr.all_or_nothing(h, frame(spark, sf, "pair_od"))
    return tr.flow_frame(h, flow)


def assigned(spark, sf, iters):
    """The hierarchy and the history of an iterated assignment of the whole demand, a small share of it at a time."""
    h = hierarchy(spark, sf)
    e = frame(spark, sf, "road_edge").select("u", "v", "tm", "cap").toArrow()
    spot = {(u, v): i for i, (u, v) in enumerate(zip(h.net.u.tolist(), h.net.v.tolist(), strict=True))}
    at = np.array([spot[x] for x in zip(e["u"].to_pylist(), e["v"].to_pylist(), strict=True)])
    tm, cap = np.empty(len(at)), np.empty(len(at))
    tm[at], cap[at] = e["tm"].to_numpy(), e["cap"].to_numpy()
    return h, tr.assign_traffic(h, frame(spark, sf, "pair_od"), tm, cap, iters, scale=0.002)[1]


@query("d27_assign_traffic")
def d27(spark, sf):
    """Five rounds of successive averages: total time and relative gap."""
    _, history = assigned(spark, sf, 5)
    return spark.createDataFrame([(x["iter"], x["total_time"], x["shortest"], x["gap"]) for x in history], "iter int, total_time double, shortest long, gap double")


@query("d05_recustomise", WT_DIST)
def d05(spark, sf):
    """A second metric on the same topology: the distances are those of a hierarchy built for it."""
    h = hierarchy(spark, sf, "len")  # built and customised for lengths first
    h.customise()
    times = net(spark, sf, "wt")
    return tr.tree_pairs(h, h.customise(times.w), tr.reorder(h, frame(spark, sf, "pair_od")))


@query("d28_demand_slice", fill("SELECT ym, count(*) AS rows, CAST(sum(q) AS BIGINT) AS q, count(DISTINCT o) AS origins FROM {od} x GROUP BY ym"))
def d28(spark, sf):
    return frame(spark, sf, "od").groupBy("ym").agg(F.count("*").alias("rows"), F.sum("q").alias("q"), F.countDistinct("o").alias("origins"))


@query("d29_sweep_one_to_all", SITES)
def d29(spark, sf):
    h = hierarchy(spark, sf, "tm")
    return tr.sweep_one_to_all(h, h.customise(), sinks(spark, sf))


@query("d29_sweep_targets", fill(f"WITH RECURSIVE {sp('tm', SINKS)} SELECT s, v, d FROM sp WHERE v IN (SELECT vid FROM {{gear}} g)"))
def d29t(spark, sf):
    h = hierarchy(spark, sf, "tm")
    return tr.sweep_one_to_all(h, h.customise(), sinks(spark, sf), frame(spark, sf, "gear").select(F.col("vid").alias("v")))


@query("d30_batch_plain", SITES)
def d30(spark, sf):
    """Plain label-correcting search of many sources in one queue, no hierarchy."""
    n = net(spark, sf, "tm")
    graph = n.forward

    def run(it):
        for b in it:
            for i in range(0, len(b), 16):
                s = b["s"].to_numpy()[i : i + 16]
                lab = kn.batch_dijkstra(graph.value, s)
                yield pd.DataFrame({"s": np.repeat(s, graph.value.n), "v": np.tile(np.arange(graph.value.n), len(s)), "d": lab.T.ravel()}).query(f"d < {kn.INF}")

    return sinks(spark, sf).mapInPandas(run, "s long, v long, d long")


@query("d30_bellman_ford", SITES)
def d30b(spark, sf):
    n = net(spark, sf, "tm")
    arcs = spark.sparkContext.broadcast((n.n, n.u, n.v, n.w))

    def run(it):
        size, u, v, w = arcs.value
        for b in it:
            for i in range(0, len(b), 16):
                s = b["s"].to_numpy()[i : i + 16]
                lab = kn.batch_bellman_ford(size, u, v, w, s)
                yield pd.DataFrame({"s": np.repeat(s, size), "v": np.tile(np.arange(size), len(s)), "d": lab.T.ravel()}).query(f"d < {kn.INF}")

    return sinks(spark, sf).mapInPandas(run, "s long, v long, d long")


@query("m05_locality")
def m05(spark, sf):
    """How much consecutive search spaces differ in no, random and cell order."""
    h, out = hierarchy(spark, sf), None
    for order in ("none", "random", "cells"):
        row = tr.locality(h, tr.reorder(h, frame(spark, sf, "od").select("o", "d", "q"), order)).agg(F.lit(order).alias("order"), F.sum("pairs").alias("pairs"), F.sum("symdiff").alias("symdiff"))
        out = row if out is None else out.union(row)
    return out


def counters(h, m, od, widths, queue_widths):
    """method, k, pairs, settled, relaxed by method and batch width."""
    ordered, out = tr.reorder(h, od), None
    runs = [("tree", k, tr.tree_counters(h, m, ordered, k=k)) for k in widths]
    one = F.lit(1).cast("long").alias("pairs")
    runs += [("hierarchy queue", 1, tr.queue_pairs(h, m, od).select("*", one)), ("hierarchy queue, stall", 1, tr.queue_pairs(h, m, od, True).select("*", one))]
    for key in ("all", "improved"):
        runs += [(f"plain queue, key {key}", k, nw.p2p_counters(h.net, ordered, k, key=key)) for k in queue_widths]
    runs += [("plain queue, no stop", 8, nw.p2p_counters(h.net, ordered, 8, stop=False))]
    for name, k, df in runs:
        row = df.agg(F.lit(name).alias("method"), F.lit(k).alias("k"), *(F.sum(c).alias(c) for c in ("pairs", "settled", "relaxed")))
        out = row if out is None else out.union(row)
    return out


@query("m06_counters")
def m06(spark, sf):
    """Vertices settled and edges relaxed by method and batch width on the busy month."""
    h = hierarchy(spark, sf)
    return counters(h, h.customise(), frame(spark, sf, "month_od"), (1, 8, 32), (1, 8))


@query("m16_hierarchy_stats")
def m16(spark, sf):
    h = hierarchy(spark, sf)
    t = h.topology
    triangles = int(sum(d * (d - 1) // 2 for d in np.diff(t.ptr)))
    pruned = h.prune(h.customise())
    kept = int((pruned.up < kn.INF).sum() + (pruned.down < kn.INF).sum())
    row = (t.n, len(t.up), triangles, int(kn.levels(t.parent).max()) + 1, int(h.cell.max()) + 1, 2 * len(t.up), kept)
    return spark.createDataFrame([row], "vertices long, up_edges long, triangles long, height long, cells long, arcs long, kept_arcs long")
