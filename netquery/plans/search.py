"""Queries on clustering and location search."""

from __future__ import annotations

from pyspark.sql import functions as F

from netquery.operators import cluster, locate
from netquery.plans.registry import query
from netquery.sources.fixtures import fill, frame

N, ROUNDS, K = 5, 4, 3


def points(spark, sf, name="poi"):
    key = {"poi": "oid", "site": "sid", "road_vertex": "vid"}[name]
    return frame(spark, sf, name).select(F.col(key).alias("oid"), "px", "py")


def kmeans_sql(source: str, key: str, n: int, rounds: int, tie: str = "cid", seeds: str | None = None) -> str:
    """CTEs c0..c<rounds> (centroids) of the rounds unrolled over the points p(oid, px, py)."""
    parts = [f"p AS (SELECT {key} AS oid, px, py FROM {source} s0)"]
    seeds = seeds or f"SELECT CAST(row_number() OVER (ORDER BY oid) - 1 AS INTEGER) AS cid, CAST(px AS DOUBLE) AS cx, CAST(py AS DOUBLE) AS cy FROM p QUALIFY row_number() OVER (ORDER BY oid) <= {n}"
    parts.append(f"c0 AS ({seeds})")
    for i in range(rounds + 1):
        parts.append(f"a{i} AS (SELECT oid, px, py, cid, (px - cx) * (px - cx) + (py - cy) * (py - cy) AS d2 FROM p, c{i} QUALIFY row_number() OVER (PARTITION BY oid ORDER BY (px - cx) * (px - cx) + (py - cy) * (py - cy), {tie}) = 1)")
        parts.append(f"c{i + 1} AS (SELECT c{i}.cid, coalesce(m.x, cx) AS cx, coalesce(m.y, cy) AS cy FROM c{i} LEFT JOIN (SELECT cid, CAST(sum(px) AS DOUBLE) / count(*) AS x, CAST(sum(py) AS DOUBLE) / count(*) AS y FROM a{i} GROUP BY cid) m ON m.cid = c{i}.cid)")
    return ",\n".join(parts)


POI, SITE = "{poi}", "{site}"
MODEL = fill(kmeans_sql(SITE, "sid", N, ROUNDS))  # p, c0.., a0..


def model(spark, sf, n=N, rounds=ROUNDS, **how):
    """Of ROUNDS rounds, as the SQL unrolls them; rounds=None runs until no point moves."""
    if rounds is None:
        return cluster.stable_cluster(points(spark, sf, "site"), n, **how)
    return cluster.centroid_cluster(points(spark, sf, "site"), n, max_iter=rounds, **how)


def attached(spark, sf, m):
    return locate.attach(frame(spark, sf, "poi"), m)


#: poi with the nearest centroid of the model, queries with theirs
ATTACHED = fill(f"""po AS (SELECT o.*, cid FROM {{poi}} o, c{ROUNDS} QUALIFY row_number() OVER (PARTITION BY oid ORDER BY (px - cx) * (px - cx) + (py - cy) * (py - cy), cid) = 1),
probes AS (SELECT q.*, cid, row_number() OVER (PARTITION BY qid ORDER BY (px - cx) * (px - cx) + (py - cy) * (py - cy), cid) AS probe FROM {{query_point}} q, c{ROUNDS})""")
D2 = "(q.px - o.px) * (q.px - o.px) + (q.py - o.py) * (q.py - o.py)"


def topk(body: str, k: int = K, keep: str = "") -> str:
    return f"SELECT qid, CAST(rank AS INTEGER) AS rank, oid, d2{keep} FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d2, oid) AS rank FROM ({body}) b) r WHERE rank <= {k}"


FLAT = fill(topk(f"SELECT qid, oid, {D2} AS d2 FROM {{query_point}} q JOIN {{poi}} o ON q.noun = o.noun AND q.adj = o.adj"))


def probed(n: int) -> str:
    return f"WITH {MODEL}, {ATTACHED} " + topk(f"SELECT qid, oid, {D2} AS d2 FROM probes q JOIN po o ON q.noun = o.noun AND q.adj = o.adj AND q.cid = o.cid WHERE probe <= {n}")


@query("a01_load_nodes", fill("SELECT sid, ip, port, px, py FROM {site} s"))
def a01(spark, sf):
    return frame(spark, sf, "site").select("sid", "ip", "port", "px", "py")


def cents_frame(spark, cents):
    return spark.createDataFrame([tuple(c) for c in cents], "cid int, cx double, cy double")


@query("a02_seed_first", fill(f"WITH {kmeans_sql(POI, 'oid', N, 0)} SELECT cid, cx, cy FROM c0"))
def a02(spark, sf):
    return cents_frame(spark, cluster.seed_centroids(points(spark, sf), N))


@query("a02_seed_every", fill(f"""WITH r AS (SELECT oid, px, py, row_number() OVER (ORDER BY oid) - 1 AS i, count(*) OVER () AS n FROM {{poi}} p)
SELECT CAST(i // (n // {N}) AS INTEGER) AS cid, CAST(px AS DOUBLE) AS cx, CAST(py AS DOUBLE) AS cy FROM r WHERE i % (n // {N}) = 0 AND i // (n // {N}) < {N}"""))
def a02e(spark, sf):
    return cents_frame(spark, cluster.seed_centroids(points(spark, sf), N, "every"))


def farthest_sql(n: int) -> str:
    """f0.. : the first point by id, then again and again the one farthest from those chosen."""
    parts = ["p AS (SELECT oid, px, py FROM {poi} s0)", "f0 AS (SELECT * FROM p ORDER BY oid LIMIT 1)"]
    for i in range(1, n):
        chosen = " UNION ALL ".join(f"SELECT px, py FROM f{j}" for j in range(i))
        parts.append(f"f{i} AS (SELECT p.oid, p.px, p.py FROM p, ({chosen}) c GROUP BY ALL ORDER BY min((p.px - c.px) * (p.px - c.px) + (p.py - c.py) * (p.py - c.py)) DESC, p.oid LIMIT 1)")
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(f"SELECT {i} AS cid, CAST(px AS DOUBLE) AS cx, CAST(py AS DOUBLE) AS cy FROM f{i}" for i in range(n))


@query("a02_seed_farthest", fill(farthest_sql(N)))
def a02f(spark, sf):
    return cents_frame(spark, cluster.seed_centroids(points(spark, sf), N, "farthest"))


@query("a02_seed_random")
def a02r(spark, sf):
    return cents_frame(spark, cluster.seed_centroids(points(spark, sf), N, "random"))


@query("a03_pair_distance", fill(f"WITH {kmeans_sql(POI, 'oid', N, 0)} SELECT oid, cid, (px - cx) * (px - cx) + (py - cy) * (py - cy) AS d2 FROM p, c0"))
def a03(spark, sf):
    p = points(spark, sf)
    return cluster.pair_distance(p, cluster.seed_centroids(p, N))


@query("a04_assign", fill(f"WITH {kmeans_sql(POI, 'oid', N, 0)} SELECT oid, cid, d2 FROM a0"))
def a04(spark, sf):
    p = points(spark, sf)
    return cluster.assign(p, cluster.seed_centroids(p, N)).select("oid", "cid", "d2")


@query("a05_assign_last_tie", fill(f"WITH {kmeans_sql(POI, 'oid', N, 0, '-cid')} SELECT oid, cid, d2 FROM a0"))
def a05(spark, sf):
    p = points(spark, sf)
    return cluster.assign(p, cluster.seed_centroids(p, N), tie="last").select("oid", "cid", "d2")


@query("a06_assign_overlap", fill(f"""WITH {kmeans_sql(POI, 'oid', N, 0)}, d AS (SELECT oid, cid, (px - cx) * (px - cx) + (py - cy) * (py - cy) AS d2 FROM p, c0)
SELECT oid, cid, d2 FROM d QUALIFY d2 <= CAST(1.25 AS DOUBLE) * 1.25 * min(d2) OVER (PARTITION BY oid)"""))
def a06(spark, sf):
    p = points(spark, sf)
    return cluster.assign_overlap(p, cluster.seed_centroids(p, N), 0.25)


@query("a07_update_mean", fill(f"WITH {kmeans_sql(POI, 'oid', N, ROUNDS)} SELECT cid, cx, cy FROM c{ROUNDS}"))
def a07(spark, sf, rounds=ROUNDS):
    p = points(spark, sf)
    return cents_frame(spark, (cluster.stable_cluster(p, N) if rounds is None else cluster.centroid_cluster(p, N, rounds)).centroids)


@query("a08_update_medoid", fill(f"""WITH {kmeans_sql(SITE, 'sid', N, 0)},
s AS (SELECT x.cid, x.oid, x.px, x.py, round(sum(sqrt(CAST((x.px - y.px) * (x.px - y.px) + (x.py - y.py) * (x.py - y.py) AS DOUBLE))), 9) AS s FROM a0 x JOIN a0 y ON x.cid = y.cid GROUP BY ALL)
SELECT cid, CAST(px AS DOUBLE) AS cx, CAST(py AS DOUBLE) AS cy FROM s QUALIFY row_number() OVER (PARTITION BY cid ORDER BY s, oid) = 1"""))
def a08(spark, sf):
    return cents_frame(spark, cluster.centroid_cluster(points(spark, sf, "site"), N, 1, update="medoid").centroids)


@query("a08_update_near_mean")
def a08n(spark, sf):
    return cents_frame(spark, cluster.centroid_cluster(points(spark, sf, "site"), N, ROUNDS, update="near_mean").centroids)


@query("a09_reselect")
def a09(spark, sf):
    m = cluster.reselect(points(spark, sf, "site"), N, 3, max_iter=ROUNDS)
    return cents_frame(spark, m.centroids).withColumn("ssq", F.lit(m.history[-1]["ssq"]))


@query("a10_cluster_loop", fill(f"WITH {kmeans_sql(SITE, 'sid', N, ROUNDS)} SELECT oid, cid, round(d2, 6) AS d2 FROM a{ROUNDS}"))
def a10(spark, sf, rounds=ROUNDS):
    p = points(spark, sf, "site")
    return model(spark, sf, rounds=rounds).assignment(p).select("oid", "cid", F.round("d2", 6).alias("d2"))


@query("a11_cluster_stats", fill(f"WITH {kmeans_sql(SITE, 'sid', N, ROUNDS)} SELECT cid, count(*) AS n, round(sqrt(max(d2)), 6) AS radius, min(px) AS x0, min(py) AS y0, max(px) AS x1, max(py) AS y1 FROM a{ROUNDS} GROUP BY cid"))
def a11(spark, sf, rounds=ROUNDS):
    m = model(spark, sf, rounds=rounds)
    return cluster.cluster_stats(m.assignment(points(spark, sf, "site")), m.centroids).withColumn("radius", F.round("radius", 6))


#: grid units as thousandths of a degree
@query("a12_haversine", fill("""WITH p AS (SELECT sid AS oid, px / 1000.0::DOUBLE AS x, py / 1000.0::DOUBLE AS y FROM {site} s)
SELECT a.oid AS oid, b.oid AS cid, round(2 * 6371.0088 * asin(sqrt(least(pow(sin(radians(b.y - a.y) / 2), 2) + cos(radians(a.y)) * cos(radians(b.y)) * pow(sin(radians(b.x - a.x) / 2), 2), 1.0))), 6) AS km FROM p a, p b WHERE b.oid < 5"""))
def a12(spark, sf):
    p = frame(spark, sf, "site").select(F.col("sid").alias("oid"), (F.col("px") / 1000.0).alias("px"), (F.col("py") / 1000.0).alias("py"))
    cents = cluster.seed_centroids(p, N)
    return cluster.pair_distance(p, cents, "haversine").select("oid", F.col("cid").cast("long").alias("cid"), F.round("d2", 6).alias("km"))


@query("a14_cluster_vectors")
def a14(spark, sf):
    own, _ = cluster.cluster_vectors(frame(spark, sf, "embeddings"), 10, 3)
    return own.groupBy("label", "cid").agg(F.count("*").alias("n"))


@query("a15_match_object", fill("SELECT oid, noun, adj FROM {poi} p WHERE noun = 'gear'"))
def a15(spark, sf):
    return locate.match_object(frame(spark, sf, "poi"), "gear").select("oid", "noun", "adj")


@query("a16_match_feature", fill("SELECT oid, noun, adj FROM {poi} p WHERE noun = 'gear' AND adj = (SELECT min(adj) FROM {poi} p2)"))
def a16(spark, sf):
    poi = frame(spark, sf, "poi")
    return locate.match_feature(locate.match_object(poi, "gear"), poi.agg(F.min("adj")).first()[0]).select("oid", "noun", "adj")


@query("a17_location_search", FLAT)
def a17(spark, sf):
    return locate.location_search(frame(spark, sf, "query_point"), frame(spark, sf, "poi"), K)


@query("a18_per_node", fill(f"WITH {MODEL}, {ATTACHED} " + topk(f"SELECT qid, oid, o.cid, {D2} AS d2 FROM {{query_point}} q JOIN po o ON q.noun = o.noun AND q.adj = o.adj", keep=", cid")))
def a18(spark, sf, rounds=ROUNDS):
    m = model(spark, sf, rounds=rounds)
    return locate.location_search(frame(spark, sf, "query_point"), attached(spark, sf, m), K, per_node=True)


@query("a19_sort_by_centroid", fill(f"WITH {MODEL}, {ATTACHED} SELECT qid, rank, oid, round(d2, 6) AS d2 FROM (" + topk(f"SELECT qid, oid, (o.px - cx) * (o.px - cx) + (o.py - cy) * (o.py - cy) AS d2 FROM {{query_point}} q JOIN po o ON q.noun = o.noun AND q.adj = o.adj JOIN c{ROUNDS} c ON c.cid = o.cid") + ") z"))
def a19(spark, sf, rounds=ROUNDS):
    m = model(spark, sf, rounds=rounds)
    return locate.location_search(frame(spark, sf, "query_point"), attached(spark, sf, m), K, "centroid", m.centroids).withColumn("d2", F.round("d2", 6))


@query("a20_clustered_search", probed(1))
def a20(spark, sf, rounds=ROUNDS):
    m = model(spark, sf, rounds=rounds)
    return locate.clustered_search(frame(spark, sf, "query_point"), attached(spark, sf, m), m, K)


@query("a21_clustered_nprobe", probed(2))
def a21(spark, sf, rounds=ROUNDS):
    m = model(spark, sf, rounds=rounds)
    return locate.clustered_search(frame(spark, sf, "query_point"), attached(spark, sf, m), m, K, nprobe=2)


@query("a22_exact_clustered", FLAT)
def a22(spark, sf):
    m = model(spark, sf)
    return locate.exact_clustered_search(frame(spark, sf, "query_point"), attached(spark, sf, m), m, K)


@query("a23_proxy_cache", f"WITH {MODEL}, {ATTACHED} SELECT z.qid, rank, oid, d2, hit, CAST(1 + z.qid % 2 AS INTEGER) AS turn FROM (" + topk(f"SELECT qid, oid, {D2} AS d2 FROM probes q JOIN po o ON q.noun = o.noun AND q.adj = o.adj AND q.cid = o.cid WHERE probe = 1") + """) z
JOIN (SELECT a.qid, a.qid % 2 = 1 AND EXISTS (SELECT 1 FROM probes b WHERE b.probe = 1 AND b.qid % 2 = 0 AND b.cid = a.cid AND b.noun = a.noun AND b.adj = a.adj) AS hit FROM probes a WHERE a.probe = 1) h ON h.qid = z.qid""")
def a23(spark, sf, rounds=ROUNDS):
    """Two batches, the queries of even id and those of odd id, and their answers."""
    m = model(spark, sf, rounds=rounds)
    router, asked = locate.ProxyRouter(m, attached(spark, sf, m)), frame(spark, sf, "query_point")
    turns = [router.search(asked.filter(f"qid % 2 = {i}"), K).withColumn("turn", F.lit(i + 1)) for i in (0, 1)]
    return turns[0].union(turns[1])


@query("a24_flat_search", FLAT)
def a24(spark, sf):
    return locate.flat_search(frame(spark, sf, "query_point"), frame(spark, sf, "poi"), K)


@query("m08_nodes_examined", f"WITH {MODEL}, {ATTACHED} " + fill("""SELECT f.qid, flat, clustered FROM
(SELECT qid, count(oid) AS flat FROM {query_point} q LEFT JOIN {poi} o ON q.noun = o.noun AND q.adj = o.adj GROUP BY qid) f
JOIN (SELECT qid, count(oid) AS clustered FROM probes q LEFT JOIN po o ON q.noun = o.noun AND q.adj = o.adj AND q.cid = o.cid WHERE probe = 1 GROUP BY qid) c ON f.qid = c.qid"""))
def m08(spark, sf, rounds=ROUNDS):
    m = model(spark, sf, rounds=rounds)
    return locate.visited_clusters(frame(spark, sf, "query_point"), attached(spark, sf, m), m)


@query("m13_cluster_history")
def m13(spark, sf):
    rows = model(spark, sf, rounds=None).history
    return spark.createDataFrame([(r["iter"], r["changed"], float(r["ssq"]), r["min_n"], r["max_n"]) for r in rows], "iter int, changed long, ssq double, min_n long, max_n long")


#: the same queries with the clustering run until no point moves, which SQL cannot unroll
for name, f in (
    ("a07_update_mean", a07), ("a10_cluster_loop", a10), ("a11_cluster_stats", a11), ("a18_per_node", a18), ("a19_sort_by_centroid", a19),
    ("a20_clustered_search", a20), ("a21_clustered_nprobe", a21), ("a23_proxy_cache", a23), ("m08_nodes_examined", m08),
):
    query(f"{name}_stable")(lambda spark, sf, f=f: f(spark, sf, rounds=None))
