"""Object search by name and feature near a place: over all objects, or through the nearest clusters.

Queries: ``qid, px, py, noun, adj``; objects: ``oid, px, py, noun, adj`` (with ``cid`` where attached).  Answers:
``qid, rank, oid, d2``, ranked by distance, ties by id.  Objects are stored by cluster, so that a query that knows its
cluster reads only that part.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netquery.operators import kernels as kn
from netquery.operators.cluster import Centroid, Clustering, _array, assign, cluster_stats, nearest, squared
from netquery.sources.shared import settled


def match_object(objects: DataFrame, noun: str) -> DataFrame:
    return objects.filter(F.col("noun") == noun)


def match_feature(objects: DataFrame, adj: str) -> DataFrame:
    return objects.filter(F.col("adj") == adj)


def _ranked(pairs: DataFrame, k: int, keep: tuple = ()) -> DataFrame:
    order = Window.partitionBy("qid").orderBy("d2", "oid")
    return pairs.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("qid", "rank", "oid", "d2", *keep)


#: rows of one side of a key in one task
PART = 65_536


def _meeting(q: DataFrame, o: DataFrame, by: tuple) -> tuple[DataFrame, DataFrame, list[str]]:
    """Both sides with the columns, beside ``by``, that cut keys of more than PART rows."""
    sizes = [x.groupBy(*by).agg(F.count("*").alias("n")) for x in (q, o)]
    most = sizes[0].withColumn("s", F.lit(0)).union(sizes[1].withColumn("s", F.lit(1))).groupBy("s").agg(F.max("n").alias("n"))
    most, cuts = {r["s"]: r["n"] for r in most.collect()}, []
    for s, key in enumerate(("qid", "oid")):
        if most.get(s, 0) <= PART:
            continue
        parts = sizes[s].select(*by, F.ceil(F.col("n") / PART).cast("int").alias("_n"))
        here = (q if s == 0 else o).join(parts, [*by]).withColumn(f"_{s}", F.pmod(F.xxhash64(key), F.col("_n"))).drop("_n")
        there = (o if s == 0 else q).join(parts, [*by]).withColumn(f"_{s}", F.explode(F.sequence(F.lit(0).cast("long"), F.col("_n") - 1))).drop("_n")
        q, o = (here, there) if s == 0 else (there, here)
        cuts.append(f"_{s}")
    return q, o, cuts


def _met_schema(q: DataFrame, o: DataFrame, by: tuple, keep: tuple) -> tuple[str, type]:
    """The schema of answers and the type of places."""
    kind = {f.name: f.dataType.simpleString() for f in (*q.schema, *o.schema)}
    whole = all(x.schema[c].dataType.simpleString() in ("int", "bigint") for x in (q, o) for c in ("px", "py"))
    schema = ", ".join(f"{c} {kind[c]}" for c in ("qid", *by, "oid")) + f", d2 {'long' if whole else 'double'}" + "".join(f", {c} {kind[c]}" for c in keep)
    return schema, np.int64 if whole else float


def keyed_nearest(queries: DataFrame, objects: DataFrame, k: int, by: tuple, keep: tuple = (), flat: bool = False, bound: str | None = None, own: tuple = ()) -> DataFrame:
    """qid, *by, oid, d2, *keep, *own: among them the k nearest objects of equal ``by``, ties by id, still to be ranked.

    Both sides meet by key in a task and only answers leave it.  A key of more than PART rows is cut by hash, and each
    part of its queries meets each part of its objects.  Rows without key or place are left out.  With keep, an object
    that stands there twice counts once.  bound: column of queries, the largest d2 that is of use.  own: columns of the
    queries that answers carry.
    """
    q = queries.select("qid", "px", "py", *by, *own, *([bound] if bound else [])).dropna(subset=["px", "py", *by])
    o = objects.select("oid", "px", "py", *by, *keep).dropna(subset=["px", "py", *by])
    q, o, cuts = _meeting(q, o, by)
    schema, real = _met_schema(q, o, by, (*keep, *own))

    def meet(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        b = b.sort_values(["oid", *keep], kind="stable")
        if keep:
            b = b.drop_duplicates("oid")
        x, y, ox, oy = (df[c].to_numpy(real) for df in (a, b) for c in ("px", "py"))
        i, _, j, d2 = kn.nearest_places(x, y, ox, oy, k, flat)
        if bound:
            near = a[bound].fillna(np.inf).to_numpy(float)[i] >= d2
            i, j, d2 = i[near], j[near], d2[near]
        ask, met = a.iloc[i], b.iloc[j]
        return pd.DataFrame({"qid": ask["qid"].array, **{c: ask[c].array for c in by}, "oid": met["oid"].array, "d2": d2, **{c: met[c].array for c in keep}, **{c: ask[c].array for c in own}})

    return q.groupBy(*by, *cuts).cogroup(o.groupBy(*by, *cuts)).applyInPandas(meet, schema)


def keyed_within(queries: DataFrame, objects: DataFrame, reach: str, by: tuple, keep: tuple = (), own: tuple = ()) -> DataFrame:
    """qid, *by, oid, d2, *keep, *own: all objects of equal ``by`` whose d2 is at most the query's column ``reach``."""
    q = queries.select("qid", "px", "py", F.col(reach).cast("double").alias("_r"), *by, *own).dropna(subset=["px", "py", *by])
    o = objects.select("oid", "px", "py", *by, *keep).dropna(subset=["px", "py", *by])
    q, o, cuts = _meeting(q, o, by)
    schema, real = _met_schema(q, o, by, (*keep, *own))

    def within(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        x, y, ox, oy = (df[c].to_numpy(real) for df in (a, b) for c in ("px", "py"))
        found = list(kn.places_within(x, y, a["_r"].to_numpy(float), ox, oy))
        i, j, d2 = (np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 3
        ask, met = a.iloc[i], b.iloc[j]
        return pd.DataFrame({"qid": ask["qid"].array, **{c: ask[c].array for c in by}, "oid": met["oid"].array, "d2": d2, **{c: met[c].array for c in keep}, **{c: ask[c].array for c in own}})

    return q.groupBy(*by, *cuts).cogroup(o.groupBy(*by, *cuts)).applyInPandas(within, schema)


def keyed_lists(queries: DataFrame, objects: DataFrame, reach: str, by: tuple, own: tuple = ()) -> DataFrame:
    """qid, px, py, *own, oids, xs, ys: those of ``keyed_within`` as lists, one row per query and part of its key."""
    q = queries.select("qid", "px", "py", F.col(reach).cast("double").alias("_r"), *by, *own).dropna(subset=["px", "py", *by])
    o = objects.select("oid", "px", "py", *by).dropna(subset=["px", "py", *by])
    q, o, cuts = _meeting(q, o, by)
    kind = {f.name: f.dataType.simpleString() for f in q.schema}
    _, real = _met_schema(q, o, by, own)
    place = "long" if real is np.int64 else "double"
    schema = ", ".join(f"{c} {kind[c]}" for c in ("qid", "px", "py", *own)) + f", oids array<long>, xs array<{place}>, ys array<{place}>"

    def within(a: pa.Table, b: pa.Table) -> pa.Table:
        x, y, ox, oy = (t[c].to_numpy().astype(real) for t in (a, b) for c in ("px", "py"))
        found = list(kn.places_within(x, y, a["_r"].to_numpy(), ox, oy))
        i, j = (np.concatenate(c) for c in list(zip(*found, strict=True))[:2]) if found else (np.zeros(0, np.int64),) * 2
        order = np.argsort(i, kind="stable")
        i, j = i[order], j[order]
        who = np.flatnonzero(np.r_[True, i[1:] != i[:-1]]) if len(i) else np.zeros(0, np.int64)
        ends = pa.array(np.append(who, len(i)), pa.int32())
        lists = [pa.ListArray.from_arrays(ends, pa.array(c[j])) for c in (b["oid"].to_numpy().astype(np.int64), ox, oy)]
        some = a.select(["qid", "px", "py", *own]).take(pa.array(i[who]))
        return pa.table([*some.columns, *lists], names=["qid", "px", "py", *own, "oids", "xs", "ys"])

    return q.groupBy(*by, *cuts).cogroup(o.groupBy(*by, *cuts)).applyInArrow(within, schema)


def flat_search(queries: DataFrame, objects: DataFrame, k: int = 10) -> DataFrame:
    """Every object that matches is compared: the base line."""
    return _ranked(keyed_nearest(queries, objects, k, ("noun", "adj"), flat=True), k)


def attach(objects: DataFrame, model: Clustering, tie: str = "lowest") -> DataFrame:
    """Objects with their cluster."""
    return assign(objects, model.centroids, tie).drop("d2")


def location_search(queries: DataFrame, objects: DataFrame, k: int = 10, sort_by: str = "query", centroids: list[Centroid] | None = None, per_node: bool = False) -> DataFrame:
    """Match, sort, return.  sort_by "centroid": by the distance of object and its cluster; per_node keeps the cluster."""
    keep = ("cid",) if per_node else ()
    if sort_by == "centroid":  # one order for all queries of a key
        spot = F.element_at(_array(centroids), F.col("cid") + 1)
        placed = objects.dropna(subset=["noun", "adj"]).withColumn("d2", squared(F.col("px"), F.col("py"), spot["cx"], spot["cy"]))
        order = Window.partitionBy("noun", "adj").orderBy("d2", "oid")
        if per_node:
            placed = placed.dropDuplicates(["oid"])
        top = placed.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k).select("noun", "adj", "rank", "oid", "d2", *keep)
        return queries.select("qid", "noun", "adj").join(top, ["noun", "adj"]).select("qid", "rank", "oid", "d2", *keep)
    return _ranked(keyed_nearest(queries, objects, k, ("noun", "adj"), keep), k, keep)


def route_queries(queries: DataFrame, centroids: list[Centroid], nprobe: int = 1) -> DataFrame:
    """Queries with probe (1..nprobe) and the cid of their nearest clusters."""
    if nprobe == 1:
        return queries.withColumn("cid", nearest(centroids)["cid"]).withColumn("probe", F.lit(1))
    near = F.array_sort(F.transform(_array(centroids), lambda c: F.struct(squared(F.col("px"), F.col("py"), c["cx"], c["cy"]).alias("d2"), c["cid"].alias("cid"))))
    return queries.select(*queries.columns, F.posexplode(F.slice(near, 1, nprobe)).alias("p", "c")).select(*queries.columns, F.col("c.cid").alias("cid"), (F.col("p") + 1).alias("probe"))


def clustered_search(queries: DataFrame, objects: DataFrame, model: Clustering, k: int = 10, nprobe: int = 1) -> DataFrame:
    """Only the objects of the nearest nprobe clusters are compared.  objects: attached."""
    return _ranked(keyed_nearest(route_queries(queries, model.centroids, nprobe), objects, k, ("cid", "noun", "adj")), k)


def bounded_clusters(queries: DataFrame, objects: DataFrame, model: Clustering, k: int) -> DataFrame:
    """queries with the cid of every cluster that may hold one of the k answers.

    The nearest cluster answers first; then only clusters with distance - radius at or below that kth distance count.
    """
    first = clustered_search(queries, objects, model, k)
    kth = first.groupBy("qid").agg(F.when(F.count("*") == k, F.max("d2")).alias("bound"))
    radius = {r["cid"]: r["radius"] for r in cluster_stats(assign(objects.drop("cid"), model.centroids), model.centroids).collect()}
    cells = F.array(*(F.struct(F.lit(c.cid).alias("cid"), F.lit(c.cx).alias("cx"), F.lit(c.cy).alias("cy"), F.lit(radius[c.cid]).alias("r")) for c in model.centroids if c.cid in radius))
    gap = lambda c: F.greatest(F.lit(0.0), F.sqrt(squared(F.col("px"), F.col("py"), c["cx"], c["cy"])) - c["r"])
    bounded = queries.join(kth, "qid", "left").withColumn("c", F.explode(F.filter(cells, lambda c: F.col("bound").isNull() | (gap(c) * gap(c) * (1 - 1e-12) <= F.col("bound")))))
    return bounded.select(*queries.columns, F.col("c.cid").alias("cid"), "bound")


def exact_clustered_search(queries: DataFrame, objects: DataFrame, model: Clustering, k: int = 10) -> DataFrame:
    """The flat answer through clusters: a cluster is skipped when no member can beat the kth answer so far."""
    return _ranked(keyed_nearest(bounded_clusters(queries, objects, model, k), objects, k, ("cid", "noun", "adj"), bound="bound"), k)


def exact_visited(queries: DataFrame, objects: DataFrame, model: Clustering, k: int = 10) -> DataFrame:
    """qid, flat, clustered: objects compared without clusters and by the exact search, its first answers included."""
    cells = objects.groupBy("cid", "noun", "adj").agg(F.count("*").alias("n"))
    on = (F.col("q.cid") == F.col("o.cid")) & (F.col("q.noun") == F.col("o.noun")) & (F.col("q.adj") == F.col("o.adj"))
    second = bounded_clusters(queries, objects, model, k).alias("q").join(cells.alias("o"), on, "left").groupBy("qid").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("more"))
    return visited_clusters(queries, objects, model).join(second, "qid").select("qid", "flat", (F.col("clustered") + F.col("more")).alias("clustered"))


def visited_clusters(queries: DataFrame, objects: DataFrame, model: Clustering, nprobe: int = 1) -> DataFrame:
    """qid, flat, clustered: objects compared without and with clusters."""
    on = (F.col("q.noun") == F.col("o.noun")) & (F.col("q.adj") == F.col("o.adj"))
    # counted from sizes per (name, feature) and per (cluster, name, feature), not from pairs
    flat = queries.alias("q").join(objects.groupBy("noun", "adj").agg(F.count("*").alias("n")).alias("o"), on, "left").select("qid", F.coalesce("n", F.lit(0)).alias("flat"))
    cells = objects.groupBy("cid", "noun", "adj").agg(F.count("*").alias("n"))
    own = route_queries(queries, model.centroids, nprobe).alias("q").join(cells.alias("o"), on & (F.col("q.cid") == F.col("o.cid")), "left").groupBy("qid").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("clustered"))
    return flat.join(own, "qid")


class ProxyRouter:
    """The intermediate server: centroids for routing, and candidate sets kept by (cluster, name, feature).

    A batch asks the objects once for each key that is not held yet and keeps what comes back as a written table; queries
    re-rank their key's candidates, since another place needs another order.
    """

    def __init__(self, model: Clustering, objects: DataFrame):
        self.model, self.objects, self.held = model, objects, None

    def search(self, queries: DataFrame, k: int = 10) -> DataFrame:
        """qid, rank, oid, d2, hit: hit tells whether an earlier batch had asked for the query's key."""
        keys = ["cid", "noun", "adj"]
        routed = route_queries(queries, self.model.centroids)
        asked = routed.select(*keys).distinct()
        known = None if self.held is None else self.held.select(*keys).distinct().withColumn("hit", F.lit(True))
        fresh = asked if known is None else asked.join(known, keys, "left_anti")
        added = settled(fresh.join(self.objects, keys, "left").select(*keys, "oid", F.col("px").alias("ox"), F.col("py").alias("oy")))
        self.held = added if self.held is None else self.held.union(added)
        routed = routed.withColumn("hit", F.lit(False)) if known is None else routed.join(known, keys, "left").withColumn("hit", F.coalesce("hit", F.lit(False)))
        met = routed.join(self.held.filter("oid is not null"), keys).select("qid", "oid", squared(F.col("px"), F.col("py"), F.col("ox"), F.col("oy")).alias("d2"), "hit")
        return _ranked(met, k, ("hit",))
