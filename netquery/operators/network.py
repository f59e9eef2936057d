"""Road networks: shortest paths, nearest neighbours on the network, routes, embeddings.

A network of at most ``LIMIT`` arcs is packed into arrays and broadcast; queries, pairs and objects are the large side
and stay where they are.  A larger network is searched by the frontier engine, which is joins only.
Unreachable targets give no row.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator
from functools import cached_property
from itertools import accumulate, repeat, takewhile

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netquery.operators import kernels as kn
from netquery.operators.locate import _ranked
from netquery.sources.shared import settled

LIMIT = 64_000_000


class RoadNetwork:
    """Vertices 0..n-1 with places, arcs with one weight."""

    def __init__(self, spark: SparkSession, n: int, u: np.ndarray, v: np.ndarray, w: np.ndarray, x: np.ndarray | None = None, y: np.ndarray | None = None):
        if len(u) > LIMIT:
            raise ValueError(f"{len(u)} arcs; use the frontier engine above {LIMIT}")
        self.spark, self.n, self.u, self.v, self.w, self.x, self.y = spark, n, u, v, w, x, y

    @classmethod
    def from_edges(cls, vertices: DataFrame, edges: DataFrame, weight: str) -> RoadNetwork:
        """vertices: vid (0..n-1), px, py; edges: u, v and the weight.  The size is checked before anything is fetched."""
        count = edges.count()
        if count > LIMIT:
            raise ValueError(f"{count} arcs; use the frontier engine above {LIMIT}")
        spots = vertices.select("vid", "px", "py").orderBy("vid").toArrow()
        vid = spots["vid"].to_numpy()
        if len(vid) and not (vid == np.arange(len(vid))).all():
            raise ValueError("vertex ids must be 0..n-1")
        arcs = edges.select("u", "v", F.col(weight).cast("long").alias("w")).toArrow()
        u, v, w = (arcs[c].to_numpy().astype(np.int64) for c in ("u", "v", "w"))
        if len(u) and (min(u.min(), v.min()) < 0 or max(u.max(), v.max()) >= len(vid)):
            raise ValueError("an arc names an unknown vertex")
        if len(w) and w.min() < 0:
            raise ValueError("weights must not be negative")
        return cls(edges.sparkSession, len(vid), u, v, w, spots["px"].to_numpy().astype(np.int64), spots["py"].to_numpy().astype(np.int64))

    @cached_property
    def forward(self):
        return self.spark.sparkContext.broadcast(kn.csr(self.n, self.u, self.v, self.w))

    @cached_property
    def backward(self):
        return self.spark.sparkContext.broadcast(kn.csr(self.n, self.v, self.u, self.w))


def shortest_paths(net: RoadNetwork, sources: DataFrame, targets: DataFrame | None = None) -> DataFrame:
    """s, v, d from each source (column s) to all vertices, or to the bounded set of targets (column v)."""
    graph = net.forward
    wanted = None if targets is None else np.array(sorted(r[0] for r in targets.select("v").distinct().limit(net.n).collect()), np.int64)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for s in b["s"]:
                d, _ = kn.dijkstra(graph.value, [(int(s), 0)])
                at = np.flatnonzero(d < kn.INF) if wanted is None else wanted[d[wanted] < kn.INF]
                yield pd.DataFrame({"s": np.full(len(at), s), "v": at, "d": d[at]})

    return sources.select("s").distinct().mapInPandas(run, "s long, v long, d long")


def frontier_paths(edges: DataFrame, sources: DataFrame, weight: str = "wt", rounds: int = 10_000, bound: DataFrame | None = None) -> DataFrame:
    """The same labels by joins: only labels that fell in the last round are extended."""
    arcs = edges.select(F.col("u"), F.col("v").alias("to"), F.col(weight).cast("long").alias("w"))
    best = settled(sources.select("s").distinct().select("s", F.col("s").alias("v"), F.lit(0).cast("long").alias("d"), F.lit(True).alias("fresh")))
    for _ in range(rounds):
        step = best.filter("fresh").join(arcs, F.col("v") == F.col("u")).groupBy("s", F.col("to").alias("v")).agg(F.min(F.col("d") + F.col("w")).alias("nd"))
        both = best.join(step, ["s", "v"], "full").select("s", "v", F.least("d", "nd").alias("d"), F.coalesce(F.col("nd") < F.col("d"), F.col("d").isNull()).alias("fresh"))
        best = settled(both)
        if best.filter("fresh").isEmpty():
            return best.select("s", "v", "d")
    raise RuntimeError("labels did not settle")


def _batches(net: RoadNetwork, pairs: DataFrame, batch: int, how: dict, schema: str, rows) -> DataFrame:
    """rows(o, d, distances, counters) of each batch of pairs in one queue."""
    f, r = net.forward, net.backward

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            o, d, out = b["o"].to_numpy(), b["d"].to_numpy(), []
            for i in range(0, len(o), batch):
                count = kn.Counters()
                if batch == 1 and not how:  # a pair alone needs no block of labels
                    got = np.array([kn.pair_distance(f.value, r.value, int(o[i]), int(d[i]), count)], np.int64)
                else:
                    got = kn.batch_dijkstra(f.value, o[i : i + batch], d[i : i + batch], r.value, count=count, **how).astype(np.int64)
                out.append(rows(o[i : i + batch], d[i : i + batch], got, count))
            if out:
                yield pd.concat(out)

    return pairs.select("o", "d").mapInPandas(run, schema)


def p2p(net: RoadNetwork, pairs: DataFrame, batch: int = 1, **how) -> DataFrame:
    """o, d, dist by forward and reverse search, ``batch`` pairs in one queue."""
    far = kn.infinity(how.get("dtype", np.int64))
    return _batches(net, pairs, batch, how, "o long, d long, dist long", lambda o, d, got, _: pd.DataFrame({"o": o, "d": d, "dist": got})[got < far])


def p2p_counters(net: RoadNetwork, pairs: DataFrame, batch: int = 1, **how) -> DataFrame:
    """pairs, settled, relaxed, corrected of each batch, whether its pairs are reachable or not."""
    schema = "pairs long, settled long, relaxed long, corrected long"
    return _batches(net, pairs, batch, how, schema, lambda o, d, got, c: pd.DataFrame({"pairs": [len(o)], "settled": [c.settled], "relaxed": [c.relaxed], "corrected": [c.corrected]}))


def paths(net: RoadNetwork, pairs: DataFrame) -> DataFrame:
    """o, d, seq, vid: the vertices of each shortest path; pairs with one origin share a search."""
    graph = net.forward

    def run(g: pd.DataFrame) -> pd.DataFrame:
        o = int(g["o"].iloc[0])
        dist, pred = kn.dijkstra(graph.value, [(o, 0)])
        rows = [(o, int(t), i, v) for t in g["d"].unique() if dist[t] < kn.INF for i, v in enumerate(kn.trace(pred, int(t)))]
        return pd.DataFrame(rows, columns=["o", "d", "seq", "vid"])

    return pairs.select("o", "d").distinct().groupBy("o").applyInPandas(run, "o long, d long, seq long, vid long")


# --- Euclidean neighbours by grid ------------------------------------------------------------------------------------


def _sq(a: str, b: str) -> Column:
    dx, dy = F.col(f"{a}.px") - F.col(f"{b}.px"), F.col(f"{a}.py") - F.col(f"{b}.py")
    return dx * dx + dy * dy


def _cells(df: DataFrame, size: int, ring: int = 0) -> DataFrame:
    cx, cy = F.floor(F.col("px") / size), F.floor(F.col("py") / size)
    if not ring:
        return df.withColumn("cx", cx).withColumn("cy", cy)
    around = F.sequence(F.lit(-ring), F.lit(ring))
    return df.withColumn("_i", F.explode(around)).withColumn("_j", F.explode(around)).withColumn("cx", cx + F.col("_i")).withColumn("cy", cy + F.col("_j")).drop("_i", "_j")


def euclid_range(queries: DataFrame, objects: DataFrame, radius: int) -> DataFrame:
    """qid, oid, d2 within the radius: equal cells, then the exact test."""
    met = _cells(queries.select("qid", "px", "py"), radius, 1).alias("q").join(_cells(objects.select("oid", "px", "py"), radius).alias("o"), ["cx", "cy"])
    return met.select("qid", "oid", _sq("q", "o").alias("d2")).filter(F.col("d2") <= radius * radius)


def euclid_knn(queries: DataFrame, objects: DataFrame, k: int, cell: int | None = None, by: tuple = ()) -> DataFrame:
    """qid, rank, oid, d2: cells around each query, doubled for the queries that are not certain yet.

    A query is certain when its kth distance is at most one cell, which its nine cells cover on every side; or when the
    cells hold all objects.  by: columns that must be equal.
    """
    todo = queries.select("qid", "px", "py", *by)
    box = objects.agg(F.min("px"), F.max("px"), F.min("py"), F.max("py"), F.count("*")).first()
    if not box[4]:
        return todo.select("qid", F.lit(1).alias("rank"), F.lit(0).cast("long").alias("oid"), F.lit(0).cast("long").alias("d2")).limit(0)
    reach = queries.agg(F.min("px"), F.max("px"), F.min("py"), F.max("py")).first()
    span = max(max(box[1], reach[1] or 0) - min(box[0], reach[0] or 0), max(box[3], reach[3] or 0) - min(box[2], reach[2] or 0)) + 1
    if cell is None:  # nine cells hold several times k objects, were they spread evenly
        cell = max(1, int(span * min(1.0, (k / box[4]) ** 0.5)))
    out, last = None, False
    while not last:
        last = cell >= span
        met = _cells(todo, cell, 1).alias("q").join(_cells(objects.select("oid", "px", "py", *by), cell).alias("o"), ["cx", "cy", *by])
        near = _ranked(met.select("qid", "oid", _sq("q", "o").alias("d2")), k)
        certain = F.lit(True) if last else F.max((F.col("rank") == k) & (F.col("d2") <= cell * cell)).over(Window.partitionBy("qid"))
        near = settled(near.withColumn("sure", certain))
        part = near.filter("sure").drop("sure")
        if not last:
            done = near.filter("sure").select(F.col("qid").alias("done")).distinct()
            todo = settled(todo.join(done, F.col("qid") == F.col("done"), "left_anti"))
            last = todo.isEmpty()
        out = part if out is None else out.union(part)
        cell *= 2
    return out


# --- nearest neighbours on the network -------------------------------------------------------------------------------


#: rows of the table of objects by vertex (and key) that is broadcast
MOST_SPOTS = 20_000_000


def _by_vertex(objects: DataFrame, k: int, by: tuple = ()) -> dict:
    """The k smallest object ids of each vertex (and key): a table bounded by the network (times the different keys), of
    checked size, and enough for any k answers."""
    first = objects.withColumn("r", F.row_number().over(Window.partitionBy("vid", *by).orderBy("oid"))).filter(F.col("r") <= k)
    held = settled(first.groupBy("vid", *by).agg(F.array_sort(F.collect_list("oid")).alias("o")))
    if (size := held.count()) > MOST_SPOTS:
        raise ValueError(f"objects at {size} places; at most {MOST_SPOTS} are broadcast")
    return {(r["vid"], *(r[c] for c in by)) if by else r["vid"]: r["o"] for r in held.toLocalIterator()}


def nearest_objects(graph: kn.Csr, held: dict, vid: int, k: int, count: kn.Counters | None = None, key: tuple = ()) -> list[tuple[int, int]]:
    """(distance, object) of the k nearest objects of a vertex; all vertices of the kth distance are read, for ties."""
    found: list[tuple[int, int]] = []
    for v, d, _ in kn.settle_order(graph, [(vid, 0)], count):
        if len(found) >= k and d > found[k - 1][0]:
            break
        if here := held.get((v, *key) if key else v):
            found = sorted(found + [(d, o) for o in here])
    return found[:k]


def nn_expansion(net: RoadNetwork, queries: DataFrame, objects: DataFrame, k: int, by: tuple = ()) -> DataFrame:
    """qid, rank, oid, dnet, settled: search from the query's vertex until k objects and all ties are met.

    by: columns that must be equal; a query whose key no object has is answered at once.
    """
    graph, held = net.forward, net.spark.sparkContext.broadcast(_by_vertex(objects, k, by))
    kind = queries.schema["qid"].dataType.simpleString()
    known = net.spark.sparkContext.broadcast({x[1:] for x in held.value}) if by else None

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            rows = []
            keys = zip(*(b[c] for c in by), strict=True) if by else repeat(())
            for qid, vid, key in zip(b["qid"], b["vid"], keys, strict=False):
                if by and key not in known.value:
                    continue
                count = kn.Counters()
                near = nearest_objects(graph.value, held.value, int(vid), k, count, key)
                rows += [(qid, i + 1, o, d, count.settled) for i, (d, o) in enumerate(near)]
            yield pd.DataFrame(rows, columns=["qid", "rank", "oid", "dnet", "settled"])

    return queries.select("qid", "vid", *by).mapInPandas(run, f"qid {kind}, rank int, oid long, dnet long, settled long")


class Places:
    """Places of objects in a grid: where they are, how many stand there, and the k smallest ids of each."""

    def __init__(self, vid: np.ndarray, x: np.ndarray, y: np.ndarray, count: np.ndarray, oids: list[list[int]]):
        self.total, self.guess = int(count.sum()), {}
        self.x0, self.y0 = int(x.min(initial=0)), int(y.min(initial=0))
        wide, high = int(x.max(initial=0)) - self.x0 + 1, int(y.max(initial=0)) - self.y0 + 1
        self.cell = max(1, int((4 * wide * high / max(1, len(vid))) ** 0.5))
        self.cols, self.rows = -(-wide // self.cell), -(-high // self.cell)
        keys = (y - self.y0) // self.cell * self.cols + (x - self.x0) // self.cell
        order = np.argsort(keys, kind="stable")
        self.keys, self.vid = keys[order].tolist(), vid[order].tolist()
        self.x, self.y, self.count = x[order], y[order], count[order]
        self.held = {int(vid[i]): oids[i] for i in order}
        self.spot = dict(zip(self.vid, zip(self.x.tolist(), self.y.tolist(), strict=True), strict=True))

    def apart(self, vid: int, x: int, y: int) -> int:
        """Squared straight distance of a place."""
        px, py = self.spot[vid]
        return (px - x) ** 2 + (py - y) ** 2

    def near(self, x: int, y: int, take: int) -> tuple[int, dict[int, list[int]]]:
        """The first ``take`` objects by (squared distance, id): the last one's squared distance, and ids by vertex."""
        r, cx, cy = self.guess.get(take, 1), (x - self.x0) // self.cell, (y - self.y0) // self.cell
        while True:
            left, right, low, high = max(0, cx - r), min(self.cols - 1, cx + r), max(0, cy - r), min(self.rows - 1, cy + r)
            spans = [(bisect_left(self.keys, i * self.cols + left), bisect_right(self.keys, i * self.cols + right)) for i in range(low, high + 1)] if left <= right else []
            at = np.concatenate([np.arange(i, j) for i, j in spans]) if spans else np.empty(0, np.int64)
            d2 = (self.x[at] - x) ** 2 + (self.y[at] - y) ** 2
            if cx - r > 0 or cy - r > 0 or cx + r < self.cols - 1 or cy + r < self.rows - 1:
                sure = d2 <= (r * self.cell) ** 2
                at, d2 = at[sure], d2[sure]
            if (have := self.count[at].sum()) >= take:
                break
            r += max(1, r // 2)
        self.guess[take] = max(1, r - 1) if have > 2 * take else r
        order = np.argsort(d2, kind="stable")
        at, d2 = at[order], d2[order]
        upto = np.cumsum(self.count[at])
        last = d2[np.searchsorted(upto, take)]
        inner, tied = np.searchsorted(d2, last), np.searchsorted(d2, last, "right")
        out = {self.vid[i]: self.held[self.vid[i]] for i in at[:inner]}
        room = take - int(upto[inner - 1]) if inner else take
        for o, v in sorted((o, self.vid[i]) for i in at[inner:tied] for o in self.held[self.vid[i]])[:room]:
            out.setdefault(v, []).append(o)
        return int(last), out


def _places(net: RoadNetwork, objects: DataFrame, k: int) -> Places:
    """A table bounded by the network, of checked size."""
    here = Window.partitionBy("vid")
    first = objects.select("vid", "oid").filter(F.col("vid").between(0, net.n - 1)).select("vid", "oid", F.row_number().over(here.orderBy("oid")).alias("r"), F.count("*").over(here).alias("c"))
    held = settled(first.filter(F.col("r") <= k).groupBy("vid").agg(F.max("c").alias("c"), F.array_sort(F.collect_list("oid")).alias("o")))
    if (size := held.count()) > MOST_SPOTS:
        raise ValueError(f"objects at {size} places; at most {MOST_SPOTS} are broadcast")
    got = held.toArrow()
    vid = got["vid"].to_numpy().astype(np.int64)
    return Places(vid, net.x[vid], net.y[vid], got["c"].to_numpy().astype(np.int64), got["o"].to_pylist())


def restricted(places: Places, known: dict[int, int], x: int, y: int, k: int, take: int, grow: int) -> tuple[list[tuple[int, int]], int, list[int]]:
    """(distance, object) of the k nearest and how many candidates the rounds took; or, third, the places whose network
    distance the next round needs.  known: distance by place, -1 where there is no path.

    A candidate is verified by its network distance, or by a straight one above the kth network distance.
    """
    while places.total:
        take = min(take, places.total)
        last, wanted = places.near(x, y, take)
        found = sorted((known[v], o) for v, ids in wanted.items() if known.get(v, -1) >= 0 for o in ids)[:k]
        far = found[-1][0] ** 2 if len(found) == k else None
        if asked := [v for v in wanted if v not in known and (far is None or places.apart(v, x, y) <= far)]:
            return [], 0, asked
        if take == places.total or far is not None and last > far:
            return found, take, []
        take += max(1, (grow - 1) * take)
    return [], 0, []


def nn_restriction(net: RoadNetwork, queries: DataFrame, objects: DataFrame, k: int, step: int | None = None, grow: int = 2) -> DataFrame:
    """qid, rank, oid, dnet, cand: candidates by straight distance, verified on the network in rounds.

    A query ends when the straight distance of its last candidate exceeds its kth network distance, or all objects are
    verified.  Each round verifies the candidates that it adds: one search from a place, on the reversed graph, serves
    all queries that ask for it.  The weight must be at least the straight distance on every arc.  Objects stand on
    their vertices: that is where both distances are measured.
    """
    context = net.spark.sparkContext
    back, sent = net.backward, context.broadcast((_places(net, objects, k), net.x, net.y))
    kind, parts = queries.schema["qid"].dataType.simpleString(), 8 * context.defaultParallelism
    if not sent.value[0].total:
        return net.spark.createDataFrame([], f"qid {kind}, rank int, oid long, dnet long, cand long")

    def judge(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        places, px, py = sent.value
        for b in batches:
            rows = []
            for vid, v, d in zip(b["vid"].tolist(), b["v"], b["d"], strict=True):
                near, cand, asked = restricted(places, dict(zip(v.tolist(), d.tolist(), strict=True)) if v is not None else {}, int(px[vid]), int(py[vid]), k, step or k, grow)
                rows += [(vid, i + 1, o, d, cand) for i, (d, o) in enumerate(near)] + [(vid, 0, place, 0, 0) for place in asked]
            yield pd.DataFrame(rows, columns=["vid", "rank", "oid", "dnet", "cand"])

    def verify(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for place, asking in zip(b["place"].tolist(), b["vids"], strict=True):
                d = kn.distances_to(back.value, [(place, 0)], set(asking.tolist()))
                yield pd.DataFrame({"vid": asking, "v": place, "d": [d.get(q, -1) for q in asking.tolist()]})

    asked = settled(queries.select("qid", "vid").filter(F.col("vid").between(0, net.n - 1)))
    todo, known, out = asked.select("vid").distinct(), None, None
    while True:
        if known is None:
            state = todo.select("vid", F.lit(None).cast("array<long>").alias("v"), F.lit(None).cast("array<long>").alias("d")).repartition(parts)
        else:
            both = known.groupBy("vid").agg(F.collect_list(F.struct("v", "d")).alias("x"))
            state = todo.join(both, "vid").select("vid", F.col("x.v").alias("v"), F.col("x.d").alias("d")).repartition(parts)
        told = settled(state.mapInPandas(judge, "vid long, rank int, oid long, dnet long, cand long"))
        part, wants = told.filter("rank > 0"), told.filter("rank = 0").select("vid", F.col("oid").alias("place"))
        out = part if out is None else out.union(part)
        if wants.isEmpty():
            return asked.join(out, "vid").select("qid", "rank", "oid", "dnet", "cand")
        by_place = wants.groupBy("place").agg(F.collect_list("vid").alias("vids")).repartition(parts)
        fresh = settled(by_place.mapInPandas(verify, "vid long, v long, d long"))
        todo = wants.select("vid").distinct()
        known = fresh if known is None else known.join(todo, "vid", "left_semi").union(fresh)


def nn_bruteforce(net: RoadNetwork, queries: DataFrame, objects: DataFrame, k: int) -> DataFrame:
    """qid, rank, oid, d2 (the network distance): all distances, then the k least."""
    d = shortest_paths(net, queries.select(F.col("vid").alias("s")), objects.select(F.col("vid").alias("v")))
    met = queries.select("qid", F.col("vid").alias("s")).join(d, "s").join(objects.select("oid", F.col("vid").alias("v")), "v")
    return _ranked(met.select("qid", "oid", F.col("d").alias("d2")), k)


def network_range(net: RoadNetwork, queries: DataFrame, objects: DataFrame, radius: int) -> DataFrame:
    """qid, oid, dnet of the objects within a network distance."""
    graph = net.forward

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for qid, vid in zip(b["qid"], b["vid"], strict=True):
                rows = [(v, d) for v, d, _ in takewhile(lambda x: x[1] <= radius, kn.settle_order(graph.value, [(int(vid), 0)]))]
                at = np.array(rows, np.int64).reshape(-1, 2)
                yield pd.DataFrame({"qid": np.full(len(at), qid), "v": at[:, 0], "dnet": at[:, 1]})

    near = queries.select("qid", "vid").mapInPandas(run, "qid long, v long, dnet long")
    return near.join(objects.select("oid", F.col("vid").alias("v")), "v").select("qid", "oid", "dnet")


def network_voronoi(net: RoadNetwork, objects: DataFrame) -> DataFrame:
    """vid, oid, d: each vertex's nearest object (ties: smaller id), one search from all objects on the reversed graph."""
    owner = {v: o[0] for v, o in _by_vertex(objects, 1).items()}
    g = net.backward.value
    dist, _ = kn.dijkstra(g, [(v, 0) for v in owner])
    own = np.full(net.n, np.iinfo(np.int64).max)
    for v, o in owner.items():
        own[v] = o
    # owners follow tight arcs in order of distance, so that ties take the smallest id; arcs of weight 0 need rounds
    tails, changed = np.repeat(np.arange(net.n), np.diff(g.ptr)), True
    tight = (dist[tails] < kn.INF) & (dist[tails] + g.weight == dist[g.head])
    a, b = tails[tight], g.head[tight]
    order = np.argsort(dist[b], kind="stable")
    a, b = a[order], b[order]
    while changed:
        before = own.copy()
        np.minimum.at(own, b, own[a])
        changed = bool((own != before).any())
    at = np.flatnonzero(dist < kn.INF)
    return net.spark.createDataFrame(pd.DataFrame({"vid": at, "oid": own[at], "d": dist[at]}), "vid long, oid long, d long")


# --- routes ----------------------------------------------------------------------------------------------------------


def routes_of(net: RoadNetwork, legs: DataFrame) -> DataFrame:
    """rid, seq, vid: each route's legs (rid, leg, o, d) joined by shortest paths; a vertex where legs meet counts once.

    Legs of one origin and destination are searched once.  A route ends at its first leg that has no path.
    """
    way = paths(net, legs.select("o", "d").distinct())
    length = way.groupBy("o", "d").agg((F.max("seq")).alias("steps"))
    order = Window.partitionBy("rid").orderBy("leg")
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    placed = legs.join(length, ["o", "d"], "left").withColumn("ok", F.min(F.col("steps").isNotNull()).over(order)).filter("ok").withColumn("from", F.coalesce(F.sum("steps").over(before), F.lit(0)))
    spots = placed.join(way, ["o", "d"]).select("rid", (F.col("from") + F.col("seq")).alias("seq"), "vid")
    return spots.distinct()


def least_detours(f: kn.Csr, r: kn.Csr, way: list[int], held: dict[int, list[int]], mode: str, k: int) -> list[tuple[int, int]]:
    """(detour, object) of the k least detours from a route.

    Leaving and rejoining anywhere costs two searches from the whole route, and bounds the other modes from below: their
    objects are tried by that bound, two searches from the object each, until the bound passes the kth detour.
    """
    arcs = [min(w for x, w in zip(f.lists[1][f.lists[0][a] : f.lists[0][a + 1]], f.lists[2][f.lists[0][a] : f.lists[0][a + 1]], strict=True) if x == b) if a != b else 0 for a, b in zip(way[:-1], way[1:], strict=True)]
    pre = [0, *accumulate(arcs)]
    full = pre[-1]
    out = distances_from_all(f, way, pre, held)
    back = distances_from_all(r, way, [full - p for p in pre], held)
    bound = sorted((out[v] + back[v] - full, o, v) for v in out.keys() & back.keys() for o in held[v])
    if mode == "rejoin_any":
        return [(d, o) for d, o, _ in bound[:k]]
    found: list[tuple[int, int]] = []
    exact: dict[int, int] = {}
    places = set(way)
    for low, o, v in bound:
        if len(found) >= k and low > found[k - 1][0]:
            break
        if v not in exact:
            # a way that is longer than the kth detour, or what it skips of the route besides, is of no use
            most = found[k - 1][0] + (0 if mode == "leave_return_same" else full) if len(found) >= k else None
            to = kn.distances_to(r, [(v, 0)], places, most)  # from the route to the object
            fro = kn.distances_to(f, [(v, 0)], places, most)
            if mode == "leave_return_same":
                exact[v] = min((to[x] + fro[x] for x in to.keys() & fro.keys()), default=int(kn.INF))
            else:  # not rejoining before the exit
                there = accumulate((p + to.get(x, int(kn.INF)) for x, p in zip(way, pre, strict=True)), min)
                exact[v] = min(t + fro.get(x, int(kn.INF)) - p for t, x, p in zip(there, way, pre, strict=True))
        if exact[v] < kn.INF // 2:
            found = sorted([*found, (exact[v], o)])
    return found[:k]


def distances_from_all(g: kn.Csr, way: list[int], start: list[int], held: dict[int, list[int]]) -> dict[int, int]:
    return kn.distances_to(g, list(zip(way, start, strict=True)), set(held))


def in_route_nn(net: RoadNetwork, routes: DataFrame, objects: DataFrame, mode: str = "leave_return_same", forward_only: bool = False, prefix_len: int | None = None, k: int = 1) -> DataFrame:
    """rid, rank, oid, detour: the objects of least extra way from a route (rid, seq, vid) and back to it.

    forward_only: the way comes back to the route no earlier than where it left.
    """
    f, r = net.forward, net.backward
    held = net.spark.sparkContext.broadcast(_by_vertex(objects, k))
    mode = "forward" if mode == "rejoin_any" and forward_only else mode
    if prefix_len is not None:
        routes = routes.filter(F.col("seq") < prefix_len)

    def run(g: pd.DataFrame) -> pd.DataFrame:
        way = g.sort_values("seq")["vid"].tolist()
        rows = least_detours(f.value, r.value, way, held.value, mode, k)
        return pd.DataFrame([(g["rid"].iloc[0], i + 1, o, d) for i, (d, o) in enumerate(rows)], columns=["rid", "rank", "oid", "detour"])

    return routes.select("rid", "seq", "vid").groupBy("rid").applyInPandas(run, "rid long, rank int, oid long, detour long")


def path_nn(net: RoadNetwork, routes: DataFrame, objects: DataFrame, strategy: str) -> DataFrame:
    """rid, seq, vid, oid, d, searches: the nearest object all along a known route.

    recompute: a search per vertex; batched: each different vertex once; lookup: the vertices' nearest-object table, one
    search in all; reuse: no search while the route follows the last answer's shortest path.  ``searches`` is 1 where a
    search was made for the row (batched: at one row of each vertex; lookup: nowhere).
    """
    graph, held = net.forward, net.spark.sparkContext.broadcast(_by_vertex(objects, 1))
    columns = ["rid", "seq", "vid", "oid", "d"]
    if strategy == "lookup":
        return routes.join(network_voronoi(net, objects), "vid").select(*columns, F.lit(0).alias("searches"))
    if strategy == "batched":
        once = routes.groupBy("vid").agg(F.min(F.struct("rid", "seq")).alias("first"))
        near = nn_expansion(net, once.select(F.col("vid").alias("qid"), "vid"), objects, 1).select(F.col("qid").alias("vid"), "oid", F.col("dnet").alias("d"))
        made = (F.struct("rid", "seq") == F.col("first")).cast("int").alias("searches")
        return routes.join(once, "vid").join(near, "vid").select(*columns, made)

    def run(g: pd.DataFrame) -> pd.DataFrame:
        g, rows, ahead = g.sort_values("seq"), [], {}
        for seq, vid in zip(g["seq"], g["vid"], strict=True):
            fresh = strategy != "reuse" or int(vid) not in ahead
            if fresh:
                found, before = [], {}
                for v, d, last in kn.settle_order(graph.value, [(int(vid), 0)]):
                    if found and d > found[0][0]:
                        break
                    before[v] = (last, d)
                    if v in held.value:
                        found = sorted([*found, (d, held.value[v][0], v)])
                if not found:
                    continue
                d, oid, at = found[0]
                # on the way to the answer it stays the answer, nearer by the way gone: no search there
                ahead = {}
                while at >= 0:
                    ahead[at] = (oid, d - before[at][1])
                    at = before[at][0]
            oid, d = ahead[int(vid)]
            rows.append((g["rid"].iloc[0], seq, vid, oid, d, int(fresh)))
        return pd.DataFrame(rows, columns=[*columns, "searches"])

    return routes.select("rid", "seq", "vid").groupBy("rid").applyInPandas(run, "rid long, seq long, vid long, oid long, d long, searches int")


def route_to_result(net: RoadNetwork, answers: DataFrame, queries: DataFrame, objects: DataFrame) -> DataFrame:
    """qid, rank, oid, seq, vid: the way from each query's vertex to each of its answers."""
    pairs = answers.select("qid", "rank", "oid").join(queries.select("qid", F.col("vid").alias("o")), "qid").join(objects.select("oid", F.col("vid").alias("d")), "oid")
    return pairs.join(paths(net, pairs.select("o", "d")), ["o", "d"]).select("qid", "rank", "oid", "seq", "vid")


def network_clusters(net: RoadNetwork, points: DataFrame, n: int, seeds: list[int] | None = None, rounds: int = 100) -> tuple[DataFrame, list[int]]:
    """oid, vid, cid, d of points on vertices by network distance, and the centres: vertices, the first n points' at first.

    One search from all centres at once gives every vertex its centre (ties: the lower number).  A cluster's new centre
    is the member vertex that lies nearest to its members' mean place; it ends when no centre moves.
    """
    rows = points.select("oid", "vid")
    centres = seeds or [r["vid"] for r in rows.orderBy("oid").limit(n).collect()]
    spot = net.spark.createDataFrame(pd.DataFrame({"vid": np.arange(net.n), "px": net.x, "py": net.y}), "vid long, px long, py long")
    for _ in range(rounds):
        own = network_voronoi(net, net.spark.createDataFrame(list(enumerate(centres)), "oid long, vid long")).select("vid", F.col("oid").alias("cid"), "d")
        placed = rows.join(own, "vid").join(spot, "vid")
        means = placed.groupBy("cid").agg(F.avg("px").alias("mx"), F.avg("py").alias("my"))
        d2 = (F.col("px") - F.col("mx")) * (F.col("px") - F.col("mx")) + (F.col("py") - F.col("my")) * (F.col("py") - F.col("my"))
        best = placed.join(F.broadcast(means), "cid").groupBy("cid").agg(F.min(F.struct(d2.alias("d2"), "vid")).alias("x")).collect()
        fresh = list(centres)
        for r in best:
            fresh[r["cid"]] = r["x"]["vid"]
        if fresh == centres:
            break
        centres = fresh
    return placed.select("oid", "vid", "cid", "d"), centres


def nn_intervals(along: DataFrame) -> DataFrame:
    """rid, from_seq, to_seq, oid: stretches of one answer."""
    order = Window.partitionBy("rid").orderBy("seq")
    turn = along.withColumn("new", (~F.col("oid").eqNullSafe(F.lag("oid").over(order))).cast("int")).withColumn("g", F.sum("new").over(order))
    return turn.groupBy("rid", "g").agg(F.min("seq").alias("from_seq"), F.max("seq").alias("to_seq"), F.first("oid").alias("oid")).drop("g")


# --- embedding -------------------------------------------------------------------------------------------------------


def embed(net: RoadNetwork, landmarks: list[int]) -> DataFrame:
    """vid, emb: distances from each landmark."""
    spark = net.spark
    d = shortest_paths(net, spark.createDataFrame([(x,) for x in landmarks], "s long"))
    return d.groupBy(F.col("v").alias("vid")).agg(F.transform(F.array_sort(F.collect_list(F.struct("s", "d"))), lambda x: x["d"]).alias("emb"))


def emb_distance(a: Column, b: Column, p: float = float("inf")) -> Column:
    """Distance of two embedded vertices; the largest difference is a lower bound on a symmetric network."""
    gaps = F.zip_with(a, b, lambda x, y: F.abs(x - y))
    if p == float("inf"):
        return F.array_max(gaps)
    total = F.aggregate(gaps, F.lit(0.0), lambda s, x: s + F.pow(x.cast("double"), p))
    return F.pow(total, 1 / p)


def nn_embedding(net: RoadNetwork, queries: DataFrame, objects: DataFrame, k: int, landmarks: list[int], refine: int = 0) -> DataFrame:
    """qid, rank, oid, d2: nearest by embedded distance; refine: so many candidates are re-ranked by network distance.

    Objects at one vertex are one point, of which at most ``k`` (``refine``) ids count; so what is broadcast is bounded by
    the network, and no pair of query and object becomes a row before it is ranked.
    """
    most = max(k, refine)
    emb = settled(embed(net, landmarks))
    held = _by_vertex(objects, most)
    table = {r["vid"]: r["emb"] for r in emb.select("vid", "emb").toLocalIterator()}
    sent = net.spark.sparkContext.broadcast(([(v, held[v]) for v in sorted(held) if v in table], np.array([table[v] for v in sorted(held) if v in table], np.int64).reshape(-1, len(landmarks))))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        ids, spots = sent.value
        for b in batches:
            rows = []
            for qid, at in zip(b["qid"], b["emb"], strict=True):
                gap = np.abs(spots - np.asarray(at)).max(axis=1) if len(spots) else np.empty(0, np.int64)
                last = np.partition(gap, most - 1)[most - 1] if len(gap) > most else gap.max(initial=0)
                near = sorted((int(gap[i]), o) for i in np.flatnonzero(gap <= last) for o in ids[i][1])[:most]
                rows += [(qid, i + 1, o, d) for i, (d, o) in enumerate(near)]
            yield pd.DataFrame(rows, columns=["qid", "rank", "oid", "d2"])

    near = queries.select("qid", "vid").join(emb, "vid").select("qid", "emb").mapInPandas(run, "qid long, rank int, oid long, d2 long")
    if not refine:
        return near
    pairs = near.join(queries.select("qid", F.col("vid").alias("o")), "qid").join(objects.select("oid", F.col("vid").alias("d")), "oid").select("qid", "oid", "o", "d")
    exact = p2p(net, pairs.select("o", "d").distinct()).select("o", "d", "dist")
    return _ranked(pairs.join(exact, ["o", "d"]).select("qid", "oid", F.col("dist").alias("d2")), k)
