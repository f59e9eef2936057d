"""Network operators on small graphs: unreachable pairs, narrow labels, counters, costs, routes, clusters, proxies."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from netquery.operators import cluster, costs, locate
from netquery.operators import fronts as fr
from netquery.operators import kernels as kn
from netquery.operators import network as nw
from netquery.operators import traffic as tr
from netquery.plans import registry

W, H = 6, 5


@pytest.fixture(scope="module")
def grid(spark):
    """A directed grid with unequal weights in both directions, and two vertices that no arc touches."""
    rng, rows = random.Random(4), []
    for i in range(W * H):
        for j in ([i + 1] if i % W < W - 1 else []) + ([i + W] if i + W < W * H else []):
            rows += [(i, j, 100 + rng.randrange(60)), (j, i, 100 + rng.randrange(60))]
    spots = [(i, 100 * (i % W), 100 * (i // W)) for i in range(W * H)] + [(W * H, 1000, 1000), (W * H + 1, 1100, 1000)]
    vertices, edges = spark.createDataFrame(spots, "vid long, px long, py long"), spark.createDataFrame(rows, "u long, v long, w long")
    return nw.RoadNetwork.from_edges(vertices, edges, "w")


@pytest.fixture(scope="module")
def dist(grid):
    d = np.full((grid.n, grid.n), kn.INF, np.int64)
    d[np.arange(grid.n), np.arange(grid.n)] = 0
    np.minimum.at(d, (grid.u, grid.v), grid.w)
    for m in range(grid.n):
        d = np.minimum(d, d[:, m : m + 1] + d[m : m + 1])
    return np.minimum(d, kn.INF)


def pairs_of(spark, pairs):
    return spark.createDataFrame(pairs, "o long, d long")


@pytest.mark.parametrize("dtype", [np.int64, np.int32])
def test_unreachable_pairs_give_no_row(spark, grid, dist, dtype):
    asked = [(0, W * H), (W * H, W * H + 1), (0, 29), (17, 3), (W * H + 1, 5)]
    got = {(r["o"], r["d"]): r["dist"] for r in nw.p2p(grid, pairs_of(spark, asked), 3, dtype=dtype).collect()}
    assert got == {p: int(dist[p]) for p in asked if dist[p] < kn.INF} and len(got) == 2


def test_narrow_labels_refuse_what_they_cannot_hold():
    g = kn.csr(3, [0, 1], [1, 2], [2**28, 2**28])
    with pytest.raises(ValueError, match="64-bit"):
        kn.batch_dijkstra(g, np.array([0]), np.array([2]), kn.reverse(g), dtype=np.int32)


def test_counters_of_unreachable_batches_count(spark, grid):
    asked = pairs_of(spark, [(0, W * H), (0, 29)])
    total = lambda pairs, batch: nw.p2p_counters(grid, pairs.coalesce(1), batch).agg(F.sum("settled")).first()[0]
    for batch in (1, 2):
        alone = total(pairs_of(spark, [(0, W * H)]), batch)
        assert 0 < alone < total(asked, batch)
    h = tr.Hierarchy(grid)
    m = h.customise()
    row = tr.tree_counters(h, m, pairs_of(spark, [(0, W * H)]), k=1).first()
    assert row["pairs"] == 1 and row["settled"] > 0
    assert tr.queue_pairs(h, m, pairs_of(spark, [(0, W * H)])).first()["dist"] is None


def test_cost_of_plain_weights_is_not_lost(spark, grid, dist):
    od = spark.createDataFrame([(0, 29, 3), (17, 3, 2), (0, W * H, 9)], "o long, d long, q long")
    want = 3 * int(dist[0, 29]) + 2 * int(dist[17, 3])
    flow, cost = tr.all_or_nothing(tr.Hierarchy(grid), od)
    assert cost == want and int((flow * grid.w).sum()) == want
    with pytest.raises(ValueError, match="unit"):
        tr.Hierarchy(grid, unit=10**9)


def test_a_hierarchy_takes_other_metrics(spark, grid):
    h, rng = tr.Hierarchy(grid), np.random.default_rng(1)
    for _ in range(2):
        w = rng.integers(1, 500, len(grid.u))
        other = nw.RoadNetwork(spark, grid.n, grid.u, grid.v, w, grid.x, grid.y)
        asked = pairs_of(spark, [(0, 29), (29, 0), (4, 24)])
        want = {(r["o"], r["d"]): r["dist"] for r in nw.p2p(other, asked).collect()}
        for m in (h.customise(w), h.customise(w, tier=None), h.prune(h.customise(w))):
            assert {(r["o"], r["d"]): r["dist"] for r in tr.tree_pairs(h, m, asked).collect()} == want


@pytest.mark.parametrize("tier", [0, 1, 4])
def test_fronts_equal_the_hierarchy(spark, tier):
    """One-way and parallel arcs, loops, weights of 0, parts that no arc joins, and separators without vertices."""
    rng, rows = random.Random(tier), [(3, 3, 5), (0, 1, 7), (0, 1, 4)]
    for i in range(90):
        for j in ([i + 1] if i % 9 < 8 and i % 9 != 3 else []) + ([i + 9] if i + 9 < 90 else []):
            rows += [(a, b, rng.randrange(1, 10**6)) for a, b in ((i, j), (j, i)) if rng.random() < 0.8]
    vertices = spark.createDataFrame([(i, 10 * (i % 9), 10 * (i // 9)) for i in range(93)], "vid long, px long, py long")
    edges = spark.createDataFrame(rows, "u long, v long, w long")
    h = tr.Hierarchy(nw.RoadNetwork.from_edges(vertices, edges, "w"))
    m = h.customise(tier=None)
    for prune, want in ((False, h.edges(m)), (True, h.edges(h.prune(m)))):
        got = fr.search_graph(vertices, edges, "w", tier, prune)
        assert got.schema == want.schema and sorted(map(str, got.collect())) == sorted(map(str, want.collect()))


@pytest.mark.parametrize("name", ["d03_customise", "d03_customise_sequential", "d04_prune_witness"])
def test_search_graphs_stay_off_the_driver(spark, monkeypatch, name):
    """The driver completes no topology and holds no arcs of the network."""

    def refuse(*_, **__):
        raise AssertionError("on the driver")

    for of, what in ((kn, "complete"), (kn, "customise"), (kn, "prune_witness"), (nw.RoadNetwork, "from_edges")):
        monkeypatch.setattr(of, what, refuse)
    assert registry.queries()[name](spark, "/root/testdata/sf0.001").count() > 0


def test_detours_equal_all_ways(spark, grid, dist):
    """Every mode against every place of leaving and rejoining; a route that visits a vertex twice."""
    legs = spark.createDataFrame([(1, 1, 0, 9), (1, 2, 9, 2), (2, 1, 20, 27), (3, 1, 4, 4), (4, 1, 3, W * H)], "rid long, leg long, o long, d long")
    routes = nw.routes_of(grid, legs).collect()
    objects = [(100 + i, v) for i, v in enumerate((14, 14, 29, 5, 23, W * H))]
    objs = spark.createDataFrame(objects, "oid long, vid long")
    ways = {}
    for r in sorted(routes, key=lambda r: (r["rid"], r["seq"])):
        ways.setdefault(r["rid"], []).append(r["vid"])
    assert {1, 2, 3} == set(ways) and ways[3] == [4] and ways[1][0] == 0 and ways[1][-1] == 2 and 9 in ways[1]
    table = spark.createDataFrame([(r["rid"], r["seq"], r["vid"]) for r in routes], "rid long, seq long, vid long")
    for mode, forward, best in (
        ("leave_return_same", False, lambda pre, i, j, a, b: a + b if i == j else None),
        ("rejoin_any", False, lambda pre, i, j, a, b: pre[i] + a + b + pre[-1] - pre[j] - pre[-1]),
        ("rejoin_any", True, lambda pre, i, j, a, b: pre[i] + a + b + pre[-1] - pre[j] - pre[-1] if i <= j else None),
    ):
        want = set()
        for rid, way in ways.items():
            pre = [0, *itertools.accumulate(int(dist[a, b]) for a, b in zip(way[:-1], way[1:], strict=True))]
            found = []
            for o, v in objects:
                detours = [x for i, j in itertools.product(range(len(way)), repeat=2) if dist[way[i], v] < kn.INF and (x := best(pre, i, j, int(dist[way[i], v]), int(dist[v, way[j]]))) is not None]
                if detours:
                    found.append((min(detours), o))
            want |= {(rid, n + 1, o, d) for n, (d, o) in enumerate(sorted(found)[:3])}
        got = nw.in_route_nn(grid, table, objs, mode, forward_only=forward, k=3).collect()
        assert {(r["rid"], r["rank"], r["oid"], r["detour"]) for r in got} == want


def test_neighbours_by_key(spark, grid, dist):
    rng = random.Random(6)
    objects = [(i, rng.randrange(W * H), rng.choice("abc")) for i in range(25)]
    queries = [(i, i, rng.choice("abcx")) for i in range(W * H)]
    objs, asked = spark.createDataFrame(objects, "oid long, vid long, kw string"), spark.createDataFrame(queries, "qid long, vid long, kw string")
    want = {(q, n + 1, o, d) for q, v, kw in queries for n, (d, o) in enumerate(sorted((int(dist[v, x]), o) for o, x, k in objects if k == kw)[:2])}
    got = nw.nn_expansion(grid, asked, objs, 2, by=("kw",)).collect()
    assert {(r["qid"], r["rank"], r["oid"], r["dnet"]) for r in got} == want
    for f in (nw.nn_restriction, nw.nn_expansion):
        plain = {(r["qid"], r["rank"], r["oid"], r["dnet"]) for r in f(grid, asked, objs, 2).collect()}
        assert plain == {(q, n + 1, o, d) for q, v, _ in queries for n, (d, o) in enumerate(sorted((int(dist[v, x]), o) for o, x, _ in objects)[:2])}


@pytest.mark.parametrize(("k", "step", "grow"), [(1, None, 2), (3, 6, 3), (4, 1, 2), (50, 7, 3)])
def test_rounds_of_restriction_equal_plain_ones(spark, grid, dist, monkeypatch, k, step, grow):
    """Answers and numbers of candidates of rounds written out plainly, no pair of a query and a candidate object joined."""
    monkeypatch.setattr(nw, "euclid_knn", lambda *_, **__: pytest.fail("pairs of queries and objects by a join"))
    rng = random.Random(k)
    objects = [(i, rng.choice((2, 9, 9, 17, 23, 28, 31))) for i in range(40)]
    queries = [(100 + v, v) for v in range(W * H + 2)]
    got = {}
    for r in nw.nn_restriction(grid, spark.createDataFrame(queries, "qid long, vid long"), spark.createDataFrame(objects, "oid long, vid long"), k, step, grow).collect():
        got.setdefault((r["qid"], r["cand"]), []).append((r["rank"], r["oid"], r["dnet"]))
    want = {}
    for qid, v in queries:
        near = sorted(((grid.x[v] - grid.x[p]) ** 2 + (grid.y[v] - grid.y[p]) ** 2, o, p) for o, p in objects)
        take, done = step or k, False
        while not done:
            take = min(take, len(near))
            best = sorted((int(dist[v, p]), o) for _, o, p in near[:take] if dist[v, p] < kn.INF)[:k]
            done = take == len(near) or len(best) == k and near[take - 1][0] > best[-1][0] ** 2
            end, take = take, take + max(1, (grow - 1) * take)
        if best:
            want[qid, end] = [(i + 1, o, d) for i, (d, o) in enumerate(best)]
    assert {x: sorted(y) for x, y in got.items()} == want


def test_network_clusters_end_stable(spark, grid, dist):
    points = spark.createDataFrame([(i, (7 * i) % (W * H)) for i in range(40)], "oid long, vid long")
    own, centres = nw.network_clusters(grid, points, 3)
    for r in own.collect():
        near = [int(dist[c, r["vid"]]) for c in centres]
        back = [int(dist[r["vid"], c]) for c in centres]
        assert r["d"] in (min(near), min(back))
    again, same = nw.network_clusters(grid, points, 3, seeds=centres)
    assert same == centres


def test_proxy_answers_and_keeps(spark):
    rng = random.Random(2)
    objects = [(i, rng.randrange(100), rng.randrange(100), rng.choice("ab"), "x") for i in range(60)]
    queries = [(i, rng.randrange(100), rng.randrange(100), rng.choice("ab"), "x") for i in range(20)]
    cols = "px long, py long, noun string, adj string"
    objs, asked = spark.createDataFrame(objects, "oid long, " + cols), spark.createDataFrame(queries, "qid long, " + cols)
    model = cluster.centroid_cluster(objs, 3)
    attached = locate.attach(objs, model)
    router = locate.ProxyRouter(model, attached)
    for turn in range(3):
        got = router.search(asked, 4).collect()
        want = locate.clustered_search(asked, attached, model, 4).collect()
        assert {(r["qid"], r["rank"], r["oid"]) for r in got} == {(r["qid"], r["rank"], r["oid"]) for r in want}
        assert all(r["hit"] == (turn > 0) for r in got)
    plan = router.held._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan  # what is held is a written table, not a query


def test_laws_are_checked_on_all_runs(spark):
    """A function that breaks the law on one run of two edges far from the first ones."""
    rows = [(i, i + 1, 10, 1, 0, 40, 20, 0, 0, 15) for i in range(60)] + [(60, 61, 10, 1, 0, 33, 20, 0, 0, 15)]
    edges = spark.createDataFrame(rows, "u long, v long, len long, tm long, toll long, height_dm int, weight_t int, slope int, minspeed int, access int")
    bad = {r["law"]: r["violations"] for r in costs.check_laws(edges, lambda c: c("len") * c("height_dm")).collect()}
    assert bad == {"associativity": 0, "homomorphism": 1, "non_negative": 0}
    with pytest.raises(costs.BrokenLaw):
        costs.validate(edges, lambda c: c("len") * c("height_dm"))
    costs.validate(edges, costs.linear({"len": 1, "tm": 2}))
