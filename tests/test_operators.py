"""Operators on hand-made inputs."""

import itertools
import random

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from netquery.operators import cluster, collective, costs, locate
from netquery.operators import network as nw

NODES = [(3, 5), (4, 6), (5, 4), (7, 4), (6, 5), (8, 4), (6, 4), (4, 6), (6, 8), (7, 4)]


@pytest.fixture(scope="module")
def nodes(spark):
    return spark.createDataFrame([(i + 1, x, y) for i, (x, y) in enumerate(NODES)], "oid long, px long, py long")


def sets(model, nodes, **how):
    got = {}
    for r in model.assignment(nodes, **how).collect():
        got.setdefault(r["cid"], set()).add(r["oid"])
    return sorted(map(sorted, got.values()))


@pytest.mark.parametrize("update", ["mean", "medoid"])
def test_ten_nodes(nodes, update):
    model = cluster.centroid_cluster(nodes, 3, update=update)
    assert sets(model, nodes) == [[1], [2, 8, 9], [3, 4, 5, 6, 7, 10]]
    if update == "mean":
        assert model.history[-1]["ssq"] == pytest.approx(35 / 3) and model.history[-1]["changed"] == 0


def test_stable_cluster_against_brute_force(spark):
    """Points on a line that need more than four rounds; a bound that is too small is an error."""
    spots = [round(1.3**i) for i in range(40)]
    pts = spark.createDataFrame([(i, x, 0) for i, x in enumerate(spots)], "oid long, px long, py long")
    cents, rounds, own = spots[:3], 0, None
    while True:
        now = [min(range(3), key=lambda c: ((x - cents[c]) ** 2, c)) for x in spots]
        if now == own:
            break
        own, rounds = now, rounds + 1
        cents = [sum(x for x, k in zip(spots, own, strict=True) if k == c) / own.count(c) if c in own else cents[c] for c in range(3)]
    model = cluster.stable_cluster(pts, 3)
    assert rounds > 4 and [r["cid"] for r in model.assignment(pts).orderBy("oid").collect()] == own
    with pytest.raises(RuntimeError):
        cluster.stable_cluster(pts, 3, most=3)


def test_overlap_and_ties(nodes):
    cents = cluster.seed_centroids(nodes, 3)
    own = {r["oid"]: r["cid"] for r in cluster.assign(nodes, cents).collect()}
    wide = {}
    for r in cluster.assign_overlap(nodes, cents, 0.5).collect():
        wide.setdefault(r["oid"], set()).add(r["cid"])
    assert all(own[o] in wide[o] for o in own) and max(map(len, wide.values())) > 1


def test_limits_and_laws(spark):
    rows = [("p", 0, 40), ("p", 1, 35)]
    path = spark.createDataFrame(rows, "path_id string, seq int, height_dm int")
    algebra = costs.CostAlgebra({"height_dm": "min"})
    for value, blocked in ((35, False), (36, True), (40, True), (41, True)):
        assert costs.path_cost(path, costs.limit_min("height_dm", value), algebra).first()["cost"] is (None if blocked else 0) or not blocked
    edges = spark.createDataFrame([(i % 7 + 1, i % 5 + 30) for i in range(12)], "len int, height_dm int")
    algebra = costs.CostAlgebra({"len": "sum", "height_dm": "min"})
    costs.validate(edges, costs.total(costs.linear({"len": 2}), costs.limit_min("height_dm", 32)), algebra)
    with pytest.raises(costs.BrokenLaw):
        costs.validate(edges, lambda c: c("len") * c("height_dm"), algebra)


def test_keyword_groups_against_all_groups(spark):
    rng, words = random.Random(3), ["a", "b", "c"]
    for _ in range(3):
        objs = [(i, rng.randrange(40), rng.randrange(40), set(rng.sample(words, rng.randrange(1, 3)))) for i in range(8)]
        if set().union(*(o[3] for o in objs)) != set(words):
            continue
        o = spark.createDataFrame([(i, x, y, w) for i, x, y, ws in objs for w in ws], "oid long, px long, py long, kw string")
        q = spark.createDataFrame([(1, 20, 20, p, w) for p, w in enumerate(words)], "qid long, px long, py long, pos int, kw string")
        best1, best2 = (collective.bruteforce_group(words, objs, (20, 20), kind) for kind in ("sum", "span"))
        cost = lambda df: df.first()["cost"]
        assert cost(collective.exact_sum(q, o)) == pytest.approx(best1)
        assert best1 - 1e-9 <= cost(collective.greedy_sum(q, o)) <= best1 * (1 + 1 / 2 + 1 / 3) + 1e-9
        assert cost(collective.exact_span(q, o)) == pytest.approx(best2)
        assert best2 - 1e-9 <= cost(collective.nearest_union(q, o)) <= 3 * best2 + 1e-9
        assert best2 - 1e-9 <= cost(collective.anchor_union(q, o)) <= 2 * best2 + 1e-9


def test_groups_meet_sets_of_words_and_not_pairs(spark, monkeypatch):
    """Masks: only objects that no other beats; ranges against all pairs, also where keys are cut."""
    monkeypatch.setattr(locate, "PART", 7)
    rng, words = random.Random(5), ["a", "b", "c", "d"]
    objs = [(i, rng.randrange(30), rng.randrange(30), set(rng.sample(words, rng.randrange(1, 4)))) for i in range(40)]
    asks = [(i, rng.randrange(-9, 40), rng.randrange(30), rng.sample(words, 3)) for i in range(25)]
    o = spark.createDataFrame([(i, x, y, w) for i, x, y, ws in objs for w in ws], "oid long, px long, py long, kw string")
    q = spark.createDataFrame([(i, x, y, p, w) for i, x, y, ws in asks for p, w in enumerate(ws)], "qid long, px long, py long, pos int, kw string")
    masks, ranges = set(), set()
    for i, x, y, ws in asks:
        met = [(sum(1 << p for p, w in enumerate(ws) if w in has), ((x - ox) ** 2 + (y - oy) ** 2, oid)) for oid, ox, oy, has in objs]
        masks |= {(i, m, *at) for m, at in met if m and not any(n & m == m and (by < at) for n, by in met)}
        ranges |= {(i, w, oid, d2) for (oid, _, _, has), (_, (d2, _)) in zip(objs, met, strict=True) for w in ws if w in has and d2 <= 10 * i}
    got = collective.by_mask(q, o).select("qid", "mask", "d2", "oid").collect()
    assert len(got) == len(masks) and {tuple(r) for r in got} == masks
    near = locate.keyed_within(q.withColumn("reach", 10 * F.col("qid")), o, "reach", ("kw",)).select("qid", "kw", "oid", "d2").collect()
    assert len(near) == len(ranges) and {tuple(r) for r in near} == ranges


def test_network_edge_cases(spark):
    # an island, a zero arc, parallel arcs, a self loop
    u, v, w = (np.array(x) for x in ([0, 1, 0, 0, 2, 3], [1, 0, 1, 0, 1, 4], [5, 5, 3, 1, 0, 2]))
    net = nw.RoadNetwork(spark, 5, u, v, w, np.arange(5), np.arange(5))
    got = {(r["s"], r["v"]): r["d"] for r in nw.shortest_paths(net, spark.createDataFrame([(0,), (2,)], "s long")).collect()}
    assert got == {(0, 0): 0, (0, 1): 3, (2, 2): 0, (2, 1): 0, (2, 0): 5}
    objs = spark.createDataFrame([(7, 1), (6, 1), (9, 0)], "oid long, vid long")
    near = nw.nn_expansion(net, spark.createDataFrame([(0, 0), (1, 4)], "qid long, vid long"), objs, 5)
    assert [(r["qid"], r["rank"], r["oid"], r["dnet"]) for r in near.orderBy("qid", "rank").collect()] == [(0, 1, 9, 0), (0, 2, 6, 3), (0, 3, 7, 3)]


def test_grid_neighbours(spark):
    rng = random.Random(4)
    pts = [(i, rng.randrange(2000), rng.randrange(2000)) for i in range(200)]
    q = spark.createDataFrame(pts[:40], "qid long, px long, py long")
    o = spark.createDataFrame(pts, "oid long, px long, py long")
    got = sorted((r["qid"], r["rank"], r["oid"]) for r in nw.euclid_knn(q, o, 3, cell=50).collect())
    d = lambda a, b: (a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2
    want = sorted((a[0], k + 1, x[1]) for a in pts[:40] for k, x in enumerate(sorted((d(a, b), b[0]) for b in pts)[:3]))
    assert got == want
    assert nw.euclid_knn(q, o.limit(0), 3).count() == 0


@pytest.mark.parametrize("part", [65_536, 7])
def test_keyed_search_ships_no_pairs(spark, monkeypatch, part):
    """Copies at one place, ties and a frequent key, whole and in parts; pairs of a key are never rows of a join."""
    monkeypatch.setattr(locate, "PART", part)
    rng = random.Random(5)
    word = lambda: ("gear", rng.choice(["red", "red", "blue"]))
    asked = [(i, rng.randrange(-20, 60), rng.randrange(40), *word()) for i in range(40)]
    held = [(i, rng.randrange(6) * 8, rng.randrange(40), *word(), rng.randrange(2)) for i in range(60)] + [(60, 1, 1, None, "red", 0)]
    q = spark.createDataFrame(asked, "qid long, px long, py long, noun string, adj string")
    o = spark.createDataFrame(held, "oid long, px long, py long, noun string, adj string, cid int")
    want = []
    for a in asked:
        near = sorted(((a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2, b[0]) for b in held if b[3:5] == a[3:5])[:3]
        want += [(a[0], r + 1, oid, d2) for r, (d2, oid) in enumerate(near)]
    cents = [cluster.Centroid(0, 8.0, 8.0), cluster.Centroid(1, 30.0, 30.0)]
    model, placed = cluster.Clustering(cents), locate.attach(o.drop("cid"), cluster.Clustering(cents))
    for got in (locate.flat_search(q, o, 3), locate.location_search(q, o, 3), locate.location_search(q, o, 3, per_node=True).drop("cid"), locate.clustered_search(q, placed, model, 3, 2), locate.exact_clustered_search(q, placed, model, 3)):
        assert sorted(map(tuple, got.collect())) == want
    plan = locate.flat_search(q, o, 3)._jdf.queryExecution().executedPlan().toString()
    assert part < 60 or "Join" not in plan
    got = locate.location_search(q, placed, 3, "centroid", cents)
    spot = lambda b: min(((b[1] - c.cx) ** 2 + (b[2] - c.cy) ** 2) for c in cents)
    assert sorted((r["qid"], r["rank"], r["oid"]) for r in got.collect()) == sorted((a[0], r + 1, oid) for a in asked for r, (_, oid) in enumerate(sorted((spot(b), b[0]) for b in held if b[3:5] == a[3:5])[:3]))


def test_nearest_places_against_brute_force():
    from netquery.operators.kernels import nearest_places

    rng = np.random.default_rng(1)
    for _ in range(60):
        n, m, k, size = int(rng.integers(0, 30)), int(rng.integers(0, 50)), int(rng.integers(1, 4)), int(rng.choice([1, 5, 5000]))
        qx, qy, ox, oy = rng.integers(-size, 2 * size, n), rng.integers(-size, 2 * size, n), rng.integers(0, size, m), rng.integers(0, size, m)
        want = [(i, r, j, d) for i in range(n) for r, (d, j) in enumerate(sorted((int((qx[i] - ox[j]) ** 2 + (qy[i] - oy[j]) ** 2), j) for j in range(m))[:k])]
        for flat, block in ((True, 30), (False, 1), (False, 30), (False, 10**6)):
            assert sorted(zip(*(x.tolist() for x in nearest_places(qx, qy, ox, oy, k, flat, block)), strict=True)) == want


def test_every_kth_reads_its_slices_once(spark):
    """Ranks are right only if the slices are those that were counted: one written table, no second cut by range."""
    rows = spark.range(1000).select(F.col("id").alias("oid"), F.col("id").alias("px"), F.col("id").alias("py"))
    found = cluster.every_kth(rows, 40)
    assert sorted((r["rank"], r["oid"]) for r in found.collect()) == [(i, i) for i in range(0, 1000, 40)]
    assert "rangepartitioning" not in found._jdf.queryExecution().executedPlan().toString().split("Window")[-1]


@pytest.mark.parametrize("right", [[1, 2, 2], [1, None], []])
def test_not_in_with_nulls(spark, tmp_path, right):
    """NOT IN by its three cases, and without a broadcast of all rows of the right side."""
    from netquery.plans.registry import queries

    spark.createDataFrame([(1, 1), (2, 3), (3, 10), (4, None), (5, 2)], "p_partkey long, p_size int").write.parquet(f"{tmp_path}/part.parquet")
    spark.createDataFrame([(x,) for x in right], "l_linenumber int").write.parquet(f"{tmp_path}/lineitem.parquet")
    got = queries()["h07_null_aware_not_in"](spark, str(tmp_path))
    assert sorted(r["p_partkey"] for r in got.collect()) == ([1, 2, 3, 4, 5] if not right else [] if None in right else [2])
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" not in plan and "SortMergeJoin" in plan


def test_lateral_topk_over_many_partitions(spark, tmp_path):
    """The three least per noun by place and id, their ranks fixed before the lateral join."""
    from netquery.plans.registry import queries

    rows = [(i, f"red {'gear' if i % 2 else 'bolt'}", (7 * i) % 5 + 1, 900.0 + i % 9) for i in range(60)]
    part = spark.createDataFrame(rows, "p_partkey long, p_name string, p_size int, p_retailprice double").withColumn("p_type", F.lit("A")).withColumn("p_brand", F.lit("B"))
    part.repartition(30).write.parquet(f"{tmp_path}/part.parquet")
    spark.range(100).select(F.col("id").alias("c_custkey")).write.parquet(f"{tmp_path}/customer.parquet")
    got = queries()["h13_lateral_topk"](spark, str(tmp_path))
    want = [(n, i) for n, odd in (("bolt", 0), ("gear", 1)) for _, i in sorted((r[2], r[0]) for r in rows if r[0] % 2 == odd)[:3]]
    assert sorted(map(tuple, got.collect())) == sorted(want)
    assert "Limit" not in got._jdf.queryExecution().optimizedPlan().toString().replace("WindowGroupLimit", "")


SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["h02_grid_network", "w01_worked_example", "h40_plan_assert", "h39_sql_nn"])
def test_queries_read_their_tables(spark, name):
    """Equal to SQL, and Spark scans a given table for the answer; the search meets its objects by key."""
    import duckdb

    from netquery.plans.registry import oracles, queries

    con = duckdb.connect()
    for t in ("customer", "supplier", "part", "orders", "lineitem", "nation"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = queries()[name](spark, SF)
    want = con.execute(oracles()[name])
    names = [d[0] for d in want.description]
    assert sorted(str(tuple(r[x] for x in names)) for r in got.collect()) == sorted(map(str, want.fetchall()))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "Scan parquet" in plan and (name != "h39_sql_nn" or "CoGroupsInPandas" in plan)


def test_space_distances_ship_no_spaces(spark):
    from netquery.operators import traffic

    rng, n = np.random.default_rng(2), 30
    u, v = np.arange(n - 1), np.arange(1, n)
    net = nw.RoadNetwork(spark, n, np.r_[u, v], np.r_[v, u], np.ones(2 * n - 2, np.int64), np.arange(n), rng.integers(0, 9, n))
    h = traffic.Hierarchy(net)
    spaces = {}
    for r in h.search_spaces().collect():
        spaces.setdefault(r["vid"], set()).add(r["anc"])
    pairs = [(int(a), int(b)) for a, b in rng.integers(0, n, (50, 2))]
    got = traffic.space_distances(h, spark.createDataFrame(pairs, "o long, d long"))
    assert sorted(map(tuple, got.collect())) == sorted((a, b, len(spaces[a] ^ spaces[b]), len(spaces[a]) + len(spaces[b]) - 2 * len(spaces[a] & spaces[b])) for a, b in pairs)
    assert "Join" not in got._jdf.queryExecution().executedPlan().toString()


def test_space_distances_keep_no_spaces(spark):
    """Long chains, two trees: a task's memory does not grow with the spaces of the places that it has seen."""
    import tracemalloc

    from netquery.operators import kernels as kn
    from netquery.operators import traffic

    rng, n = np.random.default_rng(4), 6000
    parent = np.r_[np.arange(1, n // 2), -1, np.arange(n // 2 + 1, n), -1]
    at = rng.integers(0, n // 2 - 1, 40)
    parent[at] = rng.integers(at + 1, n // 2)
    spaces, level = {r: set(kn.chain(parent, r)) for r in range(n) if r % 50 == 0}, kn.levels(parent)
    a, b = (rng.choice(sorted(spaces), 300) for _ in range(2))
    symdiff, far = kn.compare_spaces(parent, kn.space_ends(parent), level, a, b)
    assert symdiff.tolist() == [len(spaces[x] ^ spaces[y]) for x, y in zip(a, b, strict=True)]
    assert far.tolist() == [kn.tree_distance(parent, level, x, y) for x, y in zip(a, b, strict=True)]

    class Pairs:
        def select(self, *_):
            return self

        def mapInArrow(self, run, _):
            self.run = run
            return self

    h = traffic.Hierarchy.__new__(traffic.Hierarchy)
    h.spark, h.topology = spark, kn.Topology(np.arange(n), np.arange(n), parent, np.zeros(n), np.zeros(n + 1), np.zeros(0))
    o, d = np.arange(1000), np.arange(1000) + n // 2
    run = traffic.space_distances(h, Pairs()).run
    tracemalloc.start()
    try:
        list(run(iter([pa.RecordBatch.from_arrays([pa.array(o), pa.array(d)], names=["o", "d"])])))
        peak = tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
    assert peak < 20_000_000


def test_all_methods_answer_queries_of_five_words(spark):
    from netquery.plans import groups

    rng, words = random.Random(8), ["a", "b", "c", "d", "e"]
    objs = [(i, rng.randrange(60), rng.randrange(60), set(rng.sample(words, rng.randrange(1, 3)))) for i in range(14)] + [(14, 9, 50, set(words))]
    o = spark.createDataFrame([(i, x, y, w) for i, x, y, ws in objs for w in ws], "oid long, px long, py long, kw string")
    q = spark.createDataFrame([(i, 10 * i, 20, p, w) for i in range(3) for p, w in enumerate(words)], "qid long, px long, py long, pos int, kw string")
    got = {r["method"]: (r["answers"], r["mean_cost"]) for r in groups._report(q, o, 5).collect()}
    assert set(got) == {"nearest_sum", "greedy_sum", "exact_sum", "nearest_union", "anchor_union", "exact_span"}
    for name, kind in (("exact_sum", "sum"), ("exact_span", "span")):
        best = [collective.bruteforce_group(words, objs, (10 * i, 20), kind) for i in range(3)]
        assert got[name] == (3, pytest.approx(sum(best) / 3, abs=1e-6))


def test_masks_of_narrow_queries_from_wider_ones(spark):
    """Also where a word of the narrow query comes again at a place of the wide one."""
    rng, words = random.Random(6), ["a", "b", "c", "d"]
    objs = [(i, rng.randrange(30), rng.randrange(30), set(rng.sample(words, rng.randrange(1, 3)))) for i in range(20)]
    o = spark.createDataFrame([(i, x, y, w) for i, x, y, ws in objs for w in ws], "oid long, px long, py long, kw string")
    wide = spark.createDataFrame([(i, 3 * i, 9, p, w) for i in range(5) for p, w in enumerate(("a", "b", "b" if i % 2 else "c", "d"))], "qid long, px long, py long, pos int, kw string")
    narrow = wide.filter("pos < 2")
    rows = lambda df: sorted(map(tuple, df.collect()))
    got = rows(collective.by_mask(narrow, o, collective.nearest_of_sets(wide, o)))
    assert got == rows(collective.by_mask(narrow, o)) and len({r[0] for r in got}) == 5
    near = collective.nearest_per_word(narrow, o, collective.nearest_of_words(wide, o))
    assert rows(near) == rows(collective.nearest_per_word(narrow, o).select(near.columns))
