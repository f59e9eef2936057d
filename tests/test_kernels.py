"""Array kernels against plain references on small graphs."""

import itertools
import random

import numpy as np
import pytest

from netquery.operators import kernels as kn


def graph(seed, n=30, wide=6):
    rng = random.Random(seed)
    arcs = {}
    for v in range(n):
        for d in (1, wide):
            if v + d < n and (d != 1 or v % wide != wide - 1):
                for a, b in ((v, v + d), (v + d, v)):
                    if rng.random() < 0.9:
                        arcs[a, b] = rng.randrange(0 if seed % 2 else 1, 50)
    u, v = (np.array(x) for x in zip(*arcs, strict=True))
    return n, u, v, np.array(list(arcs.values())), np.arange(n) % wide * 10, np.arange(n) // wide * 10


def floyd(n, u, v, w):
    d = np.full((n, n), kn.INF)
    d[np.arange(n), np.arange(n)] = 0
    np.minimum.at(d, (u, v), w)
    for k in range(n):
        d = np.minimum(d, np.minimum(d[:, k : k + 1] + d[k : k + 1], kn.INF))
    return d


@pytest.mark.parametrize("seed", range(4))
def test_all_searches_agree(seed):
    n, u, v, w, x, y = graph(seed)
    want, g = floyd(n, u, v, w), kn.csr(n, u, v, w)
    assert all((kn.dijkstra(g, [(s, 0)])[0] == want[s]).all() for s in range(n))
    assert (kn.batch_dijkstra(g, np.arange(8)) == want[:8].T).all()
    assert (kn.batch_bellman_ford(n, u, v, w, np.arange(8)) == want[:8].T).all()
    back, o, d = kn.reverse(g), np.arange(8), np.arange(8, 16)
    for key, stop, stall in itertools.product(("all", "improved"), (True, False), (False,)):
        assert (np.minimum(kn.batch_dijkstra(g, o, d, back, key, stop, stall), kn.INF) == want[o, d]).all()
    rank, depth = kn.nested_dissection(n, u, v, x, y, 3)
    assert sorted(rank) == list(range(n))
    t = kn.complete(n, u, v, rank, depth)
    m = kn.road_weights(t, u, v, w)
    kn.customise(t, m)
    got = kn.batch_tree(t, m.up, m.down, t.rank[o], t.rank[d])
    assert (got.dist == want[o, d]).all()
    assert got.settled == len(set(itertools.chain(*(kn.chain(t.parent, r) for r in t.rank[o])))) + len(set(itertools.chain(*(kn.chain(t.parent, r) for r in t.rank[d]))))
    assert (kn.sweep_all(t, m.up, m.down, t.rank[o])[t.rank] == want[o].T).all()
    for stall in (False, True):
        assert all(kn.hierarchy_query(t, m.up, m.down, int(t.rank[a]), int(t.rank[b]), stall) == want[a, b] for a, b in zip(o, d, strict=True))
    if seed % 2 == 0:  # pruning needs weights above 0
        up, down, ku, kd = kn.prune_witness(t, m)
        tails = np.repeat(np.arange(n), np.diff(t.ptr))
        assert (up == want[t.vertex[tails], t.vertex[t.up]]).all() and (down == want[t.vertex[t.up], t.vertex[tails]]).all()
        assert (kn.batch_tree(t, np.where(ku, up, kn.INF), np.where(kd, down, kn.INF), t.rank[o], t.rank[d]).dist == want[o, d]).all()


def test_flow_is_conserved():
    n, u, v, w, x, y = graph(2)
    w = w * 1000 + np.arange(len(w)) ** 2 % 997
    rank, depth = kn.nested_dissection(n, u, v, x, y, 3)
    t = kn.complete(n, u, v, rank, depth)
    m = kn.road_weights(t, u, v, w)
    kn.customise(t, m)
    o, d, q = np.arange(10), np.arange(12, 22), np.arange(1, 11)
    got = kn.batch_tree(t, m.up, m.down, t.rank[o], t.rank[d], keep_pred=True)
    flow = np.zeros((2, len(t.up)), np.int64)
    for side, name in enumerate(("up", "down")):
        e, lane = got.fore[name]
        np.add.at(flow[side], e, q[lane])
    fu, fd = kn.unpack_flow(t, m, *flow)
    road = kn.road_weights(t, u, v, w)
    fine = got.dist < kn.INF
    assert (fu[fu > 0] * road.up[fu > 0]).sum() + (fd[fd > 0] * road.down[fd > 0]).sum() == (q[fine] * got.dist[fine]).sum()


def cells_by_force(parent, most):
    """The fewest cells over all sets of cut edges."""
    n, edges = len(parent), [i for i, p in enumerate(parent) if p >= 0]
    for k in range(len(edges) + 1):
        for cut in itertools.combinations(edges, k):
            top = list(range(n))
            for v in range(n - 1, -1, -1):
                top[v] = v if parent[v] < 0 or v in cut else top[parent[v]]
            if max(diameter(parent, cut, [v for v in range(n) if top[v] == r]) for r in set(top)) <= most:
                return k + 1


def diameter(parent, cut, vertices):
    near = {v: set() for v in vertices}
    for v in vertices:
        if parent[v] in near and v not in cut:
            near[v].add(parent[v])
            near[parent[v]].add(v)
    best = 0
    for s in vertices:
        seen, todo = {s: 0}, [s]
        for a in todo:
            for b in near[a] - seen.keys():
                seen[b] = seen[a] + 1
                todo.append(b)
        best = max(best, *seen.values())
    return best


def test_partition_is_minimal():
    rng = random.Random(1)
    for _ in range(150):
        n, most = rng.randrange(1, 9), rng.randrange(0, 5)
        parent = np.array([rng.randrange(v + 1, n) if v < n - 1 else -1 for v in range(n)])
        cell = kn.partition_tree(parent, most)
        assert len(set(cell)) == cells_by_force(list(parent), most)


def test_merged_chains_are_the_union():
    rng = random.Random(2)
    for _ in range(50):
        n = rng.randrange(2, 60)
        parent = np.array([rng.randrange(v + 1, n) if v < n - 1 else -1 for v in range(n)])
        s = [rng.randrange(n) for _ in range(rng.randrange(1, 9))]
        assert kn.merge_chains(parent, s) == sorted(set(itertools.chain(*(kn.chain(parent, v) for v in s))))
        level, (a, b) = kn.levels(parent), (s[0], s[-1])
        assert kn.tree_distance(parent, level, a, b) == len(set(kn.chain(parent, a)) ^ set(kn.chain(parent, b)))


def test_relax_block():
    lab = np.array([[0, 5, 9], [4, 4, 4]])
    assert kn.relax_block(lab, 0, 1, 1).tolist() == [True, False, False] and lab[1].tolist() == [1, 4, 4]


def test_pair_distance_equals_all_distances():
    """Two searches in turns against one: parallel arcs, loops, weights of zero, unreachable vertices."""
    rng = np.random.default_rng(3)
    for _ in range(120):
        n, m = int(rng.integers(2, 14)), int(rng.integers(1, 40))
        g = kn.csr(n, rng.integers(0, n, m), rng.integers(0, n, m), rng.integers(0, 30, m))
        back = kn.reverse(g)
        for s in range(n):
            d = kn.dijkstra(g, [(s, 0)])[0]
            assert [kn.pair_distance(g, back, s, x) for x in range(n)] == d.tolist()


def test_vectorised_unpacking_keeps_flow():
    """Road flow of unpacked shortcuts costs what the shortcuts did; dissection separates."""
    rng = np.random.default_rng(5)
    w = 9
    n = w * w
    edges = [(i, j) for i in range(n) for j in ([i + 1] if i % w < w - 1 else []) + ([i + w] if i + w < n else [])]
    u, v = (np.array([e[k] for e in edges] + [e[1 - k] for e in edges]) for k in (0, 1))
    weight = rng.integers(1, 100, len(u))
    rank, depth = kn.nested_dissection(n, u, v, np.arange(n) % w * 100, np.arange(n) // w * 100)
    assert sorted(rank) == list(range(n))
    t = kn.complete(n, u, v, rank, depth)
    m = kn.road_weights(t, u, v, weight)
    kn.customise(t, m)
    up, down = (np.where(x < kn.INF, rng.integers(0, 4, len(x)), 0) for x in (m.up, m.down))
    road = kn.road_weights(t, u, v, weight)
    fu, fd = kn.unpack_flow(t, m, up, down)
    cost = lambda a, b, x: int((a * np.where(x.up < kn.INF, x.up, 0)).sum() + (b * np.where(x.down < kn.INF, x.down, 0)).sum())
    assert cost(fu, fd, road) == cost(up, down, m)
    assert not fu[m.mid_up >= 0].any() and not fd[m.mid_down >= 0].any()
