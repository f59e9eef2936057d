"""Array kernels of the network operators: plain numpy, no Spark."""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property, lru_cache
from typing import NamedTuple

import numpy as np

INF = np.int64(2**61)  # two of them still fit


def infinity(dtype) -> int:
    """What stands for unreachable in labels of this type; two of them still fit."""
    return int(INF) if np.dtype(dtype) == np.int64 else int(np.iinfo(dtype).max) // 4


@dataclass
class Csr:
    """Arcs by tail: those of vertex v are ptr[v]..ptr[v+1]; vertices are 0..n-1."""

    ptr: np.ndarray
    head: np.ndarray
    weight: np.ndarray

    @property
    def n(self) -> int:
        return len(self.ptr) - 1

    @cached_property
    def lists(self) -> tuple[list[int], list[int], list[int]]:
        """The arrays as lists, which single searches read faster; made once per process."""
        return self.ptr.tolist(), self.head.tolist(), self.weight.tolist()


def csr(n: int, u, v, w) -> Csr:
    u, v, w = (np.asarray(x, np.int64) for x in (u, v, w))
    order = np.lexsort((v, u))
    return Csr(np.concatenate(([0], np.cumsum(np.bincount(u, minlength=n)))), v[order], w[order])


def reverse(g: Csr) -> Csr:
    return csr(g.n, g.head, np.repeat(np.arange(g.n), np.diff(g.ptr)), g.weight)


class Counters:
    """Vertices settled, arcs relaxed, labels that were lowered again after settling."""

    def __init__(self):
        self.settled = self.relaxed = self.corrected = 0


def dijkstra(g: Csr, sources: list[tuple[int, int]], count: Counters | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distances and predecessors of all vertices from (vertex, start value) sources."""
    dist, pred = np.full(g.n, INF, np.int64), np.full(g.n, -1, np.int64)
    for v, d, before in settle_order(g, sources, count):
        dist[v], pred[v] = d, before
    return dist, pred


def settle_order(g: Csr, sources: list[tuple[int, int]], count: Counters | None = None) -> Iterator[tuple[int, int, int]]:
    """(vertex, distance, predecessor or -1) by rising distance.  Whoever stops reading stops the search; its cost is
    that of the vertices read, whatever the size of the network."""
    ptr, head, weight = g.lists
    best, heap, done = {}, [], set()
    for s, d in sources:
        if s not in best or d < best[s][0]:
            best[s] = (d, -1)
            heapq.heappush(heap, (d, s))
    while heap:
        d, v = heapq.heappop(heap)
        if v in done:
            continue
        done.add(v)
        yield v, d, best[v][1]
        if count:
            count.settled += 1
            count.relaxed += ptr[v + 1] - ptr[v]
        for e in range(ptr[v], ptr[v + 1]):
            x, nd = head[e], d + weight[e]
            if x not in best or nd < best[x][0]:
                best[x] = (nd, v)
                heapq.heappush(heap, (nd, x))


def distances_to(g: Csr, sources: list[tuple[int, int]], wanted: set[int], most: int | None = None) -> dict[int, int]:
    """Distances, of at most ``most``, of the wanted vertices that can be reached; the search ends with the last of them."""
    out: dict[int, int] = {}
    if not wanted:
        return out
    for v, d, _ in settle_order(g, sources):
        if most is not None and d > most:
            break
        if v in wanted:
            out[v] = d
            if len(out) == len(wanted):
                break
    return out


def pair_distance(g: Csr, back: Csr, o: int, d: int, count: Counters | None = None) -> int:
    """Distance from o to d by two searches in turns, from o and, on the reversed graph, from d."""
    if o == d:
        return 0
    best, seen = int(INF), ({o: 0}, {d: 0})
    sides = [settle_order(g, [(o, 0)], count), settle_order(back, [(d, 0)], count)]
    least = [0, 0]
    while sum(least) < best:
        i = 0 if least[0] <= least[1] else 1
        found = next(sides[i], None)
        if found is None:
            break
        v, least[i], _ = found
        seen[i][v] = least[i]
        ptr, head, weight = (back if i else g).lists
        other = seen[1 - i]
        for e in range(ptr[v], ptr[v + 1]):  # the last arc between the two sides may be longer than either has come
            if head[e] in other:
                best = min(best, least[i] + weight[e] + other[head[e]])
    return best


def trace(pred: np.ndarray, target: int) -> list[int]:
    path = [target]
    while pred[path[-1]] >= 0:
        path.append(int(pred[path[-1]]))
    return path[::-1]


def relax_block(labels: np.ndarray, u: int, v: int, w) -> np.ndarray:
    """One arc for all labels at once: add, compare, take the smaller; returns which labels of v fell."""
    better = labels[u] + w < labels[v]
    if better.any():
        np.minimum(labels[v], labels[u] + w, out=labels[v])
    return better


def batch_dijkstra(g: Csr, starts: np.ndarray, targets: np.ndarray | None = None, back: Csr | None = None, key: str = "all", stop: bool = True, stall: bool = False, dtype=np.int64, count: Counters | None = None) -> np.ndarray:
    """k searches in one queue.

    Without targets: the (n, k) labels from the k starts.  With targets (and the reversed graph): the k distances of
    starts[i] to targets[i] by a forward and a reverse search; a direction ends when its smallest key exceeds the
    largest of the k tentative distances.  key: smallest of all labels, or of those just lowered.  stall: a vertex is
    skipped when each of its labels is dominated by way of a neighbour that is already labelled (of use on hierarchies).
    """
    count, k = count or Counters(), len(starts)
    inf = infinity(dtype)
    if np.dtype(dtype) != np.int64 and g.n * int(max(g.weight.max(initial=0), 1)) >= inf:
        raise ValueError(f"a path could be as long as the infinity of {np.dtype(dtype)}; use 64-bit labels")

    def fresh(seeds) -> tuple[np.ndarray, list, np.ndarray]:
        lab = np.full((g.n, k), inf, dtype)
        lab[seeds, np.arange(k)] = 0
        return lab, [(0, int(v)) for v in np.unique(seeds)], np.zeros(g.n, bool)

    def settle(graph: Csr, other: Csr | None, lab: np.ndarray, heap: list, seen: np.ndarray, queued: dict) -> int | None:
        _, v = heapq.heappop(heap)
        if v not in queued:
            return None
        queued.pop(v)
        count.settled += 1
        count.corrected += int(seen[v])
        seen[v] = True
        if stall and other is not None:
            a, b = other.ptr[v], other.ptr[v + 1]
            if b > a and ((lab[other.head[a:b]] + other.weight[a:b, None].astype(dtype)).min(axis=0) < lab[v])[lab[v] < inf].all():
                return v
        a, b = graph.ptr[v], graph.ptr[v + 1]
        count.relaxed += int(b - a)
        heads = graph.head[a:b]
        cand = lab[v][None, :] + graph.weight[a:b, None].astype(dtype)
        old = lab[heads]
        better = (cand < old) & (lab[v] < inf)[None, :]
        hit = np.flatnonzero(better.any(axis=1))
        if len(hit):
            lab[heads[hit]] = np.where(better[hit], cand[hit], old[hit])
            for i in hit:
                x = int(heads[i])
                low = int(lab[x].min()) if key == "all" else int(cand[i][better[i]].min())
                if x not in queued or low < queued[x]:
                    queued[x] = low
                    heapq.heappush(heap, (low, x))
        return v

    fore, f_heap, f_seen = fresh(starts)
    f_queue = {v: 0 for _, v in f_heap}
    if targets is None:
        while f_heap:
            settle(g, back, fore, f_heap, f_seen, f_queue)
        return fore
    rear, r_heap, r_seen = fresh(targets)
    r_queue = {v: 0 for _, v in r_heap}
    best = np.where(np.asarray(starts) == np.asarray(targets), 0, inf).astype(dtype)
    while f_heap or r_heap:
        for graph, other, lab, opposite, heap, seen, queue in ((g, back, fore, rear, f_heap, f_seen, f_queue), (back, g, rear, fore, r_heap, r_seen, r_queue)):
            if heap and stop and heap[0][0] > best.max():
                heap.clear()
            if heap and (v := settle(graph, other, lab, heap, seen, queue)) is not None:
                np.minimum(best, np.minimum(lab[v] + opposite[v], inf), out=best)
    return best


def batch_bellman_ford(n: int, u, v, w, starts: np.ndarray) -> np.ndarray:
    """(n, k) labels by whole rounds over all arcs."""
    lab = np.full((n, len(starts)), INF, np.int64)
    lab[starts, np.arange(len(starts))] = 0
    while True:
        cand, now = lab[u] + np.asarray(w)[:, None], lab.copy()
        np.minimum.at(now, v, np.where(lab[u] < INF, cand, INF))
        if (now == lab).all():
            return lab
        lab = now


# --- vertex orders, chordal completion, elimination tree -------------------------------------------------------------


def nested_dissection(n: int, u: np.ndarray, v: np.ndarray, x: np.ndarray, y: np.ndarray, leaf: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """(rank, depth of separator) by halving along the wider side; the separator is the smaller side's cut ends."""
    place, level = dissect(n, u, v, x, y, leaf)
    return ranks_of(place, level), level


def ranks_of(place: np.ndarray, level: np.ndarray) -> np.ndarray:
    """Separators rank above their parts, the high half above the low one, smaller ids above larger ones."""
    n = len(place)
    rank = np.empty(n, np.int64)
    rank[np.lexsort((-np.arange(n), level, place))] = np.arange(n - 1, -1, -1)
    return rank


def dissect(n: int, u: np.ndarray, v: np.ndarray, x: np.ndarray, y: np.ndarray, leaf: int = 4) -> tuple[np.ndarray, np.ndarray]:
    """(place, depth of separator): all parts of a level are halved together.

    A part is named by the turns that lead to it, as bits from the left.  Arcs between parts are dropped on the way.
    """
    place, level, alive, depth = np.zeros(n, np.int64), np.zeros(n, np.int64), np.ones(n, bool), 0
    while alive.any():
        if depth > 60:
            raise ValueError("parts do not shrink")
        own = np.flatnonzero(alive)
        own = own[np.argsort(place[own], kind="stable")]
        starts = np.flatnonzero(np.concatenate(([True], place[own][1:] != place[own][:-1])))
        sizes = np.diff(np.append(starts, len(own)))
        part = np.repeat(np.arange(len(starts)), sizes)
        spread = lambda c: np.maximum.reduceat(c[own], starts) - np.minimum.reduceat(c[own], starts)
        along = np.where((spread(x) >= spread(y))[part], x[own], y[own])
        order = np.lexsort((own, along, part))
        own = own[order]  # parts stay where they are
        high = np.arange(len(own)) - starts[part] >= (sizes // 2)[part]
        side, of = np.zeros(n, np.int8), np.full(n, -1, np.int32)
        side[own], of[own] = np.where(high, 2, 1), part
        cut = side[u] != side[v]
        ends = np.unique(np.concatenate((u[cut], v[cut])))
        count = np.zeros((2, len(starts)), np.int64)
        np.add.at(count, (side[ends] - 1, of[ends]), 1)
        chosen = np.where(count[0] <= count[1], 1, 2)
        small = (sizes <= leaf)[of]
        gone = np.zeros(n, bool)
        gone[ends[side[ends] == chosen[of[ends]]]] = True
        gone = (gone | small) & (of >= 0)
        level[gone] = depth
        alive &= ~gone
        place[alive & (side == 1)] |= np.int64(1) << np.int64(61 - depth)
        inside = alive[u] & alive[v] & ~cut
        u, v = u[inside], v[inside]
        depth += 1
    return place, level


class Topology(NamedTuple):
    """The metric-independent part; all in ranks.  Up-edges of v: up[ptr[v]:ptr[v+1]], ascending."""

    vertex: np.ndarray  # rank -> vertex
    rank: np.ndarray  # vertex -> rank
    parent: np.ndarray  # -1 at roots
    depth: np.ndarray  # separator depth
    ptr: np.ndarray
    up: np.ndarray

    @property
    def n(self) -> int:
        return len(self.vertex)


def complete(n: int, u: np.ndarray, v: np.ndarray, rank: np.ndarray, depth: np.ndarray) -> Topology:
    """Adds the fill edges of eliminating vertices by rank."""
    a, b = rank[u], rank[v]
    lo, hi = np.minimum(a, b), np.maximum(a, b)
    order = np.argsort(lo, kind="stable")
    cuts, hi = np.searchsorted(lo[order], np.arange(n + 1)), hi[order].astype(np.int32)
    a = b = lo = order = None
    parent, ptr = np.full(n, -1, np.int64), np.zeros(n + 1, np.int64)
    own, done = [], [np.empty(0, np.int32)]  # edges of single ranks, and of many
    extra: list = [()] * n
    for r in range(n):
        mine = np.unique(np.concatenate((hi[cuts[r] : cuts[r + 1]], *extra[r])))
        mine = mine[mine > r]
        extra[r] = ()
        own.append(mine)
        ptr[r + 1] = ptr[r] + len(mine)
        if len(own) == 4096:
            done.append(np.concatenate(own))
            own = []
        if len(mine):
            parent[r] = mine[0]
            if len(mine) > 1:
                extra[mine[0]] += (mine[1:],)
    vertex = np.empty(n, np.int64)
    vertex[rank] = np.arange(n)
    return Topology(vertex, rank, parent, depth[vertex], ptr, np.concatenate((*done, *own), dtype=np.int32))


class Metric(NamedTuple):
    """Weights of up-edges in both directions with the middle vertex (-1: a road), by edge number."""

    up: np.ndarray
    down: np.ndarray
    mid_up: np.ndarray
    mid_down: np.ndarray


def road_weights(t: Topology, u: np.ndarray, v: np.ndarray, w: np.ndarray) -> Metric:
    """The metric before customisation: least arc per direction, infinite elsewhere."""
    m = Metric(*(np.full(len(t.up), INF, np.int64) for _ in range(2)), *(np.full(len(t.up), -1, np.int64) for _ in range(2)))
    a, b = t.rank[u], t.rank[v]
    keep = a != b
    a, b, w = a[keep], b[keep], np.asarray(w)[keep]
    e = edge_numbers(t, np.minimum(a, b), np.maximum(a, b))
    np.minimum.at(m.up, e[a < b], w[a < b])
    np.minimum.at(m.down, e[a > b], w[a > b])
    return m


def edge_numbers(t: Topology, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
    tails = np.repeat(np.arange(t.n), np.diff(t.ptr))
    return np.searchsorted(tails * t.n + t.up, lo * t.n + hi)


@lru_cache(maxsize=512)
def _all_pairs(k: int) -> tuple[np.ndarray, np.ndarray]:
    return np.triu_indices(k, 1)


def customise(t: Topology, m: Metric, ranks=None, emit=None) -> int:
    """Lower triangles in rank order, in place; returns their number.

    ranks: only these vertices' triangles (a subtree, ascending).  emit(edges, up, down, mid) takes what falls on
    edges of vertices outside, instead of writing there.
    """
    triangles, inside, keys = 0, None, np.repeat(np.arange(t.n), np.diff(t.ptr)) * t.n + t.up
    if ranks is not None:
        inside = np.zeros(t.n, bool)
        inside[ranks] = True
    for v in range(t.n) if ranks is None else ranks:
        a, b = t.ptr[v], t.ptr[v + 1]
        if b - a < 2:
            continue
        heads = t.up[a:b].astype(np.int64)
        i, j = _all_pairs(int(b - a))
        e = np.searchsorted(keys, heads[i] * t.n + heads[j])
        up = np.minimum(m.down[a + i] + m.up[a + j], INF)
        down = np.minimum(m.down[a + j] + m.up[a + i], INF)
        triangles += len(i)
        if inside is not None:
            here = inside[heads[i]]
            if not here.all():
                emit(e[~here], up[~here], down[~here], v)
                e, up, down = e[here], up[here], down[here]
        better = up < m.up[e]
        m.up[e[better]], m.mid_up[e[better]] = up[better], v
        better = down < m.down[e]
        m.down[e[better]], m.mid_down[e[better]] = down[better], v
    return triangles


def prune_witness(t: Topology, m: Metric) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """True distances of up-edges, top down, and which directed edges stay: (up, down, keep_up, keep_down)."""
    up, down, keys = m.up.copy(), m.down.copy(), np.repeat(np.arange(t.n), np.diff(t.ptr)) * t.n + t.up
    keep_up, keep_down = up < INF, down < INF
    for v in range(t.n - 1, -1, -1):
        a, b = t.ptr[v], t.ptr[v + 1]
        if b - a < 2:
            continue
        heads = t.up[a:b].astype(np.int64)
        # true distances between the neighbours, which all rank above v and are final
        d = np.full((b - a, b - a), INF, np.int64)
        i, j = _all_pairs(int(b - a))
        e = np.searchsorted(keys, heads[i] * t.n + heads[j])
        d[i, j], d[j, i] = up[e], down[e]
        through_up = np.minimum((up[a:b, None] + d).min(axis=0), INF)  # v -> x -> y
        through_down = np.minimum((d + down[a:b][None, :]).min(axis=1), INF)  # y -> x -> v
        keep_up[a:b] &= through_up > up[a:b]
        keep_down[a:b] &= through_down > down[a:b]
        up[a:b], down[a:b] = np.minimum(up[a:b], through_up), np.minimum(down[a:b], through_down)
    return up, down, keep_up, keep_down


# --- elimination tree ------------------------------------------------------------------------------------------------


def chain(parent: np.ndarray, v: int) -> list[int]:
    """v and its ancestors, ranks ascending: the search space of v."""
    out = [int(v)]
    while parent[out[-1]] >= 0:
        out.append(int(parent[out[-1]]))
    return out


def levels(parent: np.ndarray) -> np.ndarray:
    """Distance from the root."""
    out = np.zeros(len(parent), np.int64)
    for v in range(len(parent) - 1, -1, -1):
        if parent[v] >= 0:
            out[v] = out[parent[v]] + 1
    return out


def tree_distance(parent: np.ndarray, level: np.ndarray, u: int, v: int) -> int:
    a, b = u, v
    while a != b:
        if a < b:
            a = parent[a]
        else:
            b = parent[b]
        if a < 0 or b < 0:
            return int(level[u] + level[v] + 2)
    return int(level[u] + level[v] - 2 * level[a])


def space_ends(parent: np.ndarray) -> np.ndarray:
    """The last rank of each rank's run: ranks in succession that are each the parent of the one before."""
    at = np.arange(len(parent))
    return np.minimum.accumulate(np.where(parent == at + 1, len(parent), at)[::-1])[::-1]


def compare_spaces(parent: np.ndarray, end: np.ndarray, level: np.ndarray, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Size of the symmetric difference of the search spaces of ranks a and b, counted up to their roots, and the
    distance in the tree, by the levels of a, b and their first common ancestor.

    A search space is a row of ascending runs; both are merged run by run, for all pairs at once.
    """
    n = len(parent)
    over = np.append(np.where(parent[end] < 0, n, parent[end]), n)  # after the run; n: past the root
    end = np.append(end, n)
    symdiff, first = np.zeros(len(a), np.int64), np.full(len(a), -1, np.int64)
    todo, x, y = np.arange(len(a)), a, b
    while len(todo):
        ex, ey = end[x], end[y]
        both = ex == ey
        symdiff[todo] += np.where(both, np.abs(x - y), np.where(ex < ey, ex - x, ey - y) + 1)
        new = both & (first[todo] < 0)
        first[todo[new]] = np.maximum(x, y)[new]
        x, y = np.where(ex <= ey, over[x], x), np.where(ey <= ex, over[y], y)
        more = (x < n) | (y < n)
        todo, x, y = todo[more], x[more], y[more]
    return symdiff, level[a] + level[b] + np.where(first < 0, 2, -2 * level[first])


def partition_tree(parent: np.ndarray, most: int = 40) -> np.ndarray:
    """Cell of each vertex, the fewest cells of diameter at most ``most``; cells are numbered in depth-first order."""
    n = len(parent)
    children: list[list[int]] = [[] for _ in range(n)]
    for v in range(n):
        if parent[v] >= 0:
            children[parent[v]].append(v)
    height, cut = np.zeros(n, np.int64), parent < 0
    for v in range(n):
        tallest = 0
        for c in sorted(children[v], key=lambda c: height[c]):
            branch = 1 + int(height[c])
            if tallest + branch <= most:
                tallest = branch
            else:
                cut[c] = True
        height[v] = tallest
    cell, number = np.empty(n, np.int64), 0
    todo = [int(r) for r in np.flatnonzero(parent < 0)[::-1]]
    while todo:
        v = todo.pop()
        if cut[v]:
            cell[v], number = number, number + 1
        else:
            cell[v] = cell[parent[v]]
        todo += children[v][::-1]
    return cell


class WinnerTree:
    """A complete binary tree of matches over k current ranks; the root holds the smallest."""

    def __init__(self, ranks: list[int]):
        self.size = 1 << max(0, (len(ranks) - 1).bit_length())
        self.rank = ranks + [2**62] * (self.size - len(ranks))
        self.tree = [0] * self.size + list(range(self.size))
        for i in range(self.size - 1, 0, -1):
            self.tree[i] = self._match(i)

    def _match(self, i: int) -> int:
        a, b = self.tree[2 * i], self.tree[2 * i + 1]
        return a if self.rank[a] <= self.rank[b] else b

    def first(self) -> tuple[int, int]:
        leaf = self.tree[1]
        return self.rank[leaf], leaf

    def replace(self, leaf: int, rank: int) -> None:
        self.rank[leaf] = rank
        i = (leaf + self.size) // 2
        while i:
            self.tree[i] = self._match(i)
            i //= 2


def merge_chains(parent: np.ndarray, sources) -> list[int]:
    """The union of the sources' chains, each vertex once, ranks ascending; chains that meet are blocked but one."""
    tree, out = WinnerTree([int(s) for s in sources]), []
    while True:
        v, leaf = tree.first()
        if v >= 2**62:
            return out
        if out and out[-1] == v:
            tree.replace(leaf, 2**62)
            continue
        out.append(v)
        tree.replace(leaf, int(parent[v]) if parent[v] >= 0 else 2**62)


class TreeSearch(NamedTuple):
    dist: np.ndarray
    meet: np.ndarray
    fore: dict  # edge numbers by lane, as (edge, lane, ...) arrays of the paths
    settled: int
    relaxed: int


def _climb(t: Topology, w: np.ndarray, sources: np.ndarray, keep_pred: bool) -> tuple[list[int], np.ndarray, np.ndarray | None, int]:
    """Labels of the union of chains; row i of the labels belongs to union[i]."""
    union = merge_chains(t.parent, sources)
    spot = {v: i for i, v in enumerate(union)}
    lab = np.full((len(union), len(sources)), INF, np.int64)
    for lane, s in enumerate(sources):
        lab[spot[int(s)], lane] = 0
    pred = np.full(lab.shape, -1, np.int64) if keep_pred else None
    at = np.full(t.n, -1, np.int64)
    at[union] = np.arange(len(union))
    relaxed = 0
    for i, v in enumerate(union):
        a, b = t.ptr[v], t.ptr[v + 1]
        relaxed += int(b - a)
        if a == b:
            continue
        rows = at[t.up[a:b]]
        cand = np.minimum(lab[i][None, :] + w[a:b, None], INF)
        old = lab[rows]
        better = cand < old
        if better.any():
            lab[rows] = np.where(better, cand, old)
            if keep_pred:
                pred[rows] = np.where(better, np.arange(a, b)[:, None], pred[rows])
    return union, lab, pred, relaxed


def batch_tree(t: Topology, up: np.ndarray, down: np.ndarray, o: np.ndarray, d: np.ndarray, keep_pred: bool = False) -> TreeSearch:
    """k pairs (ranks) by two merged climbs; each vertex and each edge is handled at most once per direction."""
    f_union, f_lab, f_pred, r1 = _climb(t, up, o, keep_pred)
    b_union, b_lab, b_pred, r2 = _climb(t, down, d, keep_pred)
    common = np.intersect1d(f_union, b_union)
    fi, bi = np.searchsorted(f_union, common), np.searchsorted(b_union, common)
    total = np.minimum(f_lab[fi] + b_lab[bi], INF)
    best = total.argmin(axis=0) if len(common) else np.zeros(len(o), np.int64)
    lanes = np.arange(len(o))
    dist = total[best, lanes] if len(common) else np.full(len(o), INF)
    meet = common[best] if len(common) else np.full(len(o), -1)
    paths: dict = {}
    if keep_pred:
        for name, union, pred, start in (("up", f_union, f_pred, o), ("down", b_union, b_pred, d)):
            at = {v: i for i, v in enumerate(union)}
            tails = None
            edges, owners = [], []
            now, live = meet.copy(), lanes[dist < INF]
            while len(live):
                live = live[now[live] != start[live]]
                if not len(live):
                    break
                e = pred[[at[int(v)] for v in now[live]], live]
                edges.append(e)
                owners.append(live.copy())
                tails = np.searchsorted(t.ptr, e, side="right") - 1
                now[live] = tails
            paths[name] = (np.concatenate(edges) if edges else np.empty(0, np.int64), np.concatenate(owners) if owners else np.empty(0, np.int64))
    return TreeSearch(dist, meet, paths, len(f_union) + len(b_union), r1 + r2)


def unpack_flow(t: Topology, m: Metric, flow_up: np.ndarray, flow_down: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hands shortcut flow down to the two halves, tails in descending rank, until only roads carry any."""
    fu, fd, keys = flow_up.copy(), flow_down.copy(), np.repeat(np.arange(t.n), np.diff(t.ptr)) * t.n + t.up
    for x in range(t.n - 1, -1, -1):
        a, b = t.ptr[x], t.ptr[x + 1]
        for flow, mid, out, back in ((fu, m.mid_up, fu, fd), (fd, m.mid_down, fd, fu)):
            e = a + np.flatnonzero((flow[a:b] > 0) & (mid[a:b] >= 0))
            if not len(e):
                continue
            # up: x -> v -> y goes down to v and up to y; down: y -> v -> x the other way round
            units, v = flow[e], mid[e]
            np.add.at(back, np.searchsorted(keys, v * t.n + x), units)
            np.add.at(out, np.searchsorted(keys, v * t.n + t.up[e]), units)
            flow[e] = 0
    return fu, fd


def sweep_all(t: Topology, up: np.ndarray, down: np.ndarray, sources: np.ndarray, targets: np.ndarray | None = None) -> np.ndarray:
    """(n, k) distances by rank: one climb each, then one pass over ranks downwards (of the targets' chains only)."""
    lab = np.full((t.n, len(sources)), INF, np.int64)
    lab[sources, np.arange(len(sources))] = 0
    for v in merge_chains(t.parent, sources):
        a, b = t.ptr[v], t.ptr[v + 1]
        if a < b:
            lab[t.up[a:b]] = np.minimum(lab[t.up[a:b]], np.minimum(lab[v][None, :] + up[a:b, None], INF))
    order = range(t.n - 1, -1, -1) if targets is None else merge_chains(t.parent, targets)[::-1]
    for v in order:
        a, b = t.ptr[v], t.ptr[v + 1]
        if a < b:
            np.minimum(lab[v], np.minimum((lab[t.up[a:b]] + down[a:b, None]).min(axis=0), INF), out=lab[v])
    return lab


def hierarchy_query(t: Topology, up: np.ndarray, down: np.ndarray, o: int, d: int, stall: bool = False, count: Counters | None = None) -> int:
    """The base line: two queues over up-edges, both run until nothing below the best is left."""
    count, best = count or Counters(), int(INF)
    sides = [({o: 0}, [(0, o)], up, down), ({d: 0}, [(0, d)], down, up)]
    done: tuple[set, set] = (set(), set())
    while sides[0][1] or sides[1][1]:
        for i, (lab, heap, w, _) in enumerate(sides):
            if not heap or heap[0][0] >= best:
                heap.clear()
                continue
            dv, v = heapq.heappop(heap)
            if dv > lab[v] or v in done[i]:
                continue
            done[i].add(v)
            count.settled += 1
            if v in sides[1 - i][0]:
                best = min(best, dv + sides[1 - i][0][v])
            a, b = t.ptr[v], t.ptr[v + 1]
            if stall and any(int(x) in lab and lab[int(x)] + int(c) < dv for x, c in zip(t.up[a:b], sides[i][3][a:b], strict=True)):
                continue
            count.relaxed += int(b - a)
            for x, c in zip(t.up[a:b].tolist(), w[a:b].tolist(), strict=True):
                if dv + c < lab.get(x, INF) and c < INF:
                    lab[x] = dv + c
                    heapq.heappush(heap, (dv + c, x))
    return best


# --- nearest places ---------------------------------------------------------------------------------------------------


def _least(rows: np.ndarray, cols: np.ndarray, d2: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The k least (d2, column) of each row: row, rank from 0, column, d2."""
    order = np.lexsort((cols, d2, rows))
    rows, cols, d2 = rows[order], cols[order], d2[order]
    start = np.flatnonzero(np.r_[True, rows[1:] != rows[:-1]]) if len(rows) else np.zeros(0, np.int64)
    rank = np.arange(len(rows)) - np.repeat(start, np.diff(np.r_[start, len(rows)]))
    top = rank < k
    return rows[top], rank[top], cols[top], d2[top]


def nearest_places(qx: np.ndarray, qy: np.ndarray, ox: np.ndarray, oy: np.ndarray, k: int, flat: bool = False, block: int = 2_000_000) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """query, rank from 0, object, d2: the k nearest objects of each query, ties to the object that stands first.

    Of objects at one place the first k suffice.  flat compares each query with all that are left; else cells around
    the query are read and doubled until the kth distance is at most one cell.  ``block`` distances stand in memory.
    """
    at = np.lexsort((np.arange(len(ox)), oy, ox))
    first = np.flatnonzero(np.r_[True, (ox[at][1:] != ox[at][:-1]) | (oy[at][1:] != oy[at][:-1])]) if len(at) else np.zeros(0, np.int64)
    keep = np.sort(at[np.arange(len(at)) - np.repeat(first, np.diff(np.r_[first, len(at)])) < k])
    ox, oy, m = ox[keep], oy[keep], len(keep)
    out = [(np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), (qx[:0] - ox[:0]) ** 2)]

    def compare(some: np.ndarray) -> None:
        width = max(1, block // max(1, m))
        for i in range(0, len(some), width):
            q = some[i : i + width]
            d2 = (qx[q][:, None] - ox) ** 2 + (qy[q][:, None] - oy) ** 2
            rows, cols = np.nonzero(d2 <= np.partition(d2, k - 1, axis=1)[:, k - 1 : k]) if m > k else (np.repeat(np.arange(len(q)), m), np.tile(np.arange(m), len(q)))
            r, rank, c, d = _least(rows, cols, d2[rows, cols], k)
            out.append((q[r], rank, keep[c], d))

    todo = np.arange(len(qx))
    if not m or not len(todo):
        return out[0]
    x0, y0 = ox.min(), oy.min()
    cell = max(1, int(max(ox.max() - x0, oy.max() - y0) * min(1.0, (k / m) ** 0.5)))
    while not flat and len(todo) * m > block:
        cx, cy = ((ox - x0) // cell).astype(np.int64), ((oy - y0) // cell).astype(np.int64)
        ny = int(cy.max()) + 1
        code = cx * ny + cy
        order = np.argsort(code, kind="stable")
        code = code[order]
        ax, ay = ((qx[todo] - x0) // cell).astype(np.int64), ((qy[todo] - y0) // cell).astype(np.int64)
        low, high = np.clip(ay - 1, 0, ny), np.clip(ay + 1, -1, ny - 1)
        rows = (ax[:, None] + np.arange(-1, 2)) * ny
        begin = np.searchsorted(code, rows + low[:, None])
        count = np.maximum(0, np.searchsorted(code, rows + high[:, None], "right") - begin) * (low <= high)[:, None]
        ends, sure, i = np.cumsum(count.sum(axis=1)), np.zeros(len(todo), bool), 0
        while i < len(todo):
            j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + block, "right")))
            n = count[i:j].ravel()
            who = np.repeat(np.repeat(np.arange(i, j), 3), n)
            c = order[np.arange(len(who)) + np.repeat(begin[i:j].ravel() - np.cumsum(n) + n, n)]
            r, rank, c, d = _least(who, c, (qx[todo[who]] - ox[c]) ** 2 + (qy[todo[who]] - oy[c]) ** 2, k)
            sure[r[(rank == k - 1) & (d <= cell * cell)]] = True
            certain = sure[r]
            out.append((todo[r[certain]], rank[certain], keep[c[certain]], d[certain]))
            i = j
        todo, cell = todo[~sure], cell * 2
        if cell > 4 * max(ox.max() - x0, oy.max() - y0, 1):  # queries far outside of all objects
            break
    compare(todo)
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def places_within(qx: np.ndarray, qy: np.ndarray, r2: np.ndarray, ox: np.ndarray, oy: np.ndarray, block: int = 2_000_000) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """query, object, d2 of all pairs with d2 <= r2 (of the query), in blocks.  Objects lie in columns of x, sorted by y."""
    if not len(qx) or not len(ox):
        return
    columns = int(len(ox) ** 0.5) + 1
    x0, width = float(ox.min()), max(1.0, (float(ox.max()) - float(ox.min())) / columns)
    column = ((ox - x0) // width).astype(np.int64)
    order = np.lexsort((oy, column))
    y = oy[order]
    start = np.searchsorted(column[order], np.arange(columns + 2))
    r = np.sqrt(r2) * (1 + 1e-9) + 1e-6
    left, right = (np.clip((x - x0) // width, -1, columns + 1).astype(np.int64) for x in (qx - r, qx + r))
    left, right = np.maximum(left, 0), np.minimum(right, columns)
    i, ends = 0, np.cumsum(np.maximum(0, right - left + 1))
    while i < len(qx):
        j = max(i + 1, int(np.searchsorted(ends, (ends[i - 1] if i else 0) + block // 16, "right")))
        n = np.maximum(0, right[i:j] - left[i:j] + 1)
        who = np.repeat(np.arange(i, j), n)
        c = left[who] + np.arange(len(who)) - np.repeat(np.cumsum(n) - n, n)
        begin, end = np.empty(len(who), np.int64), np.empty(len(who), np.int64)
        by_column = np.argsort(c, kind="stable")
        cuts = np.searchsorted(c[by_column], np.arange(columns + 2))
        for k in np.unique(c):
            some, own = by_column[cuts[k] : cuts[k + 1]], y[start[k] : start[k + 1]]
            q = who[some]
            begin[some] = start[k] + np.searchsorted(own, qy[q] - r[q], "left")
            end[some] = start[k] + np.searchsorted(own, qy[q] + r[q], "right")
        count, a = end - begin, 0
        total = np.cumsum(count)
        while a < len(who):
            b = max(a + 1, int(np.searchsorted(total, (total[a - 1] if a else 0) + block, "right")))
            m = count[a:b]
            q = np.repeat(who[a:b], m)
            o = order[np.repeat(begin[a:b], m) + np.arange(len(q)) - np.repeat(np.cumsum(m) - m, m)]
            d2 = (qx[q] - ox[o]) ** 2 + (qy[q] - oy[o]) ** 2
            near = d2 <= r2[q]
            yield q[near], o[near], d2[near]
            a = b
        i = j
