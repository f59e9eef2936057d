"""Customisation and witness search of a hierarchy in tasks, one dense front per separator.

The driver holds the order of the vertices alone (17 bytes each).  A separator's front is a square block of labels over
its own vertices and those above them that its subtree is joined with; its vertices are eliminated there, and what is
left goes to the separator above.  Subtrees below a tier are worked off in one task each, the separators above them
level by level.  The search graph's edges leave tasks as rows, and pass neither the driver nor a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquery.operators import kernels as kn
from netquery.operators.network import LIMIT
from netquery.sources.shared import settled

INF = int(kn.INF)
#: no edge; an edge that cannot be passed has the weight INF
ABSENT = INF + 1
#: labels of a front that are lowered at a time, so that they stay in the cache
TILE = 1 << 15


class Block(NamedTuple):
    """Labels w[i, j] from rank i to rank j with the middle (a rank, -1: a road); m is None for true distances."""

    ranks: np.ndarray
    w: np.ndarray
    m: np.ndarray | None


class Order(NamedTuple):
    """vertex, level and place by rank, and rank by vertex."""

    rank: np.ndarray
    vertex: np.ndarray
    level: np.ndarray
    place: np.ndarray

    def separators(self, key: int, tier: int) -> list[tuple[int, int, int, int]]:
        """(first rank, end, level, prefix) of a key's separators in ascending ranks: a subtree at the tier, else one.

        The key's own separator comes last, also where it is empty.
        """
        at = key.bit_length() - 1
        prefix = key - (1 << at)
        own = np.flatnonzero((self.place >> (62 - at) == prefix) & (self.level >= at if at == tier else self.level == at))
        level, place = self.level[own].astype(np.int64), self.place[own]
        starts = np.flatnonzero(np.concatenate(([True], (level[1:] != level[:-1]) | (place[1:] != place[:-1])))) if len(own) else []
        ends = np.append(starts[1:], len(own))
        out = [(int(own[s]), int(own[int(e) - 1]) + 1, int(level[s]), int(place[s] >> (62 - level[s]))) for s, e in zip(starts, ends, strict=True)]
        if not out or out[-1][2] > at:
            out.append((out[-1][1], out[-1][1], at, prefix) if out else (0, 0, at, prefix))
        return out


def front(a: int, b: int, arcs: tuple[np.ndarray, ...], below: list[Block]) -> Block:
    """The front of ranks a..b-1 with its arcs (lo, hi, up, down) and what the blocks below left."""
    lo, hi, up, down = arcs
    ranks = np.unique(np.concatenate((np.arange(a, b, dtype=np.int32), hi, *(x.ranks for x in below))))
    w, m = np.full((len(ranks),) * 2, ABSENT, np.int64), np.full((len(ranks),) * 2, -1, np.int32)
    i, j = lo - a, np.searchsorted(ranks, hi)
    np.minimum.at(w, (i, j), up)
    np.minimum.at(w, (j, i), down)
    for x in below:
        at = np.searchsorted(ranks, x.ranks)
        at = at[:, None], at
        own, middle = w[at], m[at]
        less = (x.w < own) | ((x.w == own) & (x.m < middle))
        w[at], m[at] = np.where(less, x.w, own), np.where(less, x.m, middle)
    return Block(ranks, w, m)


def eliminate(f: Block, own: int) -> None:
    """Lower triangles of the front's first ``own`` ranks in order, in place."""
    w, m, k = f.w, f.m, len(f.ranks)
    for p in range(own):
        x = np.flatnonzero(w[p, p + 1 :] < ABSENT) + (p + 1)
        if len(x) < 2:
            continue
        up, down, v = w[p, x], w[x, p], f.ranks[p]
        bound = max(up.max(), down.max()) >= INF
        if len(x) < k - p - 1:
            at = x[:, None], x
            cand, old = down[:, None] + up, w[at]
            if bound:
                np.minimum(cand, INF, out=cand)
            w[at] = np.minimum(cand, old)
            less = cand < old
            m[at] = np.where(less & (cand < INF) if bound else less, v, m[at])
            continue
        wide = max(1, TILE // len(x))
        for i in range(0, len(x), wide):
            cand, old = down[i : i + wide, None] + up, w[p + 1 + i : p + 1 + i + wide, p + 1 :]
            if bound:
                np.minimum(cand, INF, out=cand)
            less = cand < old
            if less.any():
                np.minimum(cand, old, out=old)
                np.copyto(m[p + 1 + i : p + 1 + i + wide, p + 1 :], v, where=less & (cand < INF) if bound else less)


def panels(f: Block, own: int) -> tuple[np.ndarray, ...]:
    """ranks, up, down, mid_up, mid_down of the eliminated ranks, without the rest of the front."""
    return f.ranks, f.w[:own].copy(), f.w[:, :own].T.copy(), f.m[:own].copy(), f.m[:, :own].T.copy()


def witness(ranks: np.ndarray, up: np.ndarray, down: np.ndarray, above: Block | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """True distances in the front (from those among the ranks above), and which edges of its own ranks stay."""
    own, k = up.shape
    d = np.full((k, k), ABSENT, np.int64)
    if above is not None:
        at = np.searchsorted(ranks, above.ranks)
        d[at[:, None], at] = above.w
    np.fill_diagonal(d, INF)
    keep_up, keep_down = up < INF, down < INF
    for p in range(own - 1, -1, -1):
        x = np.flatnonzero(up[p, p + 1 :] < ABSENT) + (p + 1)
        if not len(x):
            continue
        a, b = up[p, x], down[p, x]
        if len(x) == k - p - 1:
            near, wide = d[p + 1 :, p + 1 :], max(1, TILE // len(x))
        else:
            near, wide = d[x[:, None], x], len(x)
        through_up, through_down = np.full(len(x), INF), np.empty(len(x), np.int64)
        for i in range(0, len(x), wide):
            some = near[i : i + wide]
            np.minimum(through_up, (a[i : i + wide, None] + some).min(axis=0), out=through_up)  # v -> x -> y
            through_down[i : i + wide] = (some + b).min(axis=1)  # y -> x -> v
        through_down = np.minimum(through_down, INF)
        keep_up[p, x] &= through_up > a
        keep_down[p, x] &= through_down > b
        d[p, x], d[x, p] = np.minimum(a, through_up), np.minimum(b, through_down)
    return d, keep_up & (up < INF), keep_down & (down < INF)


# --- tasks -----------------------------------------------------------------------------------------------------------


#: kind 0: an arc (i, j, up, down); 1 and 2: ranks and a line i of what ``src`` below left; 3 and 4: those of true distances
SCHEMA = "key long, kind byte, src long, i int, j int, up long, down long, w binary, m binary"
FIELDS = {"key": pa.int64(), "kind": pa.int8(), "src": pa.int64(), "i": pa.int32(), "j": pa.int32(), "up": pa.int64(), "down": pa.int64(), "w": pa.binary(), "m": pa.binary()}
EDGES = "lo long, hi long, w_up long, w_down long, mid_up long, mid_down long"


def _batch(**columns) -> pa.RecordBatch:
    size = len(next(iter(columns.values())))
    return pa.RecordBatch.from_arrays([pa.array(columns[c], t) if c in columns else pa.nulls(size, t) for c, t in FIELDS.items()], names=[*FIELDS])


def _send(key: int, src: int, kind: int, b: Block) -> Iterator[pa.RecordBatch]:
    """A block as rows for the task of key, a few MB at a time."""
    yield _batch(key=[key], kind=[kind], src=[src], i=[-1], w=[b.ranks.astype(np.int32).tobytes()])
    some = max(1, (1 << 18) // max(1, len(b.ranks)))
    for s in range(0, len(b.ranks), some):
        lines = range(s, min(s + some, len(b.ranks)))
        own = {"m": [b.m[i].tobytes() for i in lines]} if b.m is not None else {}
        yield _batch(key=[key] * len(lines), kind=[kind + 1] * len(lines), src=[src] * len(lines), i=list(lines), w=[b.w[i].tobytes() for i in lines], **own)


class Received:
    """The rows of one key."""

    def __init__(self):
        self.arcs: list[tuple[np.ndarray, ...]] = []
        self.heads: dict[tuple[int, int], np.ndarray] = {}
        self.lines: dict[tuple[int, int], list[tuple[int, bytes, bytes | None]]] = {}

    def add(self, batch: pa.RecordBatch) -> None:
        kind = batch.column(1).to_numpy()
        arcs = batch.filter(pa.array(kind == 0))
        if len(arcs):
            self.arcs.append(tuple(arcs.column(c).to_numpy() for c in (3, 4, 5, 6)))
        for k, src, i, w, m in zip(*(batch.filter(pa.array(kind > 0)).column(c).to_pylist() for c in (1, 2, 3, 7, 8)), strict=True):
            if k in (1, 3):
                self.heads[k, src] = np.frombuffer(w, np.int32)
            else:
                self.lines.setdefault((k - 1, src), []).append((i, w, m))

    def blocks(self, kind: int) -> dict[int, Block]:
        out = {}
        for (k, src), ranks in self.heads.items():
            if k == kind:
                lines = sorted(self.lines.pop((k, src), []), key=lambda x: x[0])
                w = np.frombuffer(b"".join(x[1] for x in lines), np.int64).reshape(len(ranks), len(ranks))
                m = np.frombuffer(b"".join(x[2] for x in lines), np.int32).reshape(w.shape) if kind == 1 else None
                out[src] = Block(ranks, w, m)
        return out

    def sorted_arcs(self) -> tuple[np.ndarray, ...]:
        if not self.arcs:
            return tuple(np.empty(0, t) for t in (np.int32, np.int32, np.int64, np.int64))
        arcs = tuple(np.concatenate(c) for c in zip(*self.arcs, strict=True))
        self.arcs = []
        order = np.argsort(arcs[0], kind="stable")
        return tuple(c[order] for c in arcs)


def _edges(vertex: np.ndarray, ranks: np.ndarray, first: np.ndarray, mid_up: np.ndarray, mid_down: np.ndarray, up: np.ndarray, down: np.ndarray) -> tuple[np.ndarray, ...]:
    """lo, hi (vertices), w_up, w_down (INF: null), mid_up, mid_down (ranks, -1: null) of a front's own ranks."""
    i, j = np.nonzero((first < ABSENT) & (np.arange(len(ranks)) > np.arange(len(first))[:, None]))
    return vertex[ranks[i]], vertex[ranks[j]], up[i, j], down[i, j], mid_up[i, j], mid_down[i, j]


def _edge_batch(vertex: np.ndarray, held: list[tuple[np.ndarray, ...]]) -> pa.RecordBatch:
    lo, hi, up, down, mid_up, mid_down = (np.concatenate(c).astype(np.int64) for c in zip(*held, strict=True))
    arrays = [pa.array(lo), pa.array(hi), pa.array(up, mask=up >= INF), pa.array(down, mask=down >= INF), *(pa.array(vertex[x].astype(np.int64), mask=x < 0) for x in (mid_up, mid_down))]
    return pa.RecordBatch.from_arrays(arrays, names=["lo", "hi", "w_up", "w_down", "mid_up", "mid_down"])


def _work(order: Order, key: int, tier: int, got: Received, what: str) -> Iterator[pa.RecordBatch]:
    """what: "rest" for the separator above, "true" distances for those below, "edges", or "kept" edges."""
    lo, hi, up, down = got.sorted_arcs()
    # blocks that wait for the separator above them: level, prefix, block, and the number or (negative) key of their own
    stack = [(src.bit_length() - 1, src - (1 << src.bit_length() - 1), b, -src) for src, b in got.blocks(1).items()]
    separators, kept, held, size = order.separators(key, tier), [], [], 0

    def give(part: tuple[np.ndarray, ...] | None) -> Iterator[pa.RecordBatch]:
        nonlocal size
        if part is not None:
            held.append(part)
            size += len(part[0])
        if held and (part is None or size > 100_000):
            yield _edge_batch(order.vertex, held)
            held.clear()
            size = 0

    for at, (a, b, level, prefix) in enumerate(separators):
        below, own = [], b - a
        while stack and stack[-1][0] > level and stack[-1][1] >> (stack[-1][0] - level) == prefix:
            below.append(stack.pop())
        s, e = np.searchsorted(lo, (a, b))
        f = front(a, b, (lo[s:e], hi[s:e], up[s:e], down[s:e]), [x[2] for x in below])
        eliminate(f, own)
        if what == "edges":
            yield from give(_edges(order.vertex, f.ranks, f.w[:own], f.m[:own], f.m[:, :own].T, f.w[:own], f.w[:, :own].T))
        elif what != "rest":
            kept.append((panels(f, own), [(x[3], x[2].ranks) for x in below]))
        if len(f.ranks) > own:
            stack.append((level, prefix, Block(f.ranks[own:], f.w[own:, own:].copy(), f.m[own:, own:].copy()), at))
    if what == "rest" and stack and key > 1:
        yield from _send(key >> 1, key, 1, stack[-1][2])
    distances = {at: x for at in (len(separators) - 1,) for x in got.blocks(3).values()}
    for at in range(len(kept) - 1, -1, -1):
        (ranks, up, down, mid_up, mid_down), below = kept[at]
        own = len(up)
        d, keep_up, keep_down = witness(ranks, up, down, distances.pop(at, None))
        for who, others in below:
            x = np.searchsorted(ranks, others)
            block = Block(others, d[x[:, None], x], None)
            if who >= 0:
                distances[who] = block
            elif what == "true":
                yield from _send(-who, -who, 3, block)
        if what == "kept":
            yield from give(_edges(order.vertex, ranks, up, mid_up, mid_down, np.where(keep_up, d[:own], INF), np.where(keep_down, d[:, :own].T, INF)))
        kept[at] = None
    yield from give(None)


def _by_key(rows: DataFrame, order, tier: int, what: str, tasks: int) -> DataFrame:
    """The work of each key, in a task that holds no other key at the time."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, got = None, Received()
        for batch in batches:
            keys = batch.column(0).to_numpy()
            cuts = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)]
            for s, e in zip(cuts, cuts[1:], strict=False):
                if s == e:
                    continue
                if now is not None and keys[s] != now:
                    yield from _work(order.value, now, tier, got, what)
                    got = Received()
                now = int(keys[s])
                got.add(batch.slice(s, e - s))
        if now is not None:
            yield from _work(order.value, now, tier, got, what)

    dealt = rows.repartition(tasks, "key").sortWithinPartitions("key")
    return dealt.mapInArrow(run, SCHEMA if what in ("rest", "true") else EDGES)


def order_of(vertices: DataFrame, edges: DataFrame, leaf: int = 4) -> Order:
    """The order by nested dissection, found in one task.  vertices: vid (0..n-1), px, py; edges: u, v."""
    rows = vertices.select("vid", "px", "py").union(edges.select("u", "v", F.lit(None).cast("long")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        spots, arcs = [], []
        for batch in batches:
            is_arc = batch.column(2).is_null()
            spots.append(np.stack([c.to_numpy(zero_copy_only=False) for c in batch.filter(pc.invert(is_arc)).columns]))
            own = batch.filter(is_arc)
            arcs.append(np.stack([own.column(c).to_numpy() for c in (0, 1)]))
        vid, x, y = np.concatenate(spots, axis=1) if spots else np.empty((3, 0), np.int64)
        u, v = np.concatenate(arcs, axis=1) if arcs else np.empty((2, 0), np.int64)
        n, spots, arcs = len(vid), None, None
        if len(u) and (min(u.min(), v.min()) < 0 or max(u.max(), v.max()) >= n):
            raise ValueError("an arc names an unknown vertex")
        at = np.argsort(vid)
        if (vid[at] != np.arange(n)).any():
            raise ValueError("vertex ids must be 0..n-1")
        pairs = np.unique(np.minimum(u, v) << 32 | np.maximum(u, v))
        u, v = (pairs >> 32).astype(np.int32), (pairs & 0xFFFFFFFF).astype(np.int32)
        pairs = None
        place, level = kn.dissect(n, u, v, x[at], y[at], leaf)
        for s in range(0, n, 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(s, min(n, s + 100_000))), pa.array(place[s : s + 100_000]), pa.array(level[s : s + 100_000].astype(np.int8))], names=["vid", "place", "level"])

    got = rows.repartition(1).mapInArrow(run, "vid long, place long, level byte").toArrow()
    vid, place, level = (got[c].to_numpy() for c in ("vid", "place", "level"))
    at = np.argsort(vid)
    place, level = place[at], level[at]
    rank = kn.ranks_of(place, level).astype(np.int32)
    vertex = np.empty(len(rank), np.int32)
    vertex[rank] = np.arange(len(rank), dtype=np.int32)
    return Order(rank, vertex, level[vertex], place[vertex])


def search_graph(vertices: DataFrame, edges: DataFrame, weight: str, tier: int = 5, prune: bool = False) -> DataFrame:
    """lo, hi (vids), w_up, w_down, mid_up, mid_down of the customised search graph; null where infinite or a road.

    tier: subtrees at this separator depth are worked off in a task each; 0: all in a row, in one task.  prune: without
    superfluous shortcuts, with true distances.
    """
    spark = edges.sparkSession
    arcs = settled(edges.select("u", "v", F.col(weight).cast("long").alias("w")))
    if (count := arcs.count()) > LIMIT:
        raise ValueError(f"{count} arcs; use the frontier engine above {LIMIT}")
    order = spark.sparkContext.broadcast(order_of(vertices, arcs))

    def mark(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        o = order.value
        for batch in batches:
            u, v, w = (c.to_numpy() for c in batch.columns)
            if len(w) and w.min() < 0:
                raise ValueError("weights must not be negative")
            a, b = o.rank[u], o.rank[v]
            a, b, w = a[a != b], b[a != b], w[a != b]
            lo = np.minimum(a, b)
            at = np.minimum(o.level[lo].astype(np.int64), tier)
            key = (np.int64(1) << at) + (o.place[lo] >> (62 - at))
            yield _batch(key=key, kind=np.zeros(len(lo), np.int8), i=lo, j=np.maximum(a, b), up=np.where(a < b, w, INF), down=np.where(a < b, INF, w))

    own = arcs.mapInArrow(mark, SCHEMA)
    of = lambda level: own.filter((F.col("key") >= 1 << level) & (F.col("key") < 2 << level))
    rows, left, true = own, {}, {}
    for level in range(tier, 0, -1):
        some = of(level).union(left[level]) if level in left else of(level)
        left[level - 1] = settled(_by_key(some, order, tier, "rest", 4 << level))
        rows = rows.union(left[level - 1])
    for level in range(tier if prune else 0):
        some = of(level).union(left[level])
        some = some.union(true[level]) if level in true else some
        true[level + 1] = settled(_by_key(some, order, tier, "true", 4 << level))
        rows = rows.union(true[level + 1])
    return _by_key(rows, order, tier, "kept" if prune else "edges", 4 << tier if tier else 1)
