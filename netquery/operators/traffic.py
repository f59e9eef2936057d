"""Traffic assignment by batched shortest paths on a customisable hierarchy.

The topology (order, fill edges, elimination tree, cells) depends on the network alone and is broadcast once; a metric
is customised for each iteration, subtrees in parallel.  Demand is the large side: it is range-partitioned once by
(cell of origin, cell of destination), answered in chunks of contiguous pairs, k pairs at a time, and only per-task
sums of edge flow leave the tasks.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from contextlib import contextmanager
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netquery.operators import kernels as kn
from netquery.operators.network import RoadNetwork


class PhaseTimer:
    """Wall-clock seconds by phase and iteration."""

    def __init__(self):
        self.rows: list[tuple[str, int, float]] = []

    @contextmanager
    def phase(self, name: str, turn: int = 0):
        began = time.perf_counter()
        yield
        self.rows.append((name, turn, time.perf_counter() - began))

    def total(self, name: str) -> float:
        return sum(s for n, _, s in self.rows if n == name)


class Hierarchy:
    """Topology of a network; ``customise`` gives a metric to search with.

    unit: demand costs are summed in whole units; 10**9 where a weight carries a part below it that breaks ties.
    """

    def __init__(self, net: RoadNetwork, leaf: int = 4, most: int = 40, timer: PhaseTimer | None = None, unit: int = 1):
        self.net, self.spark, self.timer, self.unit = net, net.spark, timer or PhaseTimer(), unit
        if unit > 1 and len(net.w) and net.w[net.w > 0].min(initial=unit) < unit:
            raise ValueError(f"weights below the unit {unit} would cost nothing")
        with self.timer.phase("preprocessing"):
            rank, depth = kn.nested_dissection(net.n, net.u, net.v, net.x, net.y, leaf)
            self.topology = kn.complete(net.n, net.u, net.v, rank, depth)
            self.cell = kn.partition_tree(self.topology.parent, most)

    @cached_property
    def sent(self):
        return self.spark.sparkContext.broadcast(self.topology)

    # --- tables -----------------------------------------------------------------------------------------------------
    def tree(self) -> DataFrame:
        """vid, rank, parent (a vid, null at roots), level, depth, cell."""
        t = self.topology
        parent = [None if p < 0 else int(t.vertex[p]) for p in t.parent[t.rank]]
        rows = zip(range(t.n), t.rank.tolist(), parent, kn.levels(t.parent)[t.rank].tolist(), t.depth[t.rank].tolist(), self.cell[t.rank].tolist(), strict=True)
        return self.spark.createDataFrame(list(rows), "vid long, rank long, parent long, level long, depth long, cell long")

    def search_spaces(self) -> DataFrame:
        """vid, anc: each vertex with all its ancestors (itself included), by the merged chain."""
        sent = self.sent

        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            t = sent.value
            for b in batches:
                yield pd.DataFrame([(v, int(t.vertex[r])) for v in b["id"] for r in kn.chain(t.parent, int(t.rank[v]))], columns=["vid", "anc"])

        return self.spark.range(self.topology.n).mapInPandas(run, "vid long, anc long")

    # --- metric -----------------------------------------------------------------------------------------------------
    def customise(self, w: np.ndarray | None = None, tier: int | None = 3, turn: int = 0) -> kn.Metric:
        """tier: subtrees at this separator depth and below run in parallel, what is above them after; None: in a row."""
        t, net = self.topology, self.net
        w = net.w if w is None else w
        with self.timer.phase("customisation", turn):
            m = kn.road_weights(t, net.u, net.v, w)
            if tier is None:
                kn.customise(t, m)
                return m
            low = t.depth >= tier
            group = np.arange(t.n)
            for r in range(t.n - 1, -1, -1):
                p = t.parent[r]
                if p >= 0 and low[r] and low[p]:
                    group[r] = group[p]
            sent, weights = self.sent, self.spark.sparkContext.broadcast(m)

            def run(g: pd.DataFrame) -> pd.DataFrame:
                own, topo = np.sort(g["r"].to_numpy()), sent.value
                local, out = kn.Metric(*(x.copy() for x in weights.value)), []
                kn.customise(topo, local, own, lambda e, up, down, v: out.append((e, up, down, np.full(len(e), v))))
                e = np.concatenate([np.arange(topo.ptr[r], topo.ptr[r + 1]) for r in own])
                cols = ("e", "up", "down", "mid_up", "mid_down")
                inside = pd.DataFrame(dict(zip(cols, (e, local.up[e], local.down[e], local.mid_up[e], local.mid_down[e]), strict=True)))
                if out:
                    e, up, down, v = (np.concatenate(x) for x in zip(*out, strict=True))
                    inside = pd.concat((inside, pd.DataFrame(dict(zip(cols, (e, up, down, v, v), strict=True)))))
                return inside

            rows = self.spark.createDataFrame(pd.DataFrame({"r": np.flatnonzero(low), "g": group[low]}))
            done = rows.groupBy("g").applyInPandas(run, "e long, up long, down long, mid_up long, mid_down long")
            best = done.groupBy("e").agg(F.min(F.struct("up", "mid_up")).alias("a"), F.min(F.struct("down", "mid_down")).alias("b")).select("e", "a.*", "b.*").toArrow()
            e = best["e"].to_numpy()
            for own, mid, name in ((m.up, m.mid_up, "up"), (m.down, m.mid_down, "down")):
                got, middle = best[name].to_numpy(), best[f"mid_{name}"].to_numpy()
                less = got < own[e]
                own[e[less]], mid[e[less]] = got[less], middle[less]
            kn.customise(t, m, np.flatnonzero(~low), lambda *x: None)
        return m

    def prune(self, m: kn.Metric, turn: int = 0) -> kn.Metric:
        """The search graph without superfluous shortcuts, with true distances; middles stay those of m."""
        with self.timer.phase("witness", turn):
            up, down, keep_up, keep_down = kn.prune_witness(self.topology, m)
            return m._replace(up=np.where(keep_up, up, kn.INF), down=np.where(keep_down, down, kn.INF))

    def edges(self, m: kn.Metric) -> DataFrame:
        """lo, hi (vids), w_up, w_down, mid_up, mid_down of the search graph; null where infinite or a road."""
        t = self.topology
        tails = np.repeat(np.arange(t.n), np.diff(t.ptr))
        name = lambda x: [None if r < 0 else int(t.vertex[r]) for r in x]
        cost = lambda x: [None if c >= kn.INF else int(c) for c in x]
        rows = list(zip(t.vertex[tails].tolist(), t.vertex[t.up].tolist(), cost(m.up), cost(m.down), name(m.mid_up), name(m.mid_down), strict=True))
        return self.spark.createDataFrame(rows, "lo long, hi long, w_up long, w_down long, mid_up long, mid_down long")


def space_distances(h: Hierarchy, pairs: DataFrame) -> DataFrame:
    """o, d, symdiff, tree_distance of each pair: its search spaces are walked where the pair is, and never shipped.

    A task holds three numbers for each vertex and the spaces of a batch as runs of ranks, of which a space has a few
    for each separator above its vertex.
    """
    sent = h.spark.sparkContext.broadcast((h.topology.parent, kn.levels(h.topology.parent), h.topology.rank))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parent, level, rank = sent.value
        end = kn.space_ends(parent)
        for b in batches:
            o, d = (b.column(c).to_numpy() for c in "od")
            symdiff, far = kn.compare_spaces(parent, end, level, rank[o], rank[d])
            yield pa.RecordBatch.from_arrays([b.column("o"), b.column("d"), pa.array(symdiff, pa.int32()), pa.array(far, pa.int32())], names=["o", "d", "symdiff", "tree_distance"])

    return pairs.select("o", "d").mapInArrow(run, "o long, d long, symdiff int, tree_distance int")


def reorder(h: Hierarchy, od: DataFrame, order: str = "cells") -> DataFrame:
    """od with co, cd: range-partitioned and sorted by cells; "random" and "none" are base lines."""
    cells = h.tree().select("vid", "cell")
    marked = od.join(cells.select(F.col("vid").alias("o"), F.col("cell").alias("co")), "o").join(cells.select(F.col("vid").alias("d"), F.col("cell").alias("cd")), "d")
    if order == "cells":
        return marked.repartitionByRange("co", "cd", "o", "d").sortWithinPartitions("co", "cd", "o", "d")
    if order == "random":
        key = F.xxhash64("o", "d", F.lit(3))
        return marked.repartitionByRange(key).sortWithinPartitions(key)
    return marked


def locality(h: Hierarchy, ordered: DataFrame) -> DataFrame:
    """part, pairs, symdiff: how much consecutive search spaces differ, summed per partition."""
    sent = h.sent

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t, last, pairs, total, part = sent.value, None, 0, 0, 0
        level = kn.levels(t.parent)
        for b in batches:
            for o, d, p in zip(t.rank[b["o"].to_numpy()], t.rank[b["d"].to_numpy()], b["part"], strict=True):
                if last is not None:
                    total += sum(kn.tree_distance(t.parent, level, int(a), int(c)) for a, c in zip(last, (o, d), strict=True))
                last, pairs, part = (o, d), pairs + 1, p
        if pairs:
            yield pd.DataFrame({"part": [part], "pairs": [pairs], "symdiff": [total]})

    return ordered.select("o", "d", F.spark_partition_id().alias("part")).mapInPandas(run, "part int, pairs long, symdiff long")


def _chunks(batches: Iterator[pd.DataFrame], size: int) -> Iterator[pd.DataFrame]:
    for b in batches:
        for i in range(0, len(b), size):
            yield b.iloc[i : i + size]


def _tree_batches(h: Hierarchy, m: kn.Metric, pairs: DataFrame, k: int, chunk: int, schema: str, rows) -> DataFrame:
    sent, metric = h.sent, h.spark.sparkContext.broadcast((m.up, m.down))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t, (up, down) = sent.value, metric.value
        for c in _chunks(batches, chunk):
            for i in range(0, len(c), k):
                o, d = (c[x].to_numpy()[i : i + k] for x in "od")
                yield rows(o, d, kn.batch_tree(t, up, down, t.rank[o], t.rank[d]))

    return pairs.select("o", "d").mapInPandas(run, schema)


def tree_pairs(h: Hierarchy, m: kn.Metric, pairs: DataFrame, k: int = 32, chunk: int = 64) -> DataFrame:
    """o, d, dist by merged climbs of k pairs."""
    return _tree_batches(h, m, pairs, k, chunk, "o long, d long, dist long", lambda o, d, got: pd.DataFrame({"o": o, "d": d, "dist": got.dist})[got.dist < kn.INF])


def tree_counters(h: Hierarchy, m: kn.Metric, pairs: DataFrame, k: int = 32, chunk: int = 64) -> DataFrame:
    """pairs, settled, relaxed of each batch, whether its pairs are reachable or not."""
    return _tree_batches(h, m, pairs, k, chunk, "pairs long, settled long, relaxed long", lambda o, d, got: pd.DataFrame({"pairs": [len(o)], "settled": [got.settled], "relaxed": [got.relaxed]}))


def queue_pairs(h: Hierarchy, m: kn.Metric, pairs: DataFrame, stall: bool = False) -> DataFrame:
    """o, d, dist (null where unreachable), settled, relaxed by two queues on the hierarchy: the base line."""
    sent, metric = h.sent, h.spark.sparkContext.broadcast((m.up, m.down))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t, (up, down) = sent.value, metric.value
        for b in batches:
            rows = []
            for o, d in zip(b["o"], b["d"], strict=True):
                c = kn.Counters()
                dist = kn.hierarchy_query(t, up, down, int(t.rank[o]), int(t.rank[d]), stall, c)
                rows.append((o, d, dist if dist < kn.INF else None, c.settled, c.relaxed))
            yield pd.DataFrame(rows, columns=["o", "d", "dist", "settled", "relaxed"]).astype({"dist": "Int64"})

    return pairs.select("o", "d").mapInPandas(run, "o long, d long, dist long, settled long, relaxed long")


def sweep_one_to_all(h: Hierarchy, m: kn.Metric, sources: DataFrame, targets: DataFrame | None = None, k: int = 32) -> DataFrame:
    """s, v, d by one climb and one sweep over ranks for k sources at once."""
    sent, metric = h.sent, h.spark.sparkContext.broadcast((m.up, m.down))
    wanted = None if targets is None else np.array(sorted(r[0] for r in targets.select("v").distinct().collect()), np.int64)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t, (up, down) = sent.value, metric.value
        at = np.arange(t.n) if wanted is None else wanted
        for b in batches:
            for i in range(0, len(b), k):
                s = b["s"].to_numpy()[i : i + k]
                lab = kn.sweep_all(t, up, down, t.rank[s], None if wanted is None else t.rank[wanted])[t.rank[at]]
                out = pd.DataFrame({"s": np.repeat(s, len(at)), "v": np.tile(at, len(s)), "d": lab.T.ravel()})
                yield out[out["d"] < kn.INF]

    return sources.select("s").distinct().mapInPandas(run, "s long, v long, d long")


def hub_labels(h: Hierarchy, m: kn.Metric, vertices: DataFrame, forward: bool = True) -> DataFrame:
    """vid, hub, d: the labels of a tree query as a table; two of them meet on the hub."""
    sent, w = h.sent, h.spark.sparkContext.broadcast(m.up if forward else m.down)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t = sent.value
        for b in batches:
            for v in b["vid"]:
                union, lab, _, _ = kn._climb(t, w.value, np.array([t.rank[v]]), False)
                at = np.flatnonzero(lab[:, 0] < kn.INF)
                yield pd.DataFrame({"vid": np.full(len(at), v), "hub": t.vertex[np.array(union)[at]], "d": lab[at, 0]})

    return vertices.select("vid").distinct().mapInPandas(run, "vid long, hub long, d long")


def label_pairs(fore: DataFrame, back: DataFrame, pairs: DataFrame) -> DataFrame:
    """o, d, dist from hub labels."""
    a = fore.select(F.col("vid").alias("o"), "hub", F.col("d").alias("x"))
    b = back.select(F.col("vid").alias("d"), "hub", F.col("d").alias("y"))
    return pairs.select("o", "d").distinct().join(a, "o").join(b, ["d", "hub"]).groupBy("o", "d").agg(F.min(F.col("x") + F.col("y")).alias("dist"))


def accumulate_flow(h: Hierarchy, m: kn.Metric, od: DataFrame, k: int = 32, chunk: int = 64) -> DataFrame:
    """e, up_flow, down_flow on search edges: summed in the task first, then over tasks; and e = -1: sum of q * dist."""
    unit, sent, metric = h.unit, h.sent, h.spark.sparkContext.broadcast((m.up, m.down))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        t, (up, down) = sent.value, metric.value
        flow, cost = np.zeros((2, len(t.up)), np.int64), 0
        for c in _chunks(batches, chunk):
            for i in range(0, len(c), k):
                o, d, q = (c[x].to_numpy()[i : i + k] for x in "odq")
                got = kn.batch_tree(t, up, down, t.rank[o], t.rank[d], keep_pred=True)
                for side, name in enumerate(("up", "down")):
                    e, lane = got.fore[name]
                    np.add.at(flow[side], e, q[lane])
                fine = got.dist < kn.INF
                cost += int((q[fine] * (got.dist[fine] // unit)).sum())
        at = np.flatnonzero(flow.any(axis=0))
        yield pd.DataFrame({"e": np.append(at, -1), "up_flow": np.append(flow[0, at], cost), "down_flow": np.append(flow[1, at], 0)})

    part = od.select("o", "d", "q").mapInPandas(run, "e long, up_flow long, down_flow long")
    return part.groupBy("e").agg(F.sum("up_flow").alias("up_flow"), F.sum("down_flow").alias("down_flow"))


def unpack_flow(h: Hierarchy, m: kn.Metric, flow: DataFrame) -> tuple[np.ndarray, np.ndarray, int]:
    """Flows of road edges in both directions by edge number, and the demand's cost; bounded by the network."""
    got = flow.toArrow()
    e, up, down = (got[c].to_numpy() for c in ("e", "up_flow", "down_flow"))
    fu, fd = np.zeros(len(h.topology.up), np.int64), np.zeros(len(h.topology.up), np.int64)
    fu[e[e >= 0]], fd[e[e >= 0]] = up[e >= 0], down[e >= 0]
    return *kn.unpack_flow(h.topology, m, fu, fd), int(up[e < 0].sum())


def all_or_nothing(h: Hierarchy, od: DataFrame, w: np.ndarray | None = None, k: int = 32, chunk: int = 64, turn: int = 0, order: str = "cells") -> tuple[np.ndarray, int]:
    """Flow per arc of the network (in its arc order), and the demand's cost, all on shortest paths."""
    m = h.customise(w, turn=turn)
    with h.timer.phase("queries", turn):
        fu, fd, cost = unpack_flow(h, m, accumulate_flow(h, m, reorder(h, od, order), k, chunk))
    t, net = h.topology, h.net
    a, b = t.rank[net.u], t.rank[net.v]
    e = kn.edge_numbers(t, np.minimum(a, b), np.maximum(a, b))
    return np.where(a < b, fu[e], fd[e]), cost


def flow_frame(h: Hierarchy, flow: np.ndarray) -> DataFrame:
    at = np.flatnonzero(flow)
    return h.spark.createDataFrame(pd.DataFrame({"u": h.net.u[at], "v": h.net.v[at], "flow": flow[at]}), "u long, v long, flow long")


def assign_traffic(h: Hierarchy, od: DataFrame, tm: np.ndarray, cap: np.ndarray, iters: int = 5, eps: float = 0.0, scale: float = 1.0) -> tuple[np.ndarray, list[dict]]:
    """Successive averages: flows per arc, and per iteration the total time and the relative gap."""
    flow, history, last = np.zeros(len(tm)), [], tm
    od = od.groupBy("o", "d").agg(F.sum("q").alias("q")).persist()
    tie = h.net.w % h.unit  # keeps paths unique
    for i in range(iters):
        now = np.ceil(tm * (1 + 0.15 * (scale * flow / cap) ** 4)).astype(np.int64)
        fresh, cost = all_or_nothing(h, od, now * h.unit + tie, turn=i)
        spent = float((flow * now).sum())
        history.append({"iter": i, "changed": int((now != last).sum()), "total_time": spent, "shortest": cost, "gap": (spent - cost) / spent if i else None})
        last = now
        if i and history[-1]["gap"] <= eps:
            break
        flow = flow + (fresh - flow) / (i + 1)
    od.unpersist()
    return flow, history
