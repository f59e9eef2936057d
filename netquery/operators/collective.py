"""Collective keyword queries: groups of objects that together cover a query's words, near it and near each other.

Objects: ``oid, px, py, kw`` (one row per word); queries: ``qid, px, py, pos, kw`` (one row per word, pos from 0).
Type 1 cost is the sum of distances to the query; type 2 is ``a`` times the largest distance to the query plus
``1 - a`` times the largest distance between members.  Queries with a word that no object has give no answer row.

Joins are on words; what leaves them is reduced at once to the nearest object per (query, word) or (query, mask).
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations
from typing import NamedTuple

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netquery.operators.locate import _ranked, keyed_lists, keyed_nearest
from netquery.operators.network import RoadNetwork, nn_expansion, p2p
from netquery.sources.shared import settled


def inverted(objects: DataFrame) -> DataFrame:
    """kw, oid, px, py, one row each."""
    return objects.select("kw", "oid", "px", "py").distinct()


def _d2(a: str, b: str) -> Column:
    dx, dy = F.col(f"{a}.px") - F.col(f"{b}.px"), F.col(f"{a}.py") - F.col(f"{b}.py")
    return dx * dx + dy * dy


def candidates(queries: DataFrame, objects: DataFrame) -> DataFrame:
    """qid, oid, px, py, mask, d2: each object with at least one word of the query, and the words it covers."""
    met = queries.alias("q").join(inverted(objects).alias("o"), F.col("q.kw") == F.col("o.kw"))
    return met.select("q.qid", "o.oid", F.col("o.px").alias("px"), F.col("o.py").alias("py"), _d2("q", "o").alias("d2"), F.expr("shiftleft(1L, q.pos)").alias("bit")).groupBy("qid", "oid").agg(
        F.first("px").alias("px"), F.first("py").alias("py"), F.bit_or("bit").alias("mask"), F.first("d2").alias("d2")
    )


def width(queries: DataFrame) -> DataFrame:
    """qid, full: the mask of all words."""
    return queries.groupBy("qid").agg(F.bit_or(F.expr("shiftleft(1L, pos)")).alias("full"))


def single_object(queries: DataFrame, objects: DataFrame, k: int = 1) -> DataFrame:
    """qid, rank, oid, d2: the nearest objects that cover all words alone."""
    return _ranked(candidates(queries, objects).join(width(queries), "qid").filter("mask = full").select("qid", "oid", "d2"), k)


def infeasible(queries: DataFrame, objects: DataFrame) -> DataFrame:
    """qid, kw of words that no object has."""
    return queries.select("qid", "kw").join(inverted(objects).select("kw").distinct(), "kw", "left_anti")


def by_place(objects: DataFrame) -> DataFrame:
    """Objects without those that share place and words with one of a lesser id: they cost the same, and lose ties."""
    whole = objects.groupBy("oid", "px", "py").agg(F.sort_array(F.collect_set("kw")).alias("own"))
    return whole.groupBy("px", "py", "own").agg(F.min("oid").alias("oid")).select("oid", "px", "py", "own")


def nearest_of_words(queries: DataFrame, objects: DataFrame) -> DataFrame:
    """qid, kw, oid, px, py, d2 of the nearest object with each word, where there is one."""
    held = objects.groupBy("kw", "px", "py").agg(F.min("oid").alias("oid")).select("*", F.col("px").alias("x"), F.col("py").alias("y"))
    met = keyed_nearest(queries, held, 1, ("kw",), ("x", "y"))
    first = F.row_number().over(Window.partitionBy("qid", "kw").orderBy("d2", "oid"))
    return met.withColumn("r", first).filter("r = 1").select("qid", "kw", "oid", F.col("x").alias("px"), F.col("y").alias("py"), "d2")


def nearest_per_word(queries: DataFrame, objects: DataFrame, best: DataFrame | None = None) -> DataFrame:
    """nearest_of_words without queries that miss a word.  best: that of these queries or of wider ones, if known."""
    best = nearest_of_words(queries, objects) if best is None else best.join(queries.select("qid", "kw"), ["qid", "kw"], "left_semi")
    return best.join(infeasible(queries, objects).select("qid").distinct(), "qid", "left_anti")


def cost_sum(groups: DataFrame) -> DataFrame:
    """qid, size, cost of type 1; groups: qid, oid, d2."""
    return groups.select("qid", "oid", "d2").distinct().groupBy("qid").agg(F.count("*").alias("size"), F.sum(F.sqrt(F.col("d2").cast("double"))).alias("cost"))


def cost_span(groups: DataFrame, a: float = 0.5) -> DataFrame:
    """qid, size, cost of type 2; groups: qid, oid, px, py, d2, each group small."""
    members = groups.select("qid", "oid", "px", "py", "d2").distinct().groupBy("qid").agg(F.collect_list(F.struct("px", "py", "d2")).alias("m"))
    spread = F.array_max(F.transform("m", lambda x: F.array_max(F.transform("m", lambda y: (x["px"] - y["px"]) * (x["px"] - y["px"]) + (x["py"] - y["py"]) * (x["py"] - y["py"])))))
    far = F.array_max(F.transform("m", lambda x: x["d2"]))
    root = lambda c: F.sqrt(c.cast("double"))
    return members.select("qid", F.size("m").cast("long").alias("size"), (F.lit(a) * root(far) + F.lit(1 - a) * root(spread)).alias("cost"))


def nearest_union(queries: DataFrame, objects: DataFrame, a: float = 0.5, near: DataFrame | None = None) -> DataFrame:
    """Type 2 within a factor 3 (a = 1/2): the nearest object of each word.  near: nearest_per_word, if known."""
    return cost_span(nearest_per_word(queries, objects) if near is None else near, a)


def _reach(a: float, cost: Column) -> Column:
    """A d2 that is not below that of any object whose distance, weighed by a, is at most the cost."""
    return F.pow((cost + 1e-9) / a, 2) * (1 + 1e-9) if a > 0 else F.lit(float("inf"))


def in_reach(queries: DataFrame, objects: DataFrame, a: float = 0.5, near: DataFrame | None = None) -> DataFrame:
    """qid, px, py, c0, m: the nearest union's cost c0, and by word (bit, far, oids, xs, ys) the objects in its reach.

    far: whether this is the word whose nearest object is the farthest.  A group whose members are D from the query and s
    from each other at most costs less than c0 only where D + s is below c0 / min(a, 1 - a), so the reach holds all its
    members and all that are nearer to one of them.  near: nearest_per_word, if known.
    """
    near = settled(nearest_per_word(queries, objects)) if near is None else near
    base = cost_span(near, a).select("qid", F.col("cost").alias("c0"))
    far = near.groupBy("qid").agg(F.max(F.struct("d2", "kw")).alias("x")).select("qid", F.col("x.kw").alias("far"))
    asked = queries.join(base.join(far, "qid"), "qid").select("qid", "px", "py", "kw", "c0", F.expr("shiftleft(1L, pos)").alias("bit"), (F.col("kw") == F.col("far")).alias("far"))
    held = by_place(objects.join(queries.select("kw").distinct(), "kw", "left_semi")).withColumn("kw", F.explode("own"))
    lists = keyed_lists(asked.withColumn("reach", _reach(min(a, 1 - a) if 0 < a < 1 else a, F.col("c0"))), held, "reach", ("kw",), ("c0", "bit", "far"))
    return lists.groupBy("qid").agg(F.first("px").alias("px"), F.first("py").alias("py"), F.first("c0").alias("c0"), F.collect_list(F.struct("bit", "far", "oids", "xs", "ys")).alias("m"))


class Lists(NamedTuple):
    """Rows of a batch of queries, sorted by (query, bit, oid), each an object that has a word."""

    c0: np.ndarray  # by query
    q: np.ndarray
    bit: np.ndarray
    far: np.ndarray
    oid: np.ndarray
    xy: np.ndarray
    d2: np.ndarray

    @classmethod
    def of(cls, b: pa.RecordBatch) -> Lists:
        at, m = b.column("m"), b.column("m").flatten()
        of = np.repeat(np.arange(len(at)), np.diff(at.offsets.to_numpy()))
        n = np.diff(m.field("oids").offsets.to_numpy())
        q, bit, far = (np.repeat(x, n) for x in (of, m.field("bit").to_numpy(), m.field("far").to_numpy(zero_copy_only=False)))
        oid, x, y = (m.field(c).flatten().to_numpy() for c in ("oids", "xs", "ys"))
        order = np.lexsort((oid, bit, q))
        q, xy = q[order], np.stack((x, y), axis=1).astype(float)[order]
        spot = np.stack([b.column(c).to_numpy().astype(float) for c in ("px", "py")], axis=1)
        return cls(b.column("c0").to_numpy(), q, bit[order], far[order], oid[order], xy, ((xy - spot[q]) ** 2).sum(axis=1))


#: pairs of rows in memory at a time
PAIRS = 1_000_000


def _starts(*keys: np.ndarray) -> np.ndarray:
    """Where one of the keys changes."""
    return np.flatnonzero(np.concatenate((np.ones(min(1, len(keys[0])), bool), np.any([k[1:] != k[:-1] for k in keys], axis=0))))


def _runs(begin: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Which run, and the numbers begin..begin+count-1 of each run in a row."""
    who = np.repeat(np.arange(len(count)), count)
    return who, np.arange(len(who)) + np.repeat(begin - np.cumsum(count) + count, count)


def anchor_costs(rows: Lists, a: float) -> np.ndarray:
    """By query, the least cost of an anchor's group and of the nearest union."""
    best = rows.c0.copy()
    begin, end = (np.searchsorted(rows.q, np.arange(len(best)), side) for side in ("left", "right"))
    anchors = np.flatnonzero(rows.far & (a * np.sqrt(rows.d2) <= best[rows.q] + 1e-9))
    total, i = np.cumsum((end - begin)[rows.q[anchors]]), 0
    while i < len(anchors):
        j = max(i + 1, int(np.searchsorted(total, (total[i - 1] if i else 0) + PAIRS, "right")))
        some = anchors[i:j]
        of = rows.q[some]
        who, at = _runs(begin[of], (end - begin)[of])
        d2 = ((rows.xy[at] - rows.xy[some[who]]) ** 2).sum(axis=1)
        cut = _starts(who, rows.bit[at])
        size = np.diff(np.append(cut, len(at)))
        least = d2 == np.repeat(np.minimum.reduceat(d2, cut), size)
        pick = np.minimum.reduceat(np.where(least, np.arange(len(at)), len(at)), cut)  # of equal ones the least id
        who, at = who[pick], at[pick]
        first = _starts(who)
        words = np.diff(np.append(first, len(who)))
        member = np.concatenate((some[:, None], np.repeat(some[:, None], words.max(), axis=1)), axis=1)
        member[who, np.arange(len(who)) - np.repeat(first, words) + 1] = at
        span2 = np.zeros(len(some))
        for x, y in combinations(range(member.shape[1]), 2):
            np.maximum(span2, ((rows.xy[member[:, x]] - rows.xy[member[:, y]]) ** 2).sum(axis=1), out=span2)
        cost = a * np.sqrt(rows.d2[member].max(axis=1)) + (1 - a) * np.sqrt(span2)
        np.minimum.at(best, of, cost)
        i = j
    return best


def least_spans(rows: Lists, a: float) -> tuple[np.ndarray, list[list[int]]]:
    """By query, the least type 2 cost and a group that has it, by branch and bound below the anchors' cost.

    Words are covered from the one of fewest objects on, for many groups at once; a query's own best bounds the rest.
    """
    bound = anchor_costs(rows, a) + 1e-9
    n = len(bound)
    cut = _starts(rows.q, rows.bit)
    reach = np.zeros(n)  # a group reaches at least the nearest object of each word
    if len(cut):
        np.maximum.at(reach, rows.q[cut], np.minimum.reduceat(rows.d2, cut))
    row = np.flatnonzero(a * np.sqrt(rows.d2) <= bound[rows.q])
    q, bit, oid, xy, d2 = rows.q[row], rows.bit[row], rows.oid[row], rows.xy[row], rows.d2[row]
    order = np.lexsort((oid, q))
    cut = _starts(q[order], oid[order])
    mask = np.zeros(len(row), np.int64)
    if len(cut):
        mask[order] = np.repeat(np.bitwise_or.reduceat(bit[order], cut), np.diff(np.append(cut, len(row))))
    cut = _starts(q, bit)
    size = np.diff(np.append(cut, len(row)))
    rare = np.lexsort((size, q[cut]))  # words of a query, rarest first
    word, size, begin, of = bit[cut][rare], size[rare], cut[rare], q[cut][rare]
    first = np.searchsorted(of, np.arange(n + 1))
    best, group = bound.copy(), np.full((n, max(1, int(np.diff(first).max(initial=1)))), -1, np.int64)
    none = np.full((n, group.shape[1]), -1, np.int64)
    stack = [(0, np.arange(n), np.zeros(n, np.int64), reach, np.zeros(n), none)]
    while stack:
        t, who, have, far2, span2, member = stack.pop()
        live = a * np.sqrt(far2) + (1 - a) * np.sqrt(span2) < best[who]
        at = first[who] + t
        done = live & (at >= first[who + 1])
        if done.any():
            i = np.flatnonzero(done)
            cost = a * np.sqrt(far2[i]) + (1 - a) * np.sqrt(span2[i])
            i = i[np.lexsort((cost, who[i]))]
            i = i[_starts(who[i])]
            best[who[i]], group[who[i]] = a * np.sqrt(far2[i]) + (1 - a) * np.sqrt(span2[i]), member[i]
        i = np.flatnonzero(live & ~done)
        if not len(i):
            continue
        free = (have[i] & word[at[i]]) == 0
        count = np.where(free, size[at[i]], 1)
        total = np.cumsum(count)
        fit = max(1, int(np.searchsorted(total, PAIRS, "right")))
        if fit < len(i):
            rest = i[fit:]
            stack.append((t, who[rest], have[rest], far2[rest], span2[rest], member[rest]))
            i, free, count = i[:fit], free[:fit], count[:fit]
        for skip in (True, False):
            own = i[free != skip]
            if not len(own):
                continue
            if skip:
                stack.append((t + 1, who[own], have[own], far2[own], span2[own], member[own]))
                continue
            k, new = _runs(begin[at[own]], size[at[own]])
            k = own[k]
            span = span2[k]
            for c in range(t):
                held = member[k, c] >= 0
                apart = ((xy[new] - xy[member[k, c]]) ** 2).sum(axis=1)
                span = np.where(held, np.maximum(span, apart), span)
            reached = np.maximum(far2[k], d2[new])
            cost = a * np.sqrt(reached) + (1 - a) * np.sqrt(span)
            fine = np.flatnonzero(cost < best[who[k]])
            fine = fine[np.argsort(cost[fine], kind="stable")]
            grown = member[k[fine]]
            grown[:, t] = new[fine]
            stack.append((t + 1, who[k[fine]], have[k[fine]] | mask[new[fine]], reached[fine], span[fine], grown))
    return best, [sorted({int(oid[x]) for x in g if x >= 0}) for g in group]


def anchor_union(queries: DataFrame, objects: DataFrame, a: float = 0.5, lists: DataFrame | None = None) -> DataFrame:
    """Type 2 within a factor 2 (a = 1/2): for each object with the farthest word, its nearest object per other word.

    An anchor that is farther from the query than the nearest union costs cannot lower that cost, so it is left out.
    lists: in_reach, if known.
    """

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("qid").cast(pa.int64()), pa.array(anchor_costs(Lists.of(b), a))], names=["qid", "cost"])

    return (in_reach(queries, objects, a) if lists is None else lists).mapInArrow(each, "qid long, cost double")


def network_nearest_per_word(net: RoadNetwork, queries: DataFrame, objects: DataFrame) -> DataFrame:
    """qid, kw, oid, d: the nearest object with each word by the network; queries with a word out of reach are left out.

    queries: qid, vid, kw; objects: oid, vid, kw.
    """
    asked = queries.select(F.struct("qid", "kw").alias("qid"), "vid", "kw")
    near = nn_expansion(net, asked, objects.select("oid", "vid", "kw"), 1, by=("kw",))
    found = near.select(F.col("qid.qid").alias("qid"), F.col("qid.kw").alias("kw"), "oid", F.col("dnet").alias("d"))
    lost = queries.select("qid", "kw").distinct().join(found.select("qid", "kw"), ["qid", "kw"], "left_anti").select("qid").distinct()
    return found.join(lost, "qid", "left_anti")


def network_cost_sum(near: DataFrame) -> DataFrame:
    """qid, size, cost of type 1 by network distances."""
    return near.select("qid", "oid", "d").distinct().groupBy("qid").agg(F.count("*").alias("size"), F.sum("d").alias("cost"))


def network_cost_span(net: RoadNetwork, near: DataFrame, objects: DataFrame, a: float = 0.5) -> DataFrame:
    """qid, cost of type 2 by network distances; groups are as small as their queries."""
    members = settled(near.select("qid", "oid", "d").distinct().join(objects.select("oid", "vid").distinct(), "oid"))
    both = members.select("qid", F.col("vid").alias("o")).join(members.select("qid", F.col("vid").alias("d")), "qid").distinct()
    apart = both.join(p2p(net, both.select("o", "d").distinct(), 8), ["o", "d"]).groupBy("qid").agg(F.max("dist").alias("span"))
    return members.groupBy("qid").agg(F.max("d").alias("reach")).join(apart, "qid").select("qid", (F.lit(a) * F.col("reach") + F.lit(1 - a) * F.col("span")).alias("cost"))


def by_mask(queries: DataFrame, objects: DataFrame, sets: DataFrame | None = None) -> DataFrame:
    """qid, mask, d2, oid: for all sets of the query's words the nearest object that has them, with all its words.

    That is the nearest object of each mask, but those that an object of more words beats by (d2, oid).  Such a one is in
    no least cover and is never taken by the greedy rule.  sets: nearest_of_sets of these queries or of wider ones that
    begin with their words, if known; a word that comes again at a later place there counts by its first one.
    """
    if sets is None:
        sets = nearest_of_sets(queries, objects)
    else:
        sets = sets.join(width(queries), "qid").filter(F.col("low").bitwiseAND(F.bitwise_not("full")) == 0).withColumn("mask", F.col("mask").bitwiseAND(F.col("full")))
    return sets.groupBy("qid", "oid").agg(F.bit_or("mask").alias("mask"), F.first("d2").alias("d2")).select("qid", "mask", "d2", "oid")


def nearest_of_sets(queries: DataFrame, objects: DataFrame) -> DataFrame:
    """qid, mask, low, d2, oid: for each set of the query's words the nearest object that has them, where there is one.

    mask: all places of the words; low: the first place of each.  Objects meet sets of words, never single queries.
    """
    words = queries.groupBy("qid", "kw").agg(F.bit_or(F.expr("shiftleft(1L, pos)")).alias("bit"), F.first("px").alias("px"), F.first("py").alias("py"))
    held = objects.join(words.select("kw").distinct(), "kw", "left_semi")
    kept = settled(by_place(held).withColumn("kind", F.to_json("own")))
    held = kept.select("oid", F.explode("own").alias("kw"))
    common = settled(held.groupBy("kw").agg(F.count("*").alias("n")))  # a word that no object has is in no set
    words = words.join(common, "kw").groupBy("qid").agg(F.first("px").alias("px"), F.first("py").alias("py"), F.sort_array(F.collect_list(F.struct("kw", "bit", "n"))).alias("w"))
    sets = words.withColumn("s", F.explode(F.expr("sequence(1L, shiftleft(1L, size(w)) - 1)"))).withColumn("w", F.expr("filter(w, (x, i) -> (shiftright(s, i) & 1) = 1)"))
    sets = sets.select("qid", "px", "py", F.expr("aggregate(w, 0L, (m, x) -> m | x.bit)").alias("mask"), F.expr("aggregate(w, 0L, (m, x) -> m | (x.bit & -x.bit))").alias("low"), F.expr("transform(w, x -> x.kw)").alias("set"), F.expr("array_min(transform(w, x -> struct(x.n, x.kw))).kw").alias("kw"))
    sets = settled(sets.withColumn("key", F.to_json("set")))
    kinds = kept.select("kind", "own").distinct().withColumn("kw", F.explode("own"))
    # a set is looked for where its rarest word is
    has = kinds.join(sets.select("key", "set", "kw").distinct(), "kw").filter(F.size(F.array_except("set", "own")) == 0).select("kind", "key")
    members = settled(kept.select("oid", "px", "py", "kind").join(settled(has), "kind").select("oid", "px", "py", "key"))
    asked = sets.select("qid", "px", "py", "mask", "low", "key").join(members.select("key").distinct(), "key", "left_semi")
    best = keyed_nearest(asked, members, 1, ("key",), own=("mask", "low")).groupBy("qid", "mask", "low").agg(F.min(F.struct("d2", "oid")).alias("x"))
    return best.select("qid", "mask", "low", "x.d2", "x.oid")


def _per_query(queries: DataFrame, objects: DataFrame, solve, schema: str, masks: DataFrame | None = None) -> DataFrame:
    rows = (by_mask(queries, objects) if masks is None else masks).groupBy("qid").agg(F.collect_list(F.struct("mask", "d2", "oid")).alias("m")).join(width(queries), "qid")

    def each(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = [(q, *r) for q, full, m in zip(b["qid"], b["full"], b["m"], strict=True) if (r := solve(int(full), sorted((x["mask"], float(x["d2"]) ** 0.5, x["oid"]) for x in m)))]
            yield pd.DataFrame(out, columns=["qid", "cost", "members"])

    return rows.mapInPandas(each, schema)


def best_sum(full: int, rows: list[tuple[int, float, int]]) -> tuple[float, list[int]] | None:
    """Least type 1 cost over covers, by dynamic programming over covered words; rows: (mask, distance, id)."""
    best: dict[int, tuple[float, tuple[int, ...]]] = {0: (0.0, ())}
    for have in range(full + 1):
        if have not in best:
            continue
        cost, members = best[have]
        for mask, d, oid in rows:
            now = have | mask
            if now != have and (now not in best or (cost + d, (*members, oid)) < best[now]):
                best[now] = (cost + d, (*members, oid))
    return (best[full][0], sorted(best[full][1])) if full in best else None


def greedy_cover(full: int, rows: list[tuple[int, float, int]]) -> tuple[float, list[int]] | None:
    """Again and again the object of least distance per newly covered word."""
    have, cost, members = 0, 0.0, []
    while have != full:
        gains = [(d / (mask & ~have).bit_count(), oid, mask, d) for mask, d, oid in rows if mask & ~have]
        if not gains:
            return None
        _, oid, mask, d = min(gains)
        have, cost, members = have | mask, cost + d, [*members, oid]
    return cost, sorted(members)


SCHEMA = "qid long, cost double, members array<long>"


def exact_sum(queries: DataFrame, objects: DataFrame, masks: DataFrame | None = None) -> DataFrame:
    """qid, cost, members of least type 1 cost: only the nearest object of each mask can be in it.  masks: by_mask, if known."""
    return _per_query(queries, objects, best_sum, SCHEMA, masks)


def greedy_sum(queries: DataFrame, objects: DataFrame, masks: DataFrame | None = None) -> DataFrame:
    """Type 1 within the harmonic number of the word count."""
    return _per_query(queries, objects, greedy_cover, SCHEMA, masks)


def exact_span(queries: DataFrame, objects: DataFrame, a: float = 0.5, lists: DataFrame | None = None) -> DataFrame:
    """qid, cost, members of least type 2 cost: enumeration of the objects within the anchor bound.  lists: in_reach, if known."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cost, members = least_spans(Lists.of(b), a)
            yield pa.RecordBatch.from_arrays([b.column("qid").cast(pa.int64()), pa.array(cost), pa.array(members, pa.list_(pa.int64()))], names=["qid", "cost", "members"])

    return (in_reach(queries, objects, a) if lists is None else lists).mapInArrow(each, SCHEMA)


def bruteforce_group(words: list[str], objects: list[tuple[int, float, float, set]], at: tuple[float, float], kind: str, a: float = 0.5) -> float | None:
    """Least cost over all groups of at most len(words) objects: for small cases."""
    dist = lambda p, q: ((p[0] - q[0]) ** 2 + (p[1] - q[1]) ** 2) ** 0.5
    use, costs = [o for o in objects if o[3] & set(words)], []
    for n in range(1, len(words) + 1):
        for group in combinations(use, n):
            if set(words) <= set().union(*(o[3] for o in group)):
                ds = [dist((o[1], o[2]), at) for o in group]
                span = max((dist(p[1:3], q[1:3]) for p, q in combinations(group, 2)), default=0.0)
                costs.append(sum(ds) if kind == "sum" else a * max(ds) + (1 - a) * span)
    return min(costs, default=None)
