"""Exact top-k inner-product search by blocks.

Vectors become integers ``floor(scale * x)``.  Rows are laid out in blocks of similar direction; a block keeps its
forward index (ids and the integer matrix) with the largest and the smallest value of each component.  For a query
the sum over components of the larger of ``q*max`` and ``q*min`` bounds every score in the block; blocks are visited
by falling bound until the bound is below the kth score so far (equal bounds are still visited, for ties by id).

Blocks are dealt to groups of ``blocks_per_group``, which bounds what a task holds; a group's blocks come first, then the
queries stream by, packed like blocks.  Where there are several groups, each query is first answered by one of them,
and its kth score there is the threshold that all groups begin with.  Queries never pass through the driver, and k rows
per query and group are shuffled.

Defined cases: a vector that is null, empty, or holds a null, NaN or infinity takes no part; a null vec_id takes no
part; only vectors of equal length are compared; a query is never compared with rows of its own id; repeated rows are
candidates each (ties by vec_id); fewer than k candidates give fewer rows.  Sums are exact while they fit in 64 bits.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netquery.llm.common import partitions, settled


def whole_vectors(vectors: DataFrame, scale: int) -> DataFrame:
    """vec_id, v array<long>: the rows that take part."""
    x = F.transform(F.col("embedding"), lambda e: e.cast("double"))
    fine = F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf"))))
    return (
        vectors.select(F.col("vec_id").cast("long").alias("vec_id"), x.alias("x"))
        .filter(F.col("vec_id").isNotNull() & F.coalesce(fine, F.lit(False)) & (F.size("x") > 0))
        .select("vec_id", F.transform("x", lambda e: F.floor(e * F.lit(float(scale)))).alias("v"))
    )


def build_blocks(vectors: DataFrame, rows_per_block: int) -> DataFrame:
    """Blocks of one length of vector: width, ids, data (row-major int64), low, high."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), np.int64)
            lists = batch.column(1)
            widths = np.asarray(lists.value_lengths().to_numpy(zero_copy_only=False), np.int64)
            flat, ends = np.asarray(lists.flatten().to_numpy(zero_copy_only=False), np.int64), np.cumsum(widths)
            out = []
            for width in np.unique(widths):
                rows = np.flatnonzero(widths == width)
                matrix = flat[(ends[rows] - width)[:, None] + np.arange(width)]
                own = ids[rows]
                # similar directions side by side: by the signs of the components that vary most
                axes = np.argsort(-matrix.var(axis=0))[:16]
                order = np.lexsort((*(matrix[:, a] > 0 for a in axes[::-1]),))
                for at in range(0, len(order), rows_per_block):
                    pick = order[at : at + rows_per_block]
                    m = np.ascontiguousarray(matrix[pick])
                    out.append((int(width), own[pick].tobytes(), m.tobytes(), m.min(axis=0).tobytes(), m.max(axis=0).tobytes()))
            columns = list(zip(*out, strict=True)) or [()] * 5
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int32()), *(pa.array(c, pa.binary()) for c in columns[1:])], names=["width", "ids", "data", "low", "high"])

    return vectors.mapInArrow(pack, "width int, ids binary, data binary, low binary, high binary")


def _bounded(top: list[tuple[np.ndarray, np.ndarray]], k: int) -> tuple[np.ndarray, np.ndarray]:
    scores, ids = (np.concatenate(x) for x in zip(*top, strict=True))
    best = np.lexsort((ids, -scores))[:k]
    return scores[best], ids[best]


def search_blocks(queries: list[tuple[int, np.ndarray, int | None]], blocks: list[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]], k: int) -> tuple[list[tuple[int, int, int]], int]:
    """(query, candidate, score) of the k best per query among these blocks, and the number of blocks scored.

    queries: id, vector, and a score that k candidates elsewhere reach at least (or None): less is of no use.
    """
    out, scored = [], 0
    lows, highs = (np.array([b[i] for b in blocks]) for i in (2, 3))
    for own, q, least in queries:
        bounds = np.where(q > 0, highs, lows) @ q
        best: tuple[np.ndarray, np.ndarray] | None = None
        for b in np.argsort(-bounds, kind="stable"):
            full = best is not None and len(best[0]) == k
            floor = max(x for x in (least, int(best[0][-1]) if full else None, np.iinfo(np.int64).min) if x is not None)
            if bounds[b] < floor:
                break
            ids, matrix = blocks[b][:2]
            scored += 1
            scores = matrix @ q
            keep = (scores >= floor) & (ids != own)
            if keep.any():
                found = (scores[keep], ids[keep])
                best = _bounded([found] if best is None else [best, found], k)
        if best is not None:
            out += [(own, int(i), int(s)) for s, i in zip(*best, strict=True)]
    return out, scored


def _answers(blocks: DataFrame, asked: DataFrame, k: int, counts: bool = False) -> DataFrame:
    """query_id, vec_id, score (with counts: query blocks, blocks met and scored) from query blocks dealt to groups."""
    columns = ["g", "kind", "width", "ids", "data", "low", "high"]
    rows = blocks.withColumn("kind", F.lit(0)).select(*columns).union(asked.withColumn("kind", F.lit(1)).select(*columns))
    ordered = rows.repartition(partitions(rows.sparkSession), "g").sortWithinPartitions("g", "kind")

    def find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, held = None, {}
        for batch in batches:
            found, seen = [], []
            for g, kind, width, ids, data, low, high in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if g != group:
                    group, held = g, {}
                ids, matrix = np.frombuffer(ids, np.int64), np.frombuffer(data, np.int64).reshape(-1, width)
                if kind == 0:
                    held.setdefault(width, []).append((ids, matrix, np.frombuffer(low, np.int64), np.frombuffer(high, np.int64)))
                elif width in held:
                    least = np.frombuffer(low, np.int64) if low else None  # of a query block: the thresholds
                    own = [(int(i), v, None if least is None or least[at] == NONE else int(least[at])) for at, (i, v) in enumerate(zip(ids, matrix, strict=True))]
                    rows, scored = search_blocks(own, held[width], k)
                    found += rows
                    seen.append((len(own), len(own) * len(held[width]), scored))
            columns = list(zip(*(seen if counts else found), strict=True)) or [()] * 3
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["queries", "met", "scored"] if counts else ["query_id", "vec_id", "score"])

    return ordered.mapInArrow(find, "queries long, met long, scored long" if counts else "query_id long, vec_id long, score long")


def _best(found: DataFrame, k: int) -> DataFrame:
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)


def _with_thresholds(asked: DataFrame, least: DataFrame) -> DataFrame:
    """Query blocks again, now with each query's threshold in the place of a block's low."""

    def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = batch.to_pylist()
            for r in rows:
                told = dict(zip(r["who"] or [], r["least"] or [], strict=True))
                r["low"] = np.array([told.get(int(i), NONE) for i in np.frombuffer(r["ids"], np.int64)], np.int64).tobytes()
            yield pa.RecordBatch.from_pydict({c: pa.array([r[c] for r in rows], t) for c, t in (("block", pa.int64()), ("width", pa.int32()), ("ids", pa.binary()), ("data", pa.binary()), ("low", pa.binary()), ("high", pa.binary()))})

    by_block = least.groupBy("block").agg(F.collect_list("query_id").alias("who"), F.collect_list("least").alias("least"))  # a block's queries
    return asked.join(by_block, "block", "left").select("block", "width", "ids", "data", "low", "high", "who", "least").mapInArrow(join, "block long, width int, ids binary, data binary, low binary, high binary")


#: no threshold
NONE = np.iinfo(np.int64).min


def top_k(vectors: DataFrame, query_of, k: int = 10, scale: int = 1024, rows_per_block: int = 256, blocks_per_group: int = 1024, counts: bool = False) -> DataFrame:
    """query_id, rank, vec_id, score.  query_of: a function of the vec_id column that is true for the queries.

    counts: instead the numbers of queries, of blocks that they met and of blocks that had to be scored.
    """
    whole = settled(whole_vectors(vectors, scale))
    blocks = settled(build_blocks(whole, rows_per_block).withColumn("block", F.monotonically_increasing_id()))
    groups = max(1, -(-blocks.count() // blocks_per_group))
    blocks = blocks.withColumn("g", F.pmod(F.xxhash64("block"), F.lit(groups)).cast("int"))
    some = whole.filter(query_of(F.col("vec_id"))).dropDuplicates(["vec_id", "v"])
    asked = settled(build_blocks(some, rows_per_block).withColumn("block", F.monotonically_increasing_id()))
    everywhere = F.explode(F.sequence(F.lit(0), F.lit(groups - 1))).alias("g")
    blank = asked.withColumn("low", F.lit(None).cast("binary"))
    if groups > 1:
        one = blank.withColumn("g", F.pmod(F.xxhash64("block"), F.lit(groups)).cast("int"))
        first = _best(_answers(blocks, one, k), k).filter(F.col("rank") == k).select("query_id", F.col("score").alias("least"))
        places = asked.select("block", "ids").mapInArrow(_queries_of_blocks, "block long, query_id long")
        blank = settled(_with_thresholds(blank, first.join(places, "query_id")))
    found = _answers(blocks, blank.select("*", everywhere), k, counts)
    if counts:
        return found.agg(F.sum("queries").alias("queries"), F.sum("met").alias("met"), F.sum("scored").alias("scored"))
    return _best(found, k).select("query_id", "rank", "vec_id", "score")


def _queries_of_blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [(block, int(i)) for block, ids in zip(*(c.to_pylist() for c in batch.columns), strict=True) for i in np.frombuffer(ids, np.int64)]
        columns = list(zip(*rows, strict=True)) or [(), ()]
        yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=["block", "query_id"])
