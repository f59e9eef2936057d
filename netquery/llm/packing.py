"""Packing by length buckets of least padding, then batches of a token budget.

Lengths (words, at least ``floor``) are counted in one global histogram, one row for each different length: k different
lengths need at least k*k/2 words, so it is small whatever the longest text, and nothing is rounded.  Dynamic
programming over the histogram finds the bucket boundaries with the least total padding: cost(i, j), all of bins i..j padded to j, satisfies the quadrangle
inequality, so each layer is filled by divide and conquer.  A batch takes ``budget // boundary`` rows of one bucket, at
least one.  Rows are numbered inside buckets from counts of (bucket, slice), a bounded table, so no bucket is ever in
one task.

Defined cases: a null or empty text has length ``floor``; a text longer than the budget is a batch of its own; null ids
and repeated rows are packed each; an empty table gives an empty result; other columns pass through ``pack``.
"""

from __future__ import annotations

from itertools import accumulate

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netquery.llm.common import BLANKS, settled


def word_count(text: Column) -> Column:
    bare = F.btrim(F.coalesce(text.cast("string"), F.lit("")), F.lit(BLANKS))
    return F.when(bare == "", 0).otherwise(F.size(F.split(bare, r"[\x20\x09-\x0D]+"))).cast("long")


def best_boundaries(lengths: np.ndarray, counts: np.ndarray, buckets: int) -> list[int]:
    """The last bin (as length) of each bucket, with the least sum of count * (boundary - length)."""
    u = len(lengths)
    buckets = min(buckets, u)
    if not u:
        return []
    rows, tokens = np.concatenate(([0], np.cumsum(counts))), np.concatenate(([0], np.cumsum(counts * lengths)))
    best = lengths * rows[1:] - tokens[1:]  # one bucket over bins 0..j
    back = []
    for _ in range(1, buckets):
        now, cut = np.full(u, np.iinfo(np.int64).max), np.zeros(u, np.int64)
        todo = [(0, u - 1, 0, u - 1)]
        while todo:
            lo, hi, a, b = todo.pop()
            if lo > hi:
                continue
            j = (lo + hi) // 2
            i = np.arange(a, min(j, b) + 1)  # the new bucket begins at bin i
            before = np.where(i > 0, best[np.maximum(i - 1, 0)], 0)
            cost = before + lengths[j] * (rows[j + 1] - rows[i]) - (tokens[j + 1] - tokens[i])
            k = int(np.argmin(cost))
            now[j], cut[j] = cost[k], i[k]
            todo += [(lo, j - 1, a, i[k]), (j + 1, hi, i[k], b)]
        back.append(cut)
        best = now
    ends, j = [], u - 1
    for cut in reversed(back):
        ends.append(int(lengths[j]))
        j = int(cut[j]) - 1
        if j < 0:
            break
    else:
        ends.append(int(lengths[j]))
    return sorted(ends)


def pack(docs: DataFrame, buckets: int = 16, budget: int = 32_768, floor: int = 1, slices: int = 1024) -> DataFrame:
    """docs without text, and length (new columns replace columns of their names), bucket, boundary, batch, slot, padding: one row per document."""
    spark = docs.sparkSession
    own = ("length", "bucket", "boundary", "batch", "slot", "padding")
    names = [c for c in docs.columns if c not in ("text", *own)]
    others = F.struct(*(F.col(f"`{c}`") for c in names)).alias("_doc")
    rows = docs.select(others, F.greatest(word_count(F.col("text")), F.lit(floor)).alias("length"), F.crc32(F.coalesce(F.col("text").cast("string"), F.lit("")).cast("binary")).alias("_mark"))
    rows = settled(rows.withColumn("_row", F.monotonically_increasing_id()))
    histogram = sorted((r["length"], r["count"]) for r in rows.groupBy("length").count().collect())
    lengths, counts = (np.array([x[i] for x in histogram], np.int64) for i in (0, 1))
    ends = best_boundaries(lengths, counts, buckets)
    # a row's bucket is the number of boundaries below its length
    bucket = sum((F.when(F.col("length") > e, 1).otherwise(0) for e in ends[:-1]), F.lit(0)).cast("int")
    edge = F.element_at(F.array(*(F.lit(e) for e in ends or [1])), bucket + 1).cast("long")
    placed = rows.withColumn("bucket", bucket).withColumn("boundary", edge).withColumn("_slice", F.pmod(F.xxhash64("_row"), F.lit(slices)).cast("int"))
    sizes = sorted((r["bucket"], r["_slice"], r["n"]) for r in placed.groupBy("bucket", "_slice").agg(F.count("*").alias("n")).collect())
    starts, at = [], {}
    for b, s, n in sizes:
        starts.append((b, s, at.get(b, 0)))
        at[b] = at.get(b, 0) + n
    first_batch = dict(zip(range(len(ends)), accumulate((-(-at.get(b, 0) // max(1, budget // e)) for b, e in enumerate(ends)), initial=0), strict=False))
    before = spark.createDataFrame([(b, s, n, first_batch[b]) for b, s, n in starts], "bucket int, _slice int, _before long, _batch long")
    nth = F.row_number().over(Window.partitionBy("bucket", "_slice").orderBy("_mark", "_row")) - 1
    numbered = placed.withColumn("_nth", nth).join(F.broadcast(before), ["bucket", "_slice"]).withColumn("_place", F.col("_before") + F.col("_nth"))
    room = F.greatest(F.lit(1), F.floor(F.lit(budget) / F.col("boundary")))
    return numbered.select(
        "_doc.*", "length", "bucket", "boundary",
        (F.col("_batch") + F.floor(F.col("_place") / room)).cast("long").alias("batch"),
        (F.col("_place") % room).cast("int").alias("slot"),
        (F.col("boundary") - F.col("length")).alias("padding"),
    )


def padding_share(packed: DataFrame) -> DataFrame:
    """Rows, batches and the share of padding over all tokens, by bucket and in all."""
    return packed.rollup("bucket").agg(F.count("*").alias("rows"), F.countDistinct("batch").alias("batches"), (F.sum("padding") / F.sum("boundary")).alias("padding_share"))
