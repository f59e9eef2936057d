"""Shards of near-equal bytes by sampled splitters.

Every row gets a 62-bit key: the text's crc32 above a hash of the row, so that equal texts stand side by side and yet
a large group of copies can be cut.  A size-weighted sample of keys gives quantile boundaries; rows are counted by
range; ranges that hold over twice their share are sampled again, more densely, and subdivided.  The bytes and rows
before each range (one small row per range) turn a running sum inside a range into a place on the whole line, which
is cut into ``n_shards`` equal lengths: shard sizes differ from the mean by less than the largest document.

What reaches the driver is bounded by parameters: the sample and one row per range.

Defined cases: a null text has no bytes and the crc32 of nothing (0); null ids are placed like any other; repeated
rows are placed each; texts larger than a shard's share leave other shards short; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

from bisect import bisect_right
from itertools import accumulate

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netquery.llm.common import settled

LAW = "bytes"


def keyed_sizes(docs: DataFrame) -> DataFrame:
    """doc_id, size, text_crc32, key: narrow rows, one for each document."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    row = F.xxhash64(F.col("doc_id"), F.monotonically_increasing_id()).bitwiseAND(F.lit(2**31 - 1))
    crc = F.crc32(text.cast("binary"))
    return docs.select(
        F.col("doc_id"),
        (F.octet_length(text).cast("long") + 8).alias("size"),
        crc.alias("text_crc32"),
        (F.shiftleft(crc, 31) + row).alias("key"),
    )


def _drawn(rows: DataFrame, chance, seed: int) -> list[int]:
    """Sorted keys of rows drawn with the given chance; the draw depends on the key only."""
    dice = F.pmod(F.xxhash64("key", F.lit(seed)), F.lit(2**40)) / F.lit(float(2**40))
    return sorted(r["key"] for r in rows.filter(dice < chance).select("key").toLocalIterator())


def quantile_cuts(sample: list[int], pieces: int) -> list[int]:
    """At most pieces - 1 different boundaries at equal steps of a sorted sample."""
    return sorted({sample[len(sample) * i // pieces] for i in range(1, pieces)}) if sample else []


def range_of(cuts: list[int]):
    """A column function: the number of boundaries at or below a key."""
    edges = np.array(cuts, np.int64)

    @F.pandas_udf("int")
    def place(key: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(edges, key.to_numpy(), side="right").astype(np.int32))

    return place


def _counted(rows: DataFrame, cuts: list[int]) -> list[tuple[int, int, int, int, int]]:
    found = rows.groupBy(range_of(cuts)("key").alias("r")).agg(F.sum("size").alias("b"), F.count("*").alias("n"), F.min("key").alias("lo"), F.max("key").alias("hi")).collect()
    return sorted((x["r"], x["b"], x["n"], x["lo"], x["hi"]) for x in found)


def splitters(rows: DataFrame, total: int, ranges: int, per_range: int = 32, rounds: int = 4, seed: int = 17) -> tuple[list[int], list]:
    """Boundaries under which no range of more than one key holds over twice its share, and the ranges' counts."""
    share = max(1, total // ranges)
    cuts = quantile_cuts(_drawn(rows, F.col("size") * F.lit(ranges * per_range / total), seed), ranges)
    counts = _counted(rows, cuts)
    for turn in range(1, rounds):
        over = [(lo, hi, b) for _, b, _, lo, hi in counts if b > 2 * share and lo < hi]
        if not over:
            break
        # twice as dense in each turn, in overfull ranges only
        inside = F.lit(False)
        los, his = [x[0] for x in over], [x[1] for x in over]
        place = range_of(los)
        inside = F.col("key") <= F.element_at(F.array(*(F.lit(h) for h in his)), F.greatest(place("key"), F.lit(1)))
        drawn = _drawn(rows.filter(inside & (place("key") > 0)), F.col("size") * F.lit(per_range * 2.0**turn / share), seed + turn)
        fresh = set(cuts)
        for lo, hi, b in over:
            own = drawn[bisect_right(drawn, lo) : bisect_right(drawn, hi)]
            fresh |= set(quantile_cuts(own, -(-b // share))) | ({hi} if not own else set())
        if fresh == set(cuts):
            break
        cuts = sorted(fresh)
        counts = _counted(rows, cuts)
    return cuts, counts


def shard_documents(docs: DataFrame, n_shards: int = 24, ranges_per_shard: int = 8, rows_per_range: int = 1_000_000) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot, grown_shard: one row per document."""
    spark = docs.sparkSession
    rows = settled(keyed_sizes(docs))
    total, n = rows.agg(F.coalesce(F.sum("size"), F.lit(0)), F.count("*")).first()
    ranges = max(n_shards * ranges_per_shard, -(-n // rows_per_range))
    cuts, counts = splitters(rows, max(1, total), ranges)
    before_b = accumulate((c[1] for c in counts), initial=0)
    before_n = accumulate((c[2] for c in counts), initial=0)
    starts = spark.createDataFrame([(c[0], b, k) for c, b, k in zip(counts, before_b, before_n, strict=False)], "r int, before_b long, before_n long")
    line = Window.partitionBy("r").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    placed = (
        rows.withColumn("r", range_of(cuts)("key"))
        .withColumn("upto", F.sum("size").over(line))
        .withColumn("nth", F.count(F.lit(1)).over(line))
        .join(F.broadcast(starts), "r")
        .withColumn("middle", 2 * (F.col("before_b") + F.col("upto")) - F.col("size"))
        .select(
            "doc_id", "size", "text_crc32",
            F.expr(f"cast(least({n_shards - 1}, (middle * {n_shards}) div {2 * max(1, total)}) as int)").alias("shard"),
            (F.col("before_n") + F.col("nth") - 1).alias("place"),
        )
    )
    placed = settled(placed)
    firsts = placed.groupBy("shard").agg(F.min("place").alias("first"))  # n_shards rows
    return placed.join(F.broadcast(firsts), "shard").select(
        "doc_id", "size", "text_crc32", F.lit(LAW).alias("law"), "shard", (F.col("place") - F.col("first")).alias("slot"), F.lit(None).cast("int").alias("grown_shard")
    )


def write_shards(docs: DataFrame, placed: DataFrame, path: str) -> None:
    """The documents as one folder per shard; placed: from shard_documents over unique ids."""
    docs.join(placed.select("doc_id", "shard"), "doc_id").write.partitionBy("shard").parquet(path)
