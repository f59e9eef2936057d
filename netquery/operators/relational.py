"""Joins and aggregates that the network queries need and Spark has no single operator for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def band_join(left: DataFrame, right: DataFrame, x: str, y: str, width: int) -> DataFrame:
    """Rows of left and right with abs(x - y) <= width: equal bands of that width, then the exact test."""
    cut = left.withColumn("_b", F.explode(F.array(*(F.floor(F.col(x) / width) + i for i in (-1, 0, 1)))))
    return cut.join(right.withColumn("_b", F.floor(F.col(y) / width)), "_b").filter(F.abs(F.col(x) - F.col(y)) <= width).drop("_b")


def asof_join(left: DataFrame, right: DataFrame, on: str, by: list[str], value: str, direction: str = "backward", tolerance: int | None = None) -> DataFrame:
    """left with the value of the last (or next) row of right by key, at equal times included.

    One union and one sorted window instead of a join; ``on`` is a long.  tolerance: the greatest distance in on.
    """
    back = direction == "backward"
    rows = left.select(*left.columns, F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(None).cast("long").alias("_t"), F.lit(1).alias("_side"))
    other = right.select(*(F.col(c) if c in (on, *by) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns), F.col(value).alias("_v"), F.col(on).cast("long").alias("_t"), F.lit(0).alias("_side"))
    order = [F.col(on).asc(), F.col("_side").asc()] if back else [F.col(on).desc(), F.col("_side").asc()]
    upto = Window.partitionBy(*by).orderBy(*order, F.col("_v").asc() if back else F.col("_v").desc()).rowsBetween(Window.unboundedPreceding, 0)
    found = rows.unionByName(other).withColumn("_at", F.last("_t", ignorenulls=True).over(upto)).withColumn("_got", F.last("_v", ignorenulls=True).over(upto))
    near = F.lit(True) if tolerance is None else F.abs(F.col(on) - F.col("_at")) <= tolerance
    return found.filter("_side = 1").select(*left.columns, F.when(near, F.col("_got")).alias(value))


def interval_join(left: DataFrame, right: DataFrame, a: str, b: str, before: int, after: int, by: list[str]) -> DataFrame:
    """Pairs with a - before <= b <= a + after and equal keys: time buckets, then the exact test."""
    size = max(1, before + after)
    cut = left.withColumn("_b", F.explode(F.sequence(F.floor((F.col(a) - before) / size), F.floor((F.col(a) + after) / size))))
    met = cut.join(right.withColumn("_b", F.floor(F.col(b) / size)), ["_b", *by])
    return met.filter((F.col(b) >= F.col(a) - before) & (F.col(b) <= F.col(a) + after)).drop("_b")


def top_per_group(df: DataFrame, by: list[str], order: list[Column], k: int) -> DataFrame:
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).filter(F.col("rank") <= k)


def salted_join(big: DataFrame, small: DataFrame, on: str, salts: int) -> DataFrame:
    """An inner join whose frequent keys of the big side are spread over so many partitions."""
    left = big.withColumn("_s", F.pmod(F.xxhash64(*big.columns), F.lit(salts)).cast("int"))
    right = small.withColumn("_s", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, [on, "_s"]).drop("_s")


def gaps_islands(df: DataFrame, by: str, at: str, gap: int) -> DataFrame:
    """by, start, end, n of runs whose neighbours are at most gap apart."""
    order = Window.partitionBy(by).orderBy(at)
    fresh = F.coalesce((F.col(at) - F.lag(at).over(order) > gap).cast("int"), F.lit(1))
    return df.withColumn("_f", fresh).withColumn("_g", F.sum("_f").over(order)).groupBy(by, "_g").agg(F.min(at).alias("start"), F.max(at).alias("end"), F.count("*").alias("n")).drop("_g")
