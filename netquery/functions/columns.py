"""Column functions and registered functions of the network queries."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf


def finite(c: Column) -> Column:
    """Infinity as NULL."""
    return F.when(c != float("inf"), c)


def strip_tags(html: Column) -> Column:
    """Text of an HTML page: scripts, styles and tags go, white space is folded."""
    bare = F.regexp_replace(html, r"(?s)<(script|style)[^>]*>.*?</(script|style)>", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(bare, r"<[^>]*>", " "), r"\s+", " "))


def title_of(html: Column) -> Column:
    return F.regexp_extract(html, r"(?s)<title>(.*?)</title>", 1)


@pandas_udf(T.DoubleType())
def pandas_haversine(lat: pd.Series, lon: pd.Series, lat2: pd.Series, lon2: pd.Series) -> pd.Series:
    a, b, c, d = (np.radians(x.to_numpy(float)) for x in (lat, lon, lat2, lon2))
    h = np.sin((c - a) / 2) ** 2 + np.cos(a) * np.cos(c) * np.sin((d - b) / 2) ** 2
    return pd.Series(2 * 6371.0088 * np.arcsin(np.sqrt(np.minimum(h, 1.0))))


@arrow_udf(T.LongType())
def arrow_manhattan(x: pa.Array, y: pa.Array, x2: pa.Array, y2: pa.Array) -> pa.Array:
    a, b, c, d = (np.asarray(v) for v in (x, y, x2, y2))
    return pa.array(np.abs(a - c) + np.abs(b - d))


@pandas_udf(T.DoubleType())
def weighted_median(value: pd.Series, weight: pd.Series) -> float:
    """The least value at which half of the weight is reached."""
    order = np.argsort(value.to_numpy(), kind="stable")
    total = np.cumsum(weight.to_numpy(float)[order])
    return float(value.to_numpy(float)[order][np.searchsorted(total, total[-1] / 2)])


@pandas_udf(T.LongType())
def ordered_fold(place: pd.Series, value: pd.Series) -> int:
    """A fold whose steps do not commute: a running remainder, in order of place."""
    out = 0
    for x in value.to_numpy(np.int64)[np.argsort(place.to_numpy(), kind="stable")].tolist():
        out = (out * 31 + x) % 1_000_003
    return out


def ancestor_chain(parents: DataFrame):
    """A table function: (anc, step) of a vertex and its ancestors; parents: vid, parent (null at roots), of a network
    that fits its limit."""
    table = parents.sparkSession.sparkContext.broadcast({r["vid"]: r["parent"] for r in parents.select("vid", "parent").toLocalIterator()})

    @udtf(returnType="anc: bigint, step: int")
    class AncestorChain:
        def eval(self, vid: int) -> Iterator[tuple[int, int]]:
            step = 0
            while vid is not None:
                yield vid, step
                vid, step = table.value.get(vid), step + 1

    return AncestorChain


def unpack_path(edges: DataFrame):
    """A table function: (seq, u, v) of the road arcs that a search edge from one vertex to another stands for.

    edges: lo, hi, mid_up, mid_down of the search graph, of a network that fits its limit.
    """
    middle = {}
    for r in edges.select("lo", "hi", "mid_up", "mid_down").toLocalIterator():
        middle[r["lo"], r["hi"]], middle[r["hi"], r["lo"]] = r["mid_up"], r["mid_down"]
    table = edges.sparkSession.sparkContext.broadcast(middle)

    @udtf(returnType="seq: int, u: bigint, v: bigint")
    class UnpackPath:
        def eval(self, u: int, v: int) -> Iterator[tuple[int, int, int]]:
            todo, seq = [(u, v)], 0
            while todo:
                a, b = todo.pop()
                mid = table.value.get((a, b))
                if mid is None:
                    yield seq, a, b
                    seq += 1
                else:
                    todo += [(mid, b), (a, mid)]

    return UnpackPath


@udtf(returnType=T.StructType().add("cx", T.LongType()).add("cy", T.LongType()))
class CellsOfCircle:
    """The grid cells that a circle can touch."""

    def eval(self, px: int, py: int, radius: int, size: int) -> Iterator[tuple[int, int]]:
        for cx in range((px - radius) // size, (px + radius) // size + 1):
            for cy in range((py - radius) // size, (py + radius) // size + 1):
                dx = max(cx * size - px, px - cx * size - size + 1, 0)
                dy = max(cy * size - py, py - cy * size - size + 1, 0)
                if dx * dx + dy * dy <= radius * radius:
                    yield cx, cy


def register_all(spark: SparkSession, **views: DataFrame) -> None:
    """The SQL surface: functions under their names, and the given views."""
    spark.udf.register("pandas_haversine", pandas_haversine)
    spark.udf.register("weighted_median", weighted_median)
    spark.udtf.register("cells_of_circle", CellsOfCircle)
    for name, df in views.items():
        df.createOrReplaceTempView(name)
