"""Centroid clustering of points.

One round is one job: every point meets all centroids inside its own row (the centroids are a broadcast array), and
only one partial sum per centroid is shuffled.  A round assigns under the old and the new centroids together, so the
number of moved points comes with the sums and nothing is kept between rounds but the centroids, on the driver.
Points: ``oid, px, py``; centroids: ``cid, cx, cy``.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import NamedTuple

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from netquery.sources.shared import settled

EARTH_KM = 6371.0088
#: more centroids than this are refused, as all of them travel with every task
MOST_CENTROIDS = 100_000


class Centroid(NamedTuple):
    cid: int
    cx: float
    cy: float


def squared(x: Column, y: Column, cx: Column, cy: Column) -> Column:
    return (x - cx) * (x - cx) + (y - cy) * (y - cy)


def haversine(lat: Column, lon: Column, lat2: Column, lon2: Column) -> Column:
    """Kilometres on the sphere; degrees."""
    a = F.pow(F.sin(F.radians(lat2 - lat) / 2), 2) + F.cos(F.radians(lat)) * F.cos(F.radians(lat2)) * F.pow(F.sin(F.radians(lon2 - lon) / 2), 2)
    return 2 * EARTH_KM * F.asin(F.sqrt(F.least(a, F.lit(1.0))))


METRICS = {"planar": squared, "haversine": lambda x, y, cx, cy: haversine(y, x, cy, cx)}


def seed_centroids(points: DataFrame, n: int, how: str = "first", seed: int = 1) -> list[Centroid]:
    """n seeds among the points: the first by id, every kth by id, random, or farthest-first."""
    if n > MOST_CENTROIDS:
        raise ValueError(f"at most {MOST_CENTROIDS} centroids")
    if how == "first":
        rows = points.orderBy("oid").limit(n)
    elif how == "every":
        total = points.count()
        step = max(1, total // n)
        rows = every_kth(points, step).orderBy("oid").limit(n)
    elif how == "random":
        rows = points.orderBy(F.xxhash64("oid", F.lit(seed)), "oid").limit(n)
    elif how == "farthest":
        found = [points.orderBy("oid").first()]
        while len(found) < n:
            far = F.least(*(squared(F.col("px"), F.col("py"), F.lit(c["px"]), F.lit(c["py"])) for c in found), F.lit(2**62))
            best = points.agg(F.min(F.struct((-far).alias("d"), "oid", "px", "py")).alias("x")).first()["x"]
            if best is None or best["d"] == 0:
                break
            found.append(best)
        return [Centroid(i, float(r["px"]), float(r["py"])) for i, r in enumerate(found)]
    else:
        raise ValueError(f"unknown seeding {how}")
    return [Centroid(i, float(r["px"]), float(r["py"])) for i, r in enumerate(rows.select("px", "py", "oid").collect())]


def every_kth(points: DataFrame, step: int) -> DataFrame:
    """The points of rank 0, step, 2*step ... by id, ranked slice by slice from the slices' counts."""
    spark = points.sparkSession
    # written, as a second run may draw other borders or merge other slices
    cut = settled(points.repartitionByRange("oid").withColumn("slice", F.spark_partition_id()))
    counts = sorted((r["slice"], r["count"]) for r in cut.groupBy("slice").count().collect())
    starts, at = [], 0
    for s, c in counts:
        starts.append((s, at))
        at += c
    before = spark.createDataFrame(starts, "slice int, before long")
    rank = F.row_number().over(Window.partitionBy("slice").orderBy("oid")) - 1 + F.col("before")
    return cut.join(F.broadcast(before), "slice").withColumn("rank", rank).filter(F.col("rank") % step == 0)


def _array(centroids: list[Centroid]) -> Column:
    return F.array(*(F.struct(F.lit(c.cid).alias("cid"), F.lit(c.cx).alias("cx"), F.lit(c.cy).alias("cy")) for c in centroids))


def nearest(centroids: list[Centroid], tie: str = "lowest", metric: str = "planar", x: str = "px", y: str = "py") -> Column:
    """struct(d2, t, cid) of the nearest centroid; ties to the lowest or the last cid."""
    f = METRICS[metric]
    return F.array_min(
        F.transform(_array(centroids), lambda c: F.struct(f(F.col(x), F.col(y), c["cx"], c["cy"]).alias("d2"), (c["cid"] if tie == "lowest" else -c["cid"]).alias("t"), c["cid"].alias("cid")))
    )


def pair_distance(points: DataFrame, centroids: list[Centroid], metric: str = "planar") -> DataFrame:
    """oid, cid, d2 for every point and centroid."""
    f = METRICS[metric]
    return points.select("oid", "px", "py", F.explode(_array(centroids)).alias("c")).select("oid", F.col("c.cid").alias("cid"), f(F.col("px"), F.col("py"), F.col("c.cx"), F.col("c.cy")).alias("d2"))


def assign(points: DataFrame, centroids: list[Centroid], tie: str = "lowest", metric: str = "planar") -> DataFrame:
    """points with cid and d2."""
    return points.withColumn("_n", nearest(centroids, tie, metric)).select(*points.columns, F.col("_n.cid").alias("cid"), F.col("_n.d2").alias("d2"))


def assign_overlap(points: DataFrame, centroids: list[Centroid], eps: float) -> DataFrame:
    """oid, cid, d2: each centroid within (1 + eps) times the distance of the nearest."""
    each = F.transform(_array(centroids), lambda c: F.struct(squared(F.col("px"), F.col("py"), c["cx"], c["cy"]).alias("d2"), c["cid"].alias("cid")))
    bound = F.lit((1 + eps) * (1 + eps))
    return points.withColumn("_e", each).withColumn("_m", F.array_min("_e")["d2"]).select("oid", F.explode(F.filter("_e", lambda e: e["d2"] <= bound * F.col("_m"))).alias("e")).select("oid", "e.cid", "e.d2")


@dataclass
class Clustering:
    centroids: list[Centroid]
    history: list[dict] = field(default_factory=list)

    def assignment(self, points: DataFrame, tie: str = "lowest", metric: str = "planar") -> DataFrame:
        return assign(points, self.centroids, tie, metric)


def _medoids(points: DataFrame, centroids: list[Centroid], tie: str, exact: bool) -> dict[int, tuple[float, float]]:
    """A member for each cluster: of least summed distance (exact), or nearest to the cluster's mean."""
    own = assign(points, centroids, tie)
    if exact:  # quadratic in a cluster's size: for small clusters
        a, b = own.alias("a"), own.alias("b")
        cost = a.join(b, F.col("a.cid") == F.col("b.cid")).groupBy(F.col("a.cid").alias("cid"), F.col("a.oid").alias("oid"), F.col("a.px").alias("px"), F.col("a.py").alias("py"))
        rows = cost.agg(F.sum(F.sqrt(squared(F.col("a.px"), F.col("a.py"), F.col("b.px"), F.col("b.py")).cast("double"))).alias("s"))
        best = rows.groupBy("cid").agg(F.min(F.struct(F.round("s", 9).alias("s"), "oid", "px", "py")).alias("x"))
    else:
        means = own.groupBy("cid").agg((F.sum("px") / F.count("*")).alias("mx"), (F.sum("py") / F.count("*")).alias("my"))
        best = own.join(F.broadcast(means), "cid").groupBy("cid").agg(F.min(F.struct(squared(F.col("px"), F.col("py"), F.col("mx"), F.col("my")).alias("s"), "oid", "px", "py")).alias("x"))
    return {r["cid"]: (float(r["x"]["px"]), float(r["x"]["py"])) for r in best.collect()}


def centroid_cluster(points: DataFrame, n: int, max_iter: int = 20, how: str = "first", update: str = "mean", tie: str = "lowest", metric: str = "planar", seed: int = 1) -> Clustering:
    """Rounds of assignment and update until no point moves, or max_iter; empty clusters keep their centroid."""
    points = points.select("oid", "px", "py")
    model = Clustering(seed_centroids(points, n, how, seed))
    before: list[Centroid] | None = None
    for turn in range(max_iter):
        now = nearest(model.centroids, tie, metric)
        moved = F.lit(1) if before is None else (nearest(before, tie, metric)["cid"] != F.col("x.cid")).cast("int")
        sums = points.withColumn("x", now).groupBy("x.cid").agg(
            F.count("*").alias("n"), F.sum("px").alias("sx"), F.sum("py").alias("sy"), F.sum(F.col("x.d2")).alias("ssq"), F.sum(moved).alias("moved")
        )
        rows = {r["cid"]: r for r in sums.collect()}
        changed = sum(r["moved"] for r in rows.values())
        model.history.append({"iter": turn, "changed": changed, "ssq": sum(r["ssq"] for r in rows.values()), "min_n": min((r["n"] for r in rows.values()), default=0), "max_n": max((r["n"] for r in rows.values()), default=0)})
        if before is not None and not changed:
            break
        if update == "mean":
            spots = {c: (r["sx"] / r["n"], r["sy"] / r["n"]) for c, r in rows.items()}
        else:
            spots = _medoids(points, model.centroids, tie, update == "medoid")
        before = model.centroids
        model.centroids = [Centroid(c.cid, *spots.get(c.cid, (c.cx, c.cy))) for c in model.centroids]
    return model


def stable_cluster(points: DataFrame, n: int, most: int = 1000, **how) -> Clustering:
    """centroid_cluster until no point moves; an error if points still move after most rounds."""
    model = centroid_cluster(points, n, most, **how)
    if len(model.history) < 2 or model.history[-1]["changed"]:
        raise RuntimeError(f"points still move after {most} rounds")
    return model


def reselect(points: DataFrame, n: int, restarts: int, **how) -> Clustering:
    """New seeds for each restart; the clustering of least squared distance stays."""
    return min((centroid_cluster(points, n, how="random", seed=s, **how) for s in range(restarts)), key=lambda m: m.history[-1]["ssq"])


def cluster_stats(assigned: DataFrame, centroids: list[Centroid]) -> DataFrame:
    """cid, n, radius, box of each cluster."""
    return assigned.groupBy("cid").agg(F.count("*").alias("n"), F.sqrt(F.max("d2")).alias("radius"), F.min("px").alias("x0"), F.min("py").alias("y0"), F.max("px").alias("x1"), F.max("py").alias("y1"))


def cluster_vectors(vectors: DataFrame, n: int, rounds: int) -> tuple[DataFrame, list[list[float]]]:
    """The same rounds in many dimensions; sums of components are aggregated by position."""
    vectors = vectors.select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("v"), "label")
    cents = [r["v"] for r in vectors.orderBy("vec_id").limit(n).select("v").collect()]

    def place(cs: list[list[float]]) -> Column:
        arr = F.array(*(F.struct(F.array(*map(F.lit, c)).alias("c"), F.lit(i).alias("cid")) for i, c in enumerate(cs)))
        return F.array_min(F.transform(arr, lambda c: F.struct(F.aggregate(F.zip_with(F.col("v"), c["c"], lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, x: s + x).alias("d2"), c["cid"].alias("cid"))))

    for _ in range(rounds):
        own = vectors.withColumn("x", place(cents)).select(F.col("x.cid").alias("cid"), F.posexplode("v").alias("i", "e"))
        rows = own.groupBy("cid", "i").agg(F.avg("e").alias("m")).collect()
        for r in rows:
            cents[r["cid"]][r["i"]] = r["m"]
    return vectors.withColumn("x", place(cents)).select("vec_id", "label", F.col("x.cid").alias("cid"), F.col("x.d2").alias("d2")), cents
