"""Queries on generalised path costs."""

from __future__ import annotations

from pyspark.sql import functions as F

from netquery.operators import costs
from netquery.plans.registry import query
from netquery.sources import fixtures
from netquery.sources.fixtures import fill, frame

#: walks of up to five edges to the right from each vertex
fixtures.SQL["path_edge"] = """
    SELECT r.vid AS path_id, i AS seq, e.* FROM {road_vertex} r CROSS JOIN (VALUES (0), (1), (2), (3), (4)) AS s(i)
    JOIN {road_edge} e ON e.u = r.vid + i AND e.v = r.vid + i + 1"""

VECTOR = "sum(len) AS len, sum(tm) AS tm, sum(toll) AS toll, min(height_dm) AS height_dm, min(weight_t) AS weight_t, max(slope) AS slope, max(minspeed) AS minspeed, bit_and(access) AS access"
VECTOR = VECTOR.replace("sum(len)", "CAST(sum(len) AS BIGINT)").replace("sum(tm)", "CAST(sum(tm) AS BIGINT)").replace("sum(toll)", "CAST(sum(toll) AS BIGINT)")
PATHS = f"SELECT path_id, {VECTOR} FROM {{path_edge}} e GROUP BY path_id"
COST = "CASE WHEN height <= height_dm AND weight <= weight_t AND slope <= climb AND minspeed <= vmax AND (access & need) = need THEN w_len * len + w_tm * tm + w_toll * toll END"
CAR = dict(w_len=1, w_tm=1, w_toll=2, height=38, weight=15, climb=11, vmax=90, need=1)
CAR_SQL = "SELECT " + ", ".join(f"{v} AS {k}" for k, v in CAR.items())


@query("c01_linear", fill(f"SELECT path_id, CAST(sum(len + 2 * toll) AS BIGINT) AS cost FROM {{path_edge}} e GROUP BY path_id"))
def c01(spark, sf):
    vectors = costs.path_vectors(frame(spark, sf, "path_edge"), costs.CostAlgebra({"len": "sum", "toll": "sum"}))
    return vectors.select("path_id", costs.linear({"len": 1, "toll": 2})(F.col).cast("long").alias("cost"))


@query("c02_algebra", fill(PATHS))
def c02(spark, sf):
    return costs.path_vectors(frame(spark, sf, "path_edge"))


def _blocked(f):
    return lambda spark, sf: costs.path_vectors(frame(spark, sf, "path_edge")).select("path_id", f(F.col).isNull().alias("blocked"))


query("c03_upper_limits", fill(f"SELECT path_id, NOT (40 <= height_dm AND 12 <= weight_t AND slope <= 12) AS blocked FROM ({PATHS}) p"))(
    _blocked(costs.total(costs.limit_min("height_dm", 40), costs.limit_min("weight_t", 12), costs.limit_max("slope", 12)))
)
query("c04_lower_limit", fill(f"SELECT path_id, minspeed > 55 AS blocked FROM ({PATHS}) p"))(_blocked(costs.limit_max("minspeed", 55)))
query("c05_access_bits", fill(f"SELECT path_id, (access & 9) <> 9 AS blocked FROM ({PATHS}) p"))(_blocked(costs.require_bits("access", 9)))


@query("c06_path_cost", fill(f"SELECT p.*, CAST({COST} AS BIGINT) AS cost FROM ({PATHS}) p, ({CAR_SQL}) v"))
def c06(spark, sf):
    return costs.path_cost(frame(spark, sf, "path_edge"), costs.vehicle(**CAR)).withColumn("cost", F.col("cost").cast("long"))


@query("c07_ordered_fold", fill(PATHS))
def c07(spark, sf):
    return costs.path_vectors(frame(spark, sf, "path_edge"), commutative=False)


@query("c08_laws", "SELECT unnest(['associativity', 'homomorphism', 'non_negative']) AS law, 0::BIGINT AS violations")
def c08(spark, sf):
    """Over all edges and all runs of two and three."""
    return costs.check_laws(frame(spark, sf, "road_edge"), costs.vehicle(**CAR))


@query("c09_scalarise", fill(f"SELECT pid, u, v, CAST(wt AS BIGINT) AS wt FROM (SELECT pid, u, v, {COST} AS wt FROM {{road_edge}} e, {{profile}} p) x WHERE wt IS NOT NULL"))
def c09(spark, sf):
    edges = frame(spark, sf, "road_edge").crossJoin(F.broadcast(frame(spark, sf, "profile")))  # five profiles
    return costs.scalarise(edges, costs.by_profile(), ("pid",))


@query("c11_broken_function", fill("""SELECT 'associativity' AS law, CAST(0 AS BIGINT) AS violations UNION ALL SELECT 'non_negative', 0 UNION ALL
SELECT 'homomorphism', count(*) FROM {road_edge} a JOIN {road_edge} b ON a.v = b.u WHERE (a.len + b.len) * least(a.height_dm, b.height_dm) <> a.len * a.height_dm + b.len * b.height_dm"""))
def c11(spark, sf):
    """Length times height breaks the law and is named so."""
    return costs.check_laws(frame(spark, sf, "road_edge"), lambda c: c("len") * c("height_dm"))


@query("c12_additive_only", fill(f"""SELECT pid, count(*) AS paths, CAST(count(*) FILTER (cost IS NULL) AS BIGINT) AS wrongly_allowed
FROM (SELECT pid, {COST} AS cost FROM ({PATHS}) e, {{profile}} p) x GROUP BY pid"""))
def c12(spark, sf):
    """Paths that a cost of sums alone lets through though a limit blocks them."""
    vectors = costs.path_vectors(frame(spark, sf, "path_edge")).crossJoin(F.broadcast(frame(spark, sf, "profile")))
    cost = costs.by_profile()(F.col)
    return vectors.groupBy("pid").agg(F.count("*").alias("paths"), F.count(F.when(cost.isNull(), 1)).alias("wrongly_allowed"))
