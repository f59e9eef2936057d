"""Generalised path costs: vectors of components under an algebra, and functions that map them to a cost or infinity.

A path's vector combines its edges' vectors with one associative operation per component.  All operations named here
are commutative too, so they run as Spark's own partial aggregates; an ordered fold is there for those that are not.
Infinity is NULL: a path or edge without a finite cost.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_AGGREGATES = {"sum": F.sum, "min": F.min, "max": F.max, "and": F.bit_and}
_PAIRS: dict[str, Callable[[Column, Column], Column]] = {"sum": lambda a, b: a + b, "min": F.least, "max": F.greatest, "and": lambda a, b: a.bitwiseAND(b)}


class CostAlgebra:
    """Component -> operation, one of sum, min, max, and."""

    def __init__(self, operations: dict[str, str]):
        unknown = set(operations.values()) - set(_PAIRS)
        if unknown:
            raise ValueError(f"unknown operations {sorted(unknown)}")
        self.operations = operations

    def aggregates(self) -> list[Column]:
        return [_AGGREGATES[op](c).cast("long").alias(c) for c, op in self.operations.items()]

    def struct(self, prefix: str = "") -> Column:
        return F.struct(*(F.col(prefix + c).cast("long").alias(c) for c in self.operations))

    def pair(self, a: Column, b: Column) -> Column:
        return F.struct(*(_PAIRS[op](a[c], b[c]).alias(c) for c, op in self.operations.items()))


ROAD = CostAlgebra({"len": "sum", "tm": "sum", "toll": "sum", "height_dm": "min", "weight_t": "min", "slope": "max", "minspeed": "max", "access": "and"})

Get = Callable[[str], Column]
CostFunction = Callable[[Get], Column]


def linear(weights: dict[str, Column | int | float]) -> CostFunction:
    """Weighted sum of components."""
    return lambda c: sum((F.lit(w) * c(name) for name, w in weights.items()), F.lit(0))


def limit_min(name: str, value) -> CostFunction:
    """Blocked where the vehicle's value is above the component's minimum; equal passes."""
    return lambda c: F.when(F.lit(value) <= c(name), F.lit(0))


def limit_max(name: str, value) -> CostFunction:
    """Blocked where the component's maximum is above what the vehicle can do (required speed, slope)."""
    return lambda c: F.when(c(name) <= F.lit(value), F.lit(0))


def require_bits(name: str, mask) -> CostFunction:
    """Blocked unless all bits of the mask are set."""
    return lambda c: F.when(c(name).bitwiseAND(F.lit(mask)) == F.lit(mask), F.lit(0))


def total(*parts: CostFunction) -> CostFunction:
    """Sum of parts; NULL (infinite) if one of them is."""
    return lambda c: sum((p(c) for p in parts[1:]), parts[0](c))


def vehicle(w_len, w_tm, w_toll, height, weight, climb, vmax, need) -> CostFunction:
    """A profile's cost function; arguments are numbers or columns."""
    return total(
        linear({"len": w_len, "tm": w_tm, "toll": w_toll}),
        limit_min("height_dm", height), limit_min("weight_t", weight), limit_max("slope", climb), limit_max("minspeed", vmax), require_bits("access", need),
    )


def by_profile() -> CostFunction:
    """The profile's values from columns of a joined ``profile`` row."""
    return vehicle(*(F.col(c) for c in ("w_len", "w_tm", "w_toll", "height", "weight", "climb", "vmax", "need")))


def path_vectors(path_edges: DataFrame, algebra: CostAlgebra = ROAD, commutative: bool = True) -> DataFrame:
    """path_id and the combined components; the ordered fold follows ``seq``."""
    if commutative:
        return path_edges.groupBy("path_id").agg(*algebra.aggregates())
    rows = path_edges.groupBy("path_id").agg(F.array_sort(F.collect_list(F.struct("seq", algebra.struct().alias("c")))).alias("s"))
    fold = F.aggregate(F.slice("s", 2, F.greatest(F.size("s") - 1, F.lit(0))), F.element_at("s", 1)["c"], lambda acc, x: algebra.pair(acc, x["c"]))
    return rows.select("path_id", fold.alias("c")).select("path_id", "c.*")


def path_cost(path_edges: DataFrame, f: CostFunction, algebra: CostAlgebra = ROAD, commutative: bool = True) -> DataFrame:
    """path_id, components, cost."""
    return path_vectors(path_edges, algebra, commutative).withColumn("cost", f(F.col))


def scalarise(edges: DataFrame, f: CostFunction, keep: tuple = ()) -> DataFrame:
    """u, v, wt: f per edge first, blocked edges dropped; the homomorphism makes path sums the same."""
    return edges.select(*keep, "u", "v", f(F.col).cast("long").alias("wt")).filter("wt is not null")


def check_laws(edges: DataFrame, f: CostFunction, algebra: CostAlgebra = ROAD) -> DataFrame:
    """law, violations over all edges, all pairs and all triples of edges that follow one another (u, v and the vector).

    Paths are made of such runs and of no others, so they are what the laws must hold for; their number is that of the
    edges times the square of a vertex's degree.  Edges without u and v, a sample that the caller bounds, all follow one
    another.
    """
    ends = ["u", "v"] if {"u", "v"} <= set(edges.columns) else [F.lit(0).alias("u"), F.lit(0).alias("v")]
    v = edges.select(*ends, algebra.struct().alias("c"))
    of = lambda s: f(lambda name: s[name])
    a, b, c = (v.select(F.col("u").alias(f"u{n}"), F.col("v").alias(f"v{n}"), F.col("c").alias(n)) for n in "abc")
    pair = a.join(b, F.col("va") == F.col("ub"))
    triple = pair.join(c, F.col("vb") == F.col("uc"))
    both = of(algebra.pair(F.col("a"), F.col("b")))
    homomorphism = pair.filter(~both.eqNullSafe(of(F.col("a")) + of(F.col("b")))).agg(F.count("*").alias("violations")).select(F.lit("homomorphism").alias("law"), "violations")
    left, right = algebra.pair(algebra.pair(F.col("a"), F.col("b")), F.col("c")), algebra.pair(F.col("a"), algebra.pair(F.col("b"), F.col("c")))
    associativity = triple.filter(left != right).agg(F.count("*").alias("violations")).select(F.lit("associativity").alias("law"), "violations")
    negative = v.filter(of(F.col("c")) < 0).agg(F.count("*").alias("violations")).select(F.lit("non_negative").alias("law"), "violations")
    return associativity.union(homomorphism).union(negative)


class BrokenLaw(ValueError):
    pass


def validate(edges: DataFrame, f: CostFunction, algebra: CostAlgebra = ROAD) -> None:
    """Raises for a function that breaks a law on these edges."""
    bad = {r["law"]: r["violations"] for r in check_laws(edges, f, algebra).collect() if r["violations"]}
    if bad:
        raise BrokenLaw(f"laws broken: {bad}")
