"""Connected components of a link table, without collecting any of it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquery.llm.common import settled


def components(links: DataFrame, per_task: int = 50_000) -> DataFrame:
    """node, root: the smallest node reachable; links: a, b (any order, repeats allowed).

    Alternates two star steps: each node hands its larger neighbours to its smallest one, then all its smaller
    neighbours.  Stops when all is stars: no node has two smaller neighbours, or smaller and larger ones.  A round has as
    many tasks as its links need.
    """
    edges = links.filter("a <> b").select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).distinct()
    edges = settled(edges)
    tasks = edges.sparkSession.sparkContext.defaultParallelism
    while True:
        ends = edges.select(F.col("hi").alias("n"), F.lit(1).alias("up"), F.lit(0).alias("down")).union(edges.select("lo", F.lit(0), F.lit(1)))
        n, tangled = ends.groupBy("n").agg(F.sum("up").alias("up"), F.sum("down").alias("down")).coalesce(tasks).agg(F.coalesce(F.sum("up"), F.lit(0)), F.count(F.when((F.col("up") > 1) | ((F.col("up") > 0) & (F.col("down") > 0)), 1))).first()
        if not tangled:
            break
        tasks = max(edges.sparkSession.sparkContext.defaultParallelism, -(-n // per_task))
        both = edges.union(edges.select(F.col("lo").alias("hi"), F.col("hi").alias("lo")))  # node, neighbour
        least = both.groupBy("hi").agg(F.least(F.min("lo"), F.col("hi")).alias("m")).withColumnRenamed("hi", "n")
        # larger neighbours (each link, seen from its smaller end) go to the smallest neighbour of that end
        large = edges.join(least, edges["lo"] == least["n"]).select("hi", F.col("m").alias("lo")).filter("hi <> lo").coalesce(tasks).distinct().coalesce(tasks)
        least = large.groupBy("hi").agg(F.min("lo").alias("m")).withColumnRenamed("hi", "n").coalesce(tasks)
        moved = large.join(least, large["hi"] == least["n"]).filter("lo <> m").select(F.col("lo").alias("hi"), F.col("m").alias("lo"))
        edges = settled(moved.union(least.select(F.col("n").alias("hi"), F.col("m").alias("lo"))).coalesce(tasks).distinct().coalesce(tasks))
    roots = edges.select(F.col("hi").alias("node"), F.col("lo").alias("root"))
    return roots.union(edges.select(F.col("lo"), F.col("lo")).distinct())
