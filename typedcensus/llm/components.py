"""Connected components of a link table, by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))


def _large_star(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is linked to the least of the node and its neighbours."""
    sides = _both_ways(edges)
    least = sides.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m"))
    return sides.where("v > u").join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """A node and its smaller neighbours are linked to the least of them. A node's smaller neighbours are few, so a window finds it without a join."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    met = down.withColumn("m", F.min("v").over(Window.partitionBy("u")))
    return met.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").unionByName(met.select("u", F.col("m").alias("v"))).distinct()


def connected_components(edges: DataFrame, name: str = "components") -> DataFrame:
    """node, component (its least node) of every node that has a link to another.

    Nodes meet only the least of their neighbours, found by partial aggregation,
    so no neighbourhood is collected. Rounds grow with the logarithm of the
    components' size; each is written to the shared folder. edges: u, v as longs;
    loops and repeated links are allowed, null ends are not.
    """
    now = materialise(_small_star(edges.where("u <> v").select("u", "v")), name)
    seen = None
    while True:
        mark = now.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if mark == seen or not mark["n"]:
            break
        seen = mark
        now = materialise(_small_star(_large_star(now)), name)
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
