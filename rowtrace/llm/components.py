"""Connected components by alternating large-star and small-star steps, each one written and reread."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array(F.struct(F.col("u"), F.col("v")), F.struct(F.col("v").alias("u"), F.col("u").alias("v")))).alias("e")).select("e.u", "e.v")


def large_star(edges: DataFrame) -> DataFrame:
    """Every neighbour above a node is linked to the smallest of the node and its neighbours."""
    near = _both_ways(edges)
    least = materialise(near.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m")), "star-least")
    return near.where("v > u").join(least, "u").select(F.col("m").alias("u"), "v").where("u <> v").distinct()


def small_star(edges: DataFrame) -> DataFrame:
    """Every neighbour below a node, and the node, are linked to the smallest of them."""
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = materialise(down.groupBy("u").agg(F.min("v").alias("m")), "star-least")
    return down.join(least, "u").select(F.explode(F.array(F.struct(F.col("m").alias("u"), F.col("v")), F.struct(F.col("m").alias("u"), F.col("u").alias("v")))).alias("e")).select("e.u", "e.v").where("u <> v").distinct()


def _mark(edges: DataFrame) -> tuple:
    r = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return r[0], r[1]


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of edges (u, v); component: the smallest node reachable."""
    edges = materialise(edges.select("u", "v").where("u <> v").distinct(), "edges")
    before = _mark(edges)
    for _ in range(most_rounds if before[0] else 0):
        edges = materialise(small_star(materialise(large_star(edges), "large-star")), "small-star")
        if (now := _mark(edges)) == before:
            break
        before = now
    else:
        if before[0]:
            raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    stars = edges.select(F.col("v").alias("node"), F.col("u").alias("component"))
    return stars.unionByName(stars.select(F.col("component").alias("node"), "component").distinct())
