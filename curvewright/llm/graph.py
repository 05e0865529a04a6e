"""Connected components by alternating stars, entirely in joins and aggregates.

A large-star step links every larger neighbour of a node to the node's smallest neighbour; a
small-star step does so for the smaller ones. Each keeps components as they are, and
together they reach a forest of stars in a number of rounds that grows with the logarithm of the largest
component. Every round is written to the shared scratch folder. No group is ever collected: a hub's
edges are met by a join whose hot partitions the adaptive planner splits.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.session import materialize, settled


def _mark(edges: DataFrame) -> tuple:
    row = edges.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return row[0], row[1]


def _stars(now: DataFrame) -> DataFrame:
    """One large-star and one small-star step."""
    both = now.select(F.col("u").alias("n"), F.col("v").alias("m")).union(now.select(F.col("v").alias("n"), F.col("u").alias("m")))
    least = both.groupBy("n").agg(F.min("m").alias("lo")).select("n", F.least("n", "lo").alias("lo"))
    large = both.where("m > n").join(least, "n").select(F.col("m").alias("u"), F.col("lo").alias("v")).distinct()
    large = materialize(large, "large-star")
    least = large.groupBy("u").agg(F.min("v").alias("lo"))
    small = large.join(least, "u").where("v != lo").select(F.col("v").alias("u"), F.col("lo").alias("v"))
    return small.union(least.select("u", F.col("lo").alias("v"))).distinct()


def components(edges: DataFrame, a: str, b: str, rounds: int = 64) -> DataFrame:
    """``node`` and ``root`` (the least node of its component) of every node that has an edge to another.

    Edges with a null end and loops link nothing; repeated edges count once.
    """
    spark = edges.sparkSession
    now = edges.where(F.col(a) != F.col(b)).select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct()
    now = materialize(now, "edges")
    before = _mark(now)
    for _ in range(rounds):
        if not before[0]:
            break
        now = settled(spark, lambda: _stars(now), "small-star")  # noqa: B023
        after = _mark(now)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"components have not settled in {rounds} rounds")
    leaves = now.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return leaves.union(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
