"""Connected components of a distributed edge list."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.session import cut as stored


def components(edges: DataFrame, cut: Callable[[DataFrame, str], DataFrame] = stored) -> DataFrame:
    """``v, root``: the smallest vertex of each vertex's component, for every vertex of ``edges (a, b)``.

    Rounds of contraction: every vertex points to its smallest neighbour if that is smaller, the pointers are followed
    by doubling, edges are relabelled, and loops and repetitions dropped. At least half of a component's vertices go
    in each round, so rounds grow with the logarithm of the largest component. Nothing but counts reaches the driver.
    Nulls are ignored; an empty edge list has no components. ``cut`` stores the tables of the rounds.
    """
    edges = edges.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a is not null and b is not null")
    edges = cut(edges.where("a <> b").distinct(), "edges")
    found: DataFrame | None = None
    while not edges.isEmpty():
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        parent = cut(both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("v"), F.least("a", "m").alias("p")), "parents")
        while True:
            up = parent.select(F.col("v").alias("p"), F.col("p").alias("q"))
            jumped = cut(parent.join(up, "p").select("v", F.col("q").alias("p"), (F.col("q") != F.col("p")).alias("moved")), "parents")
            parent = jumped.select("v", "p")
            if jumped.where("moved").isEmpty():
                break
        if found is None:
            found = parent
        else:
            up = parent.select(F.col("v").alias("p"), F.col("p").alias("q"))
            found = found.join(up, "p", "left").select("v", F.coalesce("q", "p").alias("p"))
        at_a, at_b = parent.select(F.col("v").alias("a"), F.col("p").alias("pa")), parent.select(F.col("v").alias("b"), F.col("p").alias("pb"))
        edges = edges.join(at_a, "a").join(at_b, "b").where("pa <> pb").select(F.col("pa").alias("a"), F.col("pb").alias("b")).distinct()
        edges = cut(edges, "edges")
    if found is None:
        return edges.select(F.col("a").alias("v"), F.col("b").alias("root"))
    return found.select("v", F.col("p").alias("root"))
