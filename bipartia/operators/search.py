"""Seeded, sampled and small-pattern searches, and SQL functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bipartia.functions.combinatorics import COUNT
from bipartia.model import BipartiteGraph
from bipartia.operators.layer import cliques, layer_walk
from bipartia.operators.reduce import reduce_graph
from bipartia.session import cut


def bicliques_containing(g: BipartiteGraph, p: int, q: int, vertex, mode: str = "count") -> DataFrame:
    """Bicliques that hold one left vertex: only its neighbours and theirs are searched."""
    if p == 1:
        return layer_walk(BipartiteGraph(g.edges.where(F.col("u") == F.lit(vertex))), 1, q, mode, layer="u")
    own = g.edges.where(F.col("u") == F.lit(vertex)).select("v")
    near = BipartiteGraph(g.edges.select("u", "v").join(own, "v", "left_semi").where(F.col("u") != F.lit(vertex)).select("u", "v"))
    found = layer_walk(near, p - 1, q, mode, layer="u")
    return found if mode == "count" else found.select(F.array_sort(F.array_append("left", F.lit(vertex))).alias("left"), "right")


def sample_bicliques(g: BipartiteGraph, p: int, q: int, k: int, seed: int = 1) -> DataFrame:
    """``left, right``: k draws, about uniform over all bicliques: a clique by its number of q-subsets, then a subset."""
    rows = cliques(reduce_graph(g.backbone(), p, q), p, q)
    # the k smallest of exponentials over weights are a draw by weight without replacement
    weight = F.lit(1.0)
    for i in range(q):
        weight = weight * (F.size("shared") - i) / (i + 1)
    best = rows.withColumn("w", -F.log(F.rand(seed)) / weight).orderBy("w").limit(k)
    return best.select(F.array_sort("clique").alias("left"), F.array_sort(F.slice(F.shuffle("shared", seed), 1, q)).alias("right"))


def bitriangle_count(g: BipartiteGraph) -> DataFrame:
    """``n``: cycles of six edges through three left and three right vertices."""
    e = cut(g.edges.select("u", "v"), "edges")
    hop = e.toDF("a", "v").join(e.toDF("b", "v"), "v").where("a < b").select("a", "b", F.col("v").alias("m"))
    ab, bc, ac = hop.toDF("a", "b", "x"), hop.toDF("b", "c", "y"), hop.toDF("a", "c", "z")
    t = ab.join(bc, "b").where("x <> y").join(ac, ["a", "c"]).where("z <> x and z <> y")
    return t.agg(F.count("*").cast(COUNT).alias("n"))


def register_functions(spark: SparkSession) -> None:
    """SQL users get ``biclique_subsets(array, k)``, a table function with a row per k-subset."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="subset: array<string>")
    class Subsets:
        def eval(self, values, k):
            import itertools

            for s in itertools.combinations(values or [], k):
                yield (list(s),)

    spark.udtf.register("biclique_subsets", Subsets)
