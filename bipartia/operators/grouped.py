"""Counting by joins alone, and the test of every combination."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.functions.combinatorics import binomial_sum
from bipartia.model import BipartiteGraph


def grouped_count(g: BipartiteGraph, p: int, q: int) -> DataFrame:
    """``n``: ordered p-tuples around each right vertex, counted by tuple, then C(count, q)."""
    e = g.edges.select("u", "v")
    t = e.toDF("u1", "v")
    for k in range(2, p + 1):
        t = t.join(e.toDF(f"u{k}", "v"), "v").where(f"u{k - 1} < u{k}")
    names = [f"u{k}" for k in range(1, p + 1)]
    return binomial_sum(t.groupBy(*names).agg(F.count("*").alias("size")).select("size"), q)


def brute_force(g: BipartiteGraph, p: int, q: int, mode: str = "count") -> DataFrame:
    """Every p-set of left and q-set of right vertices is tested for all its edges; for fixtures."""
    e = g.edges.select("u", "v")
    us, vs = e.select("u").distinct(), e.select("v").distinct()
    t = us.toDF("l1")
    for k in range(2, p + 1):
        t = t.join(us.toDF(f"l{k}"), F.col(f"l{k}") > F.col(f"l{k - 1}"))
    s = vs.toDF("r1")
    for k in range(2, q + 1):
        s = s.join(vs.toDF(f"r{k}"), F.col(f"r{k}") > F.col(f"r{k - 1}"))
    t = t.crossJoin(s)
    for i in range(1, p + 1):
        for j in range(1, q + 1):
            t = t.join(e.toDF(f"l{i}", f"r{j}"), [f"l{i}", f"r{j}"], "left_semi")
    return t.agg(F.count("*").cast("decimal(38,0)").alias("n")) if mode == "count" else t
