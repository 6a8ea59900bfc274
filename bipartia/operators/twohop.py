"""Two-hop neighbours: pairs of one layer with enough common neighbours."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph
from bipartia.operators.blocks import near_counts, pair_rows


def two_hop_pairs(g: BipartiteGraph, side: str = "u", tau: int = 1, *, shared: bool = False, rank: DataFrame | None = None) -> DataFrame:
    """``a, b, common[, shared]`` with at least ``tau`` common neighbours, a before b.

    Wedges come from a self-join on the
    middle vertex, which splits hot ones at run time and needs no neighbour array of a hub. ``rank (id, r)`` orders the
    layer by ``(r, id)``; else ids do, and each pair comes once.
    """
    e = g.side(side).edges.select("u", "v")
    if rank is not None:
        e = e.join(rank.toDF("u", "r"), "u")
        one, two = e.toDF("a", "v", "ra"), e.toDF("b", "v", "rb")
        wedges = one.join(two, "v").where("ra < rb or (ra = rb and a < b)")
    else:
        one, two = e.toDF("a", "v"), e.toDF("b", "v")
        wedges = one.join(two, "v").where("a < b")
    more = [F.sort_array(F.collect_list("v")).alias("shared")] if shared else []
    return wedges.groupBy("a", "b").agg(F.count("*").alias("common"), *more).where(F.col("common") >= tau)


def two_hop_both(g: BipartiteGraph, p: int, q: int) -> DataFrame:
    """Pairs of both layers, with q common neighbours on u and p on v; ids as text, with their ``side``."""
    text = lambda df, s: df.select(F.lit(s).alias("side"), F.col("a").cast("string").alias("a"), F.col("b").cast("string").alias("b"), "common")
    return text(pair_rows(g, "u", q), "u").unionByName(text(pair_rows(g, "v", p), "v"))


def two_hop_degree(g: BipartiteGraph, side: str = "u", tau: int = 1, ids: DataFrame | None = None) -> DataFrame:
    """``id, d2``: how many vertices share ``tau`` neighbours with each vertex (of ``ids (id)``, if given), 0 included.

    With ``ids`` only their own blocks meet the others. No wedge is a row.
    """
    return near_counts(g, side, tau, ids)


def common_neighbors(g: BipartiteGraph, ids: list, side: str = "u") -> DataFrame:
    """``v``: neighbours that all of a few vertices share."""
    wanted = sorted(set(ids))
    e = g.side(side).edges
    return e.where(F.col("u").isin(wanted)).groupBy("v").agg(F.count("*").alias("n")).where(F.col("n") == len(wanted)).select("v")
