"""Cores of bipartite graphs."""

from __future__ import annotations

from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph
from bipartia.session import cut


def ab_core(g: BipartiteGraph, alpha: int, beta: int, max_rounds: int | None = None, least_gain: float = 0.0) -> tuple[BipartiteGraph, int]:
    """The largest subgraph with left degrees of ``alpha`` and right degrees of ``beta`` at least, and the rounds taken.

    Each round drops edges at vertices below their bound and is stored, so lineage doesn't grow. After ``max_rounds``,
    or a round that drops less than ``least_gain`` of the edges, the graph may be larger than the core, which loses no
    biclique.
    """
    if alpha < 1 or beta < 1:
        raise ValueError("degree bounds are 1 at least")
    if alpha == 1 and beta == 1:
        return g, 0
    e = cut(g.edges, "core")
    n, rounds = e.count(), 0
    while n and (max_rounds is None or rounds < max_rounds):
        good_u = e.groupBy("u").count().where(F.col("count") >= alpha).select("u")
        good_v = e.groupBy("v").count().where(F.col("count") >= beta).select("v")
        kept = cut(e.join(good_u, "u", "left_semi").join(good_v, "v", "left_semi"), "core")
        left = kept.count()
        if left == n:
            break
        small = n - left < least_gain * n
        e, n, rounds = kept, left, rounds + 1
        if small:
            break
    return BipartiteGraph(e), rounds


def reduce_graph(g: BipartiteGraph, p: int, q: int, least_gain: float = 0.05) -> BipartiteGraph:
    """What (p, q)-bicliques can use: left vertices with q neighbours, right ones with p.

    Rounds end when one drops less than a share of the edges; what is left holds the core, so no biclique is lost.
    """
    return ab_core(g, q, p, least_gain=least_gain)[0]
