"""Measures of graphs, decisions and estimates that the experiments report."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph
from bipartia.operators import cost, reduce, twohop
from bipartia.operators.order import core_numbers


def graph_profile(g: BipartiteGraph, p: int, q: int) -> DataFrame:
    """``layer, pairs, d, avg_degree, d_max``: the two-hop graph of both layers."""
    out = None
    for side, tau in (("u", q), ("v", p)):
        d = twohop.two_hop_degree(g, side, tau)
        one = d.agg((F.sum("d2") / 2).cast("long").alias("pairs"), F.sum("d2").alias("d"), F.round(F.avg("d2"), 6).alias("avg_degree"), F.max("d2").alias("d_max")).select(F.lit(side).alias("layer"), "pairs", "d", "avg_degree", "d_max")
        out = one if out is None else out.unionByName(one)
    return out


def estimator_report(g: BipartiteGraph, side: str, tau: int, runs: int, seeds: int) -> DataFrame:
    """``seed, d_hat, error``: relative errors of the sampled degree sum over several hash seeds."""
    d = cost.exact_two_hop_degree(g, side, tau).first()["d"]
    out = None
    for k in range(seeds):
        one = cost.estimate_two_hop_degree(g, side, tau, runs, str(k)).select(F.lit(k).alias("seed"), "d_hat", (F.abs(F.col("d_hat") - d) / max(d, 1)).alias("error"))
        out = one if out is None else out.unionByName(one)
    return out


def layer_report(g: BipartiteGraph, p: int, q: int, formula: str = "paper") -> dict:
    """The layer chosen from a sample, the better one by exact degrees, and the ratio of their exact costs."""
    exact = {r["layer"]: r["cost"] for r in cost.layer_costs(g, p, q, exact=True, formula=formula).collect()}
    chosen, best = cost.choose_layer(g, p, q, formula=formula), min(exact, key=exact.get)
    return {"chosen": chosen, "best": best, "regret": exact[chosen] / exact[best] if exact[best] else 1.0}


def reduction_report(g: BipartiteGraph, p: int, q: int) -> dict:
    """Edges and vertices before and after the core, and its rounds."""
    core, rounds = reduce.ab_core(g, q, p)
    before, after = g.describe().first(), core.describe().first()
    return {"rounds": rounds, **{f"{c}_before": before[c] for c in ("n_u", "n_v", "m")}, **{f"{c}_after": after[c] for c in ("n_u", "n_v", "m")}}


def density_bounds(g: BipartiteGraph) -> dict:
    """Average degree and degeneracy; the arboricity is at most the degeneracy and more than half of it."""
    k = core_numbers(g).agg(F.max("core")).first()[0] or 0
    return {"avg_degree": g.describe().first()["avg_degree"], "degeneracy": k}
