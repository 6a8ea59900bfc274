"""Which layer to anchor on: two-hop degrees, exact or sampled, and the cost they foretell."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph, dictionary
from bipartia.operators.twohop import two_hop_degree


def sampled_ids(g: BipartiteGraph, side: str, r: int, seed: str = "") -> DataFrame:
    """The first ``r`` vertices of a layer in order of a hash: the same on every run."""
    ids = g.side(side).edges.select(F.col("u").alias("id")).distinct()
    return ids.orderBy(F.md5(F.concat_ws("|", F.lit(seed), F.col("id").cast("string"))), "id").limit(r)


def estimate_two_hop_degree(g: BipartiteGraph, side: str = "u", tau: int = 1, r: int | None = None, seed: str = "") -> DataFrame:
    """``layer, n, r, d_hat``: the summed two-hop degree of a layer from ``r`` vertices (1 % of it, if not given)."""
    n = g.side(side).edges.agg(F.countDistinct("u")).first()[0]
    r = max(1, math.ceil(0.01 * n)) if r is None else min(r, max(n, 1))
    d = two_hop_degree(g, side, tau, sampled_ids(g, side, r, seed))
    return d.agg(F.coalesce(F.avg("d2") * n, F.lit(0.0)).alias("d_hat")).select(F.lit(side).alias("layer"), F.lit(n).cast("long").alias("n"), F.lit(r).cast("long").alias("r"), F.round("d_hat", 6).alias("d_hat"))


def exact_two_hop_degree(g: BipartiteGraph, side: str = "u", tau: int = 1) -> DataFrame:
    """``layer, n, d, variance``: the summed degree D and the variance n * sum(d^2) - D^2 of one draw n * d."""
    d = two_hop_degree(g, side, tau)
    long = lambda c: F.col(c).cast("decimal(38,0)")  # noqa: E731  # products of sums pass 63 bits where their difference need not
    square = F.coalesce(F.sum(long("d2") * F.col("d2")).cast("decimal(38,0)"), F.lit(0))
    told = d.agg(F.count("*").alias("n"), F.coalesce(F.sum("d2"), F.lit(0)).alias("d"), square.alias("s"))
    return told.select(F.lit(side).alias("layer"), "n", "d", (long("n") * long("s") - long("d") * long("d")).cast("long").alias("variance"))


def estimate_with_replacement(g: BipartiteGraph, side: str = "u", tau: int = 1, r: int = 100, delta: float = 0.1, seed: str = "") -> DataFrame:
    """``layer, n, r, d_hat, low, high``: the mean of ``r`` independent draws n * d, and Chebyshev's interval at 1 - ``delta``.

    A draw takes the vertex whose number is the draw's hash modulo n, so draws repeat vertices and are alike on every
    run. The interval takes the draws' own variance over ``r``.
    """
    ids = dictionary(g.side(side).edges.select(F.col("u").alias("key"))).select(F.col("id").alias("at"), F.col("key").alias("id"))
    n = ids.count()
    h = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), F.col("k").cast("string"))), 1, 15), 16, 10).cast("long")
    drawn = g.edges.sparkSession.range(r).toDF("k").withColumn("at", h % max(n, 1)).join(ids, "at")
    d = two_hop_degree(g, side, tau, drawn.select("id"))
    y = drawn.join(d, "id").select((F.col("d2") * n).cast("double").alias("y"))
    told = y.agg(F.coalesce(F.avg("y"), F.lit(0.0)).alias("d_hat"), F.coalesce(F.var_samp("y"), F.lit(0.0)).alias("s"))
    half = F.sqrt(F.col("s") / (r * delta))
    return told.select(
        F.lit(side).alias("layer"), F.lit(n).cast("long").alias("n"), F.lit(r).cast("long").alias("r"), F.round("d_hat", 6).alias("d_hat"),
        F.round(F.greatest(F.lit(0.0), F.col("d_hat") - half), 6).alias("low"), F.round(F.col("d_hat") + half, 6).alias("high"),
    )


def runs_needed(n: int, d: int, squares: int, epsilon: float, delta: float, form: str = "exact") -> int:
    """Draws whose mean is within ``epsilon`` of D, relatively, with a chance of 1 - ``delta`` (Chebyshev).

    ``squares`` is the sum of squared degrees. ``printed`` takes the looser bound that counts unordered pairs.
    """
    if d <= 0:
        return 1
    variance = n * squares - d * d if form == "exact" else (n - 1) * squares + d * (d - 1) // 2 - (d * d - squares) // 2
    return max(1, math.ceil(max(variance, 0) / (delta * epsilon * epsilon * d * d)))


def layer_costs(g: BipartiteGraph, p: int, q: int, *, exact: bool = False, r: int | None = None, formula: str = "paper") -> DataFrame:
    """``layer, p, q, d, avg_degree, d_max, cost`` of both layers; cost = average degree^(p-2) * D * largest degree.

    ``formula="dag"`` also divides by the orders in which an ordered walk meets a clique.
    """
    spark: SparkSession = g.edges.sparkSession
    rows = []
    for side, own, tau in (("u", p, q), ("v", q, p)):
        d_max = g.degrees(side).agg(F.max("deg")).first()[0] or 0
        whole = two_hop_degree(g, side, tau).agg(F.count("*").alias("n"), F.coalesce(F.sum("d2"), F.lit(0)).alias("d")) if exact else None
        told = (whole if exact else estimate_two_hop_degree(g, side, tau, r)).first()
        n, d = told["n"], float(told["d"] if exact else told["d_hat"])
        average = d / n if n else 0.0
        cost = average ** max(own - 2, 0) * d * d_max if own > 1 else float(n)
        if formula == "dag" and own > 1:
            cost /= 2 ** max(own - 2, 0) * math.factorial(own - 1)
        rows.append((side, p, q, d, round(average, 6), d_max, float(cost)))
    return spark.createDataFrame(rows, "layer string, p int, q int, d double, avg_degree double, d_max long, cost double")


def choose_layer(g: BipartiteGraph, p: int, q: int, **how) -> str:
    """The layer of less cost; u if both cost the same. Two numbers reach the driver."""
    cost = {r["layer"]: r["cost"] for r in layer_costs(g, p, q, **how).collect()}
    return "u" if cost["u"] <= cost["v"] else "v"
