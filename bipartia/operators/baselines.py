"""What the methods are compared with: maximal bicliques expanded, and two butterfly counters."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.functions.combinatorics import binomial_sum, subsets
from bipartia.model import BipartiteGraph
from bipartia.operators.blocks import pair_sizes, ranked_pair_sizes, twin_classes
from bipartia.operators.reduce import reduce_graph
from bipartia.session import cut, frame_of, ship_package


def maximal_bicliques(g: BipartiteGraph, min_left: int = 1, min_right: int = 1) -> DataFrame:
    """``left, right`` of every maximal biclique with at least so many vertices.

    A task's group is a left vertex with all its two-hop neighbours. Below it, closed sets of common neighbours are
    grown in one order of the neighbours; the group reports those whose smallest left vertex is its own. One vertex
    stands for all with the same neighbours, which are in the same bicliques.
    """
    ship_package(g.edges.sparkSession)
    g = BipartiteGraph(cut(g.edges.select("u", "v"), "edges"))
    classes = cut(twin_classes(g, members=True).select(F.array_min("ids").alias("b"), "m", "ids"), "twins")
    e = g.edges.join(classes.select(F.col("b").alias("u")), "u", "left_semi").select("u", "v")
    near = e.toDF("a", "v").join(e.toDF("b", "v"), "v").groupBy("a", "b").agg(F.collect_list("v").alias("shared")).where(F.size("shared") >= min_right)
    near = near.join(classes.select("b", "m"), "b").select("a", "b", "shared", "m")
    kinds = dict(near.dtypes)

    def of(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("b")
        a, others = pdf["a"].iloc[0], pdf["b"].tolist()
        own, many = others.index(a), pdf["m"].tolist()
        bits: dict = {}
        masks = [sum(1 << bits.setdefault(v, len(bits)) for v in s) for s in pdf["shared"].tolist()]
        names, out = list(bits), []
        start = masks[own]
        stack = [(start, frozenset(k for k, m in enumerate(masks) if m & start == start), own)]
        while stack:
            common, left, last = stack.pop()
            if min(left) == own and sum(many[k] for k in left) >= min_left and common.bit_count() >= min_right:
                out.append(([others[k] for k in sorted(left)], [names[k] for k in range(len(names)) if common >> k & 1]))
            for k in range(last + 1, len(masks)):
                if k not in left and (both := common & masks[k]).bit_count() >= min_right:
                    closed = frozenset(j for j, m in enumerate(masks) if m & both == both)
                    if all(j in left for j in closed if j < k):  # else another path reaches it
                        stack.append((both, closed, k))
        return frame_of(left=[x for x, _ in out], right=[y for _, y in out])

    found = near.groupBy("a").applyInPandas(of, f"left array<{kinds['a']}>, right {kinds['shared']}")
    found = cut(found.withColumn("n", F.monotonically_increasing_id()), "found")
    members = found.select("n", F.explode("left").alias("b")).join(classes.select("b", "ids"), "b")
    whole = members.groupBy("n").agg(F.array_sort(F.flatten(F.collect_list("ids"))).alias("left"))
    return whole.join(found.select("n", "right"), "n").select("left", F.array_sort("right").alias("right"))


def maximal_expand(g: BipartiteGraph, p: int, q: int, mode: str = "count") -> DataFrame:
    """All (p, q)-bicliques inside maximal ones, made distinct."""
    m = maximal_bicliques(reduce_graph(g.backbone(), p, q), p, q)
    ls, rs = [f"l{k + 1}" for k in range(p)], [f"r{k + 1}" for k in range(q)]
    every = subsets(subsets(m, "left", p, ls), "right", q, rs).select(*ls, *rs).distinct()
    return every.agg(F.count("*").cast("decimal(38,0)").alias("n")) if mode == "count" else every


def wedge_butterfly(g: BipartiteGraph) -> DataFrame:
    """``n``: (2, 2)-bicliques from the wedges of the layer whose opposite degrees have the smaller sum of squares."""
    wedges = {s: g.degrees("v" if s == "u" else "u").agg(F.sum(F.col("deg") * F.col("deg"))).first()[0] or 0 for s in ("u", "v")}
    side = "u" if wedges["u"] <= wedges["v"] else "v"
    return binomial_sum(cut(pair_sizes(g, side, 2), "sizes"), 2)


def wedge_butterfly_priority(g: BipartiteGraph) -> DataFrame:
    """``n``: (2, 2)-bicliques from wedges whose start outranks middle and end, over degree ranks of both layers.

    The wedges of two ends are counted in memory, over classes of equal vertices; none is a row.
    """
    g = BipartiteGraph(cut(g.edges.select("u", "v"), "edges"))
    sizes = ranked_pair_sizes(g, "u").unionByName(ranked_pair_sizes(g, "v"))
    return binomial_sum(cut(sizes, "sizes"), 2)
