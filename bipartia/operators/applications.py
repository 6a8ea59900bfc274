"""What bicliques are used for: participation, density, cohesion, clustering, shared aggregation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bipartia.functions.combinatorics import COUNT, choose
from bipartia.model import BipartiteGraph
from bipartia.operators.baselines import wedge_butterfly
from bipartia.operators.blocks import pair_rows
from bipartia.operators.layer import cliques, layer_walk
from bipartia.operators.reduce import reduce_graph
from bipartia.session import cut


def participation(g: BipartiteGraph, p: int, q: int, side: str = "u") -> DataFrame:
    """``id, n``: how many (p, q)-bicliques hold each vertex of a layer; vertices in none are left out."""
    h = reduce_graph(g.backbone(), p, q).side(side)
    own, other = (p, q) if side == "u" else (q, p)
    rows = cut(cliques(h, own, other).select("clique", F.size("shared").cast("long").alias("size")), "cliques")
    top = rows.agg(F.max("size")).first()[0] or other
    each = rows.withColumn("c", choose(F.col("size"), other, top))
    return each.select(F.explode("clique").alias("id"), "c").groupBy("id").agg(F.sum("c").cast(COUNT).alias("n"))


def edge_participation(g: BipartiteGraph, p: int, q: int) -> DataFrame:
    """``u, v, n``: how many (p, q)-bicliques hold each edge."""
    rows = cut(cliques(reduce_graph(g.backbone(), p, q), p, q).withColumn("size", F.size("shared").cast("long")), "cliques")
    top = rows.agg(F.max("size")).first()[0] or q
    each = rows.withColumn("c", choose(F.col("size") - 1, q - 1, top - 1)).select(F.explode("clique").alias("u"), "shared", "c")
    return each.select("u", F.explode("shared").alias("v"), "c").groupBy("u", "v").agg(F.sum("c").cast(COUNT).alias("n"))


def biclique_density(g: BipartiteGraph, p: int, q: int) -> DataFrame:
    """``density``: bicliques per vertex."""
    size = g.edges.agg((F.countDistinct("u") + F.countDistinct("v")).alias("size"))
    return layer_walk(g, p, q).crossJoin(F.broadcast(size)).select((F.col("n").cast("double") / F.col("size")).alias("density"))


def densest_by_peeling(g: BipartiteGraph, p: int, q: int, shrink: float = 0.1) -> tuple[BipartiteGraph, float]:
    """The densest graph met while the left and right vertices with the fewest bicliques go, a share at a time."""
    best, best_density = g, -1.0
    e = cut(g.edges.select("u", "v"), "peel")
    while not e.isEmpty():
        h = BipartiteGraph(e)
        d = biclique_density(h, p, q).first()[0]
        if d > best_density:
            best, best_density = h, d
        if d == 0:
            break
        for side in ("u", "v"):
            known = participation(h, p, q, side)
            level = known.agg(F.percentile_approx("n", shrink, 10000)).first()[0]
            keep = known.where(F.col("n") > level).select(F.col("id").alias(side))
            h = BipartiteGraph(h.edges.join(keep, side, "left_semi"))
        e = cut(h.edges, "peel")
    return best, best_density


def cohesive_groups(g: BipartiteGraph, p: int = 3, q: int = 3, side: str = "u") -> DataFrame:
    """``a, b, n``: pairs of one layer and the bicliques that hold both."""
    h = reduce_graph(g.backbone(), p, q).side(side)
    own, other = (p, q) if side == "u" else (q, p)
    if own == 2:  # a pair is its only clique, so nothing is grouped or stored
        most = h.degrees("u").agg(F.max("deg")).first()[0] or other
        return pair_rows(h, "u", other).select("a", "b", choose(F.col("common"), other, most).alias("n"))
    rows = cut(cliques(h, own, other).select("clique", F.size("shared").cast("long").alias("size")), "cliques")
    top = rows.agg(F.max("size")).first()[0] or other
    each = rows.withColumn("c", choose(F.col("size"), other, top))
    return each.select(F.explode("clique").alias("a"), "clique", "c").select("a", F.explode("clique").alias("b"), "c").where("a < b").groupBy("a", "b").agg(F.sum("c").cast(COUNT).alias("n"))


def outsiders(g: BipartiteGraph, p: int = 3, q: int = 3, side: str = "u") -> DataFrame:
    """``id``: vertices of a layer in no (p, q)-biclique."""
    return g.side(side).edges.select(F.col("u").alias("id")).distinct().join(participation(g, p, q, side), "id", "left_anti")


def clustering_coefficient(g: BipartiteGraph) -> DataFrame:
    """``coefficient``: four times the butterflies over the paths of three edges."""
    e = g.edges.select("u", "v").join(g.degrees("u").toDF("u", "du"), "u").join(g.degrees("v").toDF("v", "dv"), "v")
    paths = e.agg(F.sum((F.col("du") - 1) * (F.col("dv") - 1)).alias("paths"))
    return wedge_butterfly(g).crossJoin(F.broadcast(paths)).select(F.when(F.col("paths") > 0, F.round(4 * F.col("n").cast("double") / F.col("paths"), 9)).otherwise(F.lit(0.0)).alias("coefficient"))


# --- aggregation over neighbourhoods; u are sources, v are targets ------------------------------------------------------


def naive_sums(g: BipartiteGraph) -> DataFrame:
    """``sums``: additions when every target adds up its own sources."""
    return g.degrees("v").agg(F.coalesce(F.sum(F.col("deg") - 1), F.lit(0)).cast("long").alias("sums"))


def merged_bicliques(g: BipartiteGraph, p: int, q: int) -> DataFrame:
    """``left, right``: the cliques of (p, q)-bicliques with all their common neighbours, united where those are equal.

    Rows with one set of common neighbours unite; the union has the same set, so one pass reaches the end.
    """
    rows = cliques(reduce_graph(g.backbone(), p, q), p, q)
    each = rows.select(F.array_sort("shared").alias("right"), F.explode("clique").alias("x"))
    return each.groupBy("right").agg(F.array_sort(F.collect_set("x")).alias("left")).select("left", "right")


def greedy_disjoint(bicliques: DataFrame) -> DataFrame:
    """``id, left, right``: repeatedly the largest biclique that shares no edge with those taken.

    Rounds take every biclique that stands first among all that share an edge with it, which gives what taking one at a
    time gives. Order: more edges first, then ``left``, ``right``.
    """
    key = F.struct((-F.size("left") * F.size("right")).alias("s"), F.array_join("left", ",").alias("a"), F.array_join("right", ",").alias("b"))
    left = cut(bicliques.withColumn("key", key).withColumn("id", F.xxhash64("left", "right")), "greedy")
    taken = None
    while not left.isEmpty():
        edges = left.select("id", "key", F.explode("left").alias("u"), "right").select("id", "key", "u", F.explode("right").alias("v"))
        first = edges.groupBy("u", "v").agg(F.min("key").alias("best"))
        lost = edges.join(first, ["u", "v"]).where(F.col("key") != F.col("best")).select("id").distinct()
        won = cut(left.join(lost, "id", "left_anti"), "greedy")
        used = won.select(F.explode("left").alias("u"), "right").select("u", F.explode("right").alias("v")).distinct()
        hit = edges.join(used, ["u", "v"], "left_semi").select("id").distinct()
        left = cut(left.join(hit, "id", "left_anti"), "greedy")
        taken = won if taken is None else taken.unionByName(won)
    return left.drop("key") if taken is None else taken.select("id", "left", "right")


def aggregation_sums(g: BipartiteGraph, chosen: DataFrame) -> DataFrame:
    """``sums``: additions when each chosen biclique's sources are added once and shared by its targets."""
    shared = chosen.agg(F.coalesce(F.sum(F.size("left") - 1), F.lit(0)).alias("s"))
    used = chosen.select("id", F.explode("left").alias("u"), "right").select("id", "u", F.explode("right").alias("v"))
    rest = g.edges.select("u", "v").join(used, ["u", "v"], "left_anti").groupBy("v").agg(F.count("*").alias("n"))
    blocks = used.select("id", "v").distinct().groupBy("v").agg(F.count("*").alias("b"))
    targets = g.edges.select("v").distinct().join(rest, "v", "left").join(blocks, "v", "left")
    own = targets.agg(F.sum(F.coalesce("n", F.lit(0)) + F.coalesce("b", F.lit(0)) - 1).alias("o"))
    return shared.crossJoin(own).select((F.col("s") + F.coalesce("o", F.lit(0))).cast("long").alias("sums"))


def aggregate_features(g: BipartiteGraph, chosen: DataFrame, features: DataFrame) -> DataFrame:
    """``v, x``: summed features ``u, x`` of each target's sources, with the chosen bicliques' sums made once."""
    part = chosen.select("id", F.explode("left").alias("u")).join(features, "u").groupBy("id").agg(F.sum("x").alias("x"))
    via = chosen.select("id", F.explode("right").alias("v")).join(part, "id").select("v", "x")
    used = chosen.select(F.explode("left").alias("u"), "right").select("u", F.explode("right").alias("v"))
    alone = g.edges.select("u", "v").join(used, ["u", "v"], "left_anti").join(features, "u").select("v", "x")
    return via.unionByName(alone).groupBy("v").agg(F.sum("x").alias("x"))


def pair_hierarchy(g: BipartiteGraph) -> DataFrame:
    """``sums``: the baseline that merges pairs of operands that most targets share, pair after pair, to the end.

    Order: more targets first, then fewer sources, then by hash. A round takes every pair that stands first at both its
    operands. A merged operand has more sources than the two it is made of and no more targets, so its pairs come
    later than theirs and rounds give what merging one pair at a time gives. They end when no two targets share a pair.
    """
    e = cut(g.edges.select(F.struct(F.lit(1).alias("k"), F.col("u").cast("string").alias("s")).alias("u"), "v"), "pairs")
    sums = 0
    while True:
        pairs = e.toDF("a", "v").join(e.toDF("b", "v"), "v").where("a < b").groupBy("a", "b").agg(F.count("*").alias("n")).where("n >= 2")
        mixed = F.md5(F.concat("a.s", F.lit("+"), "b.s"))  # ties between pairs that share an operand end in few rounds
        pairs = cut(pairs.withColumn("key", F.struct((-F.col("n")).alias("m"), (F.col("a.k") + F.col("b.k")).alias("k"), mixed.alias("h"), "a", "b")), "pairs")
        if pairs.isEmpty():
            break
        ends = pairs.select("key", F.explode(F.array("a", "b")).alias("x")).groupBy("x").agg(F.min("key").alias("k"))
        won = pairs.join(ends.toDF("a", "ka"), "a").join(ends.toDF("b", "kb"), "b").where("key = ka and key = kb").select("a", "b")
        name = F.concat(F.lit("("), "a.s", F.lit("+"), "b.s", F.lit(")"))
        won = cut(won.withColumn("c", F.struct((F.col("a.k") + F.col("b.k")).alias("k"), name.alias("s"))), "pairs")
        sums += won.count()
        both = won.join(e.toDF("a", "v"), "a").join(e.toDF("b", "v"), ["b", "v"]).select("a", "b", "c", "v")
        gone = both.select(F.explode(F.array("a", "b")).alias("u"), "v")
        e = cut(e.join(gone, ["u", "v"], "left_anti").unionByName(both.select(F.col("c").alias("u"), "v")), "pairs")
    rest = e.groupBy("v").agg((F.count("*") - 1).alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("r"))
    return rest.select((F.col("r") + F.lit(sums)).cast("long").alias("sums"))
