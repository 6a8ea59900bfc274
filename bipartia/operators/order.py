"""Vertex orders ``id, r``: vertices stand in order of (r, id)."""

from __future__ import annotations

from functools import cached_property

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph
from bipartia.operators.blocks import near_counts, twin_classes
from bipartia.operators.twohop import two_hop_degree
from bipartia.session import cut

ORDERS = ("degree", "core", "random", "two_hop_degree")


def rank_vertices(g: BipartiteGraph, side: str = "u", by: str = "degree", *, tau: int = 1, seed: str = "", core: DataFrame | None = None) -> DataFrame:
    """A sort key for each vertex of a layer; sorting all vertices isn't needed to compare two of them."""
    if by == "degree":
        return g.degrees(side).select("id", (-F.col("deg")).alias("r"))
    if by == "two_hop_degree":
        return two_hop_degree(g, side, tau).select("id", (-F.col("d2")).alias("r"))
    if by == "random":
        ids = g.side(side).edges.select(F.col("u").alias("id")).distinct()
        return ids.select("id", F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), F.col("id").cast("string"))), 1, 15), 16, 10).cast("long").alias("r"))
    if by == "core":
        return (core_numbers(g) if core is None else core).where(F.col("side") == side).select("id", (-F.col("core")).alias("r"))
    raise ValueError(f"an order is one of {ORDERS}, not {by}")


def core_numbers(g: BipartiteGraph) -> DataFrame:
    """``side, id, core``: the largest k such that a subgraph with all degrees at least k has the vertex.

    Every vertex starts at its degree and takes, round by round, the largest h such that h of its neighbours stand at h
    or more, until nothing moves: that is the core number. A round is one join and one count of values on each layer,
    whatever the depth of the cores. The driver sees whether a value moved. ``id`` keeps its type if both layers have
    the same, else it is text.
    """
    same = dict(g.edges.dtypes)["u"] == dict(g.edges.dtypes)["v"]
    e = cut(g.edges.select(*(F.col(c) if same else F.col(c).cast("string") for c in ("u", "v"))).toDF("u", "v"), "core")
    arcs = e.select(F.lit("u").alias("side"), F.col("u").alias("id"), F.lit("v").alias("to"), F.col("v").alias("near"))
    arcs = arcs.unionByName(e.select(F.lit("v").alias("side"), F.col("v").alias("id"), F.lit("u").alias("to"), F.col("u").alias("near")))
    now = cut(arcs.groupBy("side", "id").agg(F.count("*").alias("core")), "core")
    above = Window.partitionBy("side", "id").orderBy(F.desc("near_core")).rowsBetween(Window.unboundedPreceding, 0)
    while True:
        near = now.select(F.col("side").alias("to"), F.col("id").alias("near"), F.col("core").alias("near_core"))
        held = arcs.join(near, ["to", "near"]).groupBy("side", "id", "near_core").agg(F.count("*").alias("n"))
        level = held.withColumn("h", F.least("near_core", F.sum("n").over(above))).groupBy("side", "id").agg(F.max("h").alias("h"))
        moved = cut(now.join(level, ["side", "id"]).select("side", "id", F.least("core", "h").alias("core"), (F.col("h") < F.col("core")).alias("moved")), "core")
        now = moved.drop("moved")
        if moved.where("moved").isEmpty():
            return now


class Common:
    """What walks over one stored graph have in common whatever their order: classes of both layers and core numbers, made once."""

    def __init__(self, g: BipartiteGraph):
        self.g = g

    @cached_property
    def classes(self) -> dict[str, DataFrame]:
        return {side: twin_classes(self.g, side, members=True, weigh=True) for side in ("u", "v")}

    @cached_property
    def core(self) -> DataFrame:
        return core_numbers(self.g)

    def rank(self, side: str, by: str, tau: int) -> DataFrame:
        """As :func:`rank_vertices` gives it."""
        if by == "two_hop_degree":
            return near_counts(self.g, side, tau, classes=self.classes[side]).select("id", (-F.col("d2")).alias("r"))
        return rank_vertices(self.g, side, by, tau=tau, core=self.core if by == "core" else None)


def orient(pairs: DataFrame, rank: DataFrame) -> DataFrame:
    """Pairs ``a, b, ...`` turned so that a stands before b in the order."""
    r = rank.toDF("id", "r")
    t = pairs.join(r.toDF("a", "ra"), "a").join(r.toDF("b", "rb"), "b")
    first = F.expr("ra < rb or (ra = rb and a < b)")
    return t.select(F.when(first, F.col("a")).otherwise(F.col("b")).alias("a"), F.when(first, F.col("b")).otherwise(F.col("a")).alias("b"), *[c for c in pairs.columns if c not in ("a", "b")])
