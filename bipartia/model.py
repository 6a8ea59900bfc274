"""Bipartite graphs as DataFrames."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class BipartiteGraph:
    """Distinct edges ``u, v`` (and ``pr`` in (0, 1] for an uncertain graph). Vertices may be of any type that orders."""

    edges: DataFrame

    @property
    def uncertain(self) -> bool:
        return "pr" in self.edges.columns

    @classmethod
    def from_table(cls, df: DataFrame, u: str | Column, v: str | Column, weight: str | Column | None = None) -> BipartiteGraph:
        """Any table as a simple graph: nulls go, repeated edges are one, with their largest weight."""
        as_col = lambda c: F.expr(c) if isinstance(c, str) else c
        rows = df.select(as_col(u).alias("u"), as_col(v).alias("v"), *([as_col(weight).alias("pr")] if weight is not None else []))
        rows = rows.where("u is not null and v is not null")
        return cls(rows.distinct() if weight is None else rows.where("pr is not null").groupBy("u", "v").agg(F.max("pr").alias("pr")))

    def swap(self) -> BipartiteGraph:
        return BipartiteGraph(self.edges.select(F.col("v").alias("u"), F.col("u").alias("v"), *(["pr"] if self.uncertain else [])))

    def backbone(self) -> BipartiteGraph:
        return BipartiteGraph(self.edges.select("u", "v"))

    def side(self, side: str) -> BipartiteGraph:
        """The graph with ``side`` as its left layer."""
        if side not in ("u", "v"):
            raise ValueError(f"a layer is u or v, not {side}")
        return self if side == "u" else self.swap()

    def degrees(self, side: str = "u") -> DataFrame:
        """``id, deg``."""
        return self.edges.groupBy(F.col(side).alias("id")).agg(F.count("*").alias("deg"))

    def adjacency(self, side: str = "u") -> DataFrame:
        """``id, nbrs, deg`` with sorted neighbour arrays."""
        other = "v" if side == "u" else "u"
        return self.edges.groupBy(F.col(side).alias("id")).agg(F.sort_array(F.collect_list(other)).alias("nbrs"), F.count("*").alias("deg"))

    def encoded(self) -> tuple[BipartiteGraph, DataFrame, DataFrame]:
        """Vertices as dense numbers from 0 in order of their keys, and the dictionaries ``id, key`` of both layers."""
        u, v = (dictionary(self.edges.select(F.col(c).alias("key"))) for c in ("u", "v"))
        e = self.edges.join(u.toDF("iu", "u"), "u").join(v.toDF("iv", "v"), "v")
        return BipartiteGraph(e.select(F.col("iu").alias("u"), F.col("iv").alias("v"), *(["pr"] if self.uncertain else []))), u, v

    def describe(self) -> DataFrame:
        """``n_u, n_v, m, avg_degree`` (2m over the vertices)."""
        n = self.edges.agg(F.countDistinct("u").alias("n_u"), F.countDistinct("v").alias("n_v"), F.count("*").alias("m"))
        return n.withColumn("avg_degree", F.round(2 * F.col("m") / (F.col("n_u") + F.col("n_v")), 6))

    def sample_edges(self, percent: int, seed: str = "") -> BipartiteGraph:
        """Edges whose hash falls below a share; the same ones on every run and partitioning."""
        h = F.conv(F.substring(F.md5(F.concat_ws("|", F.lit(seed), F.col("u").cast("string"), F.col("v").cast("string"))), 1, 8), 16, 10).cast("long")
        return BipartiteGraph(self.edges.where(h % 100 < percent))


def numbered(rows: DataFrame, order: list[str], name: str) -> DataFrame:
    """``rows`` with a number from 0 in the order of some columns, by row numbers inside ranges and running range counts."""
    from pyspark.sql import Window

    from bipartia.session import cut

    d = cut(rows.repartitionByRange(*order).withColumn("__part", F.spark_partition_id()), "dict")
    before = Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each range
    counts = d.groupBy("__part").agg(F.count("*").alias("n")).select("__part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("__before"))
    rank = F.row_number().over(Window.partitionBy("__part").orderBy(*order))
    out = d.withColumn("__r", rank).join(F.broadcast(counts), "__part")
    return out.withColumn(name, F.col("__before") + F.col("__r") - 1).drop("__part", "__r", "__before")


def dictionary(keys: DataFrame) -> DataFrame:
    """``id, key``: distinct keys numbered from 0 in order."""
    return numbered(keys.distinct(), ["key"], "id").select("id", "key")
