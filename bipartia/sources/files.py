"""Edge lists in text files, stored graphs, and result sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph


def read_edge_list(spark: SparkSession, path: str, sep: str = "\t", comment: str = "%", weighted: bool = False) -> BipartiteGraph:
    """The text form of public graph collections: two ids a line and, if ``weighted``, a probability."""
    schema = "u long, v long" + (", pr double" if weighted else "")
    rows = spark.read.schema(schema).option("sep", sep).option("comment", comment).csv(path)
    return BipartiteGraph.from_table(rows, "u", "v", "pr" if weighted else None)


def save_graph(g: BipartiteGraph, path: str) -> None:
    """Two copies, clustered by either layer, so that scans for one vertex read few files."""
    g.edges.repartitionByRange("u").sortWithinPartitions("u", "v").write.mode("overwrite").parquet(f"{path}/by_u")
    g.edges.repartitionByRange("v").sortWithinPartitions("v", "u").write.mode("overwrite").parquet(f"{path}/by_v")


def open_graph(spark: SparkSession, path: str, by: str = "u") -> BipartiteGraph:
    return BipartiteGraph(spark.read.parquet(f"{path}/by_{by}"))


def write_bicliques(df: DataFrame, path: str, form: str = "parquet") -> None:
    """Parquet keeps arrays; csv and json get them as JSON text."""
    flat = df if form == "parquet" else df.select(*(F.to_json(c).alias(c) if t.startswith("array") else F.col(c) for c, t in df.dtypes))
    flat.write.mode("overwrite").format(form).save(path)
