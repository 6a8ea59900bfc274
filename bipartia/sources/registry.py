"""Graphs taken from the given tables, and the same edges in SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from bipartia.functions import probability
from bipartia.model import BipartiteGraph

#: Edge queries in a dialect that Spark and DuckDB share.
SHARED = {
    "cust_part": "SELECT DISTINCT o_custkey AS u, l_partkey AS v FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "cust_supp": "SELECT DISTINCT o_custkey AS u, l_suppkey AS v FROM orders JOIN lineitem ON o_orderkey = l_orderkey",
    "supp_part": "SELECT DISTINCT l_suppkey AS u, l_partkey AS v FROM lineitem",
    "order_part": "SELECT DISTINCT l_orderkey AS u, l_partkey AS v FROM lineitem",
    "order_supp": "SELECT DISTINCT l_orderkey AS u, l_suppkey AS v FROM lineitem",
    "user_hour": "SELECT DISTINCT user_id AS u, date_trunc('hour', ts) AS v FROM events",
    "user_prop": "SELECT DISTINCT user_id AS u, CAST(regexp_extract(props, '([0-9]+)', 1) AS BIGINT) AS v FROM events",
    "user_type": "SELECT DISTINCT user_id AS u, event_type AS v FROM events",
    "nation_brandtype": "SELECT DISTINCT c_nationkey AS u, concat(p_brand, '/', p_type) AS v FROM customer JOIN orders ON c_custkey = o_custkey JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey",
}
#: Edge queries whose dialects differ: Spark's, DuckDB's.
OWN = {
    "doc_line": (
        "SELECT DISTINCT doc_id AS u, v FROM (SELECT doc_id, explode(transform(split(text, '\\n'), x -> trim(x))) AS v FROM documents) WHERE length(v) > 0",
        "SELECT DISTINCT doc_id AS u, v FROM (SELECT doc_id, trim(unnest(string_split(text, chr(10)))) AS v FROM documents) WHERE length(v) > 0",
    ),
    "doc_token": (
        "SELECT DISTINCT doc_id AS u, v FROM (SELECT doc_id, explode(split(lower(text), '[^\\\\p{L}0-9]+')) AS v FROM documents) WHERE length(v) >= 8",
        "SELECT DISTINCT doc_id AS u, v FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(text), '[^\\p{L}0-9]+')) AS v FROM documents) WHERE length(v) >= 8",
    ),
    "conv_token": (
        "SELECT DISTINCT conv_id AS u, v FROM (SELECT conv_id, explode(split(lower(text), '[^\\\\p{L}0-9]+')) AS v FROM conversations) WHERE length(v) >= 8",
        "SELECT DISTINCT conv_id AS u, v FROM (SELECT conv_id, unnest(regexp_split_to_array(lower(text), '[^\\p{L}0-9]+')) AS v FROM conversations) WHERE length(v) >= 8",
    ),
    "bench_token": (
        "SELECT DISTINCT item_id AS u, v FROM (SELECT item_id, explode(split(lower(text), '[^\\\\p{L}0-9]+')) AS v FROM benchmark) WHERE length(v) >= 5",
        "SELECT DISTINCT item_id AS u, v FROM (SELECT item_id, unnest(regexp_split_to_array(lower(text), '[^\\p{L}0-9]+')) AS v FROM benchmark) WHERE length(v) >= 5",
    ),
    "page_link": (
        "SELECT DISTINCT page_id AS u, v FROM (SELECT page_id, explode(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS v FROM pages)",
        "SELECT DISTINCT page_id AS u, v FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]+)\"', 1)) AS v FROM pages)",
    ),
    "vec_dim": (
        "SELECT DISTINCT vec_id AS u, v FROM (SELECT vec_id, posexplode(embedding) AS (v, x) FROM embeddings) WHERE x > 0.1",
        "SELECT DISTINCT vec_id AS u, v FROM (SELECT vec_id, CAST(unnest(range(len(embedding))) AS INTEGER) AS v, unnest(embedding) AS x FROM embeddings) WHERE x > 0.1",
    ),
}
#: Measured values of edges, for weights by level.
LEVELS = {
    "vec_dim": "SELECT vec_id AS u, v, CAST(x AS DOUBLE) AS x FROM (SELECT vec_id, posexplode(embedding) AS (v, x) FROM embeddings) WHERE x > 0",
    "user_hour": "SELECT user_id AS u, date_trunc('hour', ts) AS v, value AS x FROM events WHERE value > 0",
}
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
GRAPHS = (*SHARED, *OWN)


def register(spark: SparkSession, sf_dir: str, tables: list[str] | None = None) -> None:
    """Temporary views of the tables."""
    for t in tables or TABLES:
        spark.read.parquet(f"{sf_dir}/{t}.parquet").createOrReplaceTempView(t)


def spark_sql(name: str) -> str:
    return SHARED.get(name) or OWN[name][0]


def duck_sql(name: str) -> str:
    return SHARED.get(name) or OWN[name][1]


def load(spark: SparkSession, sf_dir: str, name: str, weights: str | None = None) -> BipartiteGraph:
    """A graph of the registry.

    ``weights``: ``uniform``, ``normal`` (0.6, 0.2), ``rating`` (largest quantity / 50; cust_part, supp_part), or
    ``level`` (positive value / largest value; vec_dim, user_hour: edges are the positive values).
    """
    if weights == "level":
        register(spark, sf_dir, ["embeddings", "events"])
        rows = spark.sql(LEVELS[name])
        rows = rows.crossJoin(F.broadcast(rows.agg(F.max("x").alias("top"))))
        return BipartiteGraph.from_table(rows, "u", "v", F.col("x") / F.col("top"))
    sql = spark_sql(name)
    register(spark, sf_dir, [t for t in TABLES if t in sql.replace("(", " ").replace(")", " ").split()])
    if weights == "rating":
        sql = sql.replace("SELECT DISTINCT", "SELECT").replace(" AS v FROM", " AS v, l_quantity / 50 AS w FROM", 1)
        return BipartiteGraph.from_table(spark.sql(sql), "u", "v", "w")
    edges = spark.sql(sql)
    if weights is None:
        return BipartiteGraph(edges)
    return BipartiteGraph(edges.withColumn("pr", probability.normal(0.6, 0.2) if weights == "normal" else probability.uniform()))


def duck_edges(name: str, weights: str | None = None) -> str:
    if weights == "rating":
        return f"SELECT u, v, max(w) AS pr FROM ({duck_sql(name).replace('SELECT DISTINCT', 'SELECT').replace(' AS v FROM', ' AS v, l_quantity / 50 AS w FROM', 1)}) GROUP BY u, v"
    return duck_sql(name) if weights is None else f"SELECT u, v, {probability.uniform_sql()} AS pr FROM ({duck_sql(name)})"


def knn_graph(spark: SparkSession, sf_dir: str, k: int = 10) -> BipartiteGraph:
    """Each vector with its k nearest by cosine and itself, found block by block; ties go to smaller ids."""
    import numpy as np
    import pandas as pd

    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", F.col("embedding").cast("array<double>").alias("x"))
    blocks = max(1, -(-rows.count() // 4096))
    a = rows.withColumn("i", F.pmod(F.xxhash64("vec_id"), F.lit(blocks))).withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))
    b = rows.withColumn("j", F.pmod(F.xxhash64("vec_id"), F.lit(blocks))).withColumn("i", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))

    def best(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
        if not len(x) or not len(y):
            return pd.DataFrame({"u": [], "v": [], "s": []})
        y = y.sort_values("vec_id")
        one, two = np.stack(x["x"]), np.stack(y["x"])
        s = (one @ two.T) / np.linalg.norm(one, axis=1)[:, None] / np.linalg.norm(two, axis=1)[None, :]
        s = np.where(x["vec_id"].to_numpy()[:, None] == y["vec_id"].to_numpy()[None, :], -9.0, s.round(12))
        top = np.argsort(-s, axis=1, kind="stable")[:, :k]
        return pd.DataFrame({"u": np.repeat(x["vec_id"].to_numpy(), top.shape[1]), "v": y["vec_id"].to_numpy()[top].ravel(), "s": np.take_along_axis(s, top, 1).ravel()})

    from pyspark.sql import Window

    near = a.groupBy("i", "j").cogroup(b.groupBy("i", "j")).applyInPandas(best, "u long, v long, s double").where("s > -2")
    order = Window.partitionBy("u").orderBy(F.desc("s"), "v")
    kept = near.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k).select("u", "v")
    return BipartiteGraph(kept.unionByName(rows.select(F.col("vec_id").alias("u"), F.col("vec_id").alias("v"))).distinct())
