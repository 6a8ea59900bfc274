"""Edges from event streams: late duplicates dropped, graphs per window, counts per closed window."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bipartia.model import BipartiteGraph
from bipartia.operators.layer import layer_walk
from bipartia.session import shared_dir


def edge_stream(spark: SparkSession, path: str, u: str = "user_id", v: str = "event_type", ts: str = "ts", files: int = 8) -> DataFrame:
    """``ts, u, v`` as a stream over Parquet files."""
    schema = spark.read.parquet(path).schema
    path = f"{path[:-1]}[{path[-1]}]"  # a pattern, as a stream's plain path must be a folder
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files).parquet(path)
    return rows.select(F.col(ts).cast("timestamp").alias("ts"), F.expr(u).alias("u"), F.expr(v).alias("v")).where("u is not null and v is not null and ts is not null")


def windowed_edges(stream: DataFrame, size: str = "1 day", late: str = "2 hours") -> DataFrame:
    """``window_start, u, v, n``: distinct edges of each tumbling window and how often they occurred."""
    w = stream.withWatermark("ts", late).groupBy(F.window("ts", size).alias("w"), "u", "v").agg(F.count("*").alias("n"))
    return w.select(F.col("w.start").alias("window_start"), "u", "v", "n")


def first_edges(stream: DataFrame, size: str = "1 day", late: str = "2 hours") -> DataFrame:
    """``window_start, u, v``: each edge once a window, as soon as it is seen; a window's state goes with the watermark."""
    t = stream.select(F.window("ts", size)["start"].alias("window_start"), "u", "v")
    return t.withWatermark("window_start", late).dropDuplicates(["window_start", "u", "v"])


def enriched(stream: DataFrame, table: DataFrame, key: str) -> DataFrame:
    """Stream-static join: edges of a stream with the columns of a table whose ``key`` is the left vertex."""
    return stream.join(table, stream["u"] == table[key])


def followed(stream: DataFrame, first: str, then: str, seconds: int, late: str = "2 hours") -> DataFrame:
    """``u, t1, t2``: stream-stream join of a vertex's edges to ``first`` and to ``then`` at most ``seconds`` later."""
    one = stream.where(F.col("v") == first).select(F.col("u").alias("u1"), F.col("ts").alias("t1")).withWatermark("t1", late)
    two = stream.where(F.col("v") == then).select("u", F.col("ts").alias("t2")).withWatermark("t2", late)
    return one.join(two, F.expr(f"u = u1 and t2 >= t1 and t2 <= t1 + interval {seconds} seconds")).select("u", "t1", "t2")


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there now, with a checkpoint and a Parquet sink in the shared folder; reads the sink.

    An append-mode aggregate leaves windows that the watermark hasn't closed for a later run.
    """
    return drained_at(stream, mode)[0]


def drained_at(stream: DataFrame, mode: str = "append") -> tuple[DataFrame, str]:
    """What :func:`drained` gives, and the folder of its sink ``out`` and checkpoint ``state``."""
    spark = stream.sparkSession
    at = f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/stream-{uuid.uuid4().hex}"
    q = stream.writeStream.outputMode(mode).format("parquet").option("path", f"{at}/out").option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{at}/out"), at


def open_windows(spark: SparkSession, state: str) -> DataFrame:
    """``window_start, u, v, n`` of the windows of :func:`windowed_edges` that a drained stream left open in its state."""
    left = spark.read.format("statestore").load(state)
    w, u, v = (left.schema["key"].dataType.fieldNames()[k] for k in range(3))
    n = left.schema["value"].dataType.fieldNames()[0]
    return left.select(F.col("key")[w]["start"].alias("window_start"), F.col("key")[u].alias("u"), F.col("key")[v].alias("v"), F.col("value")[n].alias("n"))


def whole_windows(edges: DataFrame) -> DataFrame:
    """All windows of :func:`windowed_edges` over what is there now: those that closed, and the last from the state.

    An event that comes later than the watermark allows is dropped, as in any run of the stream.
    """
    spark = edges.sparkSession
    closed, at = drained_at(edges)
    return closed.unionByName(open_windows(spark, f"{at}/state"))


def windowed_biclique_count(stream: DataFrame, p: int, q: int, size: str = "7 days", late: str = "2 hours") -> DataFrame:
    """``window_start, n``: (p, q)-bicliques of each window's edges.

    Windows that close come in micro-batches; those still open when the input ends are counted from the state.
    """
    spark = stream.sparkSession
    at = f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/stream-{uuid.uuid4().hex}"

    def count(batch: DataFrame, number: int | str) -> None:
        # a batch holds the few windows that closed; each is one graph
        for r in batch.select("window_start").distinct().collect():
            g = BipartiteGraph(batch.where(F.col("window_start") == F.lit(r[0])).select("u", "v"))
            n = layer_walk(g, p, q, layer="u").select(F.lit(r[0]).cast("timestamp").alias("window_start"), "n")
            n.write.mode("overwrite").parquet(f"{at}/out/batch={number}-{r[0]:%Y%m%d%H%M%S}")  # a rerun of a batch replaces its files

    edges = windowed_edges(stream, size, late)
    q_ = edges.writeStream.outputMode("append").foreachBatch(count).option("checkpointLocation", f"{at}/state").trigger(availableNow=True).start()
    q_.awaitTermination()
    count(open_windows(spark, f"{at}/state"), "last")
    return spark.read.schema("window_start timestamp, n decimal(38,0)").option("recursiveFileLookup", "true").parquet(f"{at}/out")
