"""Byte-balanced shards of indivisible groups by largest differencing (Karmarkar-Karp) of partial partitions."""

from __future__ import annotations

import heapq

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from bipartia.session import cut

SHARDS = 8
#: Groups below a share of the bytes are dealt, by hash, to so many chunks, and a chunk moves as one.
CHUNKS = 8192
#: A group of at least total / (shards * LARGE) bytes is a unit of its own; there are at most shards * LARGE of them.
LARGE = 512
SALTS = 64


def differencing(sizes: list[int], parts: int) -> list[int]:
    """The part of each item. Partial partitions with the largest spread are combined in opposite order, until one is left."""
    if not sizes:
        return []
    sums: list[list[int]] = [[0] * (parts - 1) + [s] for s in sizes]  # ascending
    merged: list[tuple | None] = [None] * len(sizes)
    heap = [(-(x[-1] - x[0]), k) for k, x in enumerate(sums)]
    heapq.heapify(heap)
    while len(heap) > 1:
        (_, a), (_, b) = heapq.heappop(heap), heapq.heappop(heap)
        both = [x + y for x, y in zip(sums[a], reversed(sums[b]))]
        order = sorted(range(parts), key=both.__getitem__)
        own = [both[k] for k in order]
        to = [0] * parts
        for new, old in enumerate(order):
            to[old] = new
        merged.append((a, b, to))
        sums[a] = sums[b] = []
        sums.append([x - own[0] for x in own])
        heapq.heappush(heap, (-(own[-1] - own[0]), len(sums) - 1))
    out = [0] * len(sizes)
    stack = [(heap[0][1], list(range(parts)))]
    while stack:
        k, named = stack.pop()
        node = merged[k]
        if node is None:
            out[k] = named[parts - 1]
        else:
            a, b, to = node
            slots = [named[x] for x in to]
            stack += [(a, slots), (b, slots[::-1])]
    return out


def shards(docs: DataFrame, *, parts: int = SHARDS, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``doc_id, size, text_crc32, law, shard, slot, grown_shard`` of every document, with nearly equal bytes per shard.

    Equal texts are one group and stay together. The driver gets at most ``CHUNKS + parts * LARGE`` units, whatever
    the size of the table: large groups, and chunks of small groups. ``slot`` numbers the rows of a shard from 0, from
    the running counts of units and row numbers inside a unit; large units are numbered in 64 salted slices.

    Null texts count as empty ones and are one group with them. Rows with null or repeated ids are placed like others.
    A group with more than an eighth of the bytes takes a shard beyond the mean, as it can't be divided. An empty
    table gives an empty result. Other columns are ignored.
    """
    spark = docs.sparkSession
    text = F.coalesce(F.col(text_col).cast("string"), F.lit("")).cast("binary")
    rows = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text).alias("text_crc32"), F.unhex(F.md5(text)).alias("g"))
    rows = cut(rows, "sized")
    groups = cut(rows.groupBy("g").agg(F.sum("size").alias("bytes")), "groups")
    total = groups.agg(F.sum("bytes")).first()[0] or 0
    large = groups.where(F.col("bytes") * parts * LARGE >= total).orderBy("g").collect()
    named = F.broadcast(spark.createDataFrame([(bytes(r["g"]), CHUNKS + k) for k, r in enumerate(large)], "g binary, own int"))
    rows = rows.join(named, "g", "left").withColumn("unit", F.coalesce("own", F.pmod(F.xxhash64("g"), F.lit(CHUNKS)).cast("int")))
    salt = F.when(F.col("own").isNotNull(), F.pmod(F.xxhash64("doc_id"), F.lit(SALTS))).otherwise(0).cast("int")
    rows = rows.select("doc_id", "size", "text_crc32", "unit", salt.alias("salt"))
    counts = cut(rows.groupBy("unit", "salt").agg(F.count("*").alias("n"), F.sum("size").alias("bytes")), "units")
    weight = {r["unit"]: r["bytes"] for r in counts.groupBy("unit").agg(F.sum("bytes").alias("bytes")).collect()}
    units = sorted(weight, key=lambda u: (-weight[u], u))
    shard = differencing([weight[u] for u in units], parts)
    placed = F.broadcast(spark.createDataFrame(list(zip(units, shard)), "unit int, shard int"))
    running = Window.partitionBy("shard").orderBy("unit", "salt").rowsBetween(Window.unboundedPreceding, -1)  # of units, not rows
    at = counts.join(placed, "unit").select("unit", "salt", "shard", F.coalesce(F.sum("n").over(running), F.lit(0)).alias("before"))
    order = Window.partitionBy("unit", "salt").orderBy("doc_id")
    out = rows.withColumn("r", F.row_number().over(order)).join(at, ["unit", "salt"])
    return out.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", (F.col("before") + F.col("r") - 1).cast("long").alias("slot"), F.lit(None).cast("int").alias("grown_shard"))
