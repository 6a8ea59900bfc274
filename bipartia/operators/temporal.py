"""Joins on time for weighting and building graphs: interval pairs and as-of values, in buckets of time."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def co_occurrences(rows: DataFrame, key: str, ts: str, id_col: str, seconds: int) -> DataFrame:
    """``key, one, two``: ids of rows of one key at most ``seconds`` apart, the earlier first, ties by id.

    A row meets its own bucket of time and the next one, so the join is an equality on key and bucket, and a frequent
    key is many groups. Rows with a null key or time meet nothing.
    """
    width = seconds * 1_000_000
    t = rows.select(F.col(key).alias("key"), F.unix_micros(F.col(ts).cast("timestamp")).alias("t"), F.col(id_col).alias("id")).where("key is not null and t is not null")
    bucket = F.floor(F.col("t") / width)
    one = t.select("key", F.col("t").alias("t1"), F.col("id").alias("one"), F.explode(F.array(bucket, bucket + 1)).alias("b"))
    two = t.select("key", F.col("t").alias("t2"), F.col("id").alias("two"), bucket.alias("b"))
    near = one.join(two, ["key", "b"]).where(f"t2 - t1 <= {width} and (t1 < t2 or (t1 = t2 and one < two))")
    return near.select("key", "one", "two")


def as_of(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, bucket_days: int = 30) -> DataFrame:
    """``left`` with ``value`` of the last row of ``right`` of the same key at or before ``ts``; null if there is none.

    Both tables have ``key`` and ``ts``. Of equal times the largest value counts. Rows meet inside buckets of time, and
    a bucket takes what the buckets before it end with, so a frequent key isn't one task.
    """
    names = [f"__l{k}" for k in range(len(left.columns))]
    own = left.toDF(*names)
    k, t = (F.col(names[left.columns.index(c)]) for c in (key, ts))
    known = right.where(F.col(key).isNotNull() & F.col(ts).isNotNull() & F.col(value).isNotNull())
    rows = own.select(k.alias("__k"), t.alias("__t"), F.lit(1).alias("__side"), F.lit(None).cast(dict(right.dtypes)[value]).alias("__v"), F.struct(*names).alias("__row"))
    rows = rows.unionByName(known.select(F.col(key).alias("__k"), F.col(ts).alias("__t"), F.lit(0).alias("__side"), F.col(value).alias("__v")), allowMissingColumns=True)
    rows = rows.withColumn("__b", F.floor(F.unix_micros(F.col("__t").cast("timestamp")) / (bucket_days * 86_400_000_000)))
    inside = Window.partitionBy("__k", "__b").orderBy("__t", "__side", "__v").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = rows.withColumn("__in", F.last("__v", ignorenulls=True).over(inside)).where("__side = 1")
    ends = rows.groupBy("__k", "__b").agg(F.max(F.when(F.col("__side") == 0, F.struct("__t", "__v")))["__v"].alias("__end"))
    before = Window.partitionBy("__k").orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)
    carried = ends.select("__k", "__b", F.last("__end", ignorenulls=True).over(before).alias("__carry"))
    out = found.join(carried.toDF("__ck", "__cb", "__carry"), (F.col("__k") == F.col("__ck")) & (F.col("__b") == F.col("__cb")), "left")
    return out.select(*(F.col("__row")[n].alias(c) for n, c in zip(names, left.columns)), F.coalesce("__in", "__carry").alias(value))


def degree_curve(degrees: DataFrame) -> DataFrame:
    """``deg, n, edges, share, lower, higher``: for each degree, vertices, edges up to it, neighbours in the order.

    The window runs over distinct degrees, of which a graph of m edges has at most about the root of 2 m.
    """
    by = Window.orderBy("deg")
    t = degrees.groupBy("deg").agg(F.count("*").alias("n"))
    up = F.sum(F.col("deg") * F.col("n")).over(by.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    every = F.sum(F.col("deg") * F.col("n")).over(Window.partitionBy())
    return t.select("deg", "n", up.alias("edges"), F.round(up / every, 9).alias("share"), F.lag("deg").over(by).alias("lower"), F.lead("deg").over(by).alias("higher"))
