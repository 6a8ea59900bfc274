"""Exact binomials and subsets inside DataFrames."""

from __future__ import annotations

import math
from collections.abc import Iterator
from decimal import Decimal

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

COUNT = T.DecimalType(38, 0)
#: Numbers beyond 38 digits are summed in limbs of so many digits.
LIMB = 18


def choose(size: Column, k: int, top: int) -> Column:
    """C(size, k) of sizes up to ``top``, exact in 38 digits; larger values raise.

    Spark's integers compute it where every step fits in 64 bits; else Python's do, a batch of sizes at a time.
    """
    if k == 0:
        return F.lit(1).cast(COUNT)
    if max(math.comb(top, i) * i for i in range(1, k + 1)) < 1 << 63:
        c = size.cast("long")
        for i in range(1, k):  # each quotient is a binomial, so the division is exact
            c = F.call_function("div", c * (size - i), F.lit(i + 1).cast("long"))
        return F.when(size >= k, c).otherwise(F.lit(0)).cast(COUNT)

    @F.pandas_udf(COUNT)
    def exact(sizes: pd.Series) -> pd.Series:
        found = {n: math.comb(int(n), k) for n in sizes.unique()}
        if max(found.values(), default=0) >= 10**38:
            raise OverflowError(f"a binomial over {k} has more than 38 digits")
        return sizes.map({n: Decimal(c) for n, c in found.items()})

    return exact(size.cast("long"))


def _long_sum(counted: DataFrame, k: int, by: list[str]) -> DataFrame:
    """``by, n``: sums of times * C(size, k) of any length, as text."""
    schema = T.StructType([*(counted.schema[c] for c in by), T.StructField("limb", T.IntegerType()), T.StructField("part", COUNT)])

    def limbs(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            rows = []
            for *key, size, times in pdf[[*by, "size", "times"]].itertuples(index=False):
                rest, at = int(times) * math.comb(int(size), k), 0
                while rest or not at:
                    rest, low = divmod(rest, 10**LIMB)
                    rows.append((*key, at, Decimal(low)))
                    at += 1
            yield pd.DataFrame(rows, columns=[*by, "limb", "part"])

    parts = counted.select(*by, "size", "times").mapInPandas(limbs, schema).groupBy(*by, "limb").agg(F.sum("part").cast(COUNT).alias("part"))
    held = F.array_sort(F.collect_list(F.struct("limb", "part")))  # a few limbs for each sum
    got = (parts.groupBy(*by) if by else parts).agg(held.alias("limbs"))
    base = F.lit(Decimal(10**LIMB))
    start = F.struct(F.lit(0).cast("long").alias("carry"), F.lit("").alias("text"))

    def carried(acc: Column, x: Column) -> Column:
        t = (x["part"] + acc["carry"]).cast(COUNT)
        low = (t % base).cast(T.DecimalType(LIMB, 0)).cast("string")
        return F.struct(F.call_function("div", t, base).alias("carry"), F.concat(F.lpad(low, LIMB, "0"), acc["text"]).alias("text"))

    digits = F.aggregate("limbs", start, carried, lambda acc: F.concat(acc["carry"].cast("string"), acc["text"]))
    return got.select(*by, F.coalesce(F.nullif(F.regexp_replace(digits, "^0+", ""), F.lit("")), F.lit("0")).alias("n"))


def binomial_sum(sizes: DataFrame, k: int, by: list[str] | None = None, *, wide: bool = False) -> DataFrame:
    """``n``: sum of C(size, k) over rows ``size[, n]`` (n: how often; 1 if absent), in total or for each value of ``by``.

    Sizes are counted first, so a binomial is made once for each size. ``n`` is a decimal of 38 digits, and more raise;
    with ``wide`` it is text, exact at any length. The driver asks for the largest size and the number of rows, which
    decide whether 38 digits can be exceeded.
    """
    by = by or []
    n = F.col("n") if "n" in sizes.columns else F.lit(1)
    counted = sizes.where(F.col("size") >= k).groupBy(*by, F.col("size").cast("long").alias("size")).agg(F.sum(n.cast(COUNT)).alias("times"))
    top, rows = counted.agg(F.max("size"), F.sum("times")).first()
    if math.comb(top or 0, k) * int(rows or 0) < 10**38:
        each = counted.select(*by, (F.col("times") * choose(F.col("size"), k, top or 0)).cast(COUNT).alias("c"))
        total = F.coalesce(F.sum("c").cast(COUNT), F.lit(0).cast(COUNT))
        out = (each.groupBy(*by) if by else each).agg(total.alias("n"))
        return out.withColumn("n", F.col("n").cast("string")) if wide else out
    out = _long_sum(counted, k, by)
    short = F.when(F.length("n") <= 38, F.col("n")).otherwise(F.raise_error(F.concat(F.lit("a count has more than 38 digits: "), "n")))
    return out if wide else out.withColumn("n", short.cast(COUNT))


def subsets(df: DataFrame, column: str, k: int, into: list[str]) -> DataFrame:
    """Every k-subset of an array column, a row each, in array order; elements in the columns ``into``."""
    out = df.withColumn("__at", F.lit(-1))
    for name in into[:k]:
        out = out.select("*", F.posexplode(column).alias("__p", name)).where("__p > __at").drop("__at").withColumnRenamed("__p", "__at")
    return out.drop("__at", column)
