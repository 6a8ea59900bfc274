"""Mixing sources to target weights by systematic sampling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bipartia.session import cut

WEIGHTS = (5, 2, 1)
CAP = 3
SALTS = 64
BAND = 16
WORDS = r"[^\x20\x09-\x0D]+"

def word_count(text: Column) -> Column:
    """Words between ASCII white space; 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORDS)), F.lit(0)).cast("long")


def source_targets(sizes: DataFrame, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP) -> DataFrame:
    """Adds ``target`` to ``sizes (key, size)``, a row per source.

    Sources take the weights in order of ``key``, repeating, and share the sum of all sizes. A target stops at ``cap``
    times its source's size and the excess is shared again by weight. The limit of these rounds is a water level: the
    target is min(cap * size, level * weight). With sources in order of cap * size / weight, those before the first one
    that isn't above its level are capped. Only the table of sources passes through these windows.
    """
    by_key = Window.orderBy("key")
    w = F.element_at(F.lit(list(weights)), (F.pmod(F.row_number().over(by_key) - 1, F.lit(len(weights))) + 1).cast("int")).cast("double")
    t = sizes.withColumn("w", w).withColumn("most", (F.lit(cap) * F.col("size")).cast("double"))
    t = t.withColumn("ratio", F.col("most") / F.col("w"))
    before = Window.orderBy("ratio", "key").rowsBetween(Window.unboundedPreceding, -1)
    every = Window.partitionBy()
    free = F.sum("size").over(every) - F.coalesce(F.sum("most").over(before), F.lit(0.0))
    heavy = F.sum("w").over(every) - F.coalesce(F.sum("w").over(before), F.lit(0.0))
    t = t.withColumn("level", free / heavy).withColumn("at", F.row_number().over(Window.orderBy("ratio", "key")))
    final = F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("at", "level"))).over(every)["level"]
    return t.select("key", "size", F.least(F.col("most"), final * F.col("w")).alias("target"))


def random_offset(key: Column, seed: str) -> Column:
    """A multiple of 2**-20 in [0, 1) for each source."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(seed), key).cast("binary")), 1, 5), 16, 10).cast("double") / F.lit(1048576.0)


def with_copies(docs: DataFrame, *, weights: tuple[int, ...] = WEIGHTS, cap: int = CAP, seed: str = "mix", id_col: str = "doc_id", source_col: str = "source", text_col: str = "text", size_col: str | None = None) -> DataFrame:
    """Adds ``__size, __s, __target, __copies`` to every row: its words, its source's words and target, its copies.

    Within a source, rows stand in order of size, and every row expects target / size-of-source copies. Running sums of
    that plus one random offset are cut at the integers: a row gets a copy for each integer that its step crosses. In
    order of size neighbours can stand in for one another, so a source's words stay near its target.

    Ranks are sums over groups of equal source, size and id remainder, and row numbers inside a group, so no group is
    larger than a 64th of the rows of one size in one source. The groups' sums run inside bands of 16 sizes, at most
    1,024 groups each, and over the bands' totals, so a large source isn't one task. Equal rows may swap places. Null sources are one source,
    in last place; null texts count 0 words and get copies like others; an empty table stays empty.
    """
    size = F.col(size_col) if size_col else word_count(F.col(text_col))
    key = F.when(F.col(source_col).isNull(), F.lit("1")).otherwise(F.concat(F.lit("0"), F.col(source_col)))
    rows = docs.withColumns({"__key": key, "__size": size, "__salt": F.coalesce(F.pmod(F.col(id_col), F.lit(SALTS)), F.lit(0)).cast("int")})
    groups = cut(rows.groupBy("__key", "__size", "__salt").agg(F.count("*").alias("n")), "mix")
    targets = source_targets(groups.groupBy(F.col("__key").alias("key")).agg(F.sum(F.col("__size") * F.col("n")).alias("size")), weights, cap)
    band = F.floor(F.col("__size") / BAND)
    below = Window.partitionBy("__key").orderBy("__band").rowsBetween(Window.unboundedPreceding, -1)
    bands = groups.groupBy("__key", band.alias("__band")).agg(F.sum("n").alias("n")).select("__key", "__band", F.coalesce(F.sum("n").over(below), F.lit(0)).alias("__below"))
    running = Window.partitionBy("__key", "__band").orderBy("__size", "__salt").rowsBetween(Window.unboundedPreceding, -1)
    groups = groups.withColumn("__band", band).join(bands, ["__key", "__band"])
    groups = groups.select("__key", "__size", "__salt", (F.col("__below") + F.coalesce(F.sum("n").over(running), F.lit(0))).alias("__before"))
    told = targets.select(F.col("key").alias("__key"), F.col("size").alias("__s"), F.col("target").alias("__target"), random_offset(F.col("key"), seed).alias("__offset"))
    placed = groups.join(told, "__key")
    within = Window.partitionBy("__key", "__size", "__salt").orderBy(id_col)
    ranked = rows.withColumn("__rank", F.row_number().over(within)).join(placed, ["__key", "__size", "__salt"])
    rate = F.when(F.col("__s") > 0, F.col("__target") / F.col("__s")).otherwise(F.lit(1.0))
    rank = (F.col("__before") + F.col("__rank")).cast("double")
    copies = (F.floor(rank * rate + F.col("__offset")) - F.floor((rank - 1) * rate + F.col("__offset"))).cast("long")
    return ranked.withColumn("__copies", copies).drop("__key", "__salt", "__before", "__rank", "__offset")


def mixed_report(docs: DataFrame, **how) -> DataFrame:
    """``doc_id, size, source_size, target, taken`` of every document."""
    id_col, source_col, text_col = (how.get(k, d) for k, d in (("id_col", "doc_id"), ("source_col", "source"), ("text_col", "text")))
    narrow = cut(docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), word_count(F.col(text_col)).alias("size")), "sizes")
    out = with_copies(narrow, **{k: v for k, v in how.items() if k not in ("id_col", "source_col", "text_col")}, size_col="size")
    return out.select("doc_id", "size", F.col("__s").alias("source_size"), F.col("__target").alias("target"), (F.col("__copies") * F.col("size")).alias("taken"))


def mix(docs: DataFrame, **how) -> DataFrame:
    """The mixture itself: the rows of ``docs``, each as often as it was drawn, with the columns of ``docs``."""
    names = [f"{c}{k}" for k, c in enumerate(docs.columns)]  # no name of the operator's own is among these
    named = {k: names[docs.columns.index(how.get(k, c))] for k, c in (("id_col", "doc_id"), ("source_col", "source"), ("text_col", "text"))}
    if how.get("size_col"):
        named["size_col"] = names[docs.columns.index(how["size_col"])]
    out = with_copies(docs.toDF(*names), **how | named).where("__copies > 0")
    drawn = out.withColumn("__copies", F.explode(F.sequence(F.lit(1).cast("long"), F.col("__copies"))))
    return drawn.select(*names).toDF(*docs.columns)


ORACLE = r"""
WITH sized AS (
  SELECT doc_id, CASE WHEN source IS NULL THEN '1' ELSE '0' || source END AS k,
         CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS size
  FROM documents),
src AS (SELECT k, CAST(sum(size) AS BIGINT) AS s FROM sized GROUP BY k),
weighted AS (SELECT k, s, CAST([5, 2, 1][1 + (row_number() OVER (ORDER BY k) - 1) % 3] AS DOUBLE) AS w, CAST(3 * s AS DOUBLE) AS most FROM src),
levels AS (
  SELECT *, most / w AS ratio,
         (sum(s) OVER () - coalesce(sum(most) OVER (ORDER BY most / w, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
         / (sum(w) OVER () - coalesce(sum(w) OVER (ORDER BY most / w, k ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS level,
         row_number() OVER (ORDER BY most / w, k) AS pos
  FROM weighted),
targets AS (
  SELECT k, s, least(most, w * (SELECT level FROM levels WHERE level <= ratio ORDER BY pos LIMIT 1)) AS target,
         CAST(('0x' || substr(md5('mix' || k), 1, 5)) AS BIGINT) / 1048576.0::DOUBLE AS u
  FROM levels),
ranked AS (
  SELECT doc_id, size, s, target, u, CASE WHEN s > 0 THEN target / s ELSE 1.0::DOUBLE END AS rate,
         CAST(row_number() OVER (PARTITION BY k ORDER BY size, ((doc_id % 64) + 64) % 64, doc_id) AS DOUBLE) AS r
  FROM sized JOIN targets USING (k))
SELECT doc_id, size, s AS source_size, target,
       CAST(size * (floor(r * rate + u) - floor((r - 1) * rate + u)) AS BIGINT) AS taken
FROM ranked
"""
