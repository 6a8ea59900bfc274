"""Rule-based quality, and a log-likelihood ratio of hashed word n-grams, in DataFrame functions alone."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPACE = r"[\x20\x09-\x0D]+"
SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = r"[#*$%&|<>]"
BUCKETS = 1 << 14
TRUSTED_ROWS = 20_000
MIN_SCORE = -0.15
SMOOTHING = 1.0


def words_of(text: Column) -> Column:
    """The words between ASCII white space, as an array; none for null."""
    bare = F.btrim(text, F.lit(SPACES))
    return F.when(F.coalesce(F.length(bare), F.lit(0)) == 0, F.array().cast("array<string>")).otherwise(F.split(bare, SPACE))


def repeat_words(words: str) -> dict[str, Column]:
    """Columns, in order, that end in the number of words in 3-word windows found twice or more.

    Windows are hashed to 64 bits; a hash's high bits and its position share one number, so sorting numbers puts equal
    windows side by side. Only texts in which a window repeats are sorted.
    """
    n = F.size(words)
    window = F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get(words, i), F.get(words, i + 1), F.get(words, i + 2)))
    pack = "array_sort(transform(__w, (h, i) -> shiftleft(h, __b) | cast(i as bigint)))"
    twice = "filter(__s, (x, k) -> shiftright(x, __b) = shiftright(get(__s, k - 1), __b) or shiftright(x, __b) = shiftright(get(__s, k + 1), __b))"
    at = f"array_sort(transform({twice}, x -> x & (shiftleft(1L, __b) - 1)))"
    covered = "aggregate(transform(__p, (p, k) -> least(3L, coalesce(get(__p, k + 1) - p, 3L))), 0L, (a, x) -> a + x)"
    return {
        "__w": F.when(n >= 3, window),
        "__b": F.length(F.bin(n.cast("long"))),
        "__s": F.expr(f"case when size(array_distinct(__w)) < size(__w) then {pack} end"),
        "__p": F.expr(f"case when __s is not null then {at} end"),
        "n_repeat_words": F.expr(f"case when __p is not null then {covered} else 0L end"),
    }


BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")


def base_measures(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds ``__words`` and the columns of ``BASE``, which must not be there, to every row."""
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.withColumn("__text", text).withColumn("__words", words_of(F.col("__text")))
    lines = F.filter(F.split("__text", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    rows = rows.withColumns({
        "n_words": F.size("__words").cast("long"),
        "word_chars": F.length(F.array_join("__words", "")).cast("long"),
        "n_symbols": F.regexp_count("__text", F.lit(SYMBOLS)).cast("long"),
        "__lines": lines,
    })
    rows = rows.withColumn("n_dup_lines", (F.size("__lines") - F.size(F.array_distinct("__lines"))).cast("long")).drop("__text", "__lines")
    for name, made in repeat_words("__words").items():
        rows = rows.withColumn(name, made)
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return rows.withColumn("base_failed", failed).drop("__w", "__b", "__s", "__p")


def grams(words: str, buckets: int = BUCKETS) -> Column:
    """Hash buckets of the words and word pairs of a text."""
    one = f"transform({words}, w -> cast(pmod(xxhash64(w), {buckets}) as int))"
    two = f"transform({words}, (w, i) -> cast(pmod(xxhash64(get({words}, i - 1), w), {buckets}) as int))"
    return F.expr(f"concat({one}, {two})")


def trusted_ids(labels: DataFrame, rows: int = TRUSTED_ROWS) -> DataFrame:
    """At most ``rows`` ids of documents labelled as good, in order of a hash."""
    good = labels.where("quality = 1 and doc_id is not null").select("doc_id").distinct()
    return good.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)


def ratio_table(docs: DataFrame, labels: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", buckets: int = BUCKETS, trusted_rows: int = TRUSTED_ROWS) -> list[float]:
    """Log ratio, bucket by bucket, of the trusted and the raw multinomial.

    Raw counts cover all documents. Trusted ones come from at most ``trusted_rows`` labelled documents, a documented
    bound on what is fitted to. The driver gets one row per bucket.
    """
    good = F.broadcast(trusted_ids(labels, trusted_rows).select(F.col("doc_id").alias("__good")))
    rows = docs.select(F.col(id_col).alias("__id"), words_of(F.col(text_col).cast("string")).alias("__words"))
    rows = rows.join(good, F.col("__id") == F.col("__good"), "left").select("__good", grams("__words", buckets).alias("g"))
    # explode() would add a filter on the arrays' sizes, pushed below the split, that makes the words anew for each gram
    counted = rows.select(F.col("__good").isNotNull().cast("long").alias("t"), F.explode_outer("g").alias("g")).where("g is not null").groupBy("g").agg(F.count("*").alias("raw"), F.sum("t").alias("trusted"))
    found = counted.collect()
    raw_all, trusted_all = sum(r["raw"] for r in found), sum(r["trusted"] for r in found)
    base = math.log((raw_all + SMOOTHING * buckets) / (trusted_all + SMOOTHING * buckets)) if trusted_all else 0.0
    table = [base] * buckets
    for r in found:
        table[r["g"]] = math.log((r["trusted"] + SMOOTHING) / (r["raw"] + SMOOTHING)) + base if trusted_all else 0.0
    return table


def scored(measured: DataFrame, table: list[float], words: str = "__words") -> DataFrame:
    """Adds ``score``: the mean log ratio of a text's grams, 0 for a text without words."""
    text = ",".join(f"{x:.4f}" for x in table)
    rows = measured.withColumn("__g", grams(words, len(table)))
    ratios = F.split(F.lit(text), ",").cast("array<double>")  # folded to one constant
    total = F.aggregate("__g", F.lit(0.0), lambda a, g: a + F.get(ratios, g))
    return rows.withColumn("score", F.when(F.size("__g") > 0, F.round(total / F.size("__g"), 6)).otherwise(F.lit(0.0))).drop("__g")


def judged(docs: DataFrame, table: list[float], text_col: str = "text", min_score: float = MIN_SCORE) -> DataFrame:
    rows = scored(base_measures(docs, text_col), table).drop("__words")
    return rows.withColumn("kept", ~F.col("base_failed") & (F.col("score") >= min_score))


def quality_rules(docs: DataFrame, labels: DataFrame, *, min_score: float = MIN_SCORE, id_col: str = "doc_id", text_col: str = "text", trusted_rows: int = TRUSTED_ROWS) -> DataFrame:
    """``doc_id``, the base measures, the length-normalised ratio ``score`` and the verdict ``kept`` of every document.

    A document is kept if no base rule failed and its mean log ratio is at least ``min_score``. Null and empty texts
    have no words and fail. Rows with null or repeated ids are judged one by one. Without trusted documents every
    ratio is 0 and the base rules alone decide. An empty table gives an empty result. Other columns are ignored.
    """
    table = ratio_table(docs, labels, id_col=id_col, text_col=text_col, trusted_rows=trusted_rows)
    narrow = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("__from"))
    return judged(narrow, table, "__from", min_score).drop("__from")


def keep_good(docs: DataFrame, labels: DataFrame, *, min_score: float = MIN_SCORE, id_col: str = "doc_id", text_col: str = "text", trusted_rows: int = TRUSTED_ROWS) -> DataFrame:
    """The rows of ``docs`` that :func:`quality_rules` keeps, all columns, without a shuffle of texts."""
    table = ratio_table(docs, labels, id_col=id_col, text_col=text_col, trusted_rows=trusted_rows)
    boxed = docs.select(F.struct(*docs.columns).alias("__row"), F.col(text_col).alias("__from"))
    # the filter must not be pushed below the measures, which it would repeat in each of its terms; this column stops it
    rows = judged(boxed, table, "__from", min_score).withColumn("__at", F.monotonically_increasing_id())
    return rows.where("kept and __at >= 0").select("__row.*")
