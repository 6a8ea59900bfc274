"""A bounded filter that keeps wide rows out of a shuffle before they are joined by id."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Bits of a filter: 16 for each id, 2**27 (16 MB) at most. Beyond that more other rows pass; none that belongs is lost.
BITS_PER_ID, LEAST_BITS, MOST_BITS = 16, 16, 27


def among(rows: DataFrame, column: str, ids: DataFrame) -> DataFrame:
    """Rows whose ``column`` is among ``ids`` (one column), and a few others; nulls go.

    The ids set bits of a bitmap of bounded size, which is broadcast in rows of 4 KB and looked up by Spark's own
    expressions, so rows that can't join are gone before they are shuffled. An empty ``ids`` leaves no row.
    """
    n = max(1, ids.count())
    bits = 1 << min(MOST_BITS, max(LEAST_BITS, (BITS_PER_ID * n - 1).bit_length()))
    place = lambda c: F.pmod(F.xxhash64(c.cast("long")), F.lit(bits))
    own = ids.select(F.col(ids.columns[0]).alias("id")).where("id is not null").select(place(F.col("id")).alias("p"))
    maps = own.groupBy(F.bitmap_bucket_number("p").alias("__bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("__map"))
    at = place(F.col(column))
    found = rows.where(F.col(column).isNotNull()).withColumns({"__bucket": F.bitmap_bucket_number(at), "__bit": F.bitmap_bit_position(at)})
    found = found.join(F.broadcast(maps), "__bucket")
    byte = F.conv(F.hex(F.expr("substring(__map, cast(__bit div 8 as int) + 1, 1)")), 16, 10).cast("long")
    return found.where(F.getbit(byte, F.pmod("__bit", F.lit(8)).cast("int")) == 1).select(*rows.columns)
