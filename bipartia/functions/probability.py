"""Edge probabilities that two engines compute alike: from hashes of the keys, or from measured values."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def key_text(*keys: str) -> Column:
    return F.concat_ws("|", *(F.col(k).cast("string") for k in keys))


def uniform(a: float = 0.01, b: float = 0.99, keys: tuple[str, str] = ("u", "v")) -> Column:
    """Uniform on [a, b], from the first 32 bits of a digest of both keys."""
    h = F.conv(F.substring(F.md5(key_text(*keys)), 1, 8), 16, 10).cast("double") / F.lit(4294967296.0)
    return F.lit(a) + F.lit(b - a) * h


def normal(mean: float, deviation: float, keys: tuple[str, str] = ("u", "v")) -> Column:
    """About normal: twelve uniforms from three digests, summed, scaled, and clamped to [0.01, 1]."""
    total = F.lit(0.0)
    for k in range(3):
        digest = F.md5(F.concat(key_text(*keys), F.lit(f"|{k}")))
        for i in range(4):
            total = total + F.conv(F.substring(digest, 1 + 8 * i, 8), 16, 10).cast("double") / F.lit(4294967296.0)
    return F.least(F.lit(1.0), F.greatest(F.lit(0.01), F.lit(mean) + F.lit(deviation) * (total - F.lit(6.0))))


def uniform_sql(a: float = 0.01, b: float = 0.99) -> str:
    """The same weights in DuckDB's dialect, over columns u and v."""
    return f"({a}::DOUBLE + {b - a}::DOUBLE * (('0x' || substr(md5(u::VARCHAR || '|' || v::VARCHAR), 1, 8))::BIGINT / 4294967296.0::DOUBLE))"
