"""Hash numbers that decide samples: reproducible under any partitioning."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Range of the portable hash: the first 8 hex digits of md5("seed:key").
PORTABLE_RANGE = 1 << 32


def key_text(keys: list[str]) -> Column:
    return F.concat_ws("|", *[F.col(k).cast("string") for k in keys])


def portable(keys: list[str], seed: int) -> Column:
    """A number below 2**32 that plain SQL engines compute alike."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), key_text(keys))), 1, 8), 16, 10).cast("long")


def fast(keys: list[str], seed: int) -> Column:
    """The same range by Spark's own 64-bit hash: several times cheaper, Spark only."""
    return F.shiftrightunsigned(F.xxhash64(*keys, F.lit(seed)), 32)


def unit(keys: list[str], seed: int, kind: str = "portable") -> Column:
    """Uniform in [0, 1)."""
    return (portable(keys, seed) if kind == "portable" else fast(keys, seed)) / F.lit(float(PORTABLE_RANGE))
