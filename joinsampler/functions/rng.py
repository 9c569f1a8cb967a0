"""Counter-based random numbers: a draw is a function of the seed and its own coordinates, never of row order.

A retried or speculative task therefore makes the same draws. Each coordinate tuple is one independent stream.
"""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

BITS = 60
#: What a random number is for; part of its coordinates.
ROLES = ("bucket", "cut", "set", "accept", "order", "permute", "chunk", "chunk-cut")
BIG = "decimal(38,0)"


def random60(seed: int, *coordinates: Column | str | int, backend: str = "xxhash64") -> Column:
    """60 random bits. ``portable`` (md5) gives the same value in any SQL engine; the default is faster."""
    parts = [F.lit(c) if isinstance(c, (int, str)) else c for c in coordinates]
    if backend == "portable":
        text = F.concat_ws("|", F.lit(str(seed)), *(F.coalesce(p.cast("string"), F.lit("")) for p in parts))
        return F.conv(F.substring(F.md5(text), 1, 15), 16, 10).cast("long")
    return F.xxhash64(F.lit(seed), *parts).bitwiseAND(F.lit((1 << BITS) - 1))


def below(bits: Column, w: Column) -> Column:
    """Uniform in [0, w) from 60 random bits: floor(bits * w / 2**60) in exact decimals.

    Decimal division would round, so the remainder is taken off first. The bias of a value is under w / 2**60.
    """
    x = (bits.cast("decimal(19,0)") * w.cast("decimal(19,0)")).cast(BIG)
    unit = F.lit(1 << BITS).cast("decimal(19,0)")
    return ((x - x % unit) / unit).cast(BIG)


def below_long(bits: Column, n: Column) -> Column:
    """Uniform in [0, n) for n below 2**30 or so: bias under n / 2**60."""
    return bits % n


def register_sql(spark: SparkSession) -> None:
    """SQL twins: ``portable60(text)`` gives the portable random bits, ``uniform_below(bits, w)`` scales them to [0, w)."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION portable60(s STRING) RETURNS BIGINT RETURN CAST(conv(substr(md5(s), 1, 15), 16, 10) AS BIGINT)")
    x = "CAST(CAST(h AS DECIMAL(19, 0)) * CAST(w AS DECIMAL(19, 0)) AS DECIMAL(38, 0))"
    unit = f"CAST({1 << BITS} AS DECIMAL(19, 0))"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION uniform_below(h BIGINT, w BIGINT) RETURNS BIGINT RETURN CAST(({x} - {x} % {unit}) / {unit} AS BIGINT)")
