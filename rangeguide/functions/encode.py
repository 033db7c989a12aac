"""Numbers for columns that are no numbers, keeping some locality; and a hash that any engine can repeat."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TWO31, TWO32 = 2**31, 2**32


def rank_code(df: DataFrame, column: str, out: str, limit: int = 1_000_000) -> DataFrame:
    """Dense rank of a string among the distinct values (0 first).

    The distinct values of a category are few; more than `limit` are refused, since they would be
    ranked in one task.  Codes come back by an ordinary join: Spark broadcasts them if small.
    """
    values = df.select(column).where(F.col(column).isNotNull()).distinct()
    found = [r[0] for r in values.limit(limit + 1).collect()]
    if len(found) > limit:
        raise ValueError(f"{column} has more than {limit} values; use prefix_code or bucket_hash")
    codes = df.sparkSession.createDataFrame([(v, k) for k, v in enumerate(sorted(found))] or [("", 0)], f"{column} string, {out} long")
    return df.join(codes, column, "left")


def prefix_code(column: Column, characters: int = 3) -> Column:
    """The first characters (ASCII) as a number to base 256."""
    total = F.lit(0.0)
    for k in range(characters):
        part = F.coalesce(F.ascii(F.substring(column, k + 1, 1)), F.lit(0))
        total = total * 256.0 + part
    return F.when(column.isNotNull(), total)


def time_code(column: Column, unit: str = "day", origin: str = "1995-01-01") -> Column:
    """Days, or seconds, since the origin, as a double.  Takes timestamps with or without a zone."""
    if unit == "day":
        return F.datediff(column.cast("date"), F.lit(origin).cast("date")).cast("double")
    micros = F.unix_micros(column.cast("timestamp")) - F.unix_micros(F.lit(f"{origin} 00:00:00").cast("timestamp"))
    return micros / 1e6


def bucket_hash(column: Column, buckets: list[str]) -> Column:
    """Rank of the value's range among sorted starts, plus a hash below 1: near values share the whole part."""
    rank = sum((F.when(column >= F.lit(b), 1).otherwise(0) for b in buckets), F.lit(0))
    digits = F.conv(F.substring(F.md5(column.cast("binary")), 1, 8), 16, 10).cast("long")  # a hash that every engine has
    return rank + F.pmod(digits, F.lit(1_000_000)) / 1e6


def portable_hash(key: Column, seed: int = 42) -> Column:
    """Multiplicative hash below 2**32 in plain integer arithmetic."""
    return F.pmod(F.pmod(key.cast("long"), F.lit(TWO31)) * F.lit(2654435761) + F.lit(seed), F.lit(TWO32))
