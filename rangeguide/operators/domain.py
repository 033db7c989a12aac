"""Domains of explored dimensions and normalisation to them."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Bounds = dict[str, tuple[float, float]]


def clean(column: str) -> Column:
    """A dimension as a double; NaN counts as null."""
    c = F.col(column).cast("double")
    return F.when(~F.isnan(c), c)


def _long(df: DataFrame, dims: Sequence[str]) -> DataFrame:
    return df.select(F.explode(F.array(*[F.struct(F.lit(d).alias("dim"), F.col(f"`{d}`").alias("s")) for d in dims])).alias("x")).select("x.dim", "x.s.*")


def bounds_table(df: DataFrame, dims: Sequence[str]) -> DataFrame:
    """(dim, lo, hi, n, nulls), one pass with partial aggregates."""
    aggs = [F.struct(F.min(clean(d)).alias("lo"), F.max(clean(d)).alias("hi"), F.count(clean(d)).alias("n"), F.count_if(clean(d).isNull()).alias("nulls")).alias(d) for d in dims]
    return _long(df.agg(*aggs), dims)


def trimmed_table(df: DataFrame, dims: Sequence[str], p: float = 0.01, exact: bool = False, accuracy: int = 10_000) -> DataFrame:
    """(dim, lo, hi) between two percentiles: sketches by default, exact for tests and small tables."""

    def at(d: str, q: float) -> Column:
        return F.percentile(clean(d), F.lit(q)) if exact else F.percentile_approx(clean(d), F.lit(q), F.lit(accuracy))

    return _long(df.agg(*[F.struct(at(d, p).alias("lo"), at(d, 1 - p).alias("hi")).alias(d) for d in dims]), dims)


def collected(table: DataFrame) -> Bounds:
    """A bounds table (one row for each dimension) as literals for plans.  An empty dimension gets [0, 0]."""
    return {r["dim"]: (r["lo"] if r["lo"] is not None else 0.0, r["hi"] if r["hi"] is not None else 0.0) for r in table.collect()}


def bounds(df: DataFrame, dims: Sequence[str]) -> Bounds:
    return collected(bounds_table(df, dims))


def normalise(df: DataFrame, dims: Sequence[str], how: str = "minmax", known: Mapping[str, tuple[float, float]] | None = None, prefix: str = "z_") -> DataFrame:
    """Add unit-scaled columns: minmax, zscore (population) or none.  Constants enter as literals.

    `known` holds (lo, hi), or (mean, deviation) for zscore; it is taken from df if not given.
    A constant dimension becomes 0.
    """
    if how == "none":
        return df.withColumns({f"{prefix}{d}": clean(d) for d in dims})
    if known is None:
        if how == "minmax":
            known = bounds(df, dims)
        else:
            row = df.agg(*[x for d in dims for x in (F.avg(clean(d)), F.stddev_pop(clean(d)))]).first()
            known = {d: (row[2 * k] or 0.0, row[2 * k + 1] or 0.0) for k, d in enumerate(dims)}
    out = {}
    for d in dims:
        a, b = known[d]
        span = b - a if how == "minmax" else b
        out[f"{prefix}{d}"] = (clean(d) - a) / span if span else F.when(clean(d).isNotNull(), 0.0)
    return df.withColumns(out)
