"""Stickiness: how long a handle holds at a stop."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def ratio(delta: Column, lo: float, hi: float, clamp: tuple[float, float] | None = None) -> Column:
    """Linear between two thresholds, the lower one added: lo at lo, 1 + lo at hi.

    Below lo: null (no hold).  Above hi counts as hi.  lo = hi: the fraction is 1.  clamp confines the outcome.
    """
    fraction = (F.least(delta, F.lit(hi)) - lo) / (hi - lo) if hi > lo else F.lit(1.0)
    out = fraction + lo
    if clamp:
        out = F.least(F.greatest(out, F.lit(float(clamp[0]))), F.lit(float(clamp[1])))
    return F.when(delta >= lo, out)


def distance(stickiness: Column, handle: float) -> Column:
    return stickiness * handle


def annotate(stops: DataFrame, lo: float, hi: float, handle: float, source: str = "delta", clamp: tuple[float, float] | None = None) -> DataFrame:
    """Add stickiness and hold; source is delta for a grid and density for a contour."""
    r = ratio(F.col(source), lo, hi, clamp)
    return stops.withColumn("stickiness", r).withColumn("hold", distance(r, handle))


def with_speed(hold: Column, speed: Column, gain: float = 0.5, usual: float = 100.0) -> Column:
    """A faster slide holds longer: hold * (1 + gain * v / (v + usual))."""
    return hold * (1 + gain * speed / (speed + usual))


def scale_with_speed(scale: Column, speed: Column, gain: float = 0.5, usual: float = 100.0) -> Column:
    """A faster slide moves the handle less: scale / (1 + gain * v / (v + usual))."""
    return scale / (1 + gain * speed / (speed + usual))


def quantile_limits(deltas: DataFrame, low: float = 0.75, high: float = 1.0) -> Mapping[str, tuple[float, float]]:
    """Per dimension the two thresholds as quantiles of its differences (n rows a dimension)."""
    rows = deltas.groupBy("dim").agg(F.percentile("delta", F.lit(low)).alias("a"), F.percentile("delta", F.lit(high)).alias("b")).collect()
    return {r["dim"]: (r["a"], r["b"]) for r in rows}
