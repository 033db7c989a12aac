"""How large a summary is and how far its answers are from the exact ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def rows_left(summaries: dict[str, DataFrame]) -> DataFrame:
    """(summary, rows_left)."""
    out = None
    for name, df in summaries.items():
        one = df.agg(F.count(F.lit(1)).alias("rows_left")).select(F.lit(name).alias("summary"), "rows_left")
        out = one if out is None else out.unionByName(one)
    return out


def distance_over_session(exact: DataFrame, near: DataFrame) -> DataFrame:
    """One row (distance): sum of |h_i - k_i| over the queries of a session, each side scaled to sum 1 (0 … 2).

    exact, near: (step, n).  If either side sums to 0 the distance is null.
    """
    both = exact.select("step", F.col("n").cast("double").alias("h")).join(near.select("step", F.col("n").cast("double").alias("k")), "step", "full").na.fill(0.0)
    total = both.agg(F.sum("h").alias("sh"), F.sum("k").alias("sk"))
    return both.crossJoin(F.broadcast(total)).agg(F.sum(F.abs(F.try_divide("h", "sh") - F.try_divide("k", "sk"))).alias("distance"))  # total is one row


def distance_over_bins(exact: DataFrame, near: DataFrame) -> DataFrame:
    """(dim, distance) of two histograms (dim, bin, val), each scaled to sum 1."""
    both = exact.select("dim", "bin", F.col("val").cast("double").alias("h")).join(near.select("dim", "bin", F.col("val").cast("double").alias("k")), ["dim", "bin"], "full").na.fill(0.0)
    w = Window.partitionBy("dim")
    scaled = both.select("dim", F.abs(F.try_divide(F.col("h"), F.sum("h").over(w)) - F.try_divide(F.col("k"), F.sum("k").over(w))).alias("x"))
    return scaled.groupBy("dim").agg(F.sum("x").alias("distance"))


def errors(exact: DataFrame, near: DataFrame) -> DataFrame:
    """One row: mean relative error, largest error and mean q-error (both sides at least 1)."""
    both = exact.select("step", F.col("n").cast("double").alias("h")).join(near.select("step", F.col("n").cast("double").alias("k")), "step", "left").na.fill(0.0)
    h, k = F.greatest("h", F.lit(1.0)), F.greatest("k", F.lit(1.0))
    return both.agg(F.avg(F.abs(F.col("h") - F.col("k")) / h).alias("mean_relative"), F.max(F.abs(F.col("h") - F.col("k"))).alias("largest"), F.avg(F.greatest(h / k, k / h)).alias("q_error"))
