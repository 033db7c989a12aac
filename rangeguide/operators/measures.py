"""Effects of candidates other than counts."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import grid
from .domain import Bounds, clean
from .grid import Bins


def _by_bin(df: DataFrame, dims: Sequence[str], bounds: Bounds, n: Bins, column: str) -> DataFrame:
    items = [F.struct(F.lit(d).alias("dim"), grid.bin_expr(clean(d), *bounds[d], grid.bins_of(n, d)).alias("bin")) for d in dims]
    return df.select(F.col(column).alias("_m"), F.explode(F.array(*items)).alias("x")).select("x.dim", "x.bin", "_m").where("bin is not null")


def effect(df: DataFrame, dims: Sequence[str], bounds: Bounds, n: Bins, column: str, measure: str = "avg") -> DataFrame:
    """(dim, bin, effect): count, sum, avg or entropy (bits) of a column in each bin."""
    rows = _by_bin(df, dims, bounds, n, column)
    if measure == "entropy":
        inner = rows.groupBy("dim", "bin", "_m").agg(F.count(F.lit(1)).alias("c"))
        whole = inner.groupBy("dim", "bin").agg(F.sum("c").alias("all"), F.sum(F.col("c") * F.log2("c")).alias("s"))
        return whole.select("dim", "bin", (F.log2("all") - F.col("s") / F.col("all")).alias("effect"))
    agg = {"count": F.count("_m").cast("double"), "sum": F.sum("_m"), "avg": F.avg("_m")}[measure]
    return rows.groupBy("dim", "bin").agg(agg.alias("effect"))
