"""The grid summary: equal bins in every dimension, one row and a count for each cell that is not empty."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .domain import Bounds, clean

Bins = int | Mapping[str, int]


def bins_of(n: Bins, dim: str) -> int:
    return n if isinstance(n, int) else n[dim]


def bin_expr(x: Column, lo: float, hi: float, n: int, outside: str = "null") -> Column:
    """Bin 0 … n-1 of a value; the domain's end belongs to the last bin.

    Values outside the domain: null, or with outside='clamp' the nearest bin, or with 'flow' -1 and n.
    """
    if hi <= lo:
        inner = F.when(x.isNotNull(), F.lit(0).cast("long"))
    else:
        inner = F.when(x.isNotNull(), F.least(F.floor((x - lo) / (hi - lo) * n), F.lit(n - 1))).cast("long")  # least() skips nulls
    if outside == "clamp":
        return F.when(x.isNotNull(), F.greatest(inner, F.lit(0).cast("long")))
    below, above = (F.lit(-1).cast("long"), F.lit(n).cast("long")) if outside == "flow" else (F.lit(None).cast("long"),) * 2
    return F.when(x < lo, below).when(x > hi, above).otherwise(inner)


def width(bounds: Bounds, dim: str, n: Bins) -> float:
    lo, hi = bounds[dim]
    return (hi - lo) / bins_of(n, dim)


def left_expr(b: Column, lo: float, hi: float, n: int) -> Column:
    return lo + b * ((hi - lo) / n)


def edges(spark: SparkSession, bounds: Bounds, n: Bins) -> DataFrame:
    """(dim, bin, left, right) of every bin: the spine that histograms are made dense with."""
    rows = [F.struct(F.lit(d).alias("dim"), F.lit(float(lo)).alias("lo"), F.lit(width(bounds, d, n)).alias("w"), F.sequence(F.lit(0).cast("long"), F.lit(bins_of(n, d) - 1).cast("long")).alias("bins")) for d, (lo, _) in bounds.items()]
    one = spark.range(1).select(F.explode(F.array(*rows)).alias("r")).select("r.dim", "r.lo", "r.w", F.explode("r.bins").alias("bin"))
    return one.select("dim", "bin", (F.col("lo") + F.col("bin") * F.col("w")).alias("left"), (F.col("lo") + (F.col("bin") + 1) * F.col("w")).alias("right"))


def binned(df: DataFrame, dims: Sequence[str], bounds: Bounds, n: Bins, keep: Sequence[str] = ()) -> DataFrame:
    """Bin columns b_<dim> of the rows that lie in the domain (a projection, no shuffle)."""
    cols = [bin_expr(clean(d), *bounds[d], bins_of(n, d)).alias(f"b_{d}") for d in dims]
    out = df.select(*cols, *keep)
    return out.where(" and ".join(f"b_{d} is not null" for d in dims))


def build(df: DataFrame, dims: Sequence[str], bounds: Bounds, n: Bins, payload: Sequence[str] = ()) -> DataFrame:
    """Cells (b_<dim> …, freq) with sums, squares, minima and maxima of payload columns.

    Counts are aggregated before the shuffle, so a task sends a row for each of its cells at most.
    """
    extra = []
    for p in payload:
        c = F.col(p).cast("double")
        extra += [F.sum(c).alias(f"sum_{p}"), F.sum(c * c).alias(f"sq_{p}"), F.min(c).alias(f"min_{p}"), F.max(c).alias(f"max_{p}")]
    return binned(df, dims, bounds, n, payload).groupBy(*[f"b_{d}" for d in dims]).agg(F.count(F.lit(1)).alias("freq"), *extra)


def anchored(cells: DataFrame, dims: Sequence[str], bounds: Bounds, n: Bins) -> DataFrame:
    """Cells with the left edges that stand for their rows, as columns left_<dim>."""
    return cells.withColumns({f"left_{d}": left_expr(F.col(f"b_{d}"), *bounds[d], bins_of(n, d)) for d in dims})


def pack(dims: Sequence[str], n: Bins) -> Column:
    """One number for a cell (mixed radix); refused if it would not fit 63 bits."""
    size = 1
    for d in dims:
        size *= bins_of(n, d)
    if size >= 2**63:
        raise ValueError("the grid has too many cells for one key; group by the bins themselves")
    key = F.lit(0).cast("long")
    for d in dims:
        key = key * F.lit(bins_of(n, d)) + F.col(f"b_{d}")
    return key


def unpack(key: Column, dims: Sequence[str], n: Bins) -> dict[str, Column]:
    out = {}
    for d in reversed(dims):
        out[f"b_{d}"] = key % bins_of(n, d)
        key = F.floor(key / bins_of(n, d)).cast("long") if bins_of(n, d) & (bins_of(n, d) - 1) else F.shiftright(key, bins_of(n, d).bit_length() - 1)
    return out


def expected_cells(df: DataFrame, dims: Sequence[str], bounds: Bounds, n: Bins) -> int:
    """How many cells are not empty, by a sketch, before building them."""
    return int(binned(df, dims, bounds, n).agg(F.approx_count_distinct(F.struct(*[f"b_{d}" for d in dims]))).first()[0])


def merge(*parts: DataFrame) -> DataFrame:
    """Cells of several grids over the same bins, added up (payload sums too)."""
    both = parts[0]
    for p in parts[1:]:
        both = both.unionByName(p)
    keys = [c for c in both.columns if c.startswith("b_")]
    how = {"min": F.min, "max": F.max}
    return both.groupBy(*keys).agg(*[how.get(c.split("_")[0], F.sum)(c).alias(c) for c in both.columns if c not in keys])


def coarsen(cells: DataFrame, dims: Sequence[str], factor: int) -> DataFrame:
    """The grid with n/factor bins, from the finer one."""
    return cells.groupBy(*[F.floor(F.col(f"b_{d}") / factor).cast("long").alias(f"b_{d}") for d in dims]).agg(F.sum("freq").alias("freq"))


def project(cells: DataFrame, dims: Sequence[str]) -> DataFrame:
    """The grid over fewer dimensions."""
    return cells.groupBy(*[f"b_{d}" for d in dims]).agg(F.sum("freq").alias("freq"))


def depth_bounds(df: DataFrame, dims: Sequence[str], n: int, accuracy: int = 10_000) -> dict[str, list[float]]:
    """Inner cuts of bins that hold about equally many rows."""
    qs = F.array(*[F.lit(k / n) for k in range(1, n)])
    row = df.agg(*[F.percentile_approx(clean(d), qs, F.lit(accuracy)).alias(d) for d in dims]).first()
    return {d: sorted(set(row[d] or [])) for d in dims}


def build_by_depth(df: DataFrame, dims: Sequence[str], cuts: Mapping[str, list[float]]) -> DataFrame:
    cols = [sum((F.when(clean(d) >= c, 1).otherwise(0) for c in cuts[d]), F.lit(0)).cast("long").alias(f"b_{d}") for d in dims]
    return df.where(" and ".join(f"`{d}` is not null" for d in dims)).select(*cols).groupBy(*[f"b_{d}" for d in dims]).agg(F.count(F.lit(1)).alias("freq"))
