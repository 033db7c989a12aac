"""Answers to box queries: exact, from a grid, from a contour summary, from a sample.

A box maps dimensions to (lo, hi); a dimension that is missing is not filtered.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Mapping, Sequence
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import grid
from .domain import Bounds
from .grid import Bins

Box = Mapping[str, tuple[float, float]]
MODES = ("overlap_all", "anchor", "anchor_last", "aligned")


def inside(box: Box, ends: str = "closed") -> Column:
    """Conjunction of ranges; ends: closed, open or half (low end in, high end out)."""
    out = F.lit(True)
    for d, (lo, hi) in box.items():
        c = F.col(f"`{d}`")
        low = c > lo if ends == "open" else c >= lo
        high = c <= hi if ends == "closed" else c < hi
        out = out & low & high
    return out


def exact_count(df: DataFrame, box: Box, ends: str = "closed") -> DataFrame:
    """One row (n): a filter that reaches the scan, and a count."""
    return df.where(inside(box, ends)).agg(F.count(F.lit(1)).alias("n"))


def exact_many(df: DataFrame, boxes: Sequence[Box], chunk: int = 50) -> DataFrame:
    """(query, n) for some boxes in one scan, by conditional counts in chunks that fit generated code."""
    out = None
    for low in range(0, len(boxes), chunk):
        part = boxes[low : low + chunk]
        row = df.agg(*[F.count_if(inside(b)).alias(f"q{low + k}") for k, b in enumerate(part)])
        items = F.array(*[F.struct(F.lit(low + k).cast("long").alias("query"), F.col(f"q{low + k}").alias("n")) for k in range(len(part))])
        rows = row.select(F.explode(items).alias("x")).select("x.*")
        out = rows if out is None else out.unionByName(rows)
    return out


def exact_join(df: DataFrame, wide: DataFrame, dims: Sequence[str]) -> DataFrame:
    """(step, n) for all boxes of a session by a broadcast range join; wide has step, lo_<dim>, hi_<dim>.

    A session is what one person does (hundreds of rows), so its size is bounded and it is the side sent out.
    """
    on = F.lit(True)
    for d in dims:
        on = on & (F.col(f"r.{d}") >= F.col(f"q.lo_{d}")) & (F.col(f"r.{d}") <= F.col(f"q.hi_{d}"))
    found = df.select(*dims).alias("r").join(F.broadcast(wide.alias("q")), on).groupBy("q.step").agg(F.count(F.lit(1)).alias("n"))
    return wide.select("step").join(found, "step", "left").select("step", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def rank(x: Column, cuts: Sequence[float], strict: bool = False, fill: int = 2) -> Column:
    """How many of some sorted cuts are at most x (strict: below x), without a test for each cut.

    Cuts and values fall into equal-width bins by the same formula, which never falls as values rise: cuts of lower bins
    are below x, those of higher bins above.  An array literal says how many lie in lower bins; the few in
    x's own bin (bins are halved until at most `fill` share one, or 65,536 bins) are tested one by one.
    """
    cuts = sorted(set(map(float, cuts)))
    if not cuts:
        return F.lit(0)
    low, span = cuts[0], cuts[-1] - cuts[0]
    bins = 64
    while True:
        at = [min(math.floor((c - low) / span * bins), bins - 1) if span else 0 for c in cuts]
        most = max(Counter(at).values())
        if most <= fill or bins >= 65_536:
            break
        bins *= 2
    lower = [0] * (bins + 1)
    for k in at:
        lower[k + 1] += 1
    lower = list(accumulate(lower))[:-1]
    own = F.least(F.greatest(F.floor((x - low) / span * bins), F.lit(0)), F.lit(bins - 1)).cast("int") if span else F.lit(0)
    first = F.get(F.array(*map(F.lit, lower)), own)
    padded = F.array(*map(F.lit, [*cuts, *[math.inf] * most]))
    tests = [x > F.get(padded, first + k) if strict else x >= F.get(padded, first + k) for k in range(most)]
    return first + sum((t.cast("int") for t in tests), F.lit(0))


def aligned_cells(df: DataFrame, rows: Sequence[Mapping], dims: Sequence[str]) -> tuple[DataFrame, dict[str, tuple[list[float], list[float]]]]:
    """Rows bucketed by their rank among the session's own thresholds, and counted.

    Ranks are taken by binary search over Arrow batches: two for each dimension as expressions (`rank`) are beyond what
    the JVM compiles for long sessions.
    """
    cuts = {d: (sorted({r[f"lo_{d}"] for r in rows}), sorted({r[f"hi_{d}"] for r in rows})) for d in dims}
    keys = [f"{s}_{d}" for d in dims for s in "lh"]
    thresholds = [tuple(np.array(c, dtype=float) for c in cuts[d]) for d in dims]

    def run(batches):
        for batch in batches:
            ranks = []
            for x, (low, high) in zip(batch.columns, thresholds, strict=True):
                x = x.to_numpy(zero_copy_only=False)
                ranks += [np.searchsorted(low, x, "right"), np.searchsorted(high, x, "left")]  # at most x, below x
            yield pa.RecordBatch.from_arrays([pa.array(r.astype(np.int32)) for r in ranks], names=keys)

    values = df.select(*[F.col(d).cast("double").alias(d) for d in dims]).where(" and ".join(f"`{d}` is not null" for d in dims))
    ranked = values.mapInArrow(run, ", ".join(f"`{k}` int" for k in keys))
    return ranked.groupBy(*keys).agg(F.count(F.lit(1)).alias("freq")), cuts


def exact_aligned(df: DataFrame, wide: DataFrame, dims: Sequence[str]) -> DataFrame:
    """(step, n) for all boxes of a session in one scan: each box is a union of whole buckets."""
    rows = [r.asDict() for r in wide.collect()]
    cells, cuts = aligned_cells(df, rows, dims)
    ranked = [(r["step"], *[x for d in dims for x in (cuts[d][0].index(r[f"lo_{d}"]) + 1, cuts[d][1].index(r[f"hi_{d}"]))]) for r in rows]
    q = df.sparkSession.createDataFrame(ranked, "step long, " + ", ".join(f"ql_{d} int, qh_{d} int" for d in dims))
    on = F.lit(True)
    for d in dims:
        on = on & (F.col(f"l_{d}") >= F.col(f"ql_{d}")) & (F.col(f"h_{d}") <= F.col(f"qh_{d}"))
    found = cells.join(F.broadcast(q), on).groupBy("step").agg(F.sum("freq").alias("n"))
    return wide.select("step").join(found, "step", "left").select("step", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


# -- from a grid -----------------------------------------------------------------------------------------


def cover(b: Column, lo: Column | float, hi: Column | float, bounds: tuple[float, float], n: int) -> Column:
    """Share of a bin that a range covers (rows lie evenly in a bin)."""
    low, high = bounds
    lo, hi = (x if isinstance(x, Column) else F.lit(float(x)) for x in (lo, hi))
    if high <= low:
        return ((lo <= low) & (hi >= low)).cast("double")
    w = (high - low) / n
    left = low + b * w
    return F.greatest(F.lit(0.0), F.least(hi, left + w) - F.greatest(lo, left)) / w


def anchor_in(b: Column, lo: Column | float, hi: Column | float, bounds: tuple[float, float], n: int) -> Column:
    """1 if the bin's left edge lies in the range (low end in; high end in only at the domain's end)."""
    left = bounds[0] + b * ((bounds[1] - bounds[0]) / n)
    lo, hi = (x if isinstance(x, Column) else F.lit(float(x)) for x in (lo, hi))
    return ((left >= lo) & ((left < hi) | (hi >= bounds[1]))).cast("double")


def align(x: Column | float, bounds: tuple[float, float], n: int) -> Column:
    """The left edge of the bin a value lies in (the domain's end stays)."""
    low, high = bounds
    x = x if isinstance(x, Column) else F.lit(float(x))
    if high <= low:
        return x
    w = (high - low) / n
    return F.when(x >= high, F.lit(float(high))).otherwise(low + F.least(F.greatest(F.floor((x - low) / (high - low) * n), F.lit(0)), F.lit(n - 1)) * w)


def weight(dim: str, box: Mapping, bounds: Bounds, n: Bins, mode: str, moved: str | None = None) -> Column:
    """What a cell counts for under the range of one dimension."""
    if dim not in box:
        return F.lit(1.0)
    (lo, hi), b, size = box[dim], F.col(f"b_{dim}"), grid.bins_of(n, dim)
    if mode == "anchor":
        return anchor_in(b, lo, hi, bounds[dim], size)
    if mode == "anchor_last":
        at = anchor_in(b, lo, hi, bounds[dim], size)
        return at * cover(b, lo, hi, bounds[dim], size) if dim == moved else at
    if mode == "aligned":
        lo, hi = align(lo, bounds[dim], size), align(hi, bounds[dim], size)
    return cover(b, lo, hi, bounds[dim], size)


def _products(weights: list[Column]) -> list[Column]:
    """For each position the product of all other weights (by prefixes and suffixes; weights may be 0)."""
    n = len(weights)
    before, after = [F.lit(1.0)], [F.lit(1.0)]
    for k in range(n - 1):
        before.append(before[-1] * weights[k])
        after.append(after[-1] * weights[n - 1 - k])
    return [before[k] * after[n - 1 - k] for k in range(n)]


def grid_count(cells: DataFrame, box: Box, bounds: Bounds, n: Bins, mode: str = "overlap_all", moved: str | None = None) -> DataFrame:
    """One row (n): the estimate of a box from cells."""
    total = F.col("freq")
    for d in box:
        total = total * weight(d, box, bounds, n, mode, moved)
    return cells.agg(F.coalesce(F.sum(total), F.lit(0.0)).alias("n"))


def grid_counts(cells: DataFrame, wide: DataFrame, bounds: Bounds, n: Bins, mode: str = "overlap_all") -> DataFrame:
    """(step, n) for all boxes of a session; wide may have a column moved (a dimension's name).

    Only cells meet queries here, never rows.
    """
    dims = list(bounds)
    box = {d: (F.col(f"lo_{d}"), F.col(f"hi_{d}")) for d in dims}
    total = F.col("freq").cast("double")
    for d in dims:
        if mode == "anchor_last":
            size = grid.bins_of(n, d)
            part = cover(F.col(f"b_{d}"), *box[d], bounds[d], size)
            total = total * anchor_in(F.col(f"b_{d}"), *box[d], bounds[d], size) * F.when(F.col("moved") == d, part).otherwise(1.0)
        else:
            total = total * weight(d, box, bounds, n, mode)
    on = F.lit(True)
    for d in dims:  # bins that a box may touch, one more on either side; the weights decide
        low, high = bounds[d]
        if high > low:
            w = (high - low) / grid.bins_of(n, d)
            on = on & (F.col(f"b_{d}") >= F.floor((F.col(f"lo_{d}") - low) / w) - 1) & (F.col(f"b_{d}") <= F.ceil((F.col(f"hi_{d}") - low) / w) + 1)
    found = cells.join(F.broadcast(wide), on).groupBy("step").agg(F.sum(total).alias("n"))  # a session: hundreds of rows
    return wide.select("step").join(found, "step", "left").select("step", F.coalesce("n", F.lit(0.0)).alias("n"))


def grid_histograms(cells: DataFrame, box: Box, bounds: Bounds, n: Bins, mode: str = "overlap_all", own: bool = False, moved: str | None = None) -> DataFrame:
    """(dim, bin, val): each dimension's histogram under the ranges of the others (own=True: under its own too)."""
    dims = list(bounds)
    weights = [weight(d, box, bounds, n, mode, moved) for d in dims]
    named = cells.select(*[f"b_{d}" for d in dims], "freq", *[w.alias(f"w_{d}") for w, d in zip(weights, dims, strict=True)])
    others = _products([F.col(f"w_{d}") for d in dims])
    items = [F.struct(F.lit(d).alias("dim"), F.col(f"b_{d}").alias("bin"), (F.col("freq") * o * (F.col(f"w_{d}") if own else F.lit(1.0))).alias("v")) for d, o in zip(dims, others, strict=True)]
    return named.select(F.explode(F.array(*items)).alias("x")).groupBy("x.dim", "x.bin").agg(F.sum("x.v").alias("val"))


def dense(hist: DataFrame, spine: DataFrame) -> DataFrame:
    """A histogram with its empty bins, from the spine of grid.edges (n * dims rows)."""
    return spine.join(hist, ["dim", "bin"], "left").select("dim", "bin", "left", "right", F.coalesce("val", F.lit(0.0)).alias("val"))


# -- from a contour summary ------------------------------------------------------------------------------


def cover_ratio(hists: DataFrame, box: Box, bounds: Bounds, n: Bins, how: str = "mass") -> DataFrame:
    """(cluster, dim, ratio) of the dimensions a box filters: the share of each cluster's rows, or extent, inside.

    hists: (cluster, dim, bin, val) over the global bins.
    """
    part = F.lit(0.0)
    for d, (lo, hi) in box.items():
        size = grid.bins_of(n, d)
        low, high = bounds[d]
        w = (high - low) / size
        if how == "mass":
            part = F.when(F.col("dim") == d, F.col("val") * cover(F.col("bin"), lo, hi, bounds[d], size)).otherwise(part)
        else:
            left_of, right_of = low + F.col("first") * w, low + (F.col("last") + 1) * w
            share = F.greatest(F.lit(0.0), F.least(F.lit(float(hi)), right_of) - F.greatest(F.lit(float(lo)), left_of)) / (right_of - left_of)
            part = F.when(F.col("dim") == d, share).otherwise(part)
    mine = hists.where(F.col("dim").isin(list(box)))
    if how == "mass":
        return mine.groupBy("cluster", "dim").agg((F.sum(part) / F.sum("val")).alias("ratio"))
    return mine.groupBy("cluster", "dim").agg(F.min("bin").alias("first"), F.max("bin").alias("last")).select("cluster", "dim", part.alias("ratio"))


def _factors(ratios: DataFrame, dims: Sequence[str]) -> DataFrame:
    """(cluster, r_<dim> …) with 1 where a dimension is not filtered."""
    return ratios.groupBy("cluster").agg(*[F.coalesce(F.max(F.when(F.col("dim") == d, F.col("ratio"))), F.lit(1.0)).alias(f"r_{d}") for d in dims])


def contour_histograms(hists: DataFrame, box: Box, bounds: Bounds, n: Bins, how: str = "mass", own: bool = False) -> DataFrame:
    """(dim, bin, val): base values times the ratios of the other dimensions, added over clusters.

    Stateless: a range that empties a cluster and is opened again brings it back.
    """
    dims = list(bounds)
    if not box:
        return hists.groupBy("dim", "bin").agg(F.sum(F.col("val").cast("double")).alias("val"))
    factors = _factors(cover_ratio(hists, box, bounds, n, how), dims)
    others = _products([F.col(f"r_{d}") for d in dims])
    factor = F.lit(None).cast("double")
    for d, o in zip(dims, others, strict=True):
        factor = F.when(F.col("dim") == d, o * (F.col(f"r_{d}") if own else F.lit(1.0))).otherwise(factor)
    return hists.join(factors, "cluster").groupBy("dim", "bin").agg(F.sum(F.col("val") * factor).alias("val"))


def _by_cluster(hists: DataFrame, dims: Sequence[str], shares: Mapping[str, Column], by: Sequence[str] = ("cluster",)) -> Column | DataFrame:
    """(…by, n): each cluster's rows times the product of its shares, from one aggregation over the summary."""
    mine = {d: F.col("dim") == d for d in dims}
    inner = [F.sum(F.when(mine[d], F.col("val") * shares[d])).alias(f"in_{d}") for d in shares]
    whole = [F.sum(F.when(mine[d], F.col("val"))).alias(f"all_{d}") for d in (shares or dims[:1])]
    sums = hists.groupBy(*by).agg(*inner, *whole)
    size = F.col(f"all_{next(iter(shares or dims))}").cast("double")
    for d in shares:
        size = size * (F.col(f"in_{d}") / F.col(f"all_{d}"))
    return sums.select(*by, size.alias("n"))


def contour_count(hists: DataFrame, box: Box, bounds: Bounds, n: Bins, how: str = "mass") -> DataFrame:
    """One row (n): sum over clusters of size times the product of its ratios."""
    dims = list(bounds)
    if how == "mass" or not box:
        shares = {d: cover(F.col("bin"), lo, hi, bounds[d], grid.bins_of(n, d)) for d, (lo, hi) in box.items()}
        return _by_cluster(hists, dims, shares).agg(F.coalesce(F.sum("n"), F.lit(0.0)).alias("n"))
    size = hists.where(F.col("dim") == dims[0]).groupBy("cluster").agg(F.sum("val").alias("size"))
    factors = _factors(cover_ratio(hists, box, bounds, n, how), dims)
    product = F.lit(1.0)
    for d in dims:
        product = product * F.col(f"r_{d}")
    return size.join(factors, "cluster").agg(F.coalesce(F.sum(F.col("size") * product), F.lit(0.0)).alias("n"))


def cumulated(hists: DataFrame, bounds: Bounds, n: Bins) -> DataFrame:
    """(cluster, size, c_<dim> …): one row for each cluster, with the running sums of its bins (0 first) for each dimension.

    A range's rows are then two look-ups with a linear step between bins, however many bins there are.
    """
    aggs = []
    for d in bounds:
        pairs = F.map_from_entries(F.collect_list(F.when(F.col("dim") == d, F.struct(F.col("bin").cast("int").alias("b"), F.col("val").cast("double").alias("v")))))
        aggs.append(pairs.alias(f"c_{d}"))
    wide = hists.groupBy("cluster").agg(*aggs)

    def running(d: str) -> Column:
        bins = F.sequence(F.lit(0), F.lit(grid.bins_of(n, d) - 1))
        return F.aggregate(bins, F.array(F.lit(0.0)), lambda acc, b: F.concat(acc, F.array(F.element_at(acc, -1) + F.coalesce(F.try_element_at(F.col(f"c_{d}"), b), F.lit(0.0)))))

    wide = wide.select("cluster", *[running(d).alias(f"c_{d}") for d in bounds])
    first = next(iter(bounds))
    return wide.select("cluster", F.element_at(f"c_{first}", -1).alias("size"), *[f"c_{d}" for d in bounds])


def _upto(cum: Column, x: Column, bounds: tuple[float, float], n: int) -> Column:
    """Rows of a cluster below x, by running sums with a linear step inside a bin."""
    low, high = bounds
    at = F.greatest(F.lit(0.0), F.least((x - low) / (high - low) * n, F.lit(float(n))))
    b = F.least(F.floor(at), F.lit(n - 1)).cast("int")
    return F.get(cum, b) + (F.get(cum, b + 1) - F.get(cum, b)) * (at - b)


def _inside_rows(cum: Column, lo: Column, hi: Column, bounds: tuple[float, float], n: int) -> Column:
    if bounds[1] <= bounds[0]:
        return F.when((lo <= bounds[0]) & (hi >= bounds[0]), F.element_at(cum, -1)).otherwise(0.0)
    return F.greatest(_upto(cum, hi, bounds, n) - _upto(cum, lo, bounds, n), F.lit(0.0))


def cumulated_count(summary: DataFrame, box: Box, bounds: Bounds, n: Bins) -> DataFrame:
    """One row (n), from `cumulated`: a product of look-ups for each cluster, then a sum."""
    total = F.col("size")
    for d, (lo, hi) in box.items():
        total = total * _inside_rows(F.col(f"c_{d}"), F.lit(float(lo)), F.lit(float(hi)), bounds[d], grid.bins_of(n, d)) / F.col("size")
    return summary.agg(F.coalesce(F.sum(total), F.lit(0.0)).alias("n"))


def cumulated_counts(summary: DataFrame, wide: DataFrame, bounds: Bounds, n: Bins) -> DataFrame:
    """(step, n) for all boxes of a session, from `cumulated`: every cluster meets every box (both are small:
    clusters and hundreds of steps), and nothing else does."""
    total = F.col("size")
    for d in bounds:
        total = total * _inside_rows(F.col(f"c_{d}"), F.col(f"lo_{d}"), F.col(f"hi_{d}"), bounds[d], grid.bins_of(n, d)) / F.col("size")
    met = wide.select("step", *[f"{s}_{d}" for d in bounds for s in ("lo", "hi")]).withColumn("_all", F.lit(1)).join(F.broadcast(summary.withColumn("_all", F.lit(1))), "_all")  # a row for each cluster
    return met.groupBy("step").agg(F.sum(total).alias("n"))


def contour_counts(hists: DataFrame, wide: DataFrame, bounds: Bounds, n: Bins) -> DataFrame:
    """(step, n) for all boxes of a session by mass ratios."""
    return cumulated_counts(cumulated(hists, bounds, n), wide, bounds, n)


class ContourState:
    """The incremental form: one move rescales what the moved dimension's ratio did, cluster by cluster.

    Kept per cluster: the ratio of each dimension, the product of those that are not zero, and how many are
    zero; a bin's value is its base times the product without its own dimension's ratio.  Held on the driver:
    clusters * dims numbers.
    """

    def __init__(self, hists: Sequence[tuple], bounds: Bounds, n: Bins):
        self.bounds, self.n, self.dims = bounds, n, list(bounds)
        self.base: dict[tuple[int, str], dict[int, float]] = {}
        for cluster, dim, b, val in hists:
            self.base.setdefault((cluster, dim), {})[b] = float(val)
        self.clusters = sorted({c for c, _ in self.base})
        self.ratios = {(c, d): 1.0 for c in self.clusters for d in self.dims}
        self.product = dict.fromkeys(self.clusters, 1.0)
        self.zeros = dict.fromkeys(self.clusters, 0)

    def _ratio(self, cluster: int, dim: str, lo: float, hi: float) -> float:
        low, high = self.bounds[dim]
        w = (high - low) / grid.bins_of(self.n, dim)
        bins = self.base[cluster, dim]
        got = sum(v * max(0.0, min(hi, low + b * w + w) - max(lo, low + b * w)) / w for b, v in bins.items())
        return got / sum(bins.values())

    def move(self, dim: str, lo: float, hi: float) -> None:
        for c in self.clusters:
            old, new = self.ratios[c, dim], self._ratio(c, dim, lo, hi)
            if old:
                self.product[c] /= old
            else:
                self.zeros[c] -= 1
            if new:
                self.product[c] *= new
            else:
                self.zeros[c] += 1
            self.ratios[c, dim] = new

    def histogram(self, dim: str) -> dict[int, float]:
        out: dict[int, float] = {}
        for c in self.clusters:
            own = self.ratios[c, dim]
            others_zero = self.zeros[c] - (own == 0)
            factor = 0.0 if others_zero else self.product[c] / (own or 1.0)
            for b, v in self.base[c, dim].items():
                out[b] = out.get(b, 0.0) + v * factor
        return out

    def count(self) -> float:
        return sum(0.0 if self.zeros[c] else self.product[c] * sum(self.base[c, self.dims[0]].values()) for c in self.clusters)


# -- from a sample ---------------------------------------------------------------------------------------


def sample_count(sample: DataFrame, box: Box, scale: float) -> DataFrame:
    return sample.where(inside(box)).agg((F.count(F.lit(1)) * F.lit(float(scale))).alias("n"))


def sample_counts(sample: DataFrame, wide: DataFrame, dims: Sequence[str], scale: float) -> DataFrame:
    return exact_join(sample, wide, dims).select("step", (F.col("n") * F.lit(float(scale))).alias("n"))
