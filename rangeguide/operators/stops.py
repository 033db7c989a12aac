"""Candidates, differences between them, and stops: positions where a slider handle should hold."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import answer, grid
from .answer import Box
from .domain import Bounds
from .grid import Bins


def left_edge(v: Column, bounds: tuple[float, float], n: int) -> Column:
    """The candidate of a value on a grid: its bin's left edge."""
    lo, hi = bounds
    if hi <= lo:
        return F.lit(float(lo))
    return lo + grid.bin_expr(v, lo, hi, n, "clamp") * ((hi - lo) / n)


def left_contour(v: Column, positions: Sequence[float], lo: float) -> Column:
    """The candidate of a value among contour positions: the largest one not above it, else the domain's start."""
    if not positions:
        return F.lit(float(lo))
    stops = F.array(*[F.lit(float(p)) for p in sorted(positions)])
    return F.coalesce(F.array_max(F.filter(stops, lambda s: s <= v)), F.lit(float(lo)))


def as_of(values: DataFrame, stops: DataFrame, by: str = "dim", value: str = "v", pos: str = "pos") -> DataFrame:
    """Add cand: the largest stop of the same `by` not above the value, for stop sets too large for an array.

    Stops and values are sorted together, one shuffle and one sort for each `by`.
    """
    a = values.select("*", F.lit(1).alias("_side"), F.col(value).alias("_x"), F.lit(None).cast("double").alias("_pos"))
    b = stops.select(by, F.lit(0).alias("_side"), F.col(pos).alias("_x"), F.col(pos).alias("_pos"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(by).orderBy("_x", "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("cand", F.last("_pos", ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_x", "_pos")


def group_queries(moves: DataFrame, bounds: Bounds, n: Bins) -> DataFrame:
    """(dim, side, cand, n_queries): how many raw positions each candidate stands for."""
    return moves.groupBy("dim", "side", per_dim(bounds, lambda d: left_edge(F.col("value"), bounds[d], grid.bins_of(n, d))).alias("cand")).agg(F.count(F.lit(1)).alias("n_queries"))


def per_dim(bounds: Mapping, make) -> Column:
    """A column that differs by dimension."""
    out = F.lit(None).cast("double")
    for d in bounds:
        out = F.when(F.col("dim") == d, make(d)).otherwise(out)
    return out


def crossed(prev: DataFrame, bounds: Bounds, n: Bins) -> DataFrame:
    """(step, dim, side, edge, direction): every inner bin edge that a move passes or reaches; none is skipped.

    prev: (step, dim, side, prev, cur).  Moving right, edges in (prev, cur]; moving left, edges in [cur, prev).
    """
    w = per_dim(bounds, lambda d: F.lit(grid.width(bounds, d, n)))
    lo = per_dim(bounds, lambda d: F.lit(float(bounds[d][0])))
    size = per_dim(bounds, lambda d: F.lit(float(grid.bins_of(n, d))))
    p = prev.select("*", lo.alias("_lo"), w.alias("_w"), size.alias("_n"))
    a, b = (F.col("prev") - F.col("_lo")) / F.col("_w"), (F.col("cur") - F.col("_lo")) / F.col("_w")
    right = F.col("cur") > F.col("prev")
    first = F.greatest(F.when(right, F.floor(a) + 1).otherwise(F.ceil(b)), F.lit(1)).cast("long")
    last = F.least(F.when(right, F.floor(b)).otherwise(F.ceil(a) - 1), F.col("_n") - 1).cast("long")
    some = p.select("*", first.alias("_first"), last.alias("_last")).where("_w > 0 and cur <> prev and _first <= _last")
    each = some.withColumn("k", F.explode(F.sequence("_first", "_last")))
    return each.select("step", "dim", "side", F.col("k").alias("edge"), (F.col("_lo") + F.col("k") * F.col("_w")).alias("pos"), F.when(right, 1).otherwise(-1).cast("long").alias("direction"))


# -- differences ---------------------------------------------------------------------------------------


def delta(hist: DataFrame, mode: str = "bins", scale: str = "raw", sign: str = "abs") -> DataFrame:
    """(dim, bin, pos, val, delta) of a dense histogram; pos is the edge that a bin shares with the one before.

    bins:    the bin's height less the height before it (where density changes).
    queries: the counts of the two adjacent candidate queries, whose difference is the crossed bin's height.
    scale: raw, before (relative to the earlier query or bin), max (over the dimension) or total.
    The first bin has no edge inside the domain and gives no row.
    """
    w = Window.partitionBy("dim").orderBy("bin")
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    if mode == "bins":
        ref = F.lag("val").over(w)
        raw = F.col("val") - ref
    else:
        ref = F.sum("val").over(run) - F.col("val")
        raw = F.sum("val").over(run) - ref
    raw = F.abs(raw) if sign == "abs" else raw
    out = hist.select("dim", "bin", F.col("left").alias("pos"), "val", raw.alias("raw"), ref.alias("ref"))
    whole = Window.partitionBy("dim")
    scaled = {
        "raw": F.col("raw"),
        "before": F.try_divide("raw", "ref"),
        "max": F.try_divide(F.col("raw"), F.max(F.abs("raw")).over(whole)),
        "total": F.try_divide(F.col("raw"), F.sum("val").over(whole)),
    }[scale]
    return out.withColumn("delta", scaled).where("bin > 0").select("dim", "bin", "pos", "val", "delta")


def grid_stops(cells: DataFrame, box: Box, bounds: Bounds, n: Bins, moved: str | None, least: float, mode: str = "bins", scale: str = "total", sign: str = "abs", strict: bool = False, how: str = "overlap_all") -> DataFrame:
    """(dim, pos, delta): stops of all dimensions but the one that moved (all at the start, moved=None)."""
    hist = answer.dense(answer.grid_histograms(cells, box, bounds, n, how), grid.edges(cells.sparkSession, bounds, n))
    d = delta(hist, mode, scale, sign)
    if moved:
        d = d.where(F.col("dim") != moved)
    return d.where(F.col("delta") > least if strict else F.col("delta") >= least).select("dim", "pos", "delta")


def contour_stops(edges: DataFrame, density: DataFrame) -> DataFrame:
    """(dim, pos, density): each position once, with the densest of the clusters that share it.  Filters do not move them."""
    return edges.join(F.broadcast(density), ["dim", "cluster"]).groupBy("dim", "pos").agg(F.max("density").alias("density"))  # clusters * dims rows


def live_contour_stops(edges: DataFrame, density: DataFrame, ratios: DataFrame) -> DataFrame:
    """The same positions, their densities scaled by what the filters of other dimensions leave of the cluster."""
    r = ratios.withColumnRenamed("dim", "other")
    met = edges.join(density, ["dim", "cluster"]).join(r, "cluster", "left")
    left = met.groupBy("dim", "cluster", "pos", "density").agg(F.coalesce(F.product(F.when(F.col("other") != F.col("dim"), F.col("ratio"))), F.lit(1.0)).alias("f"))
    return left.groupBy("dim", "pos").agg(F.max(F.col("density") * F.col("f")).alias("density"))


def first_hit(prev: DataFrame, stops: DataFrame) -> DataFrame:
    """(step, dim, hit): the first stop that a move meets, in its direction; null if it meets none.

    Stops (a few for each dimension) become one array for each dimension.
    """
    arrays = stops.groupBy("dim").agg(F.sort_array(F.collect_list("pos")).alias("_stops"))
    p = prev.join(F.broadcast(arrays), "dim", "left")  # a row for each dimension
    right = F.array_min(F.filter("_stops", lambda s: (s > F.col("prev")) & (s <= F.col("cur"))))
    left = F.array_max(F.filter("_stops", lambda s: (s < F.col("prev")) & (s >= F.col("cur"))))
    return p.select("step", "dim", F.when(F.col("cur") > F.col("prev"), right).when(F.col("cur") < F.col("prev"), left).alias("hit"))


def every_value(df: DataFrame, dim: str, bounds: tuple[float, float], parts: int = 200) -> DataFrame:
    """(value, n, upto): without grouping, every distinct value is a query of its own.

    Running counts come from sums inside ranges of values plus the (few) sums of the ranges before.
    """
    counts = df.where(F.col(dim).isNotNull()).groupBy(F.col(dim).alias("value")).agg(F.count(F.lit(1)).alias("n"))
    counts = counts.withColumn("_part", grid.bin_expr(F.col("value"), *bounds, parts, "clamp"))
    sums = counts.groupBy("_part").agg(F.sum("n").alias("s"))
    before = sums.select("_part", (F.sum("s").over(Window.partitionBy(F.lit(0)).orderBy("_part")) - F.col("s")).alias("_before"))  # `parts` rows
    inside = counts.withColumn("_run", F.sum("n").over(Window.partitionBy("_part").orderBy("value").rowsBetween(Window.unboundedPreceding, 0)))
    return inside.join(F.broadcast(before), "_part").select("value", "n", (F.col("_run") + F.col("_before")).alias("upto"))


# -- other ways to choose stops -------------------------------------------------------------------------


def by_rule(candidates: DataFrame, rule: str) -> DataFrame:
    """Candidates for which a user's condition over their columns holds."""
    return candidates.where(F.expr(rule))


def by_log(log: DataFrame, k: int) -> DataFrame:
    """(dim, side, edge, freq, rank): the k edges used most, for each dimension and side (ties to the lower edge)."""
    freq = log.groupBy("dim", "side", "edge").agg(F.count(F.lit(1)).alias("freq"))
    w = Window.partitionBy("dim", "side").orderBy(F.desc("freq"), "edge")
    return freq.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k)


def by_effect(candidates: DataFrame, effect: str, k: int) -> DataFrame:
    """The k candidates of each dimension with the largest effect."""
    w = Window.partitionBy("dim").orderBy(F.desc(effect), "bin")
    return candidates.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= k)


def by_change(candidates: DataFrame, effect: str, k: int) -> DataFrame:
    """The k candidates of each dimension whose effect differs most from their left neighbour's."""
    w = Window.partitionBy("dim").orderBy("bin")
    changed = candidates.withColumn("change", F.abs(F.col(effect) - F.lag(effect).over(w))).where("change is not null")
    return by_effect(changed, "change", k)


def suggest_range(hist: DataFrame, stops: DataFrame, top: int = 3) -> DataFrame:
    """(dim, lo, hi, rows, density, score, rank): pairs of stops around many rows at high density.

    score = share of the dimension's rows times (density inside over density of the whole), by the bins
    between the two stops.
    """
    lo = stops.select("dim", F.col("pos").alias("lo"))
    hi = stops.select("dim", F.col("pos").alias("hi"))
    pairs = lo.join(hi, "dim").where("lo < hi")
    whole = hist.groupBy("dim").agg(F.sum("val").alias("all"), (F.max("right") - F.min("left")).alias("width"))
    inner = pairs.join(hist, "dim").where((F.col("left") >= F.col("lo") - 1e-9) & (F.col("right") <= F.col("hi") + 1e-9)).groupBy("dim", "lo", "hi").agg(F.sum("val").alias("rows"))
    d = F.col("rows") / (F.col("hi") - F.col("lo"))
    score = (F.col("rows") / F.col("all")) * (d / (F.col("all") / F.col("width")))
    scored = inner.join(whole, "dim").where("all > 0").select("dim", "lo", "hi", "rows", d.alias("density"), score.alias("score"))
    w = Window.partitionBy("dim").orderBy(F.desc(F.round("score", 9)), "lo", "hi")
    return scored.withColumn("rank", F.row_number().over(w).cast("long")).where(F.col("rank") <= top)


def empty_guard(hist: DataFrame, least: float = 0.0) -> DataFrame:
    """(dim, bin, empty, near_left, near_right): bins without rows and the nearest non-empty ones."""
    w = Window.partitionBy("dim").orderBy("bin")
    full = F.when(F.col("val") > least, F.col("bin"))
    before = F.last(full, ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, 0))
    after = F.first(full, ignorenulls=True).over(w.rowsBetween(0, Window.unboundedFollowing))
    return hist.select("dim", "bin", (F.col("val") <= least).alias("empty"), before.alias("near_left"), after.alias("near_right"))


def thin(stops: DataFrame, max_per_dim: int, min_gap: float) -> DataFrame:
    """Keep feedback rare: the strongest stops first, none nearer than min_gap to a kept one, a few a dimension."""

    def keep(frame):
        chosen: list[int] = []
        ordered = frame.sort_values(["delta", "pos"], ascending=[False, True]).reset_index(drop=True)
        for i, p in enumerate(ordered["pos"]):
            if len(chosen) < max_per_dim and all(abs(p - ordered["pos"][j]) >= min_gap for j in chosen):
                chosen.append(i)
        return ordered.iloc[chosen]

    return stops.select("dim", "pos", "delta").groupBy("dim").applyInPandas(keep, "dim string, pos double, delta double")


def agreeing(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("dim", "pos").intersect(b.select("dim", "pos"))


def only_first(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("dim", "pos").exceptAll(b.select("dim", "pos")).distinct()
