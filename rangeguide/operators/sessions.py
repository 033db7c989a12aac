"""Sessions: sequences of box queries, each one handle move from the one before."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .domain import Bounds


def draws(spark: SparkSession, steps: int, dims: int, seed: int = 42) -> DataFrame:
    """(step, dim, side, u) by integer arithmetic that any engine repeats: which handle moves, and how far."""
    m = F.lit(2**32)
    s = spark.range(1, steps + 1).select(F.col("id").alias("step"))
    h = s.withColumn("h", F.pmod(F.col("step") * F.lit(2654435761) + F.lit(seed * 40503), m))
    parts = {"a": (69069, 1), "b": (1664525, 7), "c": (22695477, 13)}
    for name, (mul, add) in parts.items():
        h = h.withColumn(name, F.pmod(F.lit(mul).cast("long") * F.col("h") + F.lit(add), m))
    high = {k: F.shiftright(k, 16) for k in parts}
    return h.select("step", (high["a"] % dims).alias("dim"), (high["b"] % 2).alias("side"), ((high["c"] % 10000) / 10000.0).alias("u"))


def random_session(spark: SparkSession, bounds: Bounds, steps: int, seed: int = 42) -> DataFrame:
    """(step, dim, side, value): the low handle stays in the lower half, the high one in the upper half."""
    names = list(bounds)
    d = draws(spark, steps, len(names), seed)
    value, name = F.lit(None).cast("double"), F.lit(None).cast("string")
    for k, dim in enumerate(names):
        lo, hi = bounds[dim]
        u = F.when(F.col("side") == 0, F.col("u") / 2).otherwise((1 + F.col("u")) / 2)
        value = F.when(F.col("dim") == k, lo + (hi - lo) * u).otherwise(value)
        name = F.when(F.col("dim") == k, F.lit(dim)).otherwise(name)
    return d.select("step", name.alias("dim"), "side", value.alias("value"))


def start(spark: SparkSession, bounds: Bounds) -> DataFrame:
    """(dim, side, value): all handles at the ends of their domains."""
    items = [F.struct(F.lit(d).alias("dim"), F.lit(k).cast("long").alias("side"), F.lit(float(v)).alias("value")) for d, ends in bounds.items() for k, v in enumerate(ends)]
    return spark.range(1).select(F.explode(F.array(*items)).alias("x")).select("x.*")


def states(moves: DataFrame, bounds: Bounds) -> DataFrame:
    """(step, moved, lo_<dim>, hi_<dim> …): the last value of each handle so far, else the domain's end.

    One window in the order of steps over a single session; with a column session_id, one for each.
    Moves with equal step are taken together (several handles at once).
    """
    by = ["session_id"] if "session_id" in moves.columns else []
    cols = [F.max(F.when((F.col("dim") == d) & (F.col("side") == k), F.col("value"))).alias(f"{s}_{d}") for d in bounds for k, s in enumerate(("lo", "hi"))]
    wide = moves.groupBy(*by, "step").agg(F.min("dim").alias("moved"), *cols)
    w = Window.partitionBy(*(by or [F.lit(0)])).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    out = {f"{s}_{d}": F.coalesce(F.last(f"{s}_{d}", ignorenulls=True).over(w), F.lit(float(bounds[d][k]))) for d in bounds for k, s in enumerate(("lo", "hi"))}
    return wide.select(*by, "step", "moved", *[v.alias(k) for k, v in out.items()])


def long_states(wide: DataFrame, dims: Sequence[str]) -> DataFrame:
    """(step, dim, lo, hi)."""
    items = [F.struct(F.lit(d).alias("dim"), F.col(f"lo_{d}").alias("lo"), F.col(f"hi_{d}").alias("hi")) for d in dims]
    return wide.select("step", F.explode(F.array(*items)).alias("x")).select("step", "x.*")


def previous(moves: DataFrame, bounds: Bounds) -> DataFrame:
    """(step, dim, side, prev, cur): where each move came from."""
    home = F.lit(None).cast("double")
    for d, ends in bounds.items():
        for k in (0, 1):
            home = F.when((F.col("dim") == d) & (F.col("side") == k), F.lit(float(ends[k]))).otherwise(home)
    w = Window.partitionBy("dim", "side").orderBy("step")
    return moves.select("step", "dim", "side", F.coalesce(F.lag("value").over(w), home).alias("prev"), F.col("value").alias("cur"))


def viewport(moves: DataFrame, bounds: Bounds, x: str, y: str) -> DataFrame:
    """Map moves (step, dx, dy, zoom) as four handle moves each: pan shifts, zoom scales about the centre.

    dx and dy are shares of the domain summed over steps, zoom factors are multiplied.
    """
    w = Window.partitionBy(F.lit(0)).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    total = moves.select("step", F.sum("dx").over(w).alias("dx"), F.sum("dy").over(w).alias("dy"), F.exp(F.sum(F.log("zoom")).over(w)).alias("z"))
    items = []
    for dim, shift in ((x, "dx"), (y, "dy")):
        lo, hi = bounds[dim]
        centre, half = (lo + hi) / 2 + F.col(shift) * (hi - lo), (hi - lo) / 2 / F.col("z")
        for side, v in ((0, F.greatest(centre - half, F.lit(lo))), (1, F.least(centre + half, F.lit(hi)))):
            items.append(F.struct(F.lit(dim).alias("dim"), F.lit(side).cast("long").alias("side"), v.alias("value")))
    return total.select("step", F.explode(F.array(*items)).alias("m")).select("step", "m.*")


def boxes(wide: DataFrame, dims: Sequence[str]) -> list[Mapping[str, tuple[float, float]]]:
    """The boxes of one session as plain values, in the order of steps (a session is hundreds of rows)."""
    return [{d: (r[f"lo_{d}"], r[f"hi_{d}"]) for d in dims} for r in wide.orderBy("step").collect()]
