"""What a stop does to the user, and what a chart needs to show it."""

from __future__ import annotations

from collections.abc import Callable, Mapping

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import stick

Feedback = Callable[..., Column]
_REGISTRY: dict[str, Feedback] = {}


def register(name: str, fn: Feedback) -> None:
    """A feedback function: takes a difference column and numbers, returns a column (a pandas UDF call is one)."""
    _REGISTRY[name.lower()] = fn


def get(name: str) -> Feedback:
    if name.lower() not in _REGISTRY:
        raise KeyError(f"no feedback named {name}; there are {', '.join(sorted(_REGISTRY))}")
    return _REGISTRY[name.lower()]


register("stick", lambda delta, lo, hi, handle=60.0: stick.distance(stick.ratio(delta, lo, hi), handle))
register("highlight", lambda delta, lo=0.0, hi=1.0: F.when(delta >= lo, F.least(delta / hi, F.lit(1.0))).otherwise(0.0))
register("pulse", lambda delta, lo=0.0, hi=1.0, longest=200.0: F.when(delta >= lo, F.least(delta / hi, F.lit(1.0)) * longest))
register("warn_empty", lambda count, *_: (count <= 0).cast("int").cast("double"))
register("warn_outside", lambda x, lo=0.0, hi=1.0: (~x.between(lo, hi)).cast("int").cast("double"))


def apply(stops: DataFrame, calls: Mapping[str, tuple[str, tuple]], column: str = "delta") -> DataFrame:
    """Add a column for each call: {output name: (feedback name, numbers)}."""
    return stops.withColumns({out: get(name)(F.col(column), *args) for out, (name, args) in calls.items()})


def bar_payload(hist: DataFrame, stops: DataFrame, slider: float, n: int) -> DataFrame:
    """(dim, bin, x, height, stop): bars in pixels along the slider, heights over the tallest, and which edges hold."""
    marked = stops.select("dim", F.col("bin"), F.lit(True).alias("stop")).distinct()
    tall = F.max("val").over(Window.partitionBy("dim"))
    out = hist.join(marked, ["dim", "bin"], "left")
    return out.select("dim", "bin", (F.col("bin") * (slider / n)).alias("x"), F.coalesce(F.try_divide(F.col("val"), tall), F.lit(0.0)).alias("height"), F.coalesce("stop", F.lit(False)).alias("stop"))


def pie_payload(hist: DataFrame) -> DataFrame:
    """(dim, bin, start, end): slices in degrees."""
    w = Window.partitionBy("dim")
    run = w.orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    total, upto = F.sum("val").over(w), F.sum("val").over(run)
    return hist.select("dim", "bin", (F.try_divide(upto - F.col("val"), total) * 360).alias("start"), (F.try_divide(upto, total) * 360).alias("end"))


def visual_state(handles: DataFrame, slider: float = 300.0, selected: str = "selected") -> DataFrame:
    """Which handle is selected (a slide is going on), and where on a slider of that length its virtual cursor is drawn."""
    return handles.withColumn(selected, F.coalesce(F.col("action") == "slide", F.lit(False))).withColumn("cursor_px", F.col("u") * float(slider))
