"""Hands in the air: smoothing, projection, gestures, and a scale that shrinks near stops."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .pointer import Profile

RECENT = 10


def _order() -> Window:
    return Window.partitionBy("trace_id").orderBy("t")


def smooth(trace: DataFrame, columns: Sequence[str], rows: int = RECENT) -> DataFrame:
    """Means of the latest positions, as s_<column>."""
    w = _order().rowsBetween(1 - rows, 0)
    return trace.withColumns({f"s_{c}": F.avg(c).over(w) for c in columns})


def smooth_seconds(trace: DataFrame, columns: Sequence[str], seconds: float) -> DataFrame:
    w = Window.partitionBy("trace_id").orderBy("t").rangeBetween(-seconds, 0)
    return trace.withColumns({f"s_{c}": F.avg(c).over(w) for c in columns})


def project(trace: DataFrame, axes: tuple[str, str], box: Sequence[tuple[float, float]], gamma: float = 1.0) -> DataFrame:
    """Two axes of the active box as u, v in 0 … 1 (gamma = 1: linear, else a power); `active` is false outside."""

    def one(c: str, lo: float, hi: float) -> Column:
        unit = F.greatest(F.lit(0.0), F.least(F.lit(1.0), (F.col(c) - lo) / (hi - lo)))
        return unit if gamma == 1.0 else F.pow(unit, F.lit(gamma))

    active = F.lit(True)
    for c, (lo, hi) in zip(axes, box, strict=True):
        active = active & F.col(c).between(lo, hi)
    (a, b), (ra, rb) = axes, box
    return trace.withColumns({"u": one(a, *ra), "v": one(b, *rb), "active": active})


def pick_handle(u: Column, v: Column, sliders: int, handles: int = 2) -> tuple[Column, Column]:
    """The slider (vertical share) and its handle (horizontal share) that a place belongs to."""
    return F.least(F.floor(v * sliders), F.lit(sliders - 1)).cast("long"), F.least(F.floor(u * handles), F.lit(handles - 1)).cast("long")


STATES = ("closed_held", "closed_falling", "closed_other", "open_held", "open_rising", "open_other")


def gesture(trace: DataFrame, degrees: float = 30.0, need: int = 5, column: str = "angle") -> DataFrame:
    """Add side, side_run, mono_run and state from the angle between thumb and index finger.

    side_run: positions since the angle crossed the threshold; mono_run: positions since it last did not
    go on falling (below the threshold) or rising (above); both at most ten.  Held: side_run reaches `need`.
    Before that: falling or rising if the motion into the side goes on for two positions at least, else other.
    """
    w = _order()
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    closed = F.col(column) < degrees
    a = trace.withColumn("side", F.when(closed, "closed").otherwise("open"))
    a = a.withColumns({"_p": F.lag(column).over(w), "_ps": F.lag("side").over(w)})
    flips = F.sum(F.when(F.col("_ps").isNull() | (F.col("_ps") != F.col("side")), 1).otherwise(0)).over(run)
    going = F.when(F.col("side") == "closed", F.col(column) < F.col("_p")).otherwise(F.col(column) > F.col("_p"))
    breaks = F.sum(F.when(F.coalesce(going, F.lit(False)), 0).otherwise(1)).over(run)
    a = a.withColumns({"_f": flips, "_b": breaks})
    by_side = Window.partitionBy("trace_id", "_f").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    by_break = Window.partitionBy("trace_id", "_b").orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    a = a.withColumns({"side_run": F.least(F.count(F.lit(1)).over(by_side), F.lit(RECENT)), "mono_run": F.least(F.count(F.lit(1)).over(by_break) - 1, F.lit(RECENT))})
    moving = F.when(F.col("side") == "closed", "closed_falling").otherwise("open_rising")
    state = F.when(F.col("side_run") >= need, F.concat("side", F.lit("_held"))).when(F.col("mono_run") >= 2, moving).otherwise(F.concat("side", F.lit("_other")))
    return a.withColumn("state", state).drop("_p", "_ps", "_f", "_b")


def actions(states: DataFrame) -> DataFrame:
    """Add action (slide, switch or null) and whether the action began here.  Only held states act, so the
    end of a gesture leaves the slider as it was."""
    act = F.when(F.col("state") == "closed_held", "slide").when(F.col("state") == "open_held", "switch")
    b = states.withColumn("action", act)
    return b.withColumn("begins", F.col("action").isNotNull() & ~F.col("action").eqNullSafe(F.lag("action").over(_order())))


def scale(pos: Column, stops: Sequence[float], profile: Profile, steep: float = 0.5, wide: float = 8.0) -> Column:
    """Scaling factor at a handle position: small near a stop, rising to its maximum between stops.

    Product of two logistic terms, one for each neighbouring stop; a missing neighbour counts 1.
    """
    arr = F.array(*[F.lit(float(s)) for s in sorted(stops)]) if stops else F.array().cast("array<double>")
    a = F.array_max(F.filter(arr, lambda s: s <= pos))
    b = F.array_min(F.filter(arr, lambda s: s > pos))

    def term(x: Column) -> Column:
        return F.coalesce(1 / (1 + F.exp(-steep * x)), F.lit(1.0))

    return profile.low_scale + (profile.high_scale - profile.low_scale) * term(pos - a - wide) * term(b - wide - pos)


def scale_at(pos: float, stops: Sequence[float], profile: Profile, steep: float = 0.5, wide: float = 8.0, speed: float = 0.0, gain: float = 0.0, usual: float = 100.0) -> float:
    """As `scale`; with a gain, the faster the slide the lower the scale (`stick.scale_with_speed`)."""
    a = max((s for s in stops if s <= pos), default=None)
    b = min((s for s in stops if s > pos), default=None)
    one = 1.0 if a is None else 1 / (1 + np.exp(-steep * (pos - a - wide)))
    two = 1.0 if b is None else 1 / (1 + np.exp(-steep * (b - wide - pos)))
    return (profile.low_scale + (profile.high_scale - profile.low_scale) * float(one * two)) / (1 + gain * speed / (speed + usual) if speed else 1.0)


def plain(trace: DataFrame, profile: Profile) -> DataFrame:
    """Without stops: start plus the sum of displacements times a constant scale."""
    w = _order()
    move = F.coalesce(F.col("x") - F.lag("x").over(w), F.lit(0.0)) * profile.plain_scale
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    return trace.withColumn("_m", move).select("trace_id", "t", "x", F.sum("_m").over(run).alias("handle"))


@dataclass
class Hand:
    """x: last position of the hand; handle; hold: what is left to travel at a stop; way: the direction it holds in."""

    x: float | None = None
    handle: float = 0.0
    hold: float = 0.0
    way: int = 0


def step(state: Hand, x: float, stops: Sequence[tuple[float, float]], profile: Profile, speed: float = 0.0, gain: float = 0.0) -> Hand:
    """One position of the hand: the scale depends on where the handle is; a stop on the way holds for its distance.

    speed and gain: a faster slide holds longer and moves the handle less.
    """
    s = replace(state)
    d = 0.0 if s.x is None else x - s.x
    s.x = x
    way = (d > 0) - (d < 0)
    if s.hold > 0 and way == -s.way:
        s.hold = 0.0
    spent = min(abs(d), s.hold)
    s.hold -= spent
    d = way * (abs(d) - spent)
    if d:
        new = s.handle + d * scale_at(s.handle, [p for p, _ in stops], profile, speed=speed, gain=gain)
        new = min(max(new, 0.0), profile.slider)
        met = [(p, h) for p, h in stops if (s.handle < p <= new) or (new <= p < s.handle)]
        if met:
            p, h = min(met, key=lambda m: abs(m[0] - s.handle))
            s.handle, s.hold, s.way = p, h * (1 + gain * speed / (speed + 100.0) if speed else 1.0), way
        else:
            s.handle = new
    return s


def follow_rows(xs: Sequence[float], stops: Sequence[tuple[float, float]], profile: Profile, start: float = 0.0) -> list[tuple[float, bool]]:
    """(handle, held) after each position."""
    state, out = Hand(handle=start), []
    for x in xs:
        state = step(state, x, stops, profile)
        out.append((state.handle, state.hold > 0))
    return out


def follow(trace: DataFrame, stops: Sequence[tuple[float, float]], profile: Profile) -> DataFrame:
    """(trace_id, t, x, handle, held): a fold over each trace."""
    stops = sorted((float(p), float(d)) for p, d in stops)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["t", "x"], kind="stable")
        rows = follow_rows(frame["x"].tolist(), stops, profile)
        return frame.assign(handle=[r[0] for r in rows], held=[r[1] for r in rows])[["trace_id", "t", "x", "handle", "held"]]

    return trace.select("trace_id", "t", "x").groupBy("trace_id").applyInPandas(run, "trace_id long, t double, x double, handle double, held boolean")


def follow_by_device(trace: DataFrame, stops: Sequence[tuple[float, float]], profile: Profile) -> DataFrame:
    """The handle model that fits the device: mouse and touch keep cursor and handle together, motion need not."""
    from . import pointer

    return follow(trace, stops, profile) if profile.kind == "motion" else pointer.follow(trace, stops, profile)
