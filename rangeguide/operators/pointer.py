"""Mouse and touch: a handle that holds at stops and catches up before the next one.

One pure step function serves batch (a fold over each trace) and stream (a state for each trace).
"""

from __future__ import annotations

from collections.abc import Mapping, Sequence
from dataclasses import asdict, dataclass, replace

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Profile:
    """A device: lengths in pixels, the share of a bin that its bar fills, and scaling bounds for motion.

    grip: where the cursor takes hold of the handle, from its left edge.  None: the handle is a point under the cursor.
    """

    kind: str = "mouse"
    slider: float = 300.0
    handle: float = 60.0
    bar: float = 0.8
    plain_scale: float = 0.2
    low_scale: float = 0.1
    high_scale: float = 0.6
    grip: float | None = None


def scale_profile(profile: Profile, dpi: float, base: float = 96.0) -> Profile:
    """The same slider, as long to the eye, on a screen of another density."""
    return replace(profile, slider=profile.slider * dpi / base, handle=profile.handle * dpi / base)


def geometry(profile: Profile, n: int) -> dict[str, float]:
    """Pixel lengths of a bin, its bar and the gap between bars (centred on the edge)."""
    size = profile.slider / n
    return {"bin": size, "bar": profile.bar * size, "gap": (1 - profile.bar) * size}


def to_pixel(value: Column, lo: float, hi: float, profile: Profile) -> Column:
    return (value - lo) / (hi - lo) * profile.slider


def to_value(pixel: Column, lo: float, hi: float, n: int, profile: Profile) -> Column:
    """Value of a handle position; anywhere in a gap it is the edge that the gap is centred on."""
    g = geometry(profile, n)
    edge = F.round(pixel / g["bin"]) * g["bin"]
    at = F.when(F.abs(pixel - edge) <= g["gap"] / 2, edge).otherwise(pixel)
    return lo + at / profile.slider * (hi - lo)


def plain(trace: DataFrame, profile: Profile) -> DataFrame:
    """Without stops the handle is where the cursor is."""
    return trace.select("trace_id", "t", "x", F.greatest(F.least("x", F.lit(profile.slider)), F.lit(0.0)).alias("handle"))


@dataclass
class State:
    """x: last cursor; handle: its left edge; grip: cursor less left edge; phase: follow or hold; hold: what is left to
    travel at a stop; way: the direction."""

    x: float | None = None
    handle: float = 0.0
    grip: float = 0.0
    phase: str = "idle"
    stop: float | None = None
    hold: float = 0.0
    way: int = 0


def _ahead(at: float, way: int, stops: Sequence[tuple[float, float]]) -> tuple[float, float] | None:
    """The next stop in a direction and how long it holds."""
    if way > 0:
        for stop in stops:
            if stop[0] > at + 1e-9:
                return stop
    else:
        for stop in reversed(stops):
            if stop[0] < at - 1e-9:
                return stop
    return None


def step(state: State, x: float, stops: Sequence[tuple[float, float]], profile: Profile) -> State:
    """One cursor position.  stops: sorted (pixel, hold distance).

    Between stops the handle runs ahead so that it reaches the next stop while the cursor is still `hold`
    short of it; there it rests until the cursor has come up.  So cursor and handle meet at the end of
    every hold and never part by more than it.  If the stop ahead is nearer than its hold, the handle moves four
    times as fast as the cursor at most, which shortens the hold.  The domain's end is a stop without a hold.

    With a grip the cursor meets an edge of the handle: its right one on the way right, its left one on the way
    left.  A hold on the way right begins `hold` before the right edge and ends there; running ahead shifts the
    grip back until that is so again at the next stop.  Towards the domain's end the grip stays.
    """
    if state.x is None:
        return State(x=x, handle=min(max(x - (profile.grip or 0.0), 0.0), profile.slider), grip=profile.grip or 0.0, phase="follow")
    s = State(state.x, state.handle, state.grip, state.phase, state.stop, state.hold, state.way)
    left = x - s.x
    way = (left > 0) - (left < 0)
    edge = profile.handle if profile.grip is not None and way > 0 else 0.0
    at = s.x - edge  # where the edge that counts would be if the cursor stood on it
    s.x = x
    if way == 0:
        return s
    if s.phase == "hold" and way != s.way:
        s.phase, s.hold = "follow", 0.0  # turning back lets go
    s.way, left = way, abs(left)
    while left > 1e-12:
        if s.phase == "hold":
            spent = min(left, max(way * (s.stop - at), 0.0))
            at, left = at + way * spent, left - spent
            s.hold = max(way * (s.stop - at), 0.0)
            if s.hold > 1e-12:
                break
            s.phase = "follow"
            continue
        target = _ahead(s.handle, way, stops)
        pos, hold = target if target else (profile.slider if way > 0 else 0.0, 0.0)
        gap = abs(pos - s.handle)
        if gap < 1e-9:
            s.handle, s.stop = pos, None
            break
        need = max(way * (pos - at) - min(hold, profile.handle), gap / 4)
        if target is None and profile.grip is not None:
            need = gap
        if left < need:
            s.handle += way * left * gap / need
            left = 0.0
        else:
            at, left = at + way * need, left - need
            s.handle, s.stop = pos, pos if target else None
            s.hold = max(way * (pos - at), 0.0) if target else 0.0
            s.phase = "hold" if s.hold > 1e-12 else "follow"
    s.grip = s.x - s.handle
    return s


def follow_rows(xs: Sequence[float], stops: Sequence[tuple[float, float]], profile: Profile, state: State | None = None) -> tuple[list[tuple], State]:
    """(handle, phase, stop, grip) after each position, and the state to go on from."""
    state, out = state or State(), []
    for x in xs:
        state = step(state, float(x), stops, profile)
        out.append((state.handle, state.phase, state.stop, state.grip))
    return out, state


def follow(trace: DataFrame, stops: Sequence[tuple[float, float]], profile: Profile) -> DataFrame:
    """(trace_id, t, x, handle, phase, stop, grip): a fold over each trace, traces in parallel.

    A trace is one drag of one person, so a group is small.
    """
    stops = sorted((float(p), float(d)) for p, d in stops)

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        frame = frame.sort_values(["t", "x"], kind="stable")
        rows, _ = follow_rows(frame["x"].tolist(), stops, profile)
        return frame.assign(handle=[r[0] for r in rows], phase=[r[1] for r in rows], stop=[r[2] for r in rows], grip=[r[3] for r in rows])[["trace_id", "t", "x", "handle", "phase", "stop", "grip"]]

    return trace.select("trace_id", "t", "x").groupBy("trace_id").applyInPandas(run, "trace_id long, t double, x double, handle double, phase string, stop double, grip double")


def state_row(state: State) -> Mapping:
    return asdict(state)
