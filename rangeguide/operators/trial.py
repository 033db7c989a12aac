"""Trials of people (here: simulated ones) with and without stops, and how they are judged."""

from __future__ import annotations

import math
from collections.abc import Sequence
from dataclasses import dataclass, replace

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import motion, pointer
from .pointer import Profile

DEVICES = ("mouse", "tablet", "motion")


# -- simulated people ------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Person:
    """How a hand is moved with a device; the same with stops and without, and with no word of what comes of it.

    The eye sees the handle `delay` seconds late and steers towards the target: `pace` of the remaining way a second,
    `fastest` handle pixels a second at most; inside the target it stops.  What it has seen inside for `settle`
    seconds it lets go.  The hand errs by `wobble` of its speed, and shakes by `tremor` pixels; a mouse
    counts whole pixels.
    """

    delay: float = 0.2
    pace: float = 3.0
    fastest: float = 250.0
    settle: float = 0.5
    wobble: float = 0.15
    tremor: float = 0.0
    whole: bool = False


PEOPLE = {"mouse": Person(whole=True), "tablet": Person(tremor=0.15), "motion": Person(tremor=1.2)}
TICK, PATIENCE = 0.02, 60.0  # seconds between positions, and before a person gives up
# fixed values: the three targets of the task as (start, low end, high end) in shares of a slider
TASKS = ((0.0, (10.009 - 8.146) / 3.116, (10.022 - 8.146) / 3.116), (1.0, (10.57 - 8.146) / 3.116, (10.582 - 8.146) / 3.116), (0.0, (57.498 - 56.582) / 1.192, (57.502 - 56.582) / 1.192))


def act(person: Person, profile: Profile, start: float, target: tuple[float, float], stops: Sequence[tuple[float, float]], seed: int, gain: float = 0.0) -> list[tuple[float, float, float]]:
    """(t, x, handle) of one simulated attempt, from taking hold of the handle to letting it go.

    All lengths are pixels of the slider; a motion device moves the handle by its hand's way times a scale.
    """
    draw = np.random.default_rng(seed)
    air = profile.kind == "motion"
    # a hand in the air takes the plain scale for granted
    unit = profile.plain_scale if air else 1.0
    x, handle = start / unit, start
    drag = pointer.State(x=x, handle=start, phase="follow")
    hand = motion.Hand(x=x, handle=start)
    late = max(1, round(person.delay / TICK))
    seen, recent, inside, out = [handle] * late, [x], 0.0, [(0.0, x, handle)]
    for k in range(1, round(PATIENCE / TICK)):
        eye = seen[-late]
        there = target[0] <= eye <= target[1]
        inside = inside + TICK if there else 0.0
        if inside >= person.settle and target[0] <= handle <= target[1]:
            break
        want = 0.0 if there else min(max(person.pace * (sum(target) / 2 - eye), -person.fastest), person.fastest)
        move = want * TICK / unit
        x += move * (1 + person.wobble * draw.standard_normal()) + person.tremor * draw.standard_normal() / unit * TICK**0.5
        if not air:
            x = min(max(x, 0.0), profile.slider)
        shown = round(x) if person.whole else x
        recent = [*recent, shown][-motion.RECENT :]
        if air:
            smooth = sum(recent) / len(recent)
            if stops:
                hand = motion.step(hand, smooth, stops, profile, abs(move) / TICK, gain)
                handle = hand.handle
            else:
                handle = min(max(smooth * profile.plain_scale, 0.0), profile.slider)
        elif stops:
            drag = pointer.step(drag, float(shown), stops, profile)
            handle = drag.handle
        else:
            handle = float(shown)
        seen.append(handle)
        out.append((k * TICK, float(shown), handle))
    return out


TRACE = "trace_id long, subject long, device string, stops boolean, subtask long, low double, high double, t double, x double, handle double"


def people(rows: DataFrame, by: str, measure: str) -> DataFrame:
    """(subject, pace, wobble): a simulated person for each group of the given rows.

    Factors of a hand's own pace and wobble, from 0.8 to 1.2 by where the group's mean and spread of a measure lie among all groups.
    """
    w = Window.partitionBy(F.lit(0))  # a row for each group
    g = rows.where(F.col(by).isNotNull()).groupBy(F.col(by).cast("long").alias("subject")).agg(F.avg(measure).alias("pace"), F.stddev_pop(measure).alias("wobble"))
    share = lambda c: F.coalesce(F.try_divide(F.col(c) - F.min(c).over(w), F.max(c).over(w) - F.min(c).over(w)), F.lit(0.5))
    return g.select("subject", *[F.round(0.8 + 0.4 * share(c), 4).alias(c) for c in ("pace", "wobble")])


def _alike(spark: SparkSession, subjects: int) -> DataFrame:
    """So many people, all with the device's own hand."""
    return spark.range(subjects).select(F.col("id").alias("subject"), F.lit(1.0).alias("pace"), F.lit(1.0).alias("wobble"))


def _person(device: str, pace: float, wobble: float) -> Person:
    own = PEOPLE[device]
    return replace(own, pace=float(own.pace * pace), wobble=float(own.wobble * wobble))


def traces(spark: SparkSession, subjects: int = 5, hold: float = 54.0, slider: float = 300.0, who: DataFrame | None = None) -> DataFrame:
    """Traces of simulated people: each device, with and without stops, three subtasks.  Not human results.

    Columns as in TRACE; low and high are the target in pixels.  Traces are made where they are needed, one group each.
    who: the people (as of `people`) in place of so many subjects with equal hands.
    """
    trials = len(DEVICES) * 2 * len(TASKS)

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        r = frame.iloc[0]
        device, with_stops, subject, task = DEVICES[int(r["device"])], bool(r["stops"]), int(r["subject"]), int(r["subtask"])
        profile = Profile(device, slider=slider)
        begin, low, high = (v * slider for v in TASKS[task])
        places = [((low + high) / 2, hold)] if with_stops else []
        rows = act(_person(device, r["pace"], r["wobble"]), profile, begin, (low, high), places, seed=1000 * (subject + 1) + task)
        t, x, handle = zip(*rows, strict=True)
        return pd.DataFrame({"trace_id": key[0], "subject": subject, "device": device, "stops": with_stops, "subtask": task + 1, "low": low, "high": high, "t": t, "x": x, "handle": handle})

    i = F.col("id")
    each = (_alike(spark, subjects) if who is None else who).crossJoin(F.broadcast(spark.range(trials)))  # a row for each trial of a person
    rows = each.select(
        (F.col("subject") * trials + i).alias("trace_id"), "subject", "pace", "wobble", (i % 3).alias("subtask"), (F.floor(i / 3) % 2 == 1).alias("stops"), F.floor(i / 6).alias("device")
    )
    return rows.groupBy("trace_id").applyInPandas(run, TRACE)


def measured(found: DataFrame) -> DataFrame:
    """(trace_id, subject, device, stops, subtask, time_s, switch_s, misses) of traces: M6 and M7.

    Time runs until the handle is let go; switching is the way from there to the next handle at the device's pace
    (a cursor's, to within half a handle), so it hardly depends on stops.
    """
    keys = ["trace_id", "subject", "device", "stops", "subtask"]
    times = found.groupBy(*keys).agg(F.max("t").alias("time_s"), F.max_by("handle", "t").alias("at"))
    w = Window.partitionBy("subject", "device", "stops").orderBy("subtask")
    way = F.abs(F.lead("at").over(w) - F.col("at"))
    pace = F.lit(PEOPLE["mouse"].fastest)
    switched = times.withColumn("switch_s", F.coalesce(way / pace, F.lit(0.0)) + PEOPLE["mouse"].delay).drop("at")
    return switched.join(misses(found, F.col("low"), F.col("high")), "trace_id")


def fixture(moves: DataFrame) -> DataFrame:
    """(subject, device, stops, subtask, time_s, switch_s, misses): each move (user_id, event_id, value, ts, props) as a trial.

    Numbers to try the measures on, by arithmetic that any engine repeats; stops play no part in them.
    """
    i = F.col("event_id")
    return moves.select(
        F.col("user_id").cast("long").alias("subject"), F.element_at(F.array(*map(F.lit, DEVICES)), (F.floor(i / 6) % 3).cast("int") + 1).alias("device"),
        (F.floor(i / 3) % 2 == 1).alias("stops"), (i % 3 + 1).alias("subtask"), (6.0 + F.col("value") / 100.0).alias("time_s"), (1.0 + F.hour("ts") / 24.0).alias("switch_s"), (F.get_json_object("props", "$.k").cast("long") % 5).alias("misses"),
    )


# -- measures --------------------------------------------------------------------------------------------


def times(trials: DataFrame) -> DataFrame:
    """(device, stops, t1, t2, t3, switch): mean seconds of each subtask and of switching handles."""
    p = trials.groupBy("device", "stops").pivot("subtask", [1, 2, 3]).agg(F.avg("time_s")).toDF("device", "stops", "t1", "t2", "t3")
    s = trials.groupBy("device", "stops").agg(F.avg("switch_s").alias("switch"))
    return p.join(s, ["device", "stops"])


def speedup(trials: DataFrame, measure: str = "time_s") -> DataFrame:
    """(device, without, with_stops, ratio) of the means."""
    g = trials.groupBy("device").agg(F.avg(F.when(~F.col("stops"), F.col(measure))).alias("without"), F.avg(F.when(F.col("stops"), F.col(measure))).alias("with_stops"))
    return g.withColumn("ratio", F.try_divide("without", "with_stops"))


def misses(trace: DataFrame, lo: float | Column, hi: float | Column) -> DataFrame:
    """(trace_id, misses): how often the handle left the target after entering it, and one more if released outside."""
    w = Window.partitionBy("trace_id").orderBy("t")
    inside = F.col("handle").between(lo, hi)
    a = trace.select("trace_id", "t", inside.alias("in"))
    b = a.select("trace_id", "in", F.lag("in").over(w).alias("was"), F.lead("t").over(w).isNull().alias("last"))
    left = F.count_if(F.col("was") & ~F.col("in"))
    out = F.count_if(F.col("last") & ~F.col("in"))
    return b.groupBy("trace_id").agg((left + out).alias("misses"))


def discovery(trace: DataFrame, stops: Sequence[float], near: float = 1.0) -> DataFrame:
    """(trace_id, first_t): when the handle first comes within `near` of a stop; null if it never does."""
    hit = F.lit(False)
    for s in stops:
        hit = hit | (F.abs(F.col("handle") - s) <= near)
    return trace.groupBy("trace_id").agg(F.min(F.when(hit, F.col("t"))).alias("first_t"))


def tally(answers: DataFrame) -> DataFrame:
    """(question, yes, no)."""
    return answers.groupBy("question").agg(F.count_if(F.col("yes")).alias("yes"), F.count_if(~F.col("yes")).alias("no"))


def switch_time(phases: DataFrame) -> DataFrame:
    """(trace_id, switch): mean seconds between the end of one subtask and the start of the next."""
    w = Window.partitionBy("trace_id").orderBy("start")
    return phases.withColumn("d", F.col("start") - F.lag("end").over(w)).groupBy("trace_id").agg(F.avg("d").alias("switch"))


def jitter(trace: DataFrame, column: str = "x") -> DataFrame:
    """(trace_id, jitter): total variation less net displacement."""
    w = Window.partitionBy("trace_id").orderBy("t")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    a = trace.select("trace_id", (F.col(column) - F.lag(column).over(w)).alias("d"), F.first(column).over(whole).alias("a"), F.last(column).over(whole).alias("b"))
    return a.groupBy("trace_id").agg((F.coalesce(F.sum(F.abs("d")), F.lit(0.0)) - F.abs(F.max("b") - F.max("a"))).alias("jitter"))


def welch(trials: DataFrame, by: str, measure: str) -> DataFrame:
    """(by, t, df): unpooled t statistic of without against with stops, and its degrees of freedom."""

    def stats(cond) -> list:
        x = F.when(cond, F.col(measure).cast("double"))
        return [F.avg(x), F.var_samp(x), F.count(x)]

    cols = [c.alias(f"{s}{k}") for k, cond in (("0", ~F.col("stops")), ("1", F.col("stops"))) for s, c in zip("mvn", stats(cond), strict=True)]
    g = trials.groupBy(by).agg(*cols)
    a, b = F.col("v0") / F.col("n0"), F.col("v1") / F.col("n1")
    t = F.try_divide(F.col("m0") - F.col("m1"), F.sqrt(a + b))
    df = F.try_divide((a + b) * (a + b), a * a / (F.col("n0") - 1) + b * b / (F.col("n1") - 1))
    return g.select(by, t.alias("t"), df.alias("df"))


def _beta_fraction(a: float, b: float, x: float) -> float:
    """Continued fraction of the incomplete beta function (modified Lentz)."""
    tiny = 1e-300
    c, d = 1.0, 1.0 - (a + b) * x / (a + 1)
    d = 1 / (d if abs(d) > tiny else tiny)
    out = d
    for m in range(1, 300):
        for num in (m * (b - m) * x / ((a + 2 * m - 1) * (a + 2 * m)), -(a + m) * (a + b + m) * x / ((a + 2 * m) * (a + 2 * m + 1))):
            d = 1 + num * d
            d = 1 / (d if abs(d) > tiny else tiny)
            c = 1 + num / (c if abs(c) > tiny else tiny)
            out *= c * d
        if abs(c * d - 1) < 1e-14:
            break
    return out


def upper_tail(t: float, df: float) -> float:
    """P(T > t) of the t distribution."""
    x = df / (df + t * t)
    a, b = df / 2, 0.5
    front = math.exp(math.lgamma(a + b) - math.lgamma(a) - math.lgamma(b) + a * math.log(x) + b * math.log1p(-x)) if 0 < x < 1 else 0.0
    whole = front * _beta_fraction(a, b, x) / a if x < (a + 1) / (a + b + 2) else 1 - front * _beta_fraction(b, a, 1 - x) / b
    return whole / 2 if t > 0 else 1 - whole / 2


def welch_p(trials: DataFrame, by: str, measure: str) -> list[tuple]:
    """(by, t, df, one-sided p) for each group (a few rows)."""
    return [(r[0], r[1], r[2], upper_tail(r[1], r[2])) for r in welch(trials, by, measure).orderBy(by).collect()]


# -- studies ---------------------------------------------------------------------------------------------


def sweep(spark: SparkSession, values: Sequence[tuple[str, float]], device: str = "motion", subjects: int = 5, gain: float = 0.0, who: DataFrame | None = None) -> DataFrame:
    """(param, value, time_s, misses, trials): every parameter value with every trial (a cross join of two small tables).

    Parameters: hold (at the target's stop), high_scale, low_scale, plain_scale, slider, handle, and slider_without (a
    slider of that length without stops); who: as in `traces`.  The target keeps its share of the slider, so a longer slider makes it wider.
    """

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        out = []
        for r in frame.itertuples():
            given = {"hold": 54.0, r.param.removesuffix("_without"): r.value}
            hold = given.pop("hold")
            profile = Profile(device, **given)
            begin, low, high = (v * profile.slider for v in TASKS[int(r.subtask)])
            places = [] if r.param.endswith("_without") else [((low + high) / 2, hold)]
            rows = act(_person(device, r.pace, r.wobble), profile, begin, (low, high), places, seed=1000 * (int(r.subject) + 1) + int(r.subtask), gain=gain)
            inside = [low <= h <= high for _, _, h in rows]
            missed = sum(a and not b for a, b in zip(inside, inside[1:], strict=False)) + (not inside[-1])
            out.append((r.param, r.value, rows[-1][0], missed))
        return pd.DataFrame(out, columns=["param", "value", "time_s", "misses"])

    params = spark.createDataFrame([(p, float(v)) for p, v in values], "param string, value double")
    trials = (_alike(spark, subjects) if who is None else who).crossJoin(F.broadcast(spark.range(len(TASKS)).withColumnRenamed("id", "subtask")))  # three rows
    tried = trials.crossJoin(F.broadcast(params)).groupBy("param", "value").applyInPandas(run, "param string, value double, time_s double, misses long")  # a row for each parameter value
    return tried.groupBy("param", "value").agg(F.avg("time_s").alias("time_s"), F.avg("misses").alias("misses"), F.count(F.lit(1)).alias("trials"))


def tune(swept: DataFrame, by: str = "misses") -> DataFrame:
    """(param, value): for each parameter the value with the least of a measure (the smallest such value)."""
    return swept.groupBy("param").agg(F.min_by("value", F.struct(by, "value")).alias("value"))


def explore(spark: SparkSession, stop: tuple[float, float], slider: float = 600.0, subjects: int = 15, limit: float = 300.0) -> DataFrame:
    """(trace_id, t, x, handle, phase): people who do not know where the stop is slide one handle to and fro.

    Each starts at the right end with a pace of its own and turns back at the ends.  Who feels the handle rest for a
    quarter of a second goes back slowly past the place to make sure, and stops after feeling it twice, or at the limit.
    """

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        draw = np.random.default_rng(7000 + int(key[0]))
        profile, x, way, felt, rest = Profile("mouse", slider=slider), slider, -1, 0, 0.0
        pace = draw.uniform(60.0, 240.0)
        state, out, last = pointer.State(x=x, handle=x, phase="follow"), [(0.0, x, x, "follow")], None
        for k in range(1, int(limit / TICK)):
            x += way * pace * TICK * max(0.0, 1 + 0.3 * draw.standard_normal())
            if not 0.0 < x < slider:
                x, way = min(max(x, 0.0), slider), -way
            state = pointer.step(state, x, [stop], profile)
            out.append((k * TICK, x, state.handle, state.phase))
            rest = rest + TICK if state.phase == "hold" else 0.0
            if rest >= 0.25 and (last is None or k - last > 1.0 / TICK):
                felt, last, pace = felt + 1, k, pace / 2
                if felt == 2:
                    break
                way = -way
        t, xs, handle, phase = zip(*out, strict=True)
        return pd.DataFrame({"trace_id": int(key[0]), "t": t, "x": xs, "handle": handle, "phase": phase})

    return spark.range(subjects).withColumnRenamed("id", "trace_id").groupBy("trace_id").applyInPandas(run, "trace_id long, t double, x double, handle double, phase string")


def felt(found: DataFrame, seconds: float = 0.25) -> DataFrame:
    """(trace_id, first_t, crossings): when a rest of the handle first lasted so long, and the rests before it that did not."""
    w = Window.partitionBy("trace_id").orderBy("t")
    a = found.withColumn("begins", (F.col("phase") == "hold") & F.coalesce(F.lag("phase").over(w) != "hold", F.lit(True)))
    a = a.withColumn("rest", F.sum(F.col("begins").cast("int")).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    each = a.where("phase = 'hold'").groupBy("trace_id", "rest").agg(F.min("t").alias("t0"), (F.max("t") - F.min("t") + F.lit(TICK)).alias("long"))
    noticed = F.min(F.when(F.col("long") >= seconds - 1e-9, F.col("t0") + seconds))
    first = each.groupBy("trace_id").agg(noticed.alias("first_t"), F.collect_list(F.struct("t0", "long")).alias("_rests"))
    before = F.size(F.filter("_rests", lambda r: (r["long"] < seconds - 1e-9) & (F.col("first_t").isNull() | (r["t0"] < F.col("first_t")))))
    return found.select("trace_id").distinct().join(first.select("trace_id", "first_t", before.cast("long").alias("crossings")), "trace_id", "left").na.fill({"crossings": 0})


def export(found: DataFrame, path: str, form: str = "parquet") -> None:
    """Traces as files for pictures, one folder for each device and condition, in order of time."""
    found.repartition("device", "stops").sortWithinPartitions("trace_id", "t").write.mode("overwrite").partitionBy("device", "stops").format(form).save(path)
