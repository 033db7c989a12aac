"""Worked examples, exact values and invariants of the methods."""

import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from rangeguide.operators import answer, contour, cost, domain, grid, kchoice, measures, motion, pointer, quality, sample, sessions, stick, stops, trial
from rangeguide.plans import dialect, explorer
from rangeguide.plans import workloads as wl
from rangeguide.sources import tables


SMALL = "/root/testdata/sf0.001"

def test_bins_at_the_borders(spark):
    df = spark.createDataFrame([(0.0,), (0.999,), (1.0,), (9.999,), (10.0,), (-1.0,), (11.0,), (None,), (float("nan"),)], "x double")
    got = [r[0] for r in df.select(grid.bin_expr(domain.clean("x"), 0.0, 10.0, 10)).collect()]
    assert got == [0, 0, 1, 9, 9, None, None, None, None]
    flow = [r[0] for r in df.select(grid.bin_expr(F.col("x"), 0.0, 10.0, 10, "flow")).collect()]
    assert flow[5:7] == [-1, 10]
    assert [r[0] for r in df.limit(2).select(grid.bin_expr(F.col("x"), 5.0, 5.0, 10)).collect()] == [None, None]
    assert spark.range(1).select(grid.bin_expr(F.lit(5.0), 5.0, 5.0, 10)).first()[0] == 0


def test_stick_values(spark):
    one = lambda c: spark.range(1).select(c).first()[0]
    assert one(stick.distance(F.lit(0.9), 60.0)) == pytest.approx(54.0)
    assert one(stick.ratio(F.lit(0.2), 0.2, 0.8)) == pytest.approx(0.2)
    assert one(stick.ratio(F.lit(0.5), 0.2, 0.8)) == pytest.approx(0.7)
    assert one(stick.ratio(F.lit(0.8), 0.2, 0.8)) == pytest.approx(1.2)
    assert one(stick.ratio(F.lit(5.0), 0.2, 0.8, (0, 1))) == 1.0
    assert one(stick.ratio(F.lit(0.1), 0.2, 0.8)) is None


def test_gap_of_an_edge():
    """Published target ranges: edges 30 and 39 of 50 bins over [8.146, 11.262], bars of 0.8."""
    lo, hi = 8.146, 11.262
    size = (hi - lo) / 50
    for edge, a, b in ((30, 10.0094, 10.0218), (39, 10.5702, 10.5827)):
        at = lo + edge * size
        assert at - 0.1 * size == pytest.approx(a, abs=1.1e-4)
        assert at + 0.1 * size == pytest.approx(b, abs=1.1e-4)
    assert pointer.geometry(pointer.Profile(), 50) == pytest.approx({"bin": 6.0, "bar": 4.8, "gap": 1.2})


@pytest.fixture(scope="module")
def w1(spark):
    df, dims, b = wl.load(spark, SMALL, "w1")
    df = df.persist()
    return df, dims, b, grid.build(df, dims, b, 20).persist()


def test_grid_invariants(spark, w1):
    df, dims, b, cells = w1
    assert cells.agg(F.sum("freq")).first()[0] == df.count()
    assert cells.count() <= min(df.count(), 20**3)
    hist = answer.grid_histograms(cells, {}, b, 20)
    assert {r["s"] for r in hist.groupBy("dim").agg(F.sum("val").alias("s")).collect()} == {float(df.count())}
    # a box on bin edges is answered exactly (half-open: rows on the upper edge belong to the next bin)
    lo, hi = b["price"]
    box = {"price": (lo + 4 * (hi - lo) / 20, lo + 11 * (hi - lo) / 20)}
    near = answer.grid_count(cells, box, b, 20).first()[0]
    assert near == pytest.approx(answer.exact_count(df, box, "half").first()[0])
    assert sorted(map(tuple, grid.coarsen(grid.build(df, dims, b, 40), dims, 2).collect())) == sorted(map(tuple, cells.collect()))
    key = cells.select(grid.pack(dims, 20).alias("k"), *[f"b_{d}" for d in dims])
    back = key.select(*[(c == F.col(n)).alias(n) for n, c in grid.unpack(F.col("k"), dims, 20).items()])
    assert back.where(" and ".join(f"b_{d}" for d in dims)).count() == cells.count()
    with pytest.raises(ValueError):
        grid.pack([f"d{i}" for i in range(12)], 50)


def test_aligned_session_is_exact(spark, w1):
    df, dims, b, _ = w1
    wide = sessions.states(sessions.random_session(spark, b, 40), b)
    got = {r["step"]: r["n"] for r in answer.exact_aligned(df, wide, dims).collect()}
    boxes = sessions.boxes(wide, dims)
    many = [r["n"] for r in answer.exact_many(df, boxes).orderBy("query").collect()]
    assert [got[k] for k in sorted(got)] == many
    d = quality.distance_over_session(answer.exact_aligned(df, wide, dims), answer.exact_join(df, wide, dims)).first()[0]
    assert d == 0.0


def test_delta_of_queries_is_the_crossed_bin(spark):
    hist = spark.createDataFrame([("a", 0, 0.0, 1.0), ("a", 1, 1.0, 5.0), ("a", 2, 2.0, 2.0)], "dim string, bin long, left double, val double")
    assert [r["delta"] for r in stops.delta(hist, "queries", "raw").orderBy("bin").collect()] == [5.0, 2.0]
    assert [r["delta"] for r in stops.delta(hist, "bins", "raw", "signed").orderBy("bin").collect()] == [4.0, -3.0]
    prev = spark.createDataFrame([(1, "a", 0, 2.5, 0.5), (2, "a", 0, 0.5, 2.0), (3, "a", 0, 1.2, 1.3)], "step long, dim string, side long, prev double, cur double")
    st = spark.createDataFrame([("a", 1.0), ("a", 2.0)], "dim string, pos double")
    assert {r["step"]: r["hit"] for r in stops.first_hit(prev, st).collect()} == {1: 2.0, 2: 1.0, 3: None}


def test_distance_ends(spark):
    a = spark.createDataFrame([(1, 2.0), (2, 6.0)], "step long, n double")
    assert quality.distance_over_session(a, a.withColumn("n", F.col("n") * 3)).first()[0] == pytest.approx(0)
    b = spark.createDataFrame([(3, 1.0)], "step long, n double")
    assert quality.distance_over_session(a, b).first()[0] == pytest.approx(2)
    assert quality.distance_over_session(a, a.withColumn("n", F.lit(0.0))).first()[0] is None


@pytest.fixture(scope="module")
def planted(spark):
    df, dims, b = wl.load(spark, SMALL, "w4")
    c = contour.fit(df, dims, b, 20, 6, tau=100.0)
    return df, dims, b, c.hists


def test_planted_boxes_are_found(spark, planted):
    """From neutral seeds: in every dimension the contours of the clusters are the boxes' own ends, to a bin."""
    df, dims, b, hists = planted
    truth = df.groupBy("box").agg(*[x for d in dims for x in (F.min(d).alias(f"lo_{d}"), F.max(d).alias(f"hi_{d}"))]).collect()
    outer = contour.edges(hists, b, 20, 0.0, "outer").collect()
    for d in dims:
        step = grid.width(b, d, 20)
        for side, end in (("left", "lo"), ("right", "hi")):
            found = [r["pos"] for r in outer if r["dim"] == d and r["side"] == side]
            assert len(found) == 6
            for r in truth:
                assert min(abs(p - r[f"{end}_{d}"]) for p in found) <= step, (d, side, r["box"])
    assert answer.contour_count(hists, {}, b, 20).first()[0] == df.count()
    assert hists.count() <= 6 * 20 * 3


def test_planted_boxes_with_outliers(spark):
    """Far rows are trimmed: the number of clusters and every contour come out as without them."""
    df, dims, b = wl.load(spark, SMALL, "w4o")
    fitted = contour.fit(df, dims, b, 50, 6)
    truth = df.where("not is_outlier").groupBy("box").agg(*[x for d in dims for x in (F.min(d).alias(f"lo_{d}"), F.max(d).alias(f"hi_{d}"))]).collect()
    outer = contour.edges(fitted.hists, b, 50, 0.0, "outer").collect()
    assert max(r["pos"] for r in outer if r["dim"] == "x") < 300
    for d in dims:
        for side, end in (("left", "lo"), ("right", "hi")):
            found = [r["pos"] for r in outer if r["dim"] == d and r["side"] == side]
            assert all(min(abs(p - r[f"{end}_{d}"]) for p in found) <= 2 * grid.width(b, d, 50) for r in truth), (d, side)


def test_fit_honours_the_middle(spark):
    """Rows are trimmed by the middle asked for: the median point lies nearer the centroid than the median distance."""
    df = spark.createDataFrame([(x,) for x in [0.0] * 40 + [0.4] * 30 + [1.0] * 31], "x double")
    b = {"x": (0.0, 1.0)}
    rows = {m: answer.contour_count(contour.fit(df, ["x"], b, 10, 1, [[0.5]], tau=1.5, median=m, exact=True).hists, {}, b, 10).first()[0] for m in ("distance", "point")}
    # centroid 0.426: half of the rows lie within 0.426, the median point 0.4 only 0.026 away
    assert rows == {"distance": 101.0, "point": 30.0}


def test_sample_of_ten_values_and_of_one(spark):
    """Rows are drawn, not values: ten distinct values, or one, give a full sample."""
    for expr in ("id % 10 / 10.0D", "0.5D"):
        got = contour.bounded_sample(spark.range(20_000).selectExpr(f"{expr} as x"), ["x"], 1000)
        assert len(got) == 1000
    assert len(contour.bounded_sample(spark.createDataFrame([], "x double"), ["x"], 1000)) == 0


def test_seeds(spark, planted):
    """Random and parallel seeds: as many as asked for, inside the data, and moves never raise the cost."""
    df, dims, b, _ = planted
    z = [f"z_{d}" for d in dims]
    scaled = domain.normalise(df, dims, "minmax", b)
    points = contour.bounded_sample(scaled, z, 500)
    for seeds in (contour.seed_random(points, 5), contour.lloyd_builtin(scaled, z, 5, rounds=1), contour.seed_best(points, 5)):
        assert len(seeds) == 5 and all(0 <= x <= 1 for s in seeds for x in s)
        _, costs = contour.lloyd(scaled, z, seeds, 4)
        assert costs[-1] <= costs[0]
    assert len({tuple(s) for s in contour.seed_random(points, 5)}) == 5


def test_labels_are_the_assignment(spark, planted):
    """Labels by arrays equal those by expressions, ties to the lowest number too."""
    df = spark.createDataFrame([(0.0, 0.0), (0.5, 0.0), (1.0, 1.0), (0.25, 0.5)], "x double, y double")
    at = [[0.0, 0.0], [1.0, 0.0], [0.5, 1.0]]
    assert sorted(contour.labelled(df, ["x", "y"], at).collect()) == sorted(contour.assign(df, ["x", "y"], at).collect())


def test_incremental_equals_stateless(spark, planted):
    df, dims, b, hists = planted
    state = answer.ContourState([tuple(r) for r in hists.select("cluster", "dim", "bin", "val").collect()], b, 20)
    moves = [("x", 0.0, 120.0), ("y", 300.0, 400.0), ("z", 20.0, 200.0), ("y", 0.0, 60.0), ("x", 10.0, 60.0), ("y", *b["y"])]
    box = {}
    for dim, lo, hi in moves:
        state.move(dim, lo, hi)
        box[dim] = (lo, hi)
        assert state.count() == pytest.approx(answer.contour_count(hists, box, b, 20).first()[0], abs=1e-6)
        want = {r["bin"]: r["val"] for r in answer.contour_histograms(hists, box, b, 20).where("dim = 'z'").collect()}
        got = state.histogram("z")
        assert all(got[k] == pytest.approx(v, abs=1e-6) for k, v in want.items())


def test_lloyd_cost_never_rises(spark, planted):
    df, dims, b, _ = planted
    z = domain.normalise(df, dims, "minmax", b)
    _, costs = contour.lloyd(z, [f"z_{d}" for d in dims], contour.seed_diagonal(5, 3), 6)
    assert all(y <= x + 1e-9 for x, y in zip(costs, costs[1:], strict=False))


def test_outliers_go_and_single_points_stay(spark):
    rows = [(0.0 + i * 0.01, 0) for i in range(50)] + [(9.0, 0), (100.0, 1)]
    df = spark.createDataFrame(rows, "x double, k int")
    kept = contour.trim(contour.assign(df, ["x"], [[0.25], [100.0]]), ["x"], [[0.25], [100.0]], 3.0, exact=True)
    assert sorted(r["x"] for r in kept.collect())[-1] == 100.0 and kept.count() == 51


def test_gap_picks_six(spark, planted):
    """Of k up to 50, from neutral seeds; and the fit takes it."""
    df, dims, b, _ = planted
    z = domain.normalise(df, dims, "minmax", b)
    assert kchoice.chosen(z, [f"z_{d}" for d in dims]) == 6
    assert explorer.Explorer(df, dims, b).reduce("contour", 20).contour.hists.select("cluster").distinct().count() == 6


def test_ranks_by_lookup(spark):
    """Ranks among thresholds equal counts of them, on the thresholds themselves, beside them and far outside."""
    draw = random.Random(6)
    for cuts in ([0.1 * k for k in range(30)], [draw.gauss(0, 1) for _ in range(150)], [5.0], [1.0, 1.0 + 1e-9, 1e6], []):
        xs = [x for c in cuts for x in (c, math.nextafter(c, -math.inf), math.nextafter(c, math.inf))] + [draw.uniform(-5, 5) for _ in range(50)] + [-1e9, 1e9, 0.0]
        df = spark.createDataFrame([(float(x),) for x in xs], "x double")
        for r in df.select("x", answer.rank(F.col("x"), cuts).alias("a"), answer.rank(F.col("x"), cuts, True).alias("b")).collect():
            assert r["a"] == sum(c <= r["x"] for c in set(cuts)) and r["b"] == sum(c < r["x"] for c in set(cuts))


def test_session_joins_have_conditions(spark, w1):
    """No plan pairs every cell with every box."""
    df, dims, b, cells = w1
    wide = sessions.states(sessions.random_session(spark, b, 20), b)
    plan = answer.grid_counts(cells, wide, b, 20)._jdf.queryExecution().executedPlan().toString()
    at = plan.index("BroadcastNestedLoopJoin")
    assert "b_price" in plan[at : at + 400]


def test_cumulated_answers(spark, planted, w1):
    """Look-ups in running sums give what the histograms give, for a box and for a session."""
    df, dims, b, hists = planted
    quick = answer.cumulated(hists, b, 20)
    for box in ({}, {"x": (10.0, 120.0)}, {"x": (-5.0, 1e6), "y": (40.0, 41.0), "z": (3.0, 200.0)}, {"z": (500.0, 600.0)}):
        assert answer.cumulated_count(quick, box, b, 20).first()[0] == pytest.approx(answer.contour_count(hists, box, b, 20).first()[0], abs=1e-6)
    wide = sessions.states(sessions.random_session(spark, b, 25), b)
    got = {r["step"]: r["n"] for r in answer.cumulated_counts(quick, wide, b, 20).collect()}
    for r, box in zip(wide.orderBy("step").collect(), sessions.boxes(wide, dims), strict=True):
        assert got[r["step"]] == pytest.approx(answer.contour_count(hists, box, b, 20).first()[0], abs=1e-6)


def test_pointer_holds_and_never_skips():
    p, st = pointer.Profile(), [(60.0, 20.0), (150.0, 54.0), (240.0, 10.0)]
    rows, _ = pointer.follow_rows([float(x) for x in range(301)], st, p)
    handle = [r[0] for r in rows]
    assert all(b >= a - 1e-9 for a, b in zip(handle, handle[1:], strict=False))
    for at, hold in st:
        assert sum(abs(h - at) < 1e-9 for h in handle) == hold + 1
    draw = random.Random(4)
    xs = [draw.uniform(0, 300) for _ in range(500)]
    rows, _ = pointer.follow_rows(xs, st, p)
    assert max(abs(r[0] - x) for r, x in zip(rows, xs, strict=True)) <= 60
    rows, _ = pointer.follow_rows(xs, [], p)
    assert all(r[0] == pytest.approx(x) for r, x in zip(rows, xs, strict=True))
    half, state = pointer.follow_rows(xs[:200], st, p)
    rest, _ = pointer.follow_rows(xs[200:], st, p, state)
    assert half + rest == pointer.follow_rows(xs, st, p)[0]


def test_motion_scale_and_hold():
    p = pointer.Profile("motion")
    near, far = motion.scale_at(61.0, [60.0, 200.0], p), motion.scale_at(130.0, [60.0, 200.0], p)
    assert p.low_scale <= near < 0.2 < far <= p.high_scale
    rows = motion.follow_rows([float(x) for x in range(0, 900)], [(60.0, 54.0)], p)
    assert sum(abs(h - 60.0) < 1e-9 for h, _ in rows) >= 54


def test_handle_has_two_edges():
    """The way right ends a hold at the right edge, the way left at the left one; the grip is shifted for the next stop."""
    p, st = pointer.Profile(grip=25.0), [(60.0, 20.0), (150.0, 54.0), (240.0, 10.0)]
    rows, state = pointer.follow_rows([25.0 + x / 4 for x in range(1300)], st, p)
    for at, hold in st:
        grips = [g for h, phase, stop, g in rows if phase == "hold" and stop == at]
        assert grips[0] == pytest.approx(60.0 - hold, abs=0.5) and grips[-1] == pytest.approx(60.0, abs=0.5)
    assert all(0 <= g <= 60 + 1e-9 for _, _, _, g in rows)
    back, _ = pointer.follow_rows([state.x - x / 4 for x in range(1300)], st, p, state)
    for at, hold in st[:2]:
        grips = [g for h, phase, stop, g in back if phase == "hold" and stop == at]
        assert grips[0] == pytest.approx(hold, abs=0.5) and grips[-1] == pytest.approx(0.0, abs=0.5)
    free, _ = pointer.follow_rows([25.0 + x for x in range(200)], [], p)
    assert all(g == pytest.approx(25.0) for _, _, _, g in free)


def test_speed_lowers_the_scale_and_lengthens_the_hold(spark):
    p = pointer.Profile("motion")
    slow, fast = (motion.scale_at(130.0, [60.0, 200.0], p, speed=v, gain=0.5) for v in (10.0, 400.0))
    assert fast < slow < motion.scale_at(130.0, [60.0, 200.0], p)
    one = lambda c: spark.range(1).select(c).first()[0]
    assert one(stick.scale_with_speed(F.lit(0.6), F.lit(400.0))) < one(stick.scale_with_speed(F.lit(0.6), F.lit(10.0)))
    assert one(stick.with_speed(F.lit(54.0), F.lit(400.0))) > one(stick.with_speed(F.lit(54.0), F.lit(10.0)))
    held = [motion.step(motion.Hand(x=0.0, handle=55.0), 40.0, [(60.0, 50.0)], p, speed=v, gain=0.5).hold for v in (0.0, 400.0)]
    assert held[0] == pytest.approx(50.0) and held[1] > 50.0


def test_devices_and_screens(spark):
    """Each kind of device gets its own handle model; a slider is as long to the eye on any screen."""
    tr = spark.createDataFrame([(1, float(t), float(4 * t)) for t in range(60)], "trace_id long, t double, x double")
    st = [(60.0, 54.0)]
    assert "held" in motion.follow_by_device(tr, st, pointer.Profile("motion")).columns
    assert "grip" in motion.follow_by_device(tr, st, pointer.Profile("mouse")).columns
    p = pointer.scale_profile(pointer.Profile(), 264.0, 132.0)
    assert (p.slider, p.handle, p.bar) == (600.0, 120.0, 0.8)


def test_simulated_people(spark, tmp_path):
    """Directions only: stops save time and misses with every device, and leave switching as it is."""
    found = trial.traces(spark).persist()
    done = trial.measured(found).persist()
    time = {r["device"]: r for r in trial.speedup(done).collect()}
    miss = {r["device"]: r for r in trial.speedup(done, "misses").collect()}
    assert set(time) == set(trial.DEVICES)
    for d in trial.DEVICES:
        assert time[d]["with_stops"] < time[d]["without"] and miss[d]["with_stops"] < miss[d]["without"]
    jit = {r["trace_id"]: r["jitter"] for r in trial.jitter(found).collect()}
    of = {r["trace_id"]: r["device"] for r in done.collect()}
    mean = {d: np.mean([j for t, j in jit.items() if of[t] == d]) for d in trial.DEVICES}
    assert mean["motion"] > mean["mouse"]
    t, df = trial.welch(done, "device", "time_s").where("device = 'motion'").first()[1:]
    assert trial.upper_tail(t, df) < 0.05
    trial.export(found, str(tmp_path / "traces"))
    back = spark.read.parquet(str(tmp_path / "traces"))
    assert back.count() == found.count() and {"device", "stops", "t", "x", "handle"} <= set(back.columns)


def test_parameters_move_as_reported(spark):
    """A longer hold: fewer misses.  A higher scale: more.  A longer slider: more time, and without stops fewer misses."""
    got = {(r["param"], r["value"]): r for r in trial.sweep(spark, [("hold", 0.0), ("hold", 54.0), ("high_scale", 0.2), ("high_scale", 0.9), ("slider", 300.0), ("slider", 1200.0), ("slider_without", 300.0), ("slider_without", 1200.0)]).collect()}
    assert got["hold", 54.0]["misses"] < got["hold", 0.0]["misses"]
    assert got["high_scale", 0.9]["misses"] > got["high_scale", 0.2]["misses"]
    assert got["slider", 1200.0]["time_s"] > got["slider", 300.0]["time_s"]
    assert got["slider_without", 1200.0]["misses"] < got["slider_without", 300.0]["misses"]
    swept = spark.createDataFrame([("a", 1.0, 3.0, 0.0), ("a", 2.0, 1.0, 0.0), ("b", 5.0, 1.0, 0.0), ("b", 4.0, 1.0, 0.0)], "param string, value double, misses double, time_s double")
    assert {tuple(r) for r in trial.tune(swept).collect()} == {("a", 2.0), ("b", 4.0)}


def test_stops_are_discovered(spark):
    """People who do not know the stop find it within the limit; with a longer hold no later on the whole."""
    first = {}
    for hold in (10.0, 54.0):
        got = trial.felt(trial.explore(spark, (252.0, hold), subjects=6)).collect()
        assert len(got) == 6
        first[hold] = [r["first_t"] if r["first_t"] is not None else 300.0 for r in got]
    assert max(first[54.0]) < 60.0 and np.mean(first[54.0]) <= np.mean(first[10.0])


def test_costs(spark, w1, tmp_path):
    _, _, b, cells = w1
    small, large = (cost.stored_size(cells.limit(k), str(tmp_path / str(k)), "csv") for k in (100, 5000))
    assert 0 < small < large
    took = cost.replay([{"qty": (1.0, 9.0)}], lambda x: answer.grid_count(cells, x, b, 20), 2)
    assert took["seconds"] > 0 and took["log10_us"] == pytest.approx(math.log10(took["seconds"] * 1e6), abs=1)


def test_stop_sets(spark):
    a = spark.createDataFrame([("x", 1.0), ("x", 2.0)], "dim string, pos double")
    b = spark.createDataFrame([("x", 2.0), ("x", 3.0)], "dim string, pos double")
    assert [tuple(r) for r in stops.agreeing(a, b).collect()] == [("x", 2.0)]
    assert [tuple(r) for r in stops.only_first(a, b).collect()] == [("x", 1.0)]


def test_gesture_states(spark):
    tr = spark.createDataFrame([(1, float(t), float(a)) for t, a in enumerate([80, 60, 40, 25, 20, 15, 15, 15, 50])], "trace_id long, t double, angle double")
    got = [r["state"] for r in motion.gesture(tr, 30.0, 4).orderBy("t").collect()]
    assert got[3] == "closed_other" or got[3] == "closed_falling"
    assert got[6] == "closed_held" and got[8].startswith("open")


def test_students_tail():
    assert trial.upper_tail(0.0, 5) == pytest.approx(0.5)
    assert trial.upper_tail(2.015, 5) == pytest.approx(0.05, abs=2e-4)
    assert trial.upper_tail(-2.015, 5) == pytest.approx(0.95, abs=2e-4)
    assert trial.upper_tail(1.96, 1e6) == pytest.approx(0.025, abs=1e-4)


def test_welch_by_hand(spark):
    rows = [("m", False, x) for x in (10.0, 12.0, 14.0)] + [("m", True, x) for x in (7.0, 8.0, 12.0)]
    r = trial.welch(spark.createDataFrame(rows, "device string, stops boolean, x double"), "device", "x").first()
    va, vb = 4 / 3, 7 / 3
    assert r["t"] == pytest.approx(3 / math.sqrt(va + vb))
    assert r["df"] == pytest.approx((va + vb) ** 2 / (va**2 / 2 + vb**2 / 2))


def test_guided_text():
    q = dialect.parse("SELECT count(*) FROM t WHERE 1 < a AND a <= 9 AND b BETWEEN 2 AND 5 AND name = 'x AND y' GUIDE BY delta >= 0.1 AND (val > 3) RESPOND WITH stick(0.1, 0.5), highlight(0.1)", ("a", "b"))
    assert q.box == {"a": (1.0, 9.0), "b": (2.0, 5.0)} and q.rest == ["name = 'x AND y'"]
    assert q.guide == "delta >= 0.1 AND (val > 3)" and q.respond == {"stick": ("stick", (0.1, 0.5)), "highlight": ("highlight", (0.1,))}
    several = dialect.parse("SELECT avg(price) FROM li l, orders o WHERE l.k = o.k AND a >= 3 GUIDE BY delta > 0", ("a",))
    assert several.table == "li l, orders o" and several.rest == ["l.k = o.k"] and several.box == {"a": (3.0, None)}
    with pytest.raises(ValueError):
        dialect.parse("DELETE FROM t")


def test_explorer_forms_agree(spark):
    df, dims, b = wl.load(spark, SMALL, "w3")
    df.createOrReplaceTempView("explored")
    box = {"value": (10.0, 120.0)}
    fluent = explorer.Explorer(df, dims, b).reduce("grid", 20).where(box).guide("delta >= 0.02")
    mine = sorted((r["dim"], round(r["pos"], 6)) for r in fluent.stops().where("dim <> 'value'").collect())
    text = dialect.run(spark, "SELECT count(*) FROM explored WHERE value BETWEEN 10 AND 120 GUIDE BY delta >= 0.02", dims, 20, b)
    assert mine == sorted((r["dim"], round(r["pos"], 6)) for r in text.where("dim <> 'value'").collect())
    frozen = explorer.Explorer(df, dims, b).reduce("grid", 20).freeze_stops()
    before = frozen.stops().count()
    assert frozen.where(box).stops().count() == before
    assert explorer.Explorer(df, dims, b).reduce("auto", 20, cell_limit=10, seeds=contour.seed_diagonal(3, 3)).method == "contour"


def test_summary_round_trip(spark, w1, tmp_path):
    df, dims, b, cells = w1
    tables.save_summary(cells, b, str(tmp_path / "s"))
    back, domain_back = tables.load_summary(spark, str(tmp_path / "s"))
    assert domain_back == b and back.count() == cells.count()


def test_empty_table(spark):
    df = spark.createDataFrame([], "price double, qty double")
    b = domain.bounds(df, ("price", "qty"))
    cells = grid.build(df, ("price", "qty"), b, 10)
    assert cells.count() == 0 and answer.grid_count(cells, {"price": (0.0, 1.0)}, b, 10).first()[0] == 0.0
    assert measures.effect(df, ("price",), b, 10, "qty").count() == 0


def test_plans(spark, w1):
    df, dims, b, _ = w1
    plan = grid.build(wl.w1(spark, SMALL), dims, b, 20)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "partial_count" in plan
    q = answer.exact_count(wl.w3(spark, SMALL), {"value": (1.0, 2.0)})._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(value), GreaterThanOrEqual(value,1.0)" in q


def test_samples(spark, w1):
    df, _, _, _ = w1
    assert sample.exact(df, 100).count() == 100
    assert np.isclose(sample.bernoulli(df, 1000, df.count()).count(), 1000, atol=200)
