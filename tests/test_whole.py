"""The contour queries do the whole job, not a cut of it."""

import numpy as np
import pytest

from rangeguide.operators import contour, kchoice
from rangeguide.plans import catalog


def test_all_rows_move_the_centroids(spark):
    """45,000 rows, a third of them one point: each centroid is the mean of all rows of its cluster."""
    df = spark.range(45_000).selectExpr("case when id % 3 = 0 then 50.0D when id % 3 = 1 then id / 4500.0D else 90 + id / 4500.0D end as x")
    b = {"x": (0.0, 100.0)}
    c = contour.fit(df, ["x"], b, 20, 3, [[0.1], [0.5], [0.9]], tau=100.0)
    x = np.array([r[0] for r in df.collect()]) / 100
    want = [x[x < 0.3].mean(), 0.5, x[x > 0.7].mean()]
    assert [m[0] for m in c.centroids] == pytest.approx(want, abs=1e-9)


def test_sample_draws_rows_not_values(spark):
    df = spark.range(30_000).selectExpr("case when id % 3 = 0 then 0.5D else id / 30000.0D end as x")
    drawn = contour.bounded_sample(df, ["x"], 3000)
    assert len(drawn) == 3000 and 0.25 < (drawn == 0.5).mean() < 0.42


def test_gap_statistic_goes_to_fifty(spark):
    got = catalog.queries()["gap_statistic"](spark, "/root/testdata/sf0.001").collect()
    assert sorted(r["k"] for r in got) == list(range(1, 51))


def test_gap_sample_grows_with_the_table(spark, monkeypatch):
    seen = []
    monkeypatch.setattr(kchoice, "bounded_sample", lambda df, cols, rows, seed: seen.append(rows) or np.zeros((0, 1)))
    for n in (5_000, 300_000):
        kchoice.gap(spark.range(n).selectExpr("id * 1.0D as x"), ["x"], 3, 2, share=0.01)
    assert seen == [1000, 3000]


@pytest.fixture
def asked(spark, monkeypatch):
    """Which fits and workloads an experiment asks for; fits and gaps themselves are left out."""
    from rangeguide.plans import q_contour

    seen = {"fits": [], "loads": []}
    hists = spark.createDataFrame([], "cluster long, dim string, bin long, val long")
    load = q_contour.wl.load

    def fit(df, dims, bounds, n, k, *rest):
        seen["fits"].append((len(dims), k))
        return contour.Contour(hists, [], bounds, n)

    monkeypatch.setattr(contour, "fit", fit)
    monkeypatch.setattr(kchoice, "chosen", lambda *a, **k: 5)
    monkeypatch.setattr(q_contour.wl, "load", lambda spark, d, w: seen["loads"].append(w) or load(spark, d, w))
    return seen


def test_dimensions_go_to_sixteen(spark, asked):
    catalog.queries()["experiment_dimensions"](spark, "/root/testdata/sf0.001")
    assert asked["fits"] == [(d, 6) for d in (2, 3, 4, 6, 8, 12, 16)]


def test_distance_covers_all_workloads(spark, asked):
    got = catalog.queries()["experiment_distance"](spark, "/root/testdata/sf0.001")
    assert asked["loads"] == ["w1", "w2", "w3", "w4", "w4s", "w4c"] and {k for _, k in asked["fits"]} == {5}
    assert got.count() == 6 * 2 * 4


def test_reduction_has_every_method(spark, asked):
    got = catalog.queries()["experiment_reduction"](spark, "/root/testdata/sf0.001")
    assert {(r["workload"], r["n"], r["method"]) for r in got.collect()} == {(w, n, m) for w in ("w1", "w2", "w3") for n in (20, 50) for m in ("raw", "grid", "sample", "contour", "contour_47")}
    assert {k for _, k in asked["fits"]} == {5, 47}


def test_gap_sample_has_a_bound(spark, monkeypatch):
    """Every task of the gap statistic holds the sample, so it stops growing at a stated size."""
    seen = []
    monkeypatch.setattr(kchoice, "bounded_sample", lambda df, cols, rows, seed: seen.append(rows) or np.zeros((0, 1)))
    kchoice.gap(spark.range(10**12).selectExpr("id * 1.0D as x").limit(0).unionByName(spark.range(300_000).selectExpr("id * 1.0D as x")), ["x"], 3, 2, share=0.01, most=2_000)
    assert seen == [2000]
