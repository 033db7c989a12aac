"""What lets experiment_distance come to its end on large tables gives the same results as the plain way."""

import pytest
from pyspark.sql import functions as F

from rangeguide.operators import answer, contour, kchoice, sessions
from rangeguide.operators.domain import normalise

BOUNDS = {"x": (0.0, 1.0), "y": (0.0, 1.0)}


@pytest.fixture(scope="module")
def blobs(spark):
    """Three groups, a few far rows, a null and a NaN."""
    df = spark.range(20_000).selectExpr("id % 3 / 3.0D + rand(1) / 10 as x", "case when id % 500 = 0 then 1.0D else id % 3 / 4.0D + rand(2) / 10 end as y")
    return df.unionByName(spark.sql("select cast(null as double) x, 0.5D y union all select cast('NaN' as double), 0.5D")).persist()


def test_choice_fits_no_more_than_it_reads(spark, blobs, monkeypatch):
    """The first k that the rule takes, as from the whole table of gaps, without a fit of the many ks after it."""
    z = normalise(blobs, list(BOUNDS), "minmax", BOUNDS).where("z_x is not null")
    whole = kchoice.gap(z, ["z_x", "z_y"], 12, share=0.01).persist()
    ks = []
    gaps = kchoice._gaps
    monkeypatch.setattr(kchoice, "_gaps", lambda spark, points, low, high, *rest: ks.extend(range(low, high + 1)) or gaps(spark, points, low, high, *rest))
    for rule in ("first_se", "first_max", "max"):
        ks.clear()
        want = kchoice.pick(whole, rule).first()[0]
        assert kchoice.chosen(z, ["z_x", "z_y"], 12, rule=rule) == want
        assert ks == list(range(1, 13)) if rule == "max" else want < max(ks) <= want + 4


@pytest.mark.parametrize("median", ["distance", "point"])
def test_fit_over_blocks_is_the_fit_over_rows(spark, blobs, median):
    """Trimmed rows, centroids and histograms as from the DataFrame functions; rows come from their source once."""
    dims, z, seeds = list(BOUNDS), ["z_x", "z_y"], [[0.0, 0.0], [0.4, 0.3], [0.7, 0.6]]
    got = contour.fit(blobs, dims, BOUNDS, {"x": 10, "y": 7}, 3, seeds, tau=2.0, median=median, exact=True)
    scaled = normalise(blobs, dims, "minmax", BOUNDS).where("z_x is not null and z_y is not null")
    first, _ = contour.lloyd(scaled, z, seeds)
    kept = contour.trim(contour.labelled(scaled, z, first), z, first, 2.0, median, exact=True).drop("cluster", "dist2")
    second, _ = contour.lloyd(kept, z, seeds)
    assert 0 < kept.count() < blobs.count() - 1
    assert [x for c in got.centroids for x in c] == pytest.approx([x for c in second for x in c], abs=1e-12)
    want = contour.histograms(contour.labelled(kept, z, second), dims, BOUNDS, {"x": 10, "y": 7})
    assert sorted(map(tuple, got.hists.collect())) == sorted(map(tuple, want.collect()))
    assert spark.conf.get("spark.sql.inMemoryColumnarStorage.batchSize") == "10000"


def test_session_counts_by_search(spark, blobs):
    """Ranks by search: rows on thresholds, nulls and NaN (in no box) too."""
    b = {"x": (0.0, 0.75), "y": (0.0, 1.0)}
    wide = sessions.states(sessions.random_session(spark, b, 60), b)
    on = wide.select(F.col("lo_x").alias("x"), F.col("hi_y").alias("y"))
    rows = blobs.unionByName(on)
    cells, _ = answer.aligned_cells(rows, [r.asDict() for r in wide.collect()], list(b))
    assert "MapInArrow" in cells._jdf.queryExecution().toString()
    assert sorted(map(tuple, answer.exact_aligned(rows, wide, list(b)).collect())) == sorted(map(tuple, answer.exact_join(rows, wide, list(b)).collect()))
