"""Every query with an oracle: the same rows as DuckDB on the smallest tables."""

import datetime
import decimal

import duckdb
import pytest

from rangeguide.plans import catalog

SMALL = "/root/testdata/sf0.001"
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
ORACLES = catalog.oracles()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{SMALL}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return round(v, 6) + 0.0
    if isinstance(v, decimal.Decimal):
        return float(v)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None)
    return v


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_same_rows(spark, duck, name):
    df = catalog.queries()[name](spark, SMALL)
    cols = sorted(df.columns)
    mine = sorted((tuple(map(plain, r)) for r in df.select(*[f"`{c}`" for c in cols]).collect()), key=repr)
    got = duck.execute(ORACLES[name])
    names = [x[0] for x in got.description]
    assert sorted(names) == cols
    theirs = sorted((tuple(plain(r[names.index(c)]) for c in cols) for r in got.fetchall()), key=repr)
    assert mine == theirs


@pytest.mark.parametrize("name", ["grid_depth", "pointer_follow", "pointer_edges", "motion_follow", "contour_seeds", "contour_fit_w4", "guided_contour", "welch_p", "stream_pointer", "sample_bernoulli", "experiment_subtasks", "parameter_tuned"])
def test_without_oracle(spark, name):
    assert catalog.queries()[name](spark, SMALL).count() > 0


def test_flagship(spark):
    rows = catalog.flagship(spark, SMALL).collect()
    assert rows and all(r["hold"] >= 0 for r in rows)
