"""Results of streams that grow with their table, and numbers at the ends of their domain."""

import math
import os

import duckdb
import pytest
from pyspark.sql import functions as F

from rangeguide.plans import catalog

SMALL = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def parts(spark, tmp_path_factory):
    """The events in three files, the latest first, so that later files are late by days."""
    folder = tmp_path_factory.mktemp("parts")
    con, into = duckdb.connect(), folder / "events.parquet"
    into.mkdir()
    for k in range(3):
        con.execute(f"copy (select * from '{SMALL}/events.parquet' where (day(ts) - 1) // 11 = {2 - k}) to '{into}/{k}.parquet' (format parquet)")
        os.utime(into / f"{k}.parquet", (1e9 + k, 1e9 + k))
    return str(folder)


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)


def same(spark, parts, name):
    """No driver holds the rows (they are read from files), and files out of order change nothing."""
    got = catalog.queries()[name](spark, parts)
    assert got.inputFiles()
    assert rows(got) == rows(catalog.queries()[name](spark, SMALL))


def test_late_moves_come_from_files(spark, parts):
    same(spark, parts, "stream_late")


def test_sessions_come_from_files(spark, parts):
    same(spark, parts, "stream_session")


def test_pointer_rows_come_from_files(spark, parts):
    same(spark, parts, "stream_pointer")
    batch = catalog.queries()["pointer_follow"](spark, parts).count()
    assert catalog.queries()["stream_pointer"](spark, parts).count() == batch


def test_joined_moves_come_from_files(spark, parts):
    same(spark, parts, "stream_static_join")


def test_logarithm_of_zero(spark, tmp_path):
    """As SQL has it: minus infinity, not null."""
    events = spark.read.parquet(f"{SMALL}/events.parquet").limit(3)
    events.withColumn("value", F.element_at(F.array(F.lit(0.0), F.lit(8.0), F.lit(1.0)), (F.col("event_id") % 3 + 1).cast("int"))).write.parquet(str(tmp_path / "events.parquet"))
    assert {r["c"] for r in catalog.queries()["math_fns"](spark, str(tmp_path)).collect()} == {-math.inf, 3.0, 0.0}
