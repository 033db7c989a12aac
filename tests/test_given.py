"""Trials, people and gaps come from the given tables, every row of them."""

import pytest
from pyspark.sql import functions as F

from rangeguide.operators import trial
from rangeguide.plans import catalog

SMALL = "/root/testdata/sf0.001"
OF = {"trial_rows": "events", "trial_times": "events", "trial_speedup": "events", "welch_t": "events", "welch_p": "events", "gap_rules": "events", "trial_traces": "customer", "experiment_subtasks": "customer", "parameter_sweep": "customer", "parameter_tuned": "customer"}


@pytest.mark.parametrize("name", sorted(set(OF) - {"welch_p"}))
def test_reads_its_table(spark, name):
    files = catalog.queries()[name](spark, SMALL).inputFiles()
    assert any(f.endswith(f"{OF[name]}.parquet") for f in files)


def test_welch_p_follows_the_events(spark, tmp_path):
    e = spark.read.parquet(f"{SMALL}/events.parquet")
    slow = (F.floor(F.col("event_id") / 3) % 2 == 0) & (F.floor(F.col("event_id") / 6) % 3 == 0)  # mouse, without stops
    e.withColumn("value", F.col("value") + F.when(slow, 1000.0).otherwise(0.0)).write.parquet(str(tmp_path / "events.parquet"))
    p = {r["device"]: r["p"] for r in catalog.queries()["welch_p"](spark, str(tmp_path)).limit(3).collect()}
    assert p["mouse"] < 1e-6 < p["tablet"] and 1e-6 < p["motion"]


def test_trial_rows_are_all_events(spark):
    assert catalog.queries()["trial_rows"](spark, SMALL).count() == spark.read.parquet(f"{SMALL}/events.parquet").count()


def test_people_differ_by_their_rows(spark):
    rows = spark.createDataFrame([(1, 0.0), (1, 2.0), (2, 10.0), (2, 10.0), (3, None), (None, 5.0)], "g long, x double")
    got = {r["subject"]: (r["pace"], r["wobble"]) for r in trial.people(rows, "g", "x").collect()}
    assert got == {1: (0.8, 1.2), 2: (1.2, 0.8), 3: (1.0, 1.0)}
