"""All queries by name, the SQL that checks them, and the flagship."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from ..operators import grid, stick, stops
from . import q_contour, q_rest, q_summary  # noqa: F401  fill the registry
from . import workloads as wl
from .registry import ORACLES, QUERIES


def flagship(spark: SparkSession, folder: str) -> DataFrame:
    """Grid of the three-dimensional workload under a middle box: stops and how long a handle holds there."""
    df, dims, domain = wl.load(spark, folder, "w1")
    cells = grid.build(df, dims, domain, 20)
    found = stops.grid_stops(cells, wl.middle_box(domain), domain, 20, None, 0.001)
    return stick.annotate(found, 0.001, 0.1, 60.0)


def queries() -> dict:
    return dict(QUERIES)


def oracles() -> dict:
    return dict(ORACLES)
