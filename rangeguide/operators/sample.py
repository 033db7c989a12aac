"""Uniform samples as large as a summary."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.encode import portable_hash


def bernoulli(df: DataFrame, rows: int, total: int, seed: int = 42) -> DataFrame:
    """About `rows` rows: each is kept with the same probability, in the scan, without a shuffle."""
    return df.sample(False, min(1.0, rows / max(total, 1)), seed)


def exact(df: DataFrame, rows: int, seed: int = 42) -> DataFrame:
    """Exactly `rows` rows at random: the smallest random numbers (each task keeps its own best)."""
    return df.withColumn("_r", F.rand(seed)).orderBy("_r").limit(rows).drop("_r")


def portable(df: DataFrame, rows: int, key: Column, ties: list[str], seed: int = 42) -> DataFrame:
    """Exactly `rows` rows by an arithmetic hash of a key, so that any engine draws the same ones."""
    return df.withColumn("_h", portable_hash(key, seed)).orderBy("_h", *ties).limit(rows).drop("_h")
