"""How many clusters: the gap statistic on a sample, and rules that read its table."""

from __future__ import annotations

import math
from collections.abc import Sequence

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .contour import _cost_local, _lloyd_local, bounded_sample, seed_farthest, seed_spread


def cost(points: np.ndarray, k: int, rounds: int = 30, starts: int = 4, seed: int = 0) -> float:
    """Within-cluster sum of squares, the least of some clusterings: from farthest-first seeds, and from spread ones.

    One seeding alone may end in a poor local optimum, which makes gaps fall before the true number is reached.
    """
    draw = np.random.default_rng(1000 * seed + k)
    seeds = [seed_farthest(points, k), *(seed_spread(points, k, draw) for _ in range(starts - 1))]
    return min(_cost_local(points, _lloyd_local(points, s, rounds)) for s in seeds)


def gap(df: DataFrame, cols: Sequence[str], k_max: int = 50, references: int = 10, rows: int = 1000, seed: int = 42, share: float = 0.0, most: int = 100_000) -> DataFrame:
    """(k, gap, se): log cost of uniform reference sets in the sample's box, less that of the sample.

    (references + 1) * k_max fits of a sample of at most `rows` rows, or of that share of the table if it is more (but of
    `most` rows at most, for every task holds the sample), dealt out over the executors.  Fewer than two distinct points: no rows.
    """
    return _gaps(df.sparkSession, _drawn(df, cols, rows, seed, share, most), 1, k_max, references, seed)


def _drawn(df: DataFrame, cols: Sequence[str], rows: int, seed: int, share: float, most: int) -> np.ndarray:
    if share:
        rows = max(rows, min(math.ceil(share * df.count()), most))
    return bounded_sample(df, cols, rows, seed)


def _gaps(spark: SparkSession, points: np.ndarray, low_k: int, high_k: int, references: int, seed: int) -> DataFrame:
    """The rows of `gap` for k from low_k to high_k, a task for each fit, those of many clusters first."""
    count, sets = high_k - low_k + 1, references + 1
    tasks = spark.range(0, count * sets, 1, count * sets).select((F.lit(high_k) - F.floor(F.col("id") / sets)).alias("k"), (F.col("id") % sets).alias("b"))
    usable = len(np.unique(points, axis=0)) > 1

    def run(batches):
        for batch in batches:
            out = []
            for k, b in zip(batch["k"], batch["b"], strict=True):
                if usable and k <= len(points):
                    data = points
                    if b:
                        low, high = points.min(0), points.max(0)
                        data = np.random.default_rng(seed * 1000 + int(b)).uniform(low, high, points.shape)
                    out.append((int(k), int(b), float(np.log(max(cost(data, int(k), seed=int(b)), 1e-12)))))
            yield pd.DataFrame(out, columns=["k", "b", "w"])

    logs = tasks.mapInPandas(run, "k long, b long, w double")
    stats = logs.groupBy("k").agg(
        F.max(F.when(F.col("b") == 0, F.col("w"))).alias("own"), F.avg(F.when(F.col("b") > 0, F.col("w"))).alias("mean"), F.stddev_pop(F.when(F.col("b") > 0, F.col("w"))).alias("sd")
    )
    return stats.select("k", (F.col("mean") - F.col("own")).alias("gap"), (F.col("sd") * float(np.sqrt(1 + 1 / references))).alias("se"))


def pick(gaps: DataFrame, rule: str = "first_se") -> DataFrame:
    """One row (k): first_se (gap(k) >= gap(k+1) - se(k+1)), first_max (a local maximum) or max."""
    w = Window.partitionBy(F.lit(0)).orderBy("k")  # a row for each k
    if rule == "max":
        return gaps.orderBy(F.desc("gap"), "k").limit(1).select("k")
    after = gaps.select("k", "gap", F.lead("gap").over(w).alias("next"), F.lead("se").over(w).alias("next_se"))
    ok = F.col("gap") >= F.col("next") - (F.col("next_se") if rule == "first_se" else F.lit(0.0))
    return after.where(ok | F.col("next").isNull()).agg(F.min("k").alias("k"))


def chosen(df: DataFrame, cols: Sequence[str], k_max: int = 50, share: float = 0.01, rule: str = "first_se", wave: int = 4) -> int:
    """The number of clusters of unit-scaled columns: k from 1 to k_max, ten reference sets, 1 % of the rows (1,000 at least).

    What `pick` says of `gap`.  A rule that looks for the first k reads no gap beyond the one after it, so gaps are
    made `wave` at a time, from one sample, until it has been found; k_max is reached if it has not.
    """
    references, seed = 10, 42
    points = _drawn(df, cols, 1000, seed, share, 100_000)
    step = k_max if rule == "max" else wave
    rows: list[tuple] = []
    for low in range(1, k_max + 1, step):
        high = min(low + step - 1, k_max)
        rows += [tuple(r) for r in _gaps(df.sparkSession, points, low, high, references, seed).collect()]
        k = pick(df.sparkSession.createDataFrame(rows, "k long, gap double, se double"), rule).first()
        k = k[0] if k else None
        if k is None or k < high or high == k_max:  # the last of a part has no gap after it yet
            return k or 1
    return 1
