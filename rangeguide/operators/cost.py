"""What a summary costs: stored size, time for a query, and cells for several numbers of bins."""

from __future__ import annotations

import math
import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import grid
from .domain import Bounds


def stored_size(df: DataFrame, path: str, form: str = "parquet") -> int:
    """Bytes of df written in a form (parquet or csv), by the file system that Spark writes to."""
    df.write.mode("overwrite").format(form).save(path)
    context = df.sparkSession.sparkContext
    where = context._jvm.org.apache.hadoop.fs.Path(path)
    return where.getFileSystem(context._jsc.hadoopConfiguration()).getContentSummary(where).getLength()


def replay(boxes: Sequence, answer: Callable[[object], DataFrame], repeats: int = 5) -> dict[str, float]:
    """Mean seconds for one query of a session replayed some times, and the mean log10 of microseconds."""
    took = []
    for _ in range(repeats):
        for box in boxes:
            t0 = time.perf_counter()
            answer(box).collect()
            took.append(time.perf_counter() - t0)
    return {"seconds": sum(took) / len(took), "log10_us": sum(math.log10(t * 1e6) for t in took) / len(took)}


def choose_bins(df: DataFrame, dims: Sequence[str], bounds: Bounds, finest: int = 100, factors: Sequence[int] = (1, 2, 5, 10)) -> DataFrame:
    """(n, cells): rows that grids with finest/factor bins would have, from one scan for the finest."""
    cells = grid.build(df, dims, bounds, finest).select(*[f"b_{d}" for d in dims])
    items = [F.struct(F.lit(finest // f).cast("long").alias("n"), *[F.floor(F.col(f"b_{d}") / f).alias(f"b_{d}") for d in dims]) for f in factors]
    coarse = cells.select(F.explode(F.array(*items)).alias("x")).select("x.*").distinct()
    return coarse.groupBy("n").agg(F.count(F.lit(1)).alias("cells"))
