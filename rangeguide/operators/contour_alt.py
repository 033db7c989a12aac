"""Other contour detectors for few dimensions: differences between neighbouring cells, and dense components."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def edges_1d(hist: DataFrame, cut: float) -> DataFrame:
    """(dim, bin, left, jump) of a dense histogram where the step from the bin before is at least `cut`."""
    w = Window.partitionBy("dim").orderBy("bin")
    return hist.select("dim", "bin", "left", (F.col("val") - F.lag("val").over(w)).alias("jump")).where(F.abs("jump") >= cut)


def edges_2d(cells: DataFrame, x: str, y: str, cut: float) -> DataFrame:
    """(b_x, b_y, grad) of non-empty cells whose differences to the cells on the left and below add to `cut`."""
    one = cells.select(F.col(f"b_{x}").alias("bx"), F.col(f"b_{y}").alias("by"), F.col("freq").alias("f"))
    left = one.select((F.col("bx") + 1).alias("bx"), "by", F.col("f").alias("fl"))
    below = one.select("bx", (F.col("by") + 1).alias("by"), F.col("f").alias("fb"))
    both = one.join(left, ["bx", "by"], "left").join(below, ["bx", "by"], "left")
    grad = F.abs(F.col("f") - F.coalesce("fl", F.lit(0))) + F.abs(F.col("f") - F.coalesce("fb", F.lit(0)))
    return both.select(F.col("bx").alias(f"b_{x}"), F.col("by").alias(f"b_{y}"), grad.alias("grad")).where(F.col("grad") >= cut)


def grid_clusters(cells: DataFrame, dims: Sequence[str], min_freq: int, n: int, most: int = 200_000) -> DataFrame:
    """(cluster, lo_<dim>, hi_<dim> …, rows): boxes around connected dense cells.

    Cells touch along one dimension.  Dense cells are a summary (at most n**dims, and refused above
    `most`, where this detector makes no sense); labels spread over them on the driver and go back as a table.
    """
    keys = [f"b_{d}" for d in dims]
    rows = [tuple(r) for r in cells.where(F.col("freq") >= min_freq).select(*keys, "freq").limit(most + 1).collect()]
    if len(rows) > most:
        raise ValueError("too many dense cells for this detector; use fewer dimensions or bins")
    parent = {r[:-1]: r[:-1] for r in rows}

    def find(c: tuple) -> tuple:
        while parent[c] != c:
            parent[c] = parent[parent[c]]
            c = parent[c]
        return c

    for c in parent:
        for k in range(len(keys)):
            other = (*c[:k], c[k] + 1, *c[k + 1 :])
            if other in parent:
                a, b = find(c), find(other)
                parent[max(a, b)] = min(a, b)

    def number(c: tuple) -> int:
        out = 0
        for x in c:
            out = out * n + x
        return out

    labelled = [(number(find(r[:-1])), *r) for r in rows]
    schema = "cluster long, " + ", ".join(f"{k} long" for k in keys) + ", freq long"
    table = cells.sparkSession.createDataFrame(labelled, schema)
    ends = [x for d in dims for x in (F.min(f"b_{d}").alias(f"lo_{d}"), F.max(f"b_{d}").alias(f"hi_{d}"))]
    return table.groupBy("cluster").agg(*ends, F.sum("freq").alias("rows"))
