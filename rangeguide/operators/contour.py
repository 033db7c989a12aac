"""The contour summary: clusters with a histogram for each dimension, and the edges of those histograms."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence
from contextlib import contextmanager
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, LongType, StructField, StructType

from . import grid
from .domain import Bounds, clean, normalise
from .grid import Bins

Centroids = Sequence[Sequence[float]]


def seed_diagonal(k: int, dims: int) -> list[list[float]]:
    """k points along the diagonal of the unit box."""
    return [[(i + 0.5) / k] * dims for i in range(k)]


def bounded_sample(df: DataFrame, cols: Sequence[str], rows: int = 20_000, seed: int = 7) -> np.ndarray:
    """At most `rows` rows by a key drawn for each row, so that rows with equal values are drawn apart.

    The keys repeat for the same files and partitions.  Rows are thinned by the key before they are ordered,
    so no task sorts more than a few times `rows`.
    """
    keep = 2.0 * rows / max(df.count(), 1)
    drawn = df.select(*cols, F.rand(seed).alias("_h"))
    got = drawn.where(F.col("_h") < keep).orderBy("_h", *cols).limit(rows).select(*cols).collect()
    if not got and keep and not df.isEmpty():
        raise ValueError("no row was drawn; ask for more rows")
    return np.array([tuple(r) for r in got], dtype=float).reshape(-1, len(cols))


def seed_farthest(points: np.ndarray, k: int) -> list[list[float]]:
    """Farthest-first on a fixed sample, from the point nearest the mean; ties to the first point."""
    if not len(points):
        return []
    chosen = [int(((points - points.mean(0)) ** 2).sum(1).argmin())]
    near = ((points - points[chosen[0]]) ** 2).sum(1)
    while len(chosen) < min(k, len(points)) and near.max() > 0:
        chosen.append(int(near.argmax()))
        near = np.minimum(near, ((points - points[chosen[-1]]) ** 2).sum(1))
    return points[chosen].tolist()


def seed_random(points: np.ndarray, k: int, seed: int = 42) -> list[list[float]]:
    draw = np.random.default_rng(seed)
    return points[draw.choice(len(points), min(k, len(points)), replace=False)].tolist()


def seed_spread(points: np.ndarray, k: int, draw: np.random.Generator) -> list[list[float]]:
    """Each seed a point drawn with a chance that grows with the square of its distance to the seeds before."""
    chosen = [int(draw.integers(len(points)))]
    near = ((points - points[chosen[0]]) ** 2).sum(1)
    while len(chosen) < min(k, len(points)) and near.sum() > 0:
        chosen.append(int(draw.choice(len(points), p=near / near.sum())))
        near = np.minimum(near, ((points - points[chosen[-1]]) ** 2).sum(1))
    return points[chosen].tolist()


def seed_best(points: np.ndarray, k: int, starts: int = 4, rounds: int = 30) -> list[list[float]]:
    """Of some seedings (farthest points, and spread ones) the one that leads to the least cost, moved to where it leads.

    A few far outliers draw seeds of the farthest-first kind to themselves; the least cost tells.
    """
    if not len(points):
        return []
    draw = np.random.default_rng(k)
    moved = [_lloyd_local(points, s, rounds) for s in (seed_farthest(points, k), *(seed_spread(points, k, draw) for _ in range(starts - 1)))]
    return min(moved, key=lambda c: _cost_local(points, c))


def squared(cols: Sequence[str], centre: Sequence[float]) -> Column:
    return reduce(lambda a, b: a + b, [(F.col(c) - F.lit(float(m))) * (F.col(c) - F.lit(float(m))) for c, m in zip(cols, centre, strict=True)])


def assign(df: DataFrame, cols: Sequence[str], centroids: Centroids) -> DataFrame:
    """Add cluster and dist2: the nearest centroid, the lowest number on ties.  No join, no shuffle."""
    best = F.array_min(F.array(*[F.struct(squared(cols, c).alias("d"), F.lit(k).cast("long").alias("k")) for k, c in enumerate(centroids)]))
    return df.withColumn("_best", best).withColumns({"cluster": F.col("_best.k"), "dist2": F.col("_best.d")}).drop("_best")


def means(assigned: DataFrame, cols: Sequence[str]) -> DataFrame:
    """(cluster, m_<col> …, n)."""
    return assigned.groupBy("cluster").agg(*[F.avg(c).alias(f"m_{c}") for c in cols], F.count(F.lit(1)).alias("n"))


def labelled(df: DataFrame, cols: Sequence[str], centroids: Centroids) -> DataFrame:
    """As `assign`, for many centroids: distances by arrays over Arrow batches.

    One expression for each centroid and dimension is beyond what the JVM compiles from some ten centroids on.
    """
    centres = np.array(centroids, dtype=float)
    schema = StructType([*df.schema.fields, StructField("cluster", LongType()), StructField("dist2", DoubleType())])

    def run(batches):
        for b in batches:
            at, near = _nearest(_points(b, cols), centres)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(at), pa.array(near)], names=[*b.schema.names, "cluster", "dist2"])

    return df.mapInArrow(run, schema)


def _points(batch: pa.RecordBatch, cols: Sequence[str]) -> np.ndarray:
    return np.stack([batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in cols]).T


def lloyd(df: DataFrame, cols: Sequence[str], seeds: Centroids, rounds: int = 20, tol: float = 1e-6) -> tuple[list[list[float]], list[float]]:
    """Move centroids to the means of their rows until they stay; also the cost before each move.

    Each round is one scan.  Batches of rows become sums for each centroid at once, so k * dims numbers leave a task and
    as many come back to the driver.  A cluster without rows is dropped.
    """
    return _moves(df.select(*cols), lambda batch: [_points(batch, cols)], len(cols), seeds, rounds, tol)


def _moves(rows: DataFrame, parts: Callable[[pa.RecordBatch], Iterable[np.ndarray]], dims: int, seeds: Centroids, rounds: int, tol: float = 1e-6) -> tuple[list[list[float]], list[float]]:
    """`lloyd` over batches, each of which gives some arrays of points."""
    centroids, costs = [list(map(float, c)) for c in seeds], []
    names = [f"s{i}" for i in range(dims)]
    schema = "cluster long, n long, cost double, " + ", ".join(f"{c} double" for c in names)
    for _ in range(rounds):
        centres = np.array(centroids)

        def run(batches, centres=centres):
            total = np.zeros((len(centres), dims + 2))
            for points in (p for b in batches for p in parts(b)):
                at, near = _nearest(points, centres)
                for j, x in enumerate((np.ones(len(at)), near, *points.T)):
                    total[:, j] += np.bincount(at, weights=x, minlength=len(centres))
            used = np.flatnonzero(total[:, 0])
            yield pa.RecordBatch.from_arrays([pa.array(used), pa.array(total[used, 0].astype(np.int64)), *(pa.array(x) for x in total[used, 1:].T)], names=["cluster", "n", "cost", *names])

        got = rows.mapInArrow(run, schema).groupBy("cluster").agg(F.sum("n").alias("n"), F.sum("cost"), *[F.sum(c) / F.sum("n") for c in names]).collect()
        if not got:
            break
        got = sorted(tuple(r) for r in got)
        costs.append(sum(r[2] for r in got))
        new = [list(r[3:]) for r in got]
        moved = max((abs(a - b) for r, n in zip(got, new, strict=True) for a, b in zip(centroids[r[0]], n, strict=True)), default=0.0)
        dropped = len(new) < len(centroids)
        centroids = new
        if moved <= tol and not dropped:
            break
    return centroids, costs


def lloyd_builtin(df: DataFrame, cols: Sequence[str], k: int, seed: int = 42, rounds: int = 20) -> list[list[float]]:
    """Centroids by Spark ML's KMeans with parallel seeding, over all rows.

    Its outcome depends on the partitioning; use `lloyd` where results must repeat.
    """
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    points = VectorAssembler(inputCols=list(cols), outputCol="_v").transform(df.select(*cols)).select("_v")
    model = KMeans(k=k, seed=seed, maxIter=rounds, featuresCol="_v").fit(points)
    return [list(map(float, c)) for c in model.clusterCenters()]


def medians(assigned: DataFrame, cols: Sequence[str], centroids: Centroids, median: str = "distance", exact: bool = False) -> DataFrame:
    """(cluster, mid): the median distance to the centroid, or the distance of the median point.

    Percentiles by sketches unless exact: an exact one holds all of a cluster's distances in one task.
    """

    def middle(c: Column) -> Column:
        return F.percentile(c, F.lit(0.5)) if exact else F.percentile_approx(c, F.lit(0.5), F.lit(10_000))

    if median == "distance":
        return assigned.groupBy("cluster").agg(middle(F.sqrt("dist2")).alias("mid"))
    points = assigned.groupBy("cluster").agg(*[middle(F.col(c)).alias(c) for c in cols])
    mid = F.lit(None).cast("double")
    for k, c in enumerate(centroids):
        mid = F.when(F.col("cluster") == k, F.sqrt(squared(cols, c))).otherwise(mid)
    return points.select("cluster", mid.alias("mid"))


def ratios(assigned: DataFrame, cols: Sequence[str], centroids: Centroids, median: str = "distance", exact: bool = False) -> DataFrame:
    """Add ratio: distance to the centroid over the cluster's middle one; null if that is 0 (such rows stay)."""
    mids = medians(assigned, cols, centroids, median, exact)
    return assigned.join(F.broadcast(mids), "cluster").withColumn("ratio", F.when(F.col("mid") > 0, F.sqrt("dist2") / F.col("mid")))  # a row for each cluster


def trim(assigned: DataFrame, cols: Sequence[str], centroids: Centroids, tau: float = 3.0, median: str = "distance", exact: bool = False) -> DataFrame:
    """Rows whose relative distance is at most tau."""
    return ratios(assigned, cols, centroids, median, exact).where(F.col("ratio").isNull() | (F.col("ratio") <= tau)).drop("ratio", "mid")


def histograms(assigned: DataFrame, dims: Sequence[str], bounds: Bounds, n: Bins) -> DataFrame:
    """(cluster, dim, bin, val) over global bins; empty bins do not occur.  At most k * n * dims rows a task."""
    items = [F.struct(F.lit(d).alias("dim"), grid.bin_expr(clean(d), *bounds[d], grid.bins_of(n, d)).alias("bin")) for d in dims]
    long = assigned.select("cluster", F.explode(F.array(*items)).alias("x")).select("cluster", "x.dim", "x.bin")
    return long.where("bin is not null").groupBy("cluster", "dim", "bin").agg(F.count(F.lit(1)).alias("val"))


def local_histograms(assigned: DataFrame, dims: Sequence[str], n: int) -> DataFrame:
    """(cluster, dim, bin, lo, hi, val): bins that cut each cluster's own extent."""
    ends = assigned.groupBy("cluster").agg(*[x for d in dims for x in (F.min(d).alias(f"lo_{d}"), F.max(d).alias(f"hi_{d}"))])
    both = assigned.join(F.broadcast(ends), "cluster")  # a row for each cluster
    items = []
    for d in dims:
        lo, hi = F.col(f"lo_{d}"), F.col(f"hi_{d}")
        b = F.when(hi > lo, F.least(F.floor((F.col(d) - lo) / (hi - lo) * n), F.lit(n - 1))).otherwise(0).cast("long")
        items.append(F.struct(F.lit(d).alias("dim"), b.alias("bin"), lo.alias("lo"), hi.alias("hi")))
    long = both.select("cluster", F.explode(F.array(*items)).alias("x")).select("cluster", "x.*")
    return long.groupBy("cluster", "dim", "bin", "lo", "hi").agg(F.count(F.lit(1)).alias("val"))


def local_to_global(local: DataFrame, bounds: Bounds, n_local: int, n: Bins) -> DataFrame:
    """(dim, bin, val): local bins shared out over the global ones by overlap."""
    out = None
    for d, (low, high) in bounds.items():
        size = grid.bins_of(n, d)
        w = (high - low) / size
        mine = local.where(F.col("dim") == d)
        step = (F.col("hi") - F.col("lo")) / n_local
        left = F.col("lo") + F.col("bin") * step
        spread = mine.withColumn("g", F.explode(F.sequence(F.lit(0), F.lit(size - 1))))
        g = low + F.col("g") * w
        at = F.least(F.floor((F.col("lo") - low) / w), F.lit(size - 1))
        share = F.when(step > 0, F.greatest(F.lit(0.0), F.least(left + step, g + w) - F.greatest(left, g)) / step).otherwise((F.col("g") == at).cast("double"))
        part = spread.groupBy(F.col("g").cast("long").alias("bin")).agg(F.sum(F.col("val") * share).alias("val")).where("val > 0").select(F.lit(d).alias("dim"), "bin", "val")
        out = part if out is None else out.unionByName(part)
    return out


def coarser(hists: DataFrame, factor: int) -> DataFrame:
    """The histograms with n/factor bins, from the finer ones."""
    return hists.groupBy("cluster", "dim", F.floor(F.col("bin") / factor).alias("bin")).agg(F.sum("val").alias("val"))


def edges(hists: DataFrame, bounds: Bounds, n: Bins, thresh: float = 0.05, edge: str = "key", relative: str = "peak") -> DataFrame:
    """(dim, cluster, side, pos): the first and the last bin that passes the threshold.

    The threshold is absolute, or a share of the tallest bin (peak) or of the cluster's rows (size).
    edge='key' gives both bins' left edges, 'outer' the last bin's right edge.
    """
    ref = {"peak": F.max("val"), "size": F.sum("val"), "absolute": F.lit(1.0)}[relative]
    peaks = hists.groupBy("cluster", "dim").agg(ref.alias("ref"))
    passed = hists.join(F.broadcast(peaks), ["cluster", "dim"]).where(F.col("val") > thresh * F.col("ref"))  # clusters * dims rows
    ends = passed.groupBy("cluster", "dim").agg(F.min("bin").alias("first"), F.max("bin").alias("last"))
    lo, w = F.lit(None).cast("double"), F.lit(None).cast("double")
    for d, (low, _) in bounds.items():
        lo = F.when(F.col("dim") == d, F.lit(float(low))).otherwise(lo)
        w = F.when(F.col("dim") == d, F.lit(grid.width(bounds, d, n))).otherwise(w)
    last = F.col("last") + (1 if edge == "outer" else 0)
    sides = F.array(F.struct(F.lit("left").alias("side"), (lo + F.col("first") * w).alias("pos")), F.struct(F.lit("right").alias("side"), (lo + last * w).alias("pos")))
    return ends.select("dim", "cluster", F.explode(sides).alias("x")).select("dim", "cluster", "x.side", "x.pos")


def density(hists: DataFrame, outer: DataFrame) -> DataFrame:
    """(dim, cluster, density): rows over the width between outer edges, over the largest of the dimension."""
    from pyspark.sql import Window

    size = hists.groupBy("cluster", "dim").agg(F.sum("val").alias("rows"))
    span = outer.groupBy("dim", "cluster").agg((F.max("pos") - F.min("pos")).alias("w"))
    raw = size.join(span, ["cluster", "dim"]).select("dim", "cluster", F.try_divide(F.col("rows").cast("double"), F.col("w")).alias("raw"))
    return raw.select("dim", "cluster", (F.col("raw") / F.max("raw").over(Window.partitionBy("dim"))).alias("density"))


class Contour:
    """A fitted contour summary: histograms (a DataFrame) and what they were made with."""

    def __init__(self, hists: DataFrame, centroids: Centroids, bounds: Bounds, n: Bins):
        self.hists, self.centroids, self.bounds, self.n = hists, centroids, bounds, n


def kept(hists: DataFrame) -> DataFrame:
    """The histograms as a table held by the driver (clusters * bins * dimensions rows at most, whatever the data):
    answers from it never read the raw rows again, and no lost executor takes it away."""
    rows = hists.select("cluster", "dim", "bin", "val").orderBy("cluster", "dim", "bin").toArrow()
    return hists.sparkSession.createDataFrame(rows, "cluster long, dim string, bin long, val long").coalesce(1)


def fit(df: DataFrame, dims: Sequence[str], bounds: Bounds, n: Bins, k: int | str = "gap", seeds: Centroids | None = None, tau: float = 3.0, median: str = "distance", rounds: int = 20, sample_rows: int = 20_000, exact: bool = False, how: str = "minmax") -> Contour:
    """Normalise, cluster, drop outliers, cluster again from the same seeds, and histogram every dimension.

    k: a number, or "gap" for the one that the gap statistic picks on 1 % of the rows.  All rows move the centroids, a
    pass for each round over blocks of the scaled columns, which are kept on the executors' disks for as long as the
    fit runs; a bounded sample (sample_rows) only gives the seeds if there are none.  Middles come from the rows that are
    trimmed, by the rule (`median`, `exact`) that trims them.
    """
    cols = [f"z_{d}" for d in dims]
    scaled = normalise(df.select(*dims), dims, how, bounds if how == "minmax" else None).where(" and ".join(f"{c} is not null" for c in cols))
    packed = on_disk(_packed(scaled, dims, cols, bounds, n), 1)
    held = [packed]
    try:
        with _setting(df.sparkSession, "spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20)):  # some fifty blocks
            rows = _unpacked(packed, cols)
            if k == "gap":
                from . import kchoice

                k = kchoice.chosen(rows, cols)
            start = seeds or seed_best(bounded_sample(rows, cols, sample_rows), k) or [[0.0] * len(cols)]
            first, _ = _moves(packed.select("z"), _scaled_of(len(cols)), len(cols), start, rounds)
            assigned = _unpacked(packed, cols if median == "point" else [], first, len(cols))
            mids = {r["cluster"]: r["mid"] for r in medians(assigned, cols, first, median, exact).collect()}
            trimmed = _trimmed(packed, len(cols), first, [mids.get(c) for c in range(len(first))], tau)
            trimmed = on_disk(trimmed, 1)
            held.append(trimmed)
            second, _ = _moves(trimmed.select("z"), _scaled_of(len(cols)), len(cols), start, rounds)
            return Contour(kept(_packed_histograms(trimmed, dims, second, n)), second, bounds, n)
    finally:
        for table in held:
            table.unpersist()


def on_disk(df: DataFrame, rows: int = 2_000) -> DataFrame:
    """Kept on the executors' disks, at once, in pieces of so many rows.

    Java's serializer holds on to a hundred pieces that it has written, in each task, so these must be small.
    """
    with _setting(df.sparkSession, "spark.sql.inMemoryColumnarStorage.batchSize", str(rows)):
        held = df.persist(StorageLevel.DISK_ONLY)
        held.count()
    return held


@contextmanager
def _setting(spark: SparkSession, name: str, value: str):
    """A setting of the session for some actions only."""
    before = spark.conf.get(name)
    spark.conf.set(name, value)
    try:
        yield
    finally:
        spark.conf.set(name, before)


# A fit passes over its rows some forty times.  It keeps them as blocks (z, b) of BLOCK rows at most: z the scaled
# columns, one after the other, as 8-byte floats, b their bins as 4-byte integers (-1: in no bin).  So a pass moves bytes
# and takes no row apart, and what is kept lies on the executors' disks and needs no heap.
BLOCK = 4096


def _packed(scaled: DataFrame, dims: Sequence[str], cols: Sequence[str], bounds: Bounds, n: Bins) -> DataFrame:
    bins = [f"_b{j}" for j in range(len(dims))]
    binned = [F.coalesce(grid.bin_expr(clean(d), *bounds[d], grid.bins_of(n, d)), F.lit(-1)).cast("int").alias(b) for d, b in zip(dims, bins, strict=True)]

    def run(batches):
        for batch in batches:
            for low in range(0, batch.num_rows, BLOCK):
                part = batch.slice(low, BLOCK)
                yield _block(_points(part, cols).T, _points(part, bins).T)

    return scaled.select(*cols, *binned).mapInArrow(run, "z binary, b binary")


def _block(z: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([z.astype(np.float64).tobytes()], pa.binary()), pa.array([b.astype(np.int32).tobytes()], pa.binary())], names=["z", "b"])


def _scaled_of(dims: int) -> Callable[[pa.RecordBatch], Iterator[np.ndarray]]:
    """The points of each block, columns in one piece."""

    def parts(batch):
        return (np.frombuffer(z.as_buffer(), dtype=np.float64).reshape(dims, -1).T for z in batch.column("z"))

    return parts


def _bins_of(batch: pa.RecordBatch, dims: int) -> Iterator[np.ndarray]:
    return (np.frombuffer(b.as_buffer(), dtype=np.int32).reshape(dims, -1) for b in batch.column("b"))


def _unpacked(packed: DataFrame, cols: Sequence[str], centroids: Centroids | None = None, dims: int | None = None) -> DataFrame:
    """The rows of blocks again, in their order: scaled columns, and with centroids (cluster, dist2) as `labelled`."""
    centres, points_of = None if centroids is None else np.array(centroids, dtype=float), _scaled_of(dims or len(cols))
    names = [*cols, *([] if centres is None else ["cluster", "dist2"])]

    def run(batches):
        for points in (p for batch in batches for p in points_of(batch)):
            out = list(points.T) if cols else []
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in (out if centres is None else [*out, *_nearest(points, centres)])], names=names)

    return packed.select("z").mapInArrow(run, ", ".join(f"`{c}` {'long' if c == 'cluster' else 'double'}" for c in names))


def _trimmed(packed: DataFrame, dims: int, centroids: Centroids, mids: Sequence[float | None], tau: float) -> DataFrame:
    """Blocks of the rows that `trim` keeps, by known middles."""
    centres, middle, points_of = np.array(centroids, dtype=float), np.array(mids, dtype=float), _scaled_of(dims)

    def run(batches):
        for batch in batches:
            for points, bins in zip(points_of(batch), _bins_of(batch, dims), strict=True):
                at, near = _nearest(points, centres)
                mid = middle[at]
                keep = ~(mid > 0)
                keep |= np.divide(np.sqrt(near), mid, out=np.zeros(len(mid)), where=~keep) <= tau
                if keep.any():
                    yield _block(points.T[:, keep], bins[:, keep])

    return packed.mapInArrow(run, "z binary, b binary")


def _packed_histograms(packed: DataFrame, dims: Sequence[str], centroids: Centroids, n: Bins) -> DataFrame:
    """As `histograms`, from blocks: a task counts into an array and sends what is not empty, k * n * dims rows at most."""
    centres, points_of = np.array(centroids, dtype=float), _scaled_of(len(dims))
    sizes = [grid.bins_of(n, d) for d in dims]

    def run(batches):
        counts = [np.zeros(len(centres) * size, dtype=np.int64) for size in sizes]
        for batch in batches:
            for points, bins in zip(points_of(batch), _bins_of(batch, len(dims)), strict=True):
                at, _ = _nearest(points, centres)
                for count, size, b in zip(counts, sizes, bins, strict=True):
                    count += np.bincount((at * size + b)[b >= 0], minlength=len(count))
        for d, count, size in zip(dims, counts, sizes, strict=True):
            used = np.flatnonzero(count)
            yield pa.RecordBatch.from_arrays([pa.array(used // size), pa.array([d] * len(used), pa.string()), pa.array(used % size), pa.array(count[used])], names=["cluster", "dim", "bin", "val"])

    return packed.mapInArrow(run, "cluster long, dim string, bin long, val long").groupBy("cluster", "dim", "bin").agg(F.sum("val").alias("val"))


def _nearest(points: np.ndarray, centroids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nearest centroid (the lowest number on ties) and its squared distance, one centroid at a time."""
    at, near = np.zeros(len(points), dtype=np.int64), np.full(len(points), np.inf)
    d, part = np.empty(len(points)), np.empty(len(points))
    columns = [np.ascontiguousarray(x) for x in points.T]
    for k, c in enumerate(centroids):
        d.fill(0.0)
        for x, m in zip(columns, c, strict=True):
            np.subtract(x, m, out=part)
            np.multiply(part, part, out=part)
            np.add(d, part, out=d)
        closer = d < near
        np.putmask(at, closer, k)
        np.copyto(near, d, where=closer)
    return at, near


def _lloyd_local(points: np.ndarray, seeds: Centroids, rounds: int, tol: float = 1e-6) -> list[list[float]]:
    """Moves on a sample.  Distances by one matrix product, which is near enough to choose by."""
    c, twice = np.array(seeds, dtype=float), 2 * points
    for _ in range(rounds):
        at = ((c**2).sum(1) - twice @ c.T).argmin(1)
        size = np.bincount(at, minlength=len(c))
        new = np.stack([np.bincount(at, weights=x, minlength=len(c)) for x in points.T], axis=1)[size > 0] / size[size > 0, None]
        if len(new) == len(c) and np.abs(new - c).max() <= tol:
            return new.tolist()
        c = new
    return c.tolist()


def _cost_local(points: np.ndarray, centroids: Centroids) -> float:
    c = np.array(centroids)
    at = ((c**2).sum(1) - 2 * points @ c.T).argmin(1)
    return float(((points - c[at]) ** 2).sum())
