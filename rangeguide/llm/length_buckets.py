"""Packing by optimal length buckets.

A histogram of lengths over the whole corpus is taken in Spark.  Dynamic programming over it chooses
the bucket boundaries that minimise padding, when each text is padded to the longest text of its
bucket.  Inside a bucket, batches of texts fill a token budget.

Histogram bins hold one length each up to 1024 and 1/256 of the length above, so there are a few
thousand of them for any corpus; only they go to the driver.  Boundaries lie on bins and padding
is counted exactly (each bin has its count, its sum and its longest text).

A bucket is cut by hash into shards of some thousand texts, which are numbered and batched each on its
own; so no window spans a bucket, and at most one batch of a shard is not full.

Length: bytes of UTF-8 and one end (byte-level tokens); `length` may be any expression.  Null text: 0
bytes.  A text longer than the budget is a batch of its own.  Empty table: no rows.  Null ids are
allowed.  Repeated rows are packed as often as they occur.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import runtime

BUCKETS = 16
BUDGET = 65_536
SHARD = 4096


def byte_tokens() -> F.Column:
    return (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long")


def bin_edge(length: F.Column) -> F.Column:
    """Upper edge of a length's bin: the length itself up to 1024, then 8 bits of precision."""
    bits = F.greatest(F.length(F.bin(length)) - 9, F.lit(0))
    step = F.when(length <= 1024, F.lit(1).cast("long")).otherwise(F.call_function("shiftleft", F.lit(1).cast("long"), bits))
    return (F.floor((length + step - 1) / step).cast("long") * step).cast("long")


def histogram(lengths: DataFrame) -> np.ndarray:
    """Rows (edge, count, sum, longest) by edge."""
    got = lengths.groupBy(bin_edge(F.col("n_tokens")).alias("edge")).agg(F.count(F.lit(1)), F.sum("n_tokens"), F.max("n_tokens")).collect()
    return np.array(sorted(tuple(r) for r in got), dtype=np.int64).reshape(-1, 4)


@dataclass(frozen=True)
class Plan:
    """Longest length, number of texts and padding of each bucket, in ascending order."""

    longest: tuple[int, ...]
    texts: tuple[int, ...]
    padding: int


def choose(bins: np.ndarray, buckets: int = BUCKETS) -> Plan:
    """Boundaries with the least padding: best[k][j] = min over i of best[k-1][i] + cost of bins i..j-1."""
    n = len(bins)
    if not n:
        return Plan((), (), 0)
    count, total = (np.r_[0, np.cumsum(bins[:, k])].astype(np.float64) for k in (1, 2))
    longest = bins[:, 3].astype(np.float64)
    k_most = min(buckets, n)
    best = np.full(n + 1, np.inf)
    best[0] = 0
    came = np.zeros((k_most, n + 1), dtype=np.int64)
    for k in range(k_most):
        new = np.full(n + 1, np.inf)
        for j in range(1, n + 1):
            cost = best[:j] + (count[j] - count[:j]) * longest[j - 1] - (total[j] - total[:j])
            came[k, j] = np.argmin(cost)
            new[j] = cost[came[k, j]]
        best = new
    ends, j = [], n
    for k in range(k_most - 1, -1, -1):
        ends.append(j)
        j = int(came[k, j])
    ends = ends[::-1]
    starts = [0, *ends[:-1]]
    return Plan(tuple(int(longest[e - 1]) for e in ends), tuple(int(count[e] - count[s]) for s, e in zip(starts, ends, strict=True)), int(best[n]))


def pack(docs: DataFrame, length: F.Column | None = None, buckets: int = BUCKETS, budget: int = BUDGET) -> DataFrame:
    """doc_id, n_tokens, bucket, bucket_tokens, batch (bucket-shard-number), slot, padding for each row."""
    length = byte_tokens() if length is None else length
    lengths = docs.select(F.col("doc_id").cast("long").alias("doc_id"), length.alias("n_tokens"), F.xxhash64("doc_id", "text").alias("_h"))
    plan = choose(histogram(lengths), buckets)
    if not plan.longest:
        plan = Plan((1,), (0,), 0)
    bucket, room, top, shards = F.lit(0), F.lit(1), F.lit(plan.longest[-1]), F.lit(1)
    for k in range(len(plan.longest) - 1, -1, -1):
        cap = max(1, budget // plan.longest[k])
        fits = F.col("n_tokens") <= plan.longest[k]
        bucket = F.when(fits, F.lit(k)).otherwise(bucket)
        room = F.when(fits, F.lit(cap)).otherwise(room)
        top = F.when(fits, F.lit(plan.longest[k])).otherwise(top)
        shards = F.when(fits, F.lit(max(1, plan.texts[k] // max(SHARD, 16 * cap)))).otherwise(shards)
    placed = lengths.select("doc_id", "n_tokens", "_h", bucket.alias("bucket"), room.cast("long").alias("_room"), top.cast("long").alias("bucket_tokens"), F.pmod("_h", shards).cast("long").alias("_shard"))
    rank = F.row_number().over(Window.partitionBy("bucket", "_shard").orderBy("n_tokens", "doc_id", "_h")).cast("long") - 1
    numbered = placed.withColumn("_rank", rank)
    return numbered.select(
        "doc_id",
        "n_tokens",
        F.col("bucket").cast("long").alias("bucket"),
        "bucket_tokens",
        F.concat_ws("-", F.col("bucket"), F.col("_shard"), F.floor(F.col("_rank") / F.col("_room"))).alias("batch"),
        (F.col("_rank") % F.col("_room")).alias("slot"),
        (F.col("bucket_tokens") - F.col("n_tokens")).alias("padding"),
    )


def op6_length_buckets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bucket, batch and slot of every document."""
    return pack(runtime.documents(spark, sf_dir))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: the packing of all documents (the last stage)."""
    return pack(docs)
