"""What the operators share around Spark, on the driver: the shared folder, cut lineage, Arrow maps.

Nothing here travels to workers, and no session is kept in a global.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .store import fresh_name

FREE_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
HOT = 4000  # a key with more than 1 / HOT of all rows is hot, so there are fewer than HOT of them

_OWN: list[str] = []
_FOLDERS: set[str] = set()


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster shares (spark.checkpoint.dir).

    Only where the cluster names none (one machine, tests) a folder of our own is set.
    """
    context = spark.sparkContext
    named = context.getConf().get("spark.checkpoint.dir")
    named = named or context.getCheckpointDir()
    if named:
        return named.rstrip("/")
    if not _OWN:
        _OWN.append(tempfile.mkdtemp(prefix="rangeguide-"))
    return f"file://{_OWN[0]}"


def scratch_folder(spark: SparkSession, stem: str) -> str:
    """A fresh folder in the shared one, removed when the driver ends if not before."""
    folder = f"{shared_dir(spark)}/{fresh_name(stem)}"
    _FOLDERS.add(folder)
    return folder


def remove(spark: SparkSession, folder: str) -> None:
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)
    _FOLDERS.discard(folder)


@atexit.register
def _at_exit() -> None:
    spark = SparkSession._instantiatedSession
    for folder in list(_FOLDERS):
        try:
            remove(spark, folder)
        except Exception:  # noqa: BLE001, PERF203  the session may have ended first
            break
    for path in _OWN:
        shutil.rmtree(path, ignore_errors=True)


@contextmanager
def freeing(spark: SparkSession):
    """Actions inside drop their shuffle files as they end: a phase's disk is free before the next begins."""
    before = spark.conf.get(FREE_SHUFFLES, "false")
    spark.conf.set(FREE_SHUFFLES, "true")
    try:
        yield
    finally:
        spark.conf.set(FREE_SHUFFLES, before)


def cut(df: DataFrame) -> DataFrame:
    """Write df to the shared folder as a table and go on from that: no lineage, and readers prune its columns."""
    spark = df.sparkSession
    folder = scratch_folder(spark, "cut")
    with freeing(spark):
        df.write.parquet(folder)
    out = spark.read.schema(df.schema).parquet(folder)
    out._scratch = folder
    return out


def drop(*tables: DataFrame) -> None:
    """Remove tables that `cut` wrote and nothing reads any more."""
    for t in tables:
        remove(t.sparkSession, t._scratch)


def spread_join(rows: DataFrame, keyed: DataFrame, keys: list[str], size: str, total: int) -> DataFrame:
    """Join rows with a table that has one row for each key and, in column `size`, how many rows have it.

    `total` is the number of rows, or more.  Fewer than HOT keys can have more than total / HOT rows; these go to
    every task, and their rows stay where they are.  The rest is shuffled, so no task gets a large key.
    """
    is_hot = F.col(size) > total // HOT
    hot = keyed.where(is_hot)
    rest = rows.join(F.broadcast(hot.select(*keys)), keys, "left_anti")  # fewer than HOT rows
    return rows.join(F.broadcast(hot), keys).unionByName(rest.join(keyed.where(~is_hot), keys))  # fewer than HOT rows


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def arrow_map(df: DataFrame, fn: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    return df.mapInArrow(fn, schema)


def id_text(docs: DataFrame) -> DataFrame:
    """Only what an operator reads, so that other columns are pruned and cannot clash."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
