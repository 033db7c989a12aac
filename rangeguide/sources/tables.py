"""Sources and sinks: tables, flat files, streams of files, and stored summaries."""

from __future__ import annotations

import json
from collections.abc import Mapping

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def csv(spark: SparkSession, path: str, schema: str, header: bool = True) -> DataFrame:
    return spark.read.schema(schema).option("header", header).csv(path)


def json_lines(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def stream(spark: SparkSession, path: str, like: DataFrame, files_per_trigger: int | None = 1) -> DataFrame:
    """A stream of Parquet files, so many in a micro-batch (None: all that are there).

    Times without a zone become UTC timestamps, as watermarks need them.
    """
    reader = spark.readStream.schema(like.schema)
    read = (reader.option("maxFilesPerTrigger", files_per_trigger) if files_per_trigger else reader).parquet(path)
    for f in like.schema:
        if f.dataType.typeName() == "timestamp_ntz":
            read = read.withColumn(f.name, F.col(f.name).cast("timestamp"))
    return read


def register_views(spark: SparkSession, folder: str, names: tuple[str, ...] = TABLES) -> None:
    for name in names:
        table(spark, folder, name).createOrReplaceTempView(name)


def save_summary(summary: DataFrame, bounds: Mapping[str, tuple[float, float]], path: str, files: int = 1) -> None:
    """A summary as Parquet, and beside it its domain as one JSON row, for any file system Spark writes to."""
    summary.coalesce(files).write.mode("overwrite").parquet(f"{path}/summary")
    text = json.dumps({k: list(v) for k, v in bounds.items()})
    summary.sparkSession.range(1).select(F.lit(text).alias("value")).write.mode("overwrite").text(f"{path}/bounds")


def load_summary(spark: SparkSession, path: str) -> tuple[DataFrame, dict[str, tuple[float, float]]]:
    text = spark.read.text(f"{path}/bounds").first()[0]
    return spark.read.parquet(f"{path}/summary"), {k: tuple(v) for k, v in json.loads(text).items()}


def export_json(summary: DataFrame, path: str) -> None:
    """A (small) summary as JSON lines for a front end."""
    summary.coalesce(1).write.mode("overwrite").json(path)
