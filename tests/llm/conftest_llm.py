import hashlib
import os
import sys

import pytest

sys.path.insert(0, os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__)))))

REAL = "/root/testdata/sf0.001"
BASE = " ".join(f"word{i} and{i % 7}" for i in range(60))
PASSAGE = " ".join(f"shared{i}" for i in range(55))
ODD = [
    (1, BASE),
    (2, BASE),  # a copy
    (3, BASE.replace("word5 ", "other ")),  # a near copy
    (4, None),
    (5, ""),
    (6, " \n\t \n"),
    (7, "few words only"),
    (8, "few words only"),
    (9, "Few Words\x0bonly"),
    (10, PASSAGE + " " + " ".join(f"own{i}" for i in range(40))),
    (11, " ".join(f"mine{i}" for i in range(40)) + "\n" + PASSAGE + " tail"),
    (12, "spam " * 300),
    (13, " ".join(f"x{i % 9001}y" for i in range(30_000))),  # very long
    (14, "mail a.b@c.example or call +1 (482) 555-7163, 10.0.0.1, 4111 1111 1111 1111 é\U0001f389 x@y.z"),
    (15, "line one here\nline one here\n\nline two | % $ # here\nline one here"),
    (16, "<|endoftext|> it's 12345 世界   \u0085 don't!!"),
    (None, "a row without an id " * 12),
    (1, BASE),  # a repeated row
]


@pytest.fixture(scope="session")
def spark():
    from pyspark.sql import SparkSession

    session = (
        SparkSession.builder.master("local[4]").appName("tests").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.driver.memory", "4g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    session.sparkContext.setLogLevel("ERROR")
    return session


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, n_words string, kept string, component_id string, spans string"


def write(spark, folder, rows):
    """documents (with extra columns whose names clash with results) and labels."""
    full = [(d, t, "en", "src0", len(t or ""), "clash", "clash", None, "clash") for d, t in rows]
    spark.createDataFrame(full, SCHEMA).repartition(3).write.parquet(f"{folder}/documents.parquet")
    labels = [(d, d % 2, 0) for d, _ in rows if d is not None]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return str(folder)


@pytest.fixture(scope="session")
def odd(spark, tmp_path_factory):
    return write(spark, tmp_path_factory.mktemp("odd"), ODD)


@pytest.fixture(scope="session")
def empty(spark, tmp_path_factory):
    return write(spark, tmp_path_factory.mktemp("empty"), [])


@pytest.fixture(scope="session")
def real(spark):
    rows = [tuple(r) for r in spark.read.parquet(f"{REAL}/documents.parquet").select("doc_id", "text").collect()]
    return REAL, rows


def sha(data: bytes) -> str:
    return hashlib.sha256(data).hexdigest()
