"""The experiment workloads on the given tables, each as a view of double columns, in Spark and in SQL."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.encode import time_code
from ..operators.domain import Bounds, bounds
from ..sources.tables import table


@dataclass(frozen=True)
class Workload:
    name: str
    dims: tuple[str, ...]
    sql: str  # a DuckDB select


def _ship_day() -> F.Column:
    return time_code(F.col("l_shipdate"))


SHIP_DAY_SQL = "datediff('day', DATE '1995-01-01', l_shipdate::date)::double"

W1 = Workload("w1", ("price", "qty", "ship_day"), f"select l_extendedprice::double price, l_quantity::double qty, {SHIP_DAY_SQL} ship_day from lineitem")
W2 = Workload(
    "w2",
    ("price", "qty", "discount", "total", "lag_days"),
    "select * from (select l_extendedprice::double price, l_quantity::double qty, l_discount::double discount, o_totalprice::double total, "
    "datediff('day', o_orderdate::date, l_shipdate::date)::double lag_days from lineitem join orders on l_orderkey=o_orderkey) where lag_days between 0 and 365",
)
W3 = Workload("w3", ("value", "hour", "k"), "select value::double \"value\", hour(ts)::double \"hour\", regexp_extract(props, '\"k\": ([0-9]+)', 1)::double k, event_id, event_type from events")
W4 = Workload(
    "w4",
    ("x", "y", "z"),
    f"select box, 100*(box%3)+qty x, 100*floor(box/3)+price/2100 y, 60*((5*box)%6)+day/60 z from (select (l_suppkey%6)::bigint box, l_quantity::double qty, l_extendedprice::double price, {SHIP_DAY_SQL} \"day\" from lineitem)",
)
_BOXES = f'(select (l_suppkey%6)::bigint box, l_quantity::double qty, l_extendedprice::double price, {SHIP_DAY_SQL} "day", l_orderkey%500=0 is_outlier from lineitem)'
_X, _Y, _Z = "100*(box%3)+qty", "100*floor(box/3)+price/2100", "60*((5*box)%6)+day/60"
W4O = Workload("w4o", W4.dims, f"select box, {_X}+(case when is_outlier then 400 else 0 end) x, {_Y} y, {_Z} z from {_BOXES}")
W4S = Workload("w4s", W4.dims, f"select box, 100*(box%3)+50*pow(qty/50,3) x, {_Y} y, {_Z} z from {_BOXES}")
W4C = Workload("w4c", W4.dims, f"select box, {_X} x, 100*floor(box/3)+qty y, {_Z} z from {_BOXES}")
W6 = Workload(
    "w6",
    ("n_chars", "n_words", "lang_code"),
    "select n_chars::double n_chars, (length(text)-length(replace(text,' ',''))+1)::double n_words, (dense_rank() over (order by lang)-1)::double lang_code, quality from documents left join labels using (doc_id)",
)
W15 = Workload(
    "w15",
    ("price", "ship_day", "size", "nation"),
    f"select l_extendedprice::double price, {SHIP_DAY_SQL} ship_day, p_size::double size, s_nationkey::double nation from lineitem join part on l_partkey=p_partkey join supplier on l_suppkey=s_suppkey",
)


def w1(spark: SparkSession, folder: str) -> DataFrame:
    t = table(spark, folder, "lineitem")
    return t.select(F.col("l_extendedprice").cast("double").alias("price"), F.col("l_quantity").cast("double").alias("qty"), _ship_day().alias("ship_day"))


def w2(spark: SparkSession, folder: str) -> DataFrame:
    """Line items with their orders, lags of 0 to 365 days only: the table is joined once, then explored."""
    li = table(spark, folder, "lineitem").select("l_orderkey", "l_extendedprice", "l_quantity", "l_discount", "l_shipdate")
    o = table(spark, folder, "orders").select("o_orderkey", "o_totalprice", "o_orderdate")
    j = li.join(o, li["l_orderkey"] == o["o_orderkey"])
    lag = F.datediff(F.col("l_shipdate").cast("date"), F.col("o_orderdate").cast("date")).cast("double")
    one = lambda c: F.col(c).cast("double")
    return j.select(one("l_extendedprice").alias("price"), one("l_quantity").alias("qty"), one("l_discount").alias("discount"), one("o_totalprice").alias("total"), lag.alias("lag_days")).where("lag_days between 0 and 365")


def w3(spark: SparkSession, folder: str) -> DataFrame:
    t = table(spark, folder, "events")
    return t.select(F.col("value").cast("double").alias("value"), F.hour("ts").cast("double").alias("hour"), F.get_json_object("props", "$.k").cast("double").alias("k"), "event_id", "event_type")


def _boxes(spark: SparkSession, folder: str, **other) -> DataFrame:
    """Six boxes planted by arithmetic on given columns; their ends are known.  other: columns in place of x or y."""
    box, qty = F.col("l_suppkey") % 6, F.col("l_quantity").cast("double")
    t = table(spark, folder, "lineitem").select(box.alias("box"), qty.alias("qty"), F.col("l_extendedprice").cast("double").alias("price"), _ship_day().alias("day"), (F.col("l_orderkey") % 500 == 0).alias("is_outlier"))
    x, y = 100 * (F.col("box") % 3) + F.col("qty"), 100 * F.floor(F.col("box") / 3) + F.col("price") / F.lit(2100.0)
    z = 60 * ((5 * F.col("box")) % 6) + F.col("day") / F.lit(60.0)
    return t.select("box", "is_outlier", other.get("x", x).alias("x"), other.get("y", y).alias("y"), z.alias("z"))


def w4(spark: SparkSession, folder: str) -> DataFrame:
    """Rows evenly in six boxes."""
    return _boxes(spark, folder).drop("is_outlier")


def w4_outliers(spark: SparkSession, folder: str) -> DataFrame:
    """The boxes, and a few rows far to the right of theirs."""
    return _boxes(spark, folder, x=100 * (F.col("box") % 3) + F.col("qty") + F.when(F.col("is_outlier"), 400.0).otherwise(0.0))


def w4_skewed(spark: SparkSession, folder: str) -> DataFrame:
    """The boxes, with most rows near the left side of theirs."""
    return _boxes(spark, folder, x=100 * (F.col("box") % 3) + 50 * F.pow(F.col("qty") / 50, F.lit(3.0))).drop("is_outlier")


def w4_correlated(spark: SparkSession, folder: str) -> DataFrame:
    """The boxes, with x and y moving together inside them."""
    return _boxes(spark, folder, y=100 * F.floor(F.col("box") / 3) + F.col("qty")).drop("is_outlier")


def w5(spark: SparkSession, folder: str, d: int) -> DataFrame:
    return table(spark, folder, "embeddings").select("vec_id", *[F.element_at("embedding", k + 1).cast("double").alias(f"e{k}") for k in range(d)])


def w6(spark: SparkSession, folder: str) -> DataFrame:
    from ..functions.encode import rank_code

    docs = table(spark, folder, "documents").select("doc_id", "lang", F.col("n_chars").cast("double").alias("n_chars"), (F.length("text") - F.length(F.replace("text", F.lit(" "), F.lit(""))) + 1).cast("double").alias("n_words"))
    coded = rank_code(docs, "lang", "lang_code").join(table(spark, folder, "labels").select("doc_id", "quality"), "doc_id", "left")
    return coded.select("n_chars", "n_words", F.col("lang_code").cast("double").alias("lang_code"), "quality")


def w15(spark: SparkSession, folder: str) -> DataFrame:
    li = table(spark, folder, "lineitem").select("l_partkey", "l_suppkey", "l_extendedprice", "l_shipdate")
    p, s = table(spark, folder, "part").select("p_partkey", "p_size"), table(spark, folder, "supplier").select("s_suppkey", "s_nationkey")
    j = li.join(p, li["l_partkey"] == p["p_partkey"]).join(s, li["l_suppkey"] == s["s_suppkey"])
    return j.select(F.col("l_extendedprice").cast("double").alias("price"), _ship_day().alias("ship_day"), F.col("p_size").cast("double").alias("size"), F.col("s_nationkey").cast("double").alias("nation"))


VIEWS = {"w1": w1, "w2": w2, "w3": w3, "w4": w4, "w4o": w4_outliers, "w4s": w4_skewed, "w4c": w4_correlated, "w6": w6, "w15": w15}
LOADS = {w.name: w for w in (W1, W2, W3, W4, W4O, W4S, W4C, W6, W15)}


def load(spark: SparkSession, folder: str, name: str) -> tuple[DataFrame, tuple[str, ...], Bounds]:
    """The view, its dimensions and their domain."""
    df, dims = VIEWS[name](spark, folder), LOADS[name].dims
    return df, dims, bounds(df, dims)


def middle_box(domain: Bounds, low: float = 0.2, high: float = 0.65) -> dict[str, tuple[float, float]]:
    """A box that cuts every dimension at the same shares of its domain."""
    return {d: (lo + low * (hi - lo), lo + high * (hi - lo)) for d, (lo, hi) in domain.items()}


# given seeds for queries that other engines repeat step by step: rough places of the planted boxes in the unit cube
# (nothing that claims to find the boxes starts from them)
PLANTED_SEEDS = [[0.1 + 0.4 * (b % 3), 0.15 + 0.7 * (b // 3), ((5 * b) % 6 + 0.5) / 6] for b in range(6)]
