"""Performance failures from response times."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

FIVE_MINUTES = 300_000_000


def slow(calls: DataFrame, limit_ms: float = 250.0) -> DataFrame:
    """Requests that took longer than the limit."""
    return calls.where(F.col("response_ms") > limit_ms)


def availability(calls: DataFrame, limit_ms: float = 250.0, width: int = FIVE_MINUTES, by: Sequence[str] = ()) -> DataFrame:
    """win, n, slow, availability of each interval of that width."""
    late = F.sum((F.col("response_ms") > limit_ms).cast("long"))
    got = calls.groupBy(*by, F.floor(F.col("ts_us") / width).alias("win")).agg(F.count(F.lit(1)).alias("n"), late.alias("slow"))
    return got.withColumn("availability", 1 - F.col("slow") / F.col("n"))


def detect(calls: DataFrame, limit_ms: float = 250.0, width: int = FIVE_MINUTES, max_frac: float = 1e-4, by: Sequence[str] = ()) -> DataFrame:
    """failure_id, t_us, n, slow: intervals over the budget of slow requests, at the request that breaks it."""
    bad = availability(calls, limit_ms, width, by).where(F.col("slow") / F.col("n") > max_frac).drop("availability")
    late = slow(calls, limit_ms).withColumn("win", F.floor(F.col("ts_us") / width)).join(bad, [*by, "win"])
    late = late.withColumn("r", F.row_number().over(Window.partitionBy(*by, "win").orderBy("ts_us", "request_id")))
    hit = late.where(F.col("r") == F.floor(F.lit(max_frac) * F.col("n")) + 1)
    # failures are few: at most one an interval
    number = F.row_number().over(Window.orderBy("t_us", *by)).cast("long")
    return hit.select(*by, F.col("ts_us").alias("t_us"), "n", "slow").select(number.alias("failure_id"), *by, "t_us", "n", "slow")


def select_type(found: DataFrame, ftype: int) -> DataFrame:
    return found.where(F.col("ftype") == ftype)


def with_type(calls: DataFrame, first: Sequence[str] = ("click", "view")) -> DataFrame:
    """calls with ftype: 1 for the named services, 2 for the others."""
    return calls.withColumn("ftype", F.when(F.col("service").isin(*first), F.lit(1)).otherwise(F.lit(2)))
