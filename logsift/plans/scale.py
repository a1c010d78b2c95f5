"""Plans that keep ordered and interval operations distributed.

An unpartitioned window puts a whole log into one task, and an interval predicate
makes a nested-loop join. Here both go through buckets: of the order key, whose
edge rows (one per bucket) carry what crosses a border, and of the time axis, on
which intervals are exploded and events are hashed.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

HOUR_US = 3_600_000_000


def bucket_of(key: str, width: int) -> Column:
    return F.floor(F.col(key) / F.lit(width)).cast("long")


def ordered_lag(df: DataFrame, key: str, value: str, out: str, tie: Sequence[str] = (), by: Sequence[str] = (), width: int = HOUR_US) -> DataFrame:
    """df with column out: the value of the row before in the order of (key, *tie), within by."""
    order = [F.col(key), *map(F.col, tie)]
    df = df.withColumn("_b", bucket_of(key, width))
    inside = Window.partitionBy(*by, "_b").orderBy(*order)
    last = df.groupBy(*by, "_b").agg(F.max_by(F.col(value), F.struct(*order)).alias("_last"))
    edge = last.select(*by, "_b", F.lag("_last").over(Window.partitionBy(*by).orderBy("_b")).alias("_carry"))
    got = df.withColumn("_lag", F.lag(value).over(inside)).withColumn("_first", F.row_number().over(inside) == 1)
    joined = _join(got, edge, [*by, "_b"])
    return joined.withColumn(out, F.when(F.col("_first"), F.col("_carry")).otherwise(F.col("_lag"))).drop("_b", "_lag", "_first", "_carry")


def ordered_cumsum(df: DataFrame, key: str, value: str, out: str, tie: Sequence[str] = (), by: Sequence[str] = (), width: int = HOUR_US) -> DataFrame:
    """df with column out: the sum of value up to and with each row in the order of (key, *tie), within by."""
    order = [F.col(key), *map(F.col, tie)]
    df = df.withColumn("_b", bucket_of(key, width))
    sums = df.groupBy(*by, "_b").agg(F.sum(value).alias("_bucket_sum"))
    before = F.sum("_bucket_sum").over(Window.partitionBy(*by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1))
    edge = sums.select(*by, "_b", F.coalesce(before, F.lit(0)).alias("_offset"))
    inside = Window.partitionBy(*by, "_b").orderBy(*order).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    got = _join(df.withColumn("_within", F.sum(value).over(inside)), edge, [*by, "_b"])
    return got.withColumn(out, F.col("_offset") + F.col("_within")).drop("_b", "_within", "_offset")


def _join(left: DataFrame, edge: DataFrame, keys: list[str]) -> DataFrame:
    """One row per bucket on the right; keys may be null."""
    right = edge.select(*[F.col(k).alias(f"_k{i}") for i, k in enumerate(keys)], *[c for c in edge.columns if c not in keys])
    on = None
    for i, k in enumerate(keys):
        here = left[k].eqNullSafe(right[f"_k{i}"])
        on = here if on is None else on & here
    return left.join(right, on, "left").drop(*[f"_k{i}" for i in range(len(keys))])


def interval_join(events: DataFrame, key: str, intervals: DataFrame, low: str, high: str, width: int, closed: str = "older", how: str = "inner") -> DataFrame:
    """events whose key lies in (low, high] (closed="newer") or [low, high) (closed="older"), or in both ends ("both").

    Intervals are exploded to the buckets of that width they touch; an event has one bucket, so no pair comes twice.
    how: inner, left_semi or left_anti (of events).
    """
    spans = intervals.withColumn("_b", F.explode(F.sequence(bucket_of(low, width), bucket_of(high, width))))
    k = F.col(key)
    inside = {"newer": (k > F.col(low)) & (k <= F.col(high)), "older": (k >= F.col(low)) & (k < F.col(high)), "both": (k >= F.col(low)) & (k <= F.col(high))}[closed]
    ev = events.withColumn("_eb", bucket_of(key, width))
    return ev.join(spans, (ev["_eb"] == spans["_b"]) & inside, how).drop("_eb", "_b")


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """df dealt to at least three tasks a core, for rows that are few but costly: by their bytes alone they would be left to a task or two."""
    spark = df.sparkSession
    return df.repartition(max(3 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions"))), *keys)


def block_pairs(left: DataFrame, right: DataFrame) -> DataFrame:
    """Each row of left (bi, ...) with each row of right (bj, ...): blocks of both sides are dealt to ranges of equal size, and a task takes a range of each, some four tasks a core."""
    k = math.ceil(math.sqrt(4 * left.sparkSession.sparkContext.defaultParallelism))
    return left.repartitionByRange(k, "bi").hint("shuffle_replicate_nl").crossJoin(right.repartitionByRange(k, "bj"))


#: Distinct values that one task numbers by itself.
ONE_TASK = 200_000


def numbered(values: DataFrame, column: str, out: str) -> DataFrame:
    """column, out: the distinct values of a column and their numbers from 1 in ascending order (null first). Many values are numbered within range partitions, each from where the one before ends."""
    from .scratch import stored

    v = values.select(column).distinct()
    if v.limit(ONE_TASK + 1).count() <= ONE_TASK:
        return v.select(column, F.row_number().over(Window.orderBy(column)).cast("long").alias(out))
    v = stored(v.repartitionByRange(column).withColumn("_part", F.spark_partition_id()), "numbered")
    before = F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    sizes = v.groupBy("_part").agg(F.count(F.lit(1)).alias("_n")).select("_part", before.alias("_before"))  # a row a partition
    inside = F.row_number().over(Window.partitionBy("_part").orderBy(column))
    return v.join(F.broadcast(sizes), "_part").select(column, (F.col("_before") + inside).cast("long").alias(out))


def disc_percentile(df: DataFrame, column: str, share: float, buckets: int = 4096):
    """The smallest value that at least that share of the values do not exceed, as percentile_disc has it (None without values). Counts of buckets come first, then only the values of the one that holds it, so no task holds all values."""
    v = df.select(F.col(column).alias("v")).where("v is not null")
    n, low, high = v.agg(F.count(F.lit(1)), F.min("v"), F.max("v")).first()
    if not n or low == high:
        return low
    k = F.least(F.lit(buckets - 1), F.floor((F.col("v") - F.lit(low)) / F.lit(high - low) * buckets)).cast("int")
    before, rank = 0, max(1, math.ceil(n * share))
    for bucket, size in v.groupBy(k.alias("k")).agg(F.count(F.lit(1)).alias("n")).orderBy("k").collect():  # a row a bucket
        if before + size >= rank:
            break
        before += size
    sizes = v.where(k == bucket).groupBy("v").agg(F.count(F.lit(1)).alias("n"))
    upto = F.sum("n").over(Window.orderBy("v").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return sizes.select("v", upto.alias("upto")).where(F.col("upto") >= rank - before).agg(F.min("v")).first()[0]
