"""Tupling: errors close in time are reports of one fault."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scale import HOUR_US, ordered_cumsum, ordered_lag


def tupling(df: DataFrame, eps_us: int, by: Sequence[str] = (), key: str = "ts_us", tie: Sequence[str] = (), symbol: str = "sym", emit: str = "all", width: int = HOUR_US) -> DataFrame:
    """df with tuple_id (from 1, in time order, within by): a new tuple begins where the gap is at least eps.

    by: () for temporal, the location column for spatial tupling. emit: all; first (one event a tuple); distinct_symbol (the first event of each symbol of a tuple).
    """
    got = ordered_lag(df, key, key, "_prior", tie, by, width)
    new = F.col("_prior").isNull() | (F.col(key) - F.col("_prior") >= eps_us)
    got = ordered_cumsum(got.withColumn("_new", new.cast("long")), key, "_new", "tuple_id", tie, by, width).drop("_prior", "_new")
    if emit == "all":
        return got
    part = [*by, "tuple_id"] + ([symbol] if emit == "distinct_symbol" else [])
    return got.withColumn("_r", F.row_number().over(Window.partitionBy(*part).orderBy(key, *tie))).where("_r = 1").drop("_r")


def summary(tupled: DataFrame, by: Sequence[str] = (), key: str = "ts_us", symbol: str = "sym") -> DataFrame:
    """tuple_id, start_us, end_us, n, syms (distinct, sorted)."""
    return tupled.groupBy(*by, "tuple_id").agg(F.min(key).alias("start_us"), F.max(key).alias("end_us"), F.count(F.lit(1)).alias("n"), F.sort_array(F.collect_set(symbol)).alias("syms"))


def session_tupling(df: DataFrame, eps_us: int, at: str = "at", by: Sequence[str] = ()) -> DataFrame:
    """start_us, n of each tuple by the built-in session window, which joins at the gap itself: so one microsecond less. Also for streams."""
    return df.groupBy(*by, F.session_window(at, F.lit(f"{eps_us - 1} microseconds"))).agg(F.min("ts_us").alias("start_us"), F.count(F.lit(1)).alias("n"))


def tupling2(df: DataFrame, eps_us: int, eps2_us: int, key: str = "ts_us", tie: Sequence[str] = (), symbol: str = "sym", width: int = HOUR_US) -> DataFrame:
    """Two thresholds: a tuple joins the one before if its first event follows that one's last within eps2 and both share a symbol. tuple2_id, start_us, end_us, n."""
    t = rejoined(tupling(df, eps_us, (), key, tie, symbol, width=width), eps2_us, key, symbol, width)
    return t.groupBy("tuple2_id").agg(F.min("start_us").alias("start_us"), F.max("end_us").alias("end_us"), F.sum("n").alias("n"))


def rejoined(tupled: DataFrame, eps2_us: int, key: str = "ts_us", symbol: str = "sym", width: int = HOUR_US) -> DataFrame:
    """The summary of tuples, with the tuple2_id that each belongs to by the second threshold."""
    t = summary(tupled, (), key, symbol).withColumn("_info", F.struct("end_us", "syms"))
    t = ordered_lag(t, "start_us", "_info", "_before", ("tuple_id",), (), width)
    near = F.coalesce((F.col("start_us") - F.col("_before.end_us") < eps2_us) & F.arrays_overlap("syms", F.col("_before.syms")), F.lit(False))
    return ordered_cumsum(t.withColumn("_new", (~near).cast("long")), "start_us", "_new", "tuple2_id", ("tuple_id",), (), width).drop("_new", "_info", "_before")


def gap_histogram(df: DataFrame, key: str = "ts_us", tie: Sequence[str] = (), by: Sequence[str] = (), width: int = HOUR_US) -> DataFrame:
    """gap_us, n: gaps between consecutive events; a null gap stands before a first event."""
    got = ordered_lag(df.select(*by, key, *tie), key, key, "_prior", tie, by, width)
    return got.groupBy((F.col(key) - F.col("_prior")).alias("gap_us")).agg(F.count(F.lit(1)).alias("n"))


def eps_curve(df: DataFrame, grid: Sequence[int], key: str = "ts_us", tie: Sequence[str] = (), by: Sequence[str] = (), width: int = HOUR_US) -> DataFrame:
    """eps_us, n_tuples for all of the grid in one pass: a tuple begins at each gap of at least eps and at each first event."""
    hist = gap_histogram(df, key, tie, by, width)
    sums = hist.agg(*[F.sum(F.when(F.col("gap_us").isNull() | (F.col("gap_us") >= e), F.col("n")).otherwise(0)).alias(f"e{k}") for k, e in enumerate(grid)])
    made = F.explode(F.array(*[F.struct(F.lit(int(e)).alias("eps_us"), F.coalesce(f"e{k}", F.lit(0)).cast("long").alias("n_tuples")) for k, e in enumerate(grid)]))
    return sums.select(made.alias("x")).select("x.*")


def knee(curve: DataFrame, log_x: bool = True) -> DataFrame:
    """eps_us, n_tuples where the curve lies farthest below the line between its ends: where an L-shaped curve flattens."""
    x: Column = F.log(F.col("eps_us") + 1) if log_x else F.col("eps_us").cast("double")
    c = curve.select("eps_us", "n_tuples", x.alias("x"), F.col("n_tuples").cast("double").alias("y"))
    e = c.agg(F.min_by("y", "x").alias("y0"), F.max_by("y", "x").alias("y1"), F.min("x").alias("x0"), F.max("x").alias("x1"))
    line = F.col("y0") + (F.col("y1") - F.col("y0")) * F.coalesce(F.try_divide(F.col("x") - F.col("x0"), F.col("x1") - F.col("x0")), F.lit(0.0))
    return c.crossJoin(F.broadcast(e)).withColumn("below", line - F.col("y")).orderBy(F.desc("below"), "eps_us").limit(1).select("eps_us", "n_tuples")


def compare(df: DataFrame, eps_us: int, eps2_us: int, location: str, key: str = "ts_us", tie: Sequence[str] = (), symbol: str = "sym") -> DataFrame:
    """method, n_tuples of temporal, spatial and two-threshold tupling."""
    n = lambda d, name, c: d.agg(F.count_distinct(*c).alias("n_tuples")).select(F.lit(name).alias("method"), "n_tuples")
    t = n(tupling(df, eps_us, (), key, tie), "temporal", ["tuple_id"])
    s = n(tupling(df, eps_us, (location,), key, tie), "spatial", [location, "tuple_id"])
    return t.union(s).union(n(tupling2(df, eps_us, eps2_us, key, tie, symbol), "two_threshold", ["tuple2_id"]))


def pair_lift(df: DataFrame, eps_us: int, symbol: str = "sym", key: str = "ts_us", id_: str = "event_id") -> DataFrame:
    """a, b, n, lift: how much more often two different symbols lie within eps than independent ones of their frequency would.

    n: ordered-by-symbol pairs of events less than eps apart; lift: n over what the share of both symbols among all such pairs predicts.
    """
    x = df.select(F.col(id_).alias("i"), F.col(symbol).alias("a"), F.col(key).alias("ta"), F.floor(F.col(key) / eps_us).alias("w"))
    y = df.select(F.col(id_).alias("j"), F.col(symbol).alias("b"), F.col(key).alias("tb"), F.explode(F.array(F.floor(F.col(key) / eps_us) - 1, F.floor(F.col(key) / eps_us), F.floor(F.col(key) / eps_us) + 1)).alias("w"))
    near = x.join(y, "w").where((F.col("i") != F.col("j")) & (F.abs(F.col("ta") - F.col("tb")) < eps_us))
    n = near.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"))
    of_a = F.sum("n").over(Window.partitionBy("a"))
    of_b = F.sum("n").over(Window.partitionBy("b"))
    total = F.sum("n").over(Window.partitionBy())
    return n.withColumn("lift", F.col("n") * total / (of_a * of_b)).where("a < b").select("a", "b", "n", "lift")
