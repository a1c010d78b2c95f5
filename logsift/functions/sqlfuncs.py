"""Functions and views for users of SQL text, and the surfaces for functions in Python."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import fixtures
from ..operators import mask

FUNCTIONS = {
    "chi_stat": "(n_i BIGINT, n BIGINT, p0 DOUBLE) RETURNS DOUBLE RETURN (n_i - n * p0) / sqrt(n * p0)",
    "edit_within": "(a STRING, b STRING, t INT) RETURNS BOOLEAN RETURN levenshtein(a, b) <= t",
    "mask_message": "(s STRING) RETURNS STRING RETURN regexp_replace(regexp_replace(s, '[0-9]{1,3}([.][0-9]{1,3}){3}', 'xx'), '[0-9]+', 'xx')",
}


def register(spark: SparkSession) -> None:
    for name, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")


def register_views(spark: SparkSession, sf_dir: str) -> list[str]:
    """Temporary views of the stages over the given tables."""
    views = {"call_log": fixtures.call_log, "failures": fixtures.failures, "error_text": fixtures.error_text, "error_log": fixtures.error_log, "burst_log": fixtures.burst_log, "planted_log": fixtures.planted_log}
    for name, make in views.items():
        make(spark, sf_dir).createOrReplaceTempView(name)
    return sorted(views)


@F.udtf(returnType="seg_no int, seg string")
class Segments:
    """The tau + 1 pieces of a string that the segment join looks for."""

    def eval(self, text: str, tau: int):
        if text is None or tau is None:
            return
        k, n, at = tau + 1, len(text), 0
        for i in range(k):
            size = n // k + (1 if i >= k - n % k else 0)
            yield i, text[at : at + size]
            at += size


def max_f_of(score: pd.Series, label: pd.Series) -> float:
    """Largest F-measure over all thresholds, for a grouped aggregate over (score, label)."""
    d = pd.DataFrame({"s": score, "y": label}).groupby("s").agg(p=("y", "sum"), n=("y", "size")).sort_index(ascending=False).cumsum()
    total = float(label.sum())
    if not total or d.empty:
        return 0.0
    prec, rec = d["p"] / d["n"], d["p"] / total
    return float((2 * prec * rec / (prec + rec)).fillna(0).max())


def max_f_udaf():
    def f(score: pd.Series, label: pd.Series) -> float:
        return max_f_of(score, label)

    f.__annotations__ = {"score": pd.Series, "label": pd.Series, "return": float}
    return F.pandas_udf(f, "double")


def masked_view(df: DataFrame, column: str = "msg") -> DataFrame:
    return df.withColumn("masked", mask.mask_numbers(column))
