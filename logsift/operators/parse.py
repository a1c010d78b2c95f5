"""Raw log lines to records with fixed columns."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

HEADER = r"^(\d{4}/\d{2}/\d{2}-\d{2}:\d{2}:\d{2}\.\d{6})-(\d+)-(\d+)-([A-Za-z_0-9]+)-(.*)$"
FIELDS = ("stamp", "pid", "tid", "component", "body")


def to_epoch(stamp: Column, fmt: str = "yyyy/MM/dd-HH:mm:ss.SSSSSS", tz: str = "UTC") -> Column:
    """Microseconds since 1970 UTC of a human time stamp in that zone; null if it can't be read."""
    ntz = F.try_to_timestamp(stamp, F.lit(fmt)).cast("timestamp_ntz")  # the fields as written, whatever the session's zone
    us = F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), ntz)
    if tz == "UTC":
        return us
    utc = F.convert_timezone(F.lit(tz), F.lit("UTC"), ntz)
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), utc)


def split_bad(lines: DataFrame, column: str = "line") -> tuple[DataFrame, DataFrame]:
    """(lines with a readable header and stamp, quarantined lines)."""
    good = F.coalesce(F.col(column).rlike(HEADER) & to_epoch(F.regexp_extract(column, HEADER, 1)).isNotNull(), F.lit(False))
    return lines.where(good), lines.where(~good)


def header_columns(lines: DataFrame, column: str = "line") -> DataFrame:
    return lines.select("*", *[F.regexp_extract(column, HEADER, k + 1).alias(name) for k, name in enumerate(FIELDS)])


def assemble_records(lines: DataFrame, header: Sequence[str] = FIELDS[:4]) -> DataFrame:
    """One row per record: consecutive lines of a file (file, line_no) with the same header; fragments in order."""
    lines = header_columns(lines) if "body" not in lines.columns else lines
    run = F.col("line_no") - F.row_number().over(Window.partitionBy("file", *header).orderBy("line_no"))
    parts = lines.withColumn("_run", run).groupBy("file", *header, "_run").agg(F.sort_array(F.collect_list(F.struct("line_no", "body"))).alias("_parts"), F.min("line_no").alias("line_no"))
    return parts.select("file", "line_no", *header, F.transform("_parts", lambda x: x["body"]).alias("fragments"))


def dedupe_fragments(column: str | Column) -> Column:
    return F.array_distinct(column)


def to_columns(records: DataFrame) -> DataFrame:
    """ts_us, pid, tid, component, message, attrs (from the fragment of src= sev= id= pairs)."""
    pairs = F.filter("fragments", lambda f: f.rlike(r"^(NOT: )?\w+=\S+( \w+=\S+)*$"))
    text = F.filter("fragments", lambda f: ~f.rlike(r"^(NOT: )?\w+=\S+( \w+=\S+)*$"))
    attrs = F.str_to_map(F.regexp_replace(F.coalesce(F.get(pairs, 0), F.lit("")), "^NOT: ", ""), F.lit(" "), F.lit("="))
    return records.select(
        to_epoch(F.col("stamp")).alias("ts_us"), F.col("pid").cast("long").alias("pid"), F.col("tid").cast("long").alias("tid"), "component",
        F.array_join(F.array_distinct(text), " ").alias("message"), attrs.alias("attrs"),
    )
