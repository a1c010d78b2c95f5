"""Readers and writers around the methods."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import parse
from ..plans.scale import ordered_cumsum

SEPARATOR = "\u0001"


def read_rotated(spark: SparkSession, path: str) -> DataFrame:
    """file, line_no, line, ts_us of all files of a log ring; line numbers, from 0 and with empty lines, follow the order inside each file.

    Files are read in blocks, line by line, whatever their size. A line's number is its place in its block, which a task reads in order, after the lines of the blocks before it (a row a block).
    """
    at = F.monotonically_increasing_id()
    raw = spark.read.option("lineSep", "\n").text(path).select(F.col("_metadata.file_path").alias("_path"), F.col("_metadata.file_block_start").alias("_block"), at.alias("_at"), "value")
    blocks = raw.groupBy("_path", "_block").agg(F.min("_at").alias("_low"), F.count(F.lit(1)).alias("_n"))
    before = F.sum("_n").over(Window.partitionBy("_path").orderBy("_block").rowsBetween(Window.unboundedPreceding, -1))
    blocks = blocks.select("_path", "_block", "_low", F.coalesce(before, F.lit(0)).alias("_before"))
    lines = raw.join(F.broadcast(blocks), ["_path", "_block"]).withColumn("line", F.regexp_replace("value", "\r$", "")).where("line <> ''")
    number = (F.col("_before") + F.col("_at") - F.col("_low")).cast("long")
    return lines.select(F.element_at(F.split("_path", "/"), -1).alias("file"), number.alias("line_no"), "line", parse.to_epoch(F.regexp_extract("line", parse.HEADER, 1)).alias("ts_us"))


def chronological(lines: DataFrame) -> DataFrame:
    """One log in the order of time, as range partitions that are sorted within."""
    return lines.repartitionByRange("ts_us").sortWithinPartitions("ts_us", "file", "line_no")


def rendered(texts: DataFrame) -> DataFrame:
    """event_id, ts_us, component, lines: three raw lines per message, as a system would write it (a quoted copy, pairs, the message)."""
    at = F.timestamp_micros("ts_us")
    stamp = F.date_format(at, "yyyy/MM/dd-HH:mm:ss.SSSSSS")
    head = F.concat(stamp, F.lit("-"), F.lpad(F.pmod("event_id", F.lit(30000)).cast("string"), 5, "0"), F.lit("-00010-LIB_"), F.col("component").cast("string"), F.lit("-"))
    pairs = F.concat(F.lit("NOT: src="), F.upper("event_type"), F.lit(" sev=SEVERITY_MINOR id="), F.lower(F.hex("event_id")))
    return texts.select("event_id", "ts_us", "component", F.array(F.concat(head, F.col("msg")), F.concat(head, pairs), F.concat(head, F.col("msg"))).alias("lines"))


def write_rotated(texts: DataFrame, path: str, n_files: int = 4, span_us: int | None = 86_400_000_000, size_bytes: int | None = None) -> None:
    """Writes the lines of rendered messages to a ring of n files, in the order of time.

    The next file is begun after a time span (span_us), after a size (size_bytes, at a message's end), or at whichever comes first (both).
    """
    r = rendered(texts).withColumn("span", F.floor(F.col("ts_us") / span_us) if span_us else F.lit(0).cast("long"))
    if size_bytes:
        r = r.withColumn("bytes", F.aggregate("lines", F.lit(0).cast("long"), lambda n, x: n + F.octet_length(x) + 1))
        r = ordered_cumsum(r, "ts_us", "bytes", "upto", tie=("event_id",), by=("span",))
        r = r.withColumn("piece", F.floor((F.col("upto") - F.col("bytes")) / size_bytes))
        # a row a file
        files = r.select("span", "piece").distinct().withColumn("number", F.row_number().over(Window.orderBy("span", "piece")))
        r = r.join(F.broadcast(files), ["span", "piece"])
    else:
        r = r.withColumn("number", F.col("span"))
    rows = r.withColumn("ring", F.pmod("number", F.lit(n_files))).select("ring", "ts_us", "event_id", F.posexplode("lines").alias("k", "line"))
    rows.repartition(n_files, "ring").sortWithinPartitions("ring", "ts_us", "event_id", "k").select("line", "ring").write.partitionBy("ring").text(path)


def write_delimited(df: DataFrame, path: str, sep: str = SEPARATOR) -> None:
    """One record per line with a separator that does not occur in the data."""
    df.write.option("sep", sep).option("escape", "\\").csv(path)


def read_delimited(spark: SparkSession, path: str, schema: str, sep: str = SEPARATOR) -> DataFrame:
    return spark.read.schema(schema).option("sep", sep).option("escape", "\\").option("mode", "PERMISSIVE").csv(path)


def save_rules(rules: DataFrame, path: str) -> None:
    """Rules of the noise filter for online use: a few rows per group and window."""
    rules.coalesce(1).write.mode("overwrite").parquet(path)


def load_rules(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema("group_id long, win int, sym int, x double, passes boolean").parquet(path)
