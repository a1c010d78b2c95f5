"""Streams give what the batch forms give; replayed from files, with restarts and late rows."""

import time

import numpy as np
import pytest
from pyspark.sql import functions as F

from logsift import fixtures as fx
from logsift.operators import failures, hsmm, tuples
from logsift.streaming import streams


@pytest.fixture(scope="module")
def files(spark, small, tmp_path_factory):
    path = f"file://{tmp_path_factory.mktemp('log')}/planted"
    log = fx.planted_log(spark, small).withColumn("at", F.timestamp_micros("ts_us"))
    log.orderBy("ts_us").coalesce(1).write.option("maxRecordsPerFile", 200).parquet(path)
    return path


def source(spark, path):
    return spark.readStream.schema(spark.read.parquet(path).schema).option("maxFilesPerTrigger", 1).parquet(path)


def run(df, tmp_path, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", f"{tmp_path}/{name}").trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_tupling_equals_batch(spark, files, tmp_path):
    by = (F.col("sym") % 2).alias("part")
    got = run(streams.tupling(source(spark, files).select("*", by), 60_000_000, "part", "30 days"), tmp_path, "tuples_complete", "complete")
    want = tuples.session_tupling(spark.read.parquet(files).select("*", by), 60_000_000, by=("part",)).select("part", "start_us", "n")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_availability_appends_closed_windows(spark, small, tmp_path):
    path = f"file://{tmp_path}/calls"
    calls = fx.call_log(spark, small).withColumn("at", F.timestamp_micros("ts_us"))
    calls.orderBy("ts_us").coalesce(1).write.option("maxRecordsPerFile", 300).parquet(path)
    got = {r["start"]: (r["n"], r["slow"]) for r in run(streams.availability(source(spark, path)), tmp_path, "avail").collect()}
    want = {r["win"] * 300: (r["n"], r["slow"]) for r in failures.availability(calls).collect()}
    assert got and all(want[int(k.timestamp())] == v for k, v in got.items()) and len(got) >= len(want) - 5


def test_counts_dedupe_stamps(spark, files, tmp_path):
    s = source(spark, files)
    assert run(streams.dedupe(s.union(s), ["event_id", "at"], "40 days"), tmp_path, "once").count() == spark.read.parquet(files).count()
    ids = spark.createDataFrame([(k, k * 10) for k in range(25)], "sym int, error_id int")
    assert run(streams.stamped(s, ids, "sym"), tmp_path, "stamped").where("error_id is not null").count() > 0
    assert run(streams.error_counts(s), tmp_path, "counted", "update").count() > 0


def test_restart_goes_on(spark, files, tmp_path):
    s = source(spark, files).select("event_id")
    q = lambda: s.writeStream.format("parquet").option("checkpointLocation", f"{tmp_path}/cp").option("path", f"{tmp_path}/out").trigger(availableNow=True).start().awaitTermination()
    q()
    q()
    assert spark.read.parquet(f"{tmp_path}/out").count() == spark.read.parquet(files).count()


def test_online_scores_equal_batch(spark, files, tmp_path):
    codes = {r["sym"]: k for k, r in enumerate(spark.read.parquet(files).select("sym").distinct().orderBy("sym").collect())}
    models = {g: hsmm.init(2, len(codes), f"m{g}") for g in (0, 1)}
    rules = {1: {(w, s) for w in range(6) for s in codes if s % 2 == 0}}
    keyed = lambda df: df.withColumn("k", F.lit(1))
    got = run(streams.predict(keyed(source(spark, files)), "k", models, rules, codes), tmp_path, "scores")
    want = streams.predict(keyed(spark.read.parquet(files)), "k", models, rules, codes)
    a, b = ({r["event_id"]: round(r["score"], 9) for r in x.collect()} for x in (got, want))
    assert a == b and len(a) == spark.read.parquet(files).count()


def in_files(spark, path, rows, schema, at):
    """One file for each list of rows, in that order; a batch of the stream takes one. Times count from 2024: a row at 1970-01-01 is behind the very first watermark, and so late."""
    for part in rows:
        df = spark.createDataFrame(part, schema)
        df.withColumns({"host": F.lit("a"), at: F.timestamp_seconds(F.col("s") + 1_704_067_200)}).drop("s").coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)  # files are taken in the order of their times
    return source(spark, path)


def test_warnings_meet_failures(spark, tmp_path):
    w = in_files(spark, f"{tmp_path}/w", [[(1, 0), (2, 5000)]], "warning_id int, s long", "at")
    f = in_files(spark, f"{tmp_path}/f", [[(7, 400), (8, 300), (9, 9999)]], "failure_id int, s long", "failed_at")
    got = run(streams.matched(w, f, "host", 300, 300), tmp_path, "matched")
    assert [tuple(r) for r in got.collect()] == [(1, 7)]


def test_a_late_warning_is_dropped(spark, tmp_path):
    # when warning 3 comes, ten minutes and more behind what both sides have seen, its failure is gone
    w = in_files(spark, f"{tmp_path}/w", [[(1, 0)], [(2, 5000)], [(4, 9000)], [(3, 10)]], "warning_id int, s long", "at")
    f = in_files(spark, f"{tmp_path}/f", [[(7, 400)], [(8, 5400)], [(9, 9400)], [(10, 9999)]], "failure_id int, s long", "failed_at")
    got = run(streams.matched(w, f, "host", 300, 300), tmp_path, "late_matched")
    assert sorted(map(tuple, got.collect())) == [(1, 7), (2, 8), (4, 9)]


def test_online_scores_are_of_each_window_so_far():
    """As from a loop over events: a window ends with its event, also among others of its moment; a group without rules keeps all."""
    from logsift.streaming.streams import OnlinePredictor

    rng = np.random.default_rng(4)
    models = {g: hsmm.init(2, 6, f"m{g}") for g in (0, 1, 2)}
    rules = {1: {(w, s) for w in range(6) for s in range(6) if (w + s) % 3}}
    p = OnlinePredictor(models, rules, {s: s for s in range(6)}, 300_000_000, 300_000_000, 50_000_000)
    ts = np.sort(rng.integers(0, 60, 200)) * 10_000_000
    sym = rng.integers(0, 7, 200)  # 6 is outside
    got = p.scores(ts, sym, ts, np.arange(1, 201))
    for k in range(200):
        inside = [j for j in range(k + 1) if ts[j] > ts[k] - 300_000_000]
        best = None
        for g in (1, 2):
            seq = [j for j in inside if g == 2 or ((ts[k] - ts[j]) // 50_000_000, sym[j]) in rules[1]]
            t, y = ts[seq] / 1e6, np.where(sym[seq] < 6, sym[seq], -1)
            if seq:
                gain = hsmm.log_likelihood(models[g], np.diff(t, prepend=t[:1]), y) - hsmm.log_likelihood(models[0], np.diff(t, prepend=t[:1]), y)
                best = gain if best is None or gain > best else best
        assert abs(got[k] - (best or 0.0)) < 1e-9, k
