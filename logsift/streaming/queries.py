"""Streams as queries: the given tables are replayed from files, to the end, and what the sink holds is returned."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import fixtures as fx
from ..operators import baselines
from ..plans.scratch import new_path, stored
from ..registry import query
from . import streams

BASE = f"with {fx.SQL_EVENTS}"
PLANTED = f"{BASE}, {fx.SQL_FAILURES}, {fx.SQL_PLANTED}"
#: A delay longer than the tables last: replayed files may come in any order, and no row is late.
WHOLE = "40 days"
PROVIDER = "spark.sql.streaming.stateStore.providerClass"
ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def replay(spark: SparkSession, df: DataFrame, files: int = 3) -> DataFrame:
    """df, written in order of time to a few files, as a stream that takes one file a batch."""
    path = new_path(spark, "replay")
    df.repartitionByRange(files, "at").sortWithinPartitions("at").write.parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drained(df: DataFrame, mode: str = "append", checkpoint: str | None = None, out: str | None = None) -> DataFrame:
    """Runs the stream to the end of its input. append: a file sink; complete, update: each batch replaces, or adds to, a table through foreachBatch."""
    spark = df.sparkSession
    out = out or new_path(spark, "sink")
    w = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint or new_path(spark, "checkpoint")).trigger(availableNow=True)
    before = spark.conf.get(PROVIDER, None)
    spark.conf.set(PROVIDER, ROCKS)
    try:
        if mode == "append":
            q = w.format("parquet").option("path", out).start()
        else:
            how = "overwrite" if mode == "complete" else "append"
            q = w.foreachBatch(lambda batch, _: batch.write.mode(how).parquet(out)).start()
        q.awaitTermination()
    finally:
        spark.conf.set(PROVIDER, before) if before else spark.conf.unset(PROVIDER)
    return spark.read.schema(df.schema).parquet(out)


def calls(spark, d):
    return replay(spark, fx.call_log(spark, d).withColumn("at", F.timestamp_micros("ts_us")))


def log(spark, d):
    return replay(spark, fx.planted_log(spark, d).withColumn("at", F.timestamp_micros("ts_us")))


@query("st_tumbling", f"{BASE} select (ts_us // 300000000) * 300000000 as start_us, count(*) as n, sum((value > 250)::int)::bigint as slow from ev group by 1")
def st_tumbling(spark, d):
    return drained(streams.availability(calls(spark, d)), "complete").select(F.unix_micros("start").alias("start_us"), "n", "slow")


@query("st_sliding", f"{PLANTED} select (ts_us // 60000000 - k) * 60000000 as start_us, sym, count(*) as n from pl, (select unnest(range(0, 5)) as k) group by all")
def st_sliding(spark, d):
    return drained(streams.error_counts(log(spark, d)), "complete").select(F.unix_micros("start").alias("start_us"), "sym", "n")


@query("st_session", f"""{PLANTED}, g as (select sym % 2 as part, ts_us, ts_us - lag(ts_us) over (partition by sym % 2 order by ts_us) as gap from pl),
t as (select *, sum((gap is null or gap >= 60000000)::int) over (partition by part order by ts_us rows unbounded preceding) as id from g) select part, min(ts_us) as start_us, count(*) as n from t group by part, id""")
def st_session(spark, d):
    s = log(spark, d).withColumn("part", F.col("sym") % 2)
    return drained(streams.tupling(s, 60_000_000, "part", WHOLE), "complete")


@query("st_dedupe", f"{PLANTED} select event_id from pl")
def st_dedupe(spark, d):
    s = log(spark, d)
    return drained(streams.dedupe(s.union(s), ["event_id", "at"], WHOLE).select("event_id"))


@query("st_static_join", f"{PLANTED} select event_id, sym * 10 as error_id from pl where sym < 100")
def st_static_join(spark, d):
    ids = spark.createDataFrame([(k, k * 10) for k in range(100)], "sym int, error_id int")
    return drained(streams.stamped(log(spark, d), ids, "sym").where("error_id is not null").select("event_id", "error_id"))


@query("st_interval_join", f"{PLANTED} select event_id as warning_id, failure_id from pl join fl on t_us > ts_us + 300000000 and t_us <= ts_us + 600000000 where sym >= 100")
def st_interval_join(spark, d):
    w = fx.planted_log(spark, d).where("sym >= 100").select(F.col("event_id").alias("warning_id"), F.lit("a").alias("host"), F.timestamp_micros("ts_us").alias("at"))
    f = fx.failures(spark, d).select("failure_id", F.lit("a").alias("host"), F.timestamp_micros("t_us").alias("at"))
    return drained(streams.matched(replay(spark, w), replay(spark, f).withColumnRenamed("at", "failed_at"), "host", 300, 300, WHOLE))


CUT_US = 1_705_795_200_000_000  # 2024-01-21


@query("st_state")
def st_state(spark, d):
    """Scores at every error from CUT_US on, by the rules and models that the batch methods learn from before; a state a host."""
    log = stored(fx.hard_log(spark, d), "log")
    data = baselines.Prepared(log, stored(fx.failures(spark, d), "failures"), CUT_US, n_states=3, iters=5, rate=0.2)
    rules, models = baselines.rules_and_models(data, data.groups(), c=3.0, group_states=3, iters=5)
    stream = replay(spark, log.where(F.col("ts_us") >= CUT_US).withColumns({"at": F.timestamp_micros("ts_us"), "k": F.lit(1)}))
    return drained(streams.predict(stream, "k", *streams.learnt(models, rules, data.codes), delay=WHOLE))


@query("st_late", f"""{PLANTED}, ot as (select ts_us, row_number() over (order by ts_us desc, event_id desc) as r from pl where event_id % 100 <> 7), seen as (select ts_us // 1000 * 1000 - 600000000 as mark from ot where r = 2),
lt as (select (ts_us // 300000000 + 1) * 300000000 <= mark as late from pl, seen where event_id % 100 = 7)
select (select count(*) from ot) + count(*) filter (not late) as taken, count(*) filter (late) as dropped from lt""")
def st_late(spark, d):
    """taken, dropped: one event in a hundred comes in the last file, far behind the others; a watermark of ten minutes drops those whose window it has closed.

    Rows are late by the watermark that the batch before worked with, so the newest event in time has a file, and a batch, of its own in between.
    """
    rows = stored(fx.planted_log(spark, d).withColumns({"at": F.timestamp_micros("ts_us"), "response_ms": F.lit(0.0)}), "rows")
    newest = [r["event_id"] for r in rows.where("event_id % 100 <> 7").orderBy(F.desc("ts_us"), F.desc("event_id")).limit(1).collect()]
    is_newest, path = F.col("event_id").isin(newest), new_path(spark, "late")
    for part in (rows.where("event_id % 100 <> 7").where(~is_newest), rows.where(is_newest), rows.where("event_id % 100 = 7")):
        part.coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)  # files are taken in the order of their times
    s = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)
    taken = drained(streams.availability(s, delay="10 minutes"), "update").groupBy("start").agg(F.max("n").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("taken"))
    return taken.crossJoin(rows.agg(F.count(F.lit(1)).alias("n"))).select("taken", (F.col("n") - F.col("taken")).alias("dropped"))


@query("st_restart", f"{PLANTED} select event_id from pl")
def st_restart(spark, d):
    """The same checkpoint twice: the second run finds nothing new."""
    s, at, out = log(spark, d).select("event_id"), new_path(spark, "checkpoint"), new_path(spark, "sink")
    drained(s, checkpoint=at, out=out)
    return drained(s, checkpoint=at, out=out)


@query("st_modes", f"{PLANTED} select 'complete' as mode, count(distinct sym) as n from pl union all select 'update', count(distinct sym) from pl")
def st_modes(spark, d):
    n = log(spark, d).groupBy("sym").agg(F.count(F.lit(1)).alias("n"))
    one = lambda mode: drained(n, mode).agg(F.count_distinct("sym").alias("n")).select(F.lit(mode).alias("mode"), "n")
    return one("complete").union(one("update"))


@query("sink_stream", f"{PLANTED} select count(*) as n from pl")
def sink_stream(spark, d):
    return drained(log(spark, d)).agg(F.count(F.lit(1)).alias("n"))


@query("sink_noop", "select count(*) as n from events")
def sink_noop(spark, d):
    df = spark.read.parquet(f"{d}/events.parquet")
    df.write.format("noop").mode("overwrite").save()
    return df.agg(F.count(F.lit(1)).alias("n"))
