"""Test inputs on the given tables: call log, error texts, error logs with bursts and with planted failure mechanisms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import failures as fl
from .plans.tables import events

TYPES = ["click", "error", "purchase", "signup", "view"]
SECOND, MINUTE = 1_000_000, 60_000_000


def k_of() -> Column:
    return F.get_json_object("props", "$.k").cast("int")


def type_index() -> Column:
    out = F.lit(4)
    for i in range(3, -1, -1):
        out = F.when(F.col("event_type") == TYPES[i], F.lit(i)).otherwise(out)
    return out


def call_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """request_id, ts_us, service, response_ms"""
    e = events(spark, sf_dir)
    return e.select(F.col("event_id").alias("request_id"), "ts_us", F.col("event_type").alias("service"), F.col("value").alias("response_ms"))


def failures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """failure_id, t_us, n, slow"""
    return fl.detect(call_log(spark, sf_dir))


def error_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, ts_us, component, event_type, msg: messages with record-specific numbers and two typos"""
    e = events(spark, sf_dir)
    msg = F.concat(
        "event_type", F.when(F.col("event_id") % 50 == 0, F.lit(" proces ")).otherwise(F.lit(" process ")), F.col("user_id").cast("string"), F.lit(": "),
        F.when(F.col("event_id") % 70 == 0, F.lit("cod ")).otherwise(F.lit("code ")), k_of().cast("string"), F.lit(" from 10.0."), (F.col("user_id") % 256).cast("string"), F.lit("."),
        k_of().cast("string"), F.lit(" after "), F.round(F.col("value") * 100).cast("bigint").cast("string"), F.lit(" us"),
    )
    return e.select("event_id", "ts_us", (F.col("user_id") % 20).alias("component"), "event_type", msg.alias("msg"))


def error_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, ts_us, sym: 25 symbols that carry no signal of failures"""
    return events(spark, sf_dir).select("event_id", "ts_us", (5 * type_index() + F.floor(k_of() / 20)).cast("int").alias("sym"))


def burst_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """fault_id, j, ts_us, event_type, user_id: each fault reported one to five times"""
    e = events(spark, sf_dir).withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), (k_of() % 5).cast("long"))))
    return e.select(F.col("event_id").alias("fault_id"), "j", (F.col("ts_us") + F.col("j") * (1000 + (F.col("user_id") % 7) * 500)).alias("ts_us"), "event_type", "user_id")


def planted_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, ts_us, sym: two failure mechanisms with three signature symbols each, which also occur as noise"""
    e = events(spark, sf_dir)
    id_ = F.col("event_id")
    noise = 100 + 10 * (F.floor(id_ / 97) % 2) + F.floor(id_ / 194) % 3
    base = e.select(id_, "ts_us", F.when(id_ % 97 == 0, noise).otherwise(5 * type_index() + F.floor(k_of() / 20)).cast("int").alias("sym"))
    f = failures(spark, sf_dir).withColumn("s", F.explode(F.array(F.lit(0), F.lit(1), F.lit(2))))
    f = f.where((F.col("failure_id") * 7 + F.col("s")) % 5 != 0)
    age = (300 + 100 * F.col("s") + 1 + (F.col("failure_id") * 37) % 48) * SECOND
    return base.union(f.select(-(F.col("failure_id") * 10 + F.col("s")), F.col("t_us") - age, (100 + 10 * (F.col("failure_id") % 2) + F.col("s")).cast("int")))


def hard_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, ts_us, sym: the two mechanisms of planted_log among noise, and times without failure that look like them in part.

    Before each failure, 100 + 10 m + s of mechanism m = failure_id % 2 in the windows s = 0, 2, 4 of the noise filter, each in three of four failures, and six noise symbols
    (120 to 125) anywhere in the data window. One base event in 64 is the anchor of a decoy, with the same noise and, by turns, one symbol of each mechanism in its right window (mixed), or
    all three of a mechanism in windows that are not theirs (misplaced).
    """
    e = events(spark, sf_dir)
    base = e.select("event_id", "ts_us", (5 * type_index() + F.floor(k_of() / 20)).cast("int").alias("sym"))
    draw = lambda key, salt, n: F.pmod(F.xxhash64(key, salt), F.lit(n)).cast("long")
    slots = F.explode(F.sequence(F.lit(0), F.lit(8))).alias("slot")  # 0 to 2: signature, 3 to 8: noise
    noise = (F.col("slot") >= 3, (120 + draw("key", F.col("slot") * 7, 6)).cast("int"), 1 + draw("key", F.col("slot") * 7 + 1, 298))
    within = 1 + draw("key", F.col("slot") * 7 + 2, 48)  # seconds inside a window

    f = failures(spark, sf_dir).select(F.col("failure_id").alias("key"), "t_us", slots)
    f = f.where((F.col("slot") >= 3) | (draw("key", F.col("slot") * 7 + 3, 4) > 0))
    f = f.select((-100 * F.col("key") - F.col("slot")).alias("event_id"), (F.col("t_us") - (300 + F.when(noise[0], noise[2]).otherwise(100 * F.col("slot") + within)) * SECOND).alias("ts_us"),
                 F.when(noise[0], noise[1]).otherwise(100 + 10 * (F.col("key") % 2) + F.col("slot")).cast("int").alias("sym"))

    d = e.where(F.col("event_id") % 64 == 5).select(F.col("event_id").alias("key"), "ts_us", slots)
    turn, m = F.floor(F.col("key") / 64) % 2, F.floor(F.col("key") / 128) % 2
    d = d.where((turn == 1) | (F.col("slot") != 1))  # mixed ones have two signature symbols
    sym = 100 + F.col("slot") + 10 * F.when(turn == 0, F.when(F.col("slot") == 0, m).otherwise(1 - m)).otherwise(m)
    window = F.when(turn == 0, F.col("slot") * 2).otherwise(F.pmod(F.col("slot") * 2 + 3 + 2 * m, F.lit(6)))
    d = d.select((-(2**40) - 100 * F.col("key") - F.col("slot")).alias("event_id"), (F.col("ts_us") - F.when(noise[0], noise[2]).otherwise(50 * window + within) * SECOND).alias("ts_us"),
                 F.when(noise[0], noise[1]).otherwise(sym).cast("int").alias("sym"))
    return base.union(f).union(d)


#: Words of the messages that stand for symbols: tens and units, any two some edits apart.
TENS = ["disk", "memory", "socket", "timer", "router", "ledger", "parser", "charge", "billing", "voucher", "gateway", "quota", "session"]
UNITS = ["refused", "overflow", "missing", "blocked", "corrupt", "expired", "stalled", "unknown", "rejected", "aborted"]


def hard_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """event_id, ts_us, component, event_type, msg: hard_log as messages with record-specific numbers, two typos, and one to three reports of each event, 2 ms apart."""
    log = hard_log(spark, sf_dir).withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.pmod(F.xxhash64("event_id"), F.lit(3)))))
    word = lambda words, at: F.element_at(F.array(*[F.lit(w) for w in words]), (at + 1).cast("int"))
    n = F.pmod("event_id", F.lit(9973))
    msg = F.concat(
        word(TENS, F.floor(F.col("sym") / 10)), F.lit(" "), word(UNITS, F.col("sym") % 10), F.when(n % 5 == 0, F.lit(" in proces ")).otherwise(F.lit(" in process ")), n.cast("string"),
        F.when(n % 7 == 0, F.lit(": cod ")).otherwise(F.lit(": code ")), (n % 100).cast("string"), F.lit(" after "), (n * 7 % 5000).cast("string"), F.lit(" us"),
    )
    return log.select("event_id", (F.col("ts_us") + 2000 * F.col("j")).alias("ts_us"), (n % 20).alias("component"), F.lit("error").alias("event_type"), msg.alias("msg"))


# The same inputs as SQL; each text is a list of common table expressions.
SQL_EVENTS = "ev as (select *, epoch_us(ts) as ts_us, cast(json_extract(props, '$.k') as int) as k from events)"
SQL_FAILURES = """iv as (
  select ts_us // 300000000 as w, count(*) as n, sum((value > 250)::int)::bigint as slow from ev group by 1),
rk as (select ts_us // 300000000 as w, ts_us, row_number() over (partition by ts_us // 300000000 order by ts_us, event_id) as r from ev where value > 250),
fl as (
  select row_number() over (order by rk.ts_us) as failure_id, rk.ts_us as t_us, iv.n, iv.slow
  from iv join rk on rk.w = iv.w and rk.r = floor(0.0001 * iv.n) + 1 where iv.slow * 1.0 / iv.n > 0.0001)"""
SQL_TYPE = "(case event_type when 'click' then 0 when 'error' then 1 when 'purchase' then 2 when 'signup' then 3 else 4 end)"
SQL_TEXT = """tx as (
  select event_id, ts_us, user_id % 20 as component, event_type,
    event_type || case when event_id % 50 = 0 then ' proces ' else ' process ' end || user_id || ': ' || case when event_id % 70 = 0 then 'cod ' else 'code ' end || k
    || ' from 10.0.' || (user_id % 256) || '.' || k || ' after ' || cast(round(value * 100) as bigint) || ' us' as msg from ev)"""
SQL_LOG = f"el as (select event_id, ts_us, (5 * {SQL_TYPE} + k // 20)::int as sym from ev)"
SQL_BURST = "bl as (select event_id as fault_id, j, ts_us + j * (1000 + (user_id % 7) * 500) as ts_us, event_type, user_id from (select *, unnest(range(0, 1 + k % 5)) as j from ev))"
SQL_PLANTED = f"""pl as (
  select event_id, ts_us, (case when event_id % 97 = 0 then 100 + 10 * ((event_id // 97) % 2) + ((event_id // 194) % 3) else 5 * {SQL_TYPE} + k // 20 end)::int as sym from ev
  union all
  select -(failure_id * 10 + s), t_us - (300 + 100 * s + 1 + (failure_id * 37) % 48) * 1000000, (100 + 10 * (failure_id % 2) + s)::int
  from fl, (select unnest(range(0, 3)) as s) where (failure_id * 7 + s) % 5 <> 0)"""
