"""Operators around the methods: sources, projections, joins, aggregations, windows, sets, scalar functions, functions in Python.

Each is a query of its own over a given table and has an SQL twin, unless its result
depends on an approximation or on Spark's own hash functions.
"""

from __future__ import annotations


import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import fixtures as fx
from .functions import sqlfuncs
from .operators import editdist, hsmm, mask, noise, sequences
from .plans.scale import interval_join, ordered_cumsum
from .plans.scratch import new_path, stored
from .plans.tables import events, table
from .registry import query
from .sources import io
from .sources.rotated import RingSource

MINUTE = 60_000_000
BASE = f"with {fx.SQL_EVENTS}"
FAIL = f"{BASE}, {fx.SQL_FAILURES}"
TEXT = f"{BASE}, {fx.SQL_TEXT}"
PLANTED = f"{FAIL}, {fx.SQL_PLANTED}"
LOG = f"{BASE}, {fx.SQL_LOG}"

COLUMNS = {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name", "customer": "c_custkey c_name", "supplier": "s_suppkey s_name", "part": "p_partkey p_name", "orders": "o_orderkey o_custkey",
    "lineitem": "l_orderkey l_linenumber", "events": "event_id user_id", "documents": "doc_id source", "embeddings": "vec_id label", "pages": "page_id url", "benchmark": "item_id text", "labels": "doc_id toxic", "conversations": "conv_id turn",
}


def t(name: str):
    return lambda spark, d: table(spark, d, name)


# ---------------------------------------------------------------- sources and sinks


@query("scan_parquet", " union all ".join(f"select '{n}' as name, count(*) as n from {n}" for n in COLUMNS))
def scan_parquet(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for n in COLUMNS:
        one = table(spark, d, n).agg(F.count(F.lit(1)).alias("n")).select(F.lit(n).alias("name"), "n")
        out = one if out is None else out.union(one)
    return out


@query("scan_pruned", "select l_orderkey, l_quantity::double as l_quantity from lineitem where l_quantity >= 49")
def scan_pruned(spark, d):
    return table(spark, d, "lineitem").where("l_quantity >= 49").select("l_orderkey", F.col("l_quantity").cast("double").alias("l_quantity"))


@query("scan_partitioned", f"{BASE} select event_id, strftime(ts, '%Y-%m-%d') as day from ev where ts >= timestamp '2024-01-05' and ts < timestamp '2024-01-08'")
def scan_partitioned(spark, d):
    path = new_path(spark, "by_day")
    events(spark, d).select("event_id", F.date_format("ts", "yyyy-MM-dd").alias("day")).write.partitionBy("day").parquet(path)
    got = spark.read.schema("event_id long, day string").parquet(path)
    return got.where(F.col("day").isin("2024-01-05", "2024-01-06", "2024-01-07"))


@query("scan_text", f"{TEXT} select msg as line, count(*) as n from tx group by 1")
def scan_text(spark, d):
    path = new_path(spark, "text")
    fx.error_text(spark, d).select("msg").write.text(path)
    return spark.read.text(path).groupBy(F.col("value").alias("line")).agg(F.count(F.lit(1)).alias("n"))


@query("scan_delimited", f"{TEXT} select event_id, event_type, msg from tx")
def scan_delimited(spark, d):
    path = new_path(spark, "delimited")
    io.write_delimited(fx.error_text(spark, d).select("event_id", "event_type", "msg"), path)
    return io.read_delimited(spark, path, "event_id long, event_type string, msg string")


def _round_trip(kind: str):
    @query(f"scan_{kind}", "select event_id, user_id, event_type, value, props from events")
    def scan(spark, d):
        path = new_path(spark, kind)
        table(spark, d, "events").select("event_id", "user_id", "event_type", "value", "props").write.format(kind).save(path)
        return spark.read.schema("event_id long, user_id long, event_type string, value double, props string").format(kind).load(path)


for _kind in ("json", "orc"):
    _round_trip(_kind)


@query("source_rotated")
def source_rotated(spark, d):
    path = new_path(spark, "ring")
    io.write_rotated(fx.error_text(spark, d), path)
    spark.dataSource.register(RingSource)
    return spark.read.format("log_ring").option("path", path).load().groupBy("component").agg(F.count(F.lit(1)).alias("n_lines"))


@query("sink_parquet", f"{PLANTED} select failure_id % 2 as part, count(*) as n from fl group by 1")
def sink_parquet(spark, d):
    path = new_path(spark, "parts")
    fx.failures(spark, d).withColumn("part", F.col("failure_id") % 2).repartition("part").write.partitionBy("part").parquet(path)
    return spark.read.parquet(path).groupBy(F.col("part").cast("long").alias("part")).agg(F.count(F.lit(1)).alias("n"))


@query("sink_bucketed", "select event_type, count(*) as n from events group by 1")
def sink_bucketed(spark, d):
    name = "logsift_bucketed_" + new_path(spark, "x").rsplit("-", 1)[1][:12]
    table(spark, d, "events").select("event_id", "event_type").write.bucketBy(8, "event_type").sortBy("event_type").option("path", new_path(spark, "bucketed")).saveAsTable(name)
    return spark.table(name).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@query("sink_delimited", f"{TEXT} select count(*) as n, count(distinct msg) as k from tx")
def sink_delimited(spark, d):
    return scan_delimited(spark, d).agg(F.count(F.lit(1)).alias("n"), F.count_distinct("msg").alias("k"))


# ---------------------------------------------------------------- projections and predicates


@query("project_expr", f"{LOG} select event_id, sym from el")
def project_expr(spark, d):
    return fx.error_log(spark, d).select("event_id", "sym")


@query("project_struct", "select event_id, event_type || ':' || user_id as key, user_id + 1 as next_user from events")
def project_struct(spark, d):
    s = table(spark, d, "events").select("event_id", F.struct("event_type", F.struct("user_id", "value").alias("who")).alias("r"))
    s = s.withColumn("r", F.col("r").withField("who.next_user", F.col("r.who.user_id") + 1))
    return s.select("event_id", F.concat_ws(":", "r.event_type", F.col("r").getField("who").getField("user_id").cast("string")).alias("key"), "r.who.next_user")


@query("project_try", "select page_id, coalesce(try_cast(regexp_extract(url, '([0-9]+)', 1) as int), -1) as number, try_strptime(url, '%Y-%m-%d') is null as no_date from pages")
def project_try(spark, d):
    p = table(spark, d, "pages")
    return p.select("page_id", F.coalesce(F.regexp_extract("url", "([0-9]+)", 1).try_cast("int"), F.lit(-1)).alias("number"), F.try_to_timestamp("url", F.lit("yyyy-MM-dd")).isNull().alias("no_date"))


@query("filter_range", "select event_id from events where ts between timestamp '2024-01-10' and timestamp '2024-01-11'")
def filter_range(spark, d):
    return table(spark, d, "events").where(F.expr("ts between timestamp_ntz'2024-01-10' and timestamp_ntz'2024-01-11'")).select("event_id")


@query("filter_in", "select event_id from events where event_type in ('error', 'signup')")
def filter_in(spark, d):
    return table(spark, d, "events").where(F.col("event_type").isin("error", "signup")).select("event_id")


@query("filter_like", "select page_id from pages where url like '%/en/%'")
def filter_like(spark, d):
    return table(spark, d, "pages").where(F.col("url").like("%/en/%")).select("page_id")


@query("filter_rlike", r"select doc_id from documents where regexp_matches(text, '\b\d{1,3}(\.\d{1,3}){3}\b')")
def filter_rlike(spark, d):
    return table(spark, d, "documents").where(F.col("text").rlike(r"\b\d{1,3}(\.\d{1,3}){3}\b")).select("doc_id")


@query("filter_null", "select count(*) filter (k is null) as nulls, count(*) filter (k is not distinct from 5) as fives from (select try_cast(nullif(user_id % 7, 3) as bigint) as k from events)")
def filter_null(spark, d):
    e = table(spark, d, "events").select(F.nullif(F.col("user_id") % 7, F.lit(3)).alias("k"))
    return e.agg(F.count_if(F.col("k").isNull()).alias("nulls"), F.count_if(F.col("k").eqNullSafe(5)).alias("fives"))


@query("filter_quantifier", f"{PLANTED}, fs as (select failure_id as seq_id, sym from fl join pl on ts_us >= t_us - 600000000 and ts_us < t_us - 300000000) select seq_id, bool_or(sym >= 100) as any_planted, bool_and(sym >= 100) as all_planted from fs group by 1")
def filter_quantifier(spark, d):
    p = sequences.pack(sequences.failure_sequences(fx.planted_log(spark, d), fx.failures(spark, d)))
    return p.select("seq_id", F.exists("events", lambda e: e["sym"] >= 100).alias("any_planted"), F.forall("events", lambda e: e["sym"] >= 100).alias("all_planted"))


# ---------------------------------------------------------------- joins


@query("join_inner", "select o_orderkey, count(*) as n, round(sum(l_quantity), 2)::double as q from orders join lineitem on l_orderkey = o_orderkey group by 1")
def join_inner(spark, d):
    o, line = table(spark, d, "orders").select("o_orderkey"), table(spark, d, "lineitem").select("l_orderkey", "l_quantity")
    return o.join(line, o["o_orderkey"] == line["l_orderkey"]).groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("l_quantity").cast("double")), 2).alias("q"))


def _outer(how: str, sql: str):
    @query(f"join_{how}", f"select c_custkey, o_orderkey from customer {sql} join orders on o_custkey = c_custkey and o_orderkey % 3 = 0")
    def join(spark, d):
        c, o = table(spark, d, "customer").select("c_custkey"), table(spark, d, "orders").select("o_orderkey", "o_custkey")
        return c.join(o, (c["c_custkey"] == o["o_custkey"]) & (o["o_orderkey"] % 3 == 0), how).select("c_custkey", "o_orderkey")


for _how, _sql in (("left", "left"), ("right", "right"), ("full", "full outer")):
    _outer(_how, _sql)


@query("join_broadcast", f"{LOG} select sym, count(*) as n from el where sym in (select distinct sym from el where sym % 2 = 0) group by 1")
def join_broadcast(spark, d):
    log = fx.error_log(spark, d)
    codes = log.select("sym").distinct().where("sym % 2 = 0")
    return log.join(F.broadcast(codes), "sym").groupBy("sym").agg(F.count(F.lit(1)).alias("n"))


@query("join_shuffle_hash", "select n_name, count(*) as n from customer join nation on n_nationkey = c_nationkey group by 1")
def join_shuffle_hash(spark, d):
    c, n = table(spark, d, "customer"), table(spark, d, "nation")
    return c.join(n.hint("shuffle_hash"), c["c_nationkey"] == n["n_nationkey"]).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@query("join_semi", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_totalprice > 300000)")
def join_semi(spark, d):
    o = table(spark, d, "orders").where("o_totalprice > 300000").select("o_custkey")
    return table(spark, d, "customer").select("c_custkey").join(o, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("join_anti", "select distinct user_id from events where user_id not in (select user_id from events where event_type = 'error')")
def join_anti(spark, d):
    e = table(spark, d, "events")
    return e.select("user_id").distinct().join(e.where("event_type = 'error'").select("user_id"), "user_id", "left_anti")


@query("join_cross", "select r_name, n_name from region, nation")
def join_cross(spark, d):
    return table(spark, d, "nation").select("n_name").crossJoin(table(spark, d, "region").select("r_name"))


@query("join_theta", "with m as (select distinct p_name as s from part) select count(*) as n from m a join m b on a.s < b.s")
def join_theta(spark, d):
    m = table(spark, d, "part").select("p_name").distinct()
    return m.toDF("a").join(m.toDF("b"), F.col("a") < F.col("b")).agg(F.count(F.lit(1)).alias("n"))


@query("join_range", f"{PLANTED} select failure_id, event_id from fl join pl on ts_us > t_us - 600000000 and ts_us <= t_us")
def join_range(spark, d):
    spans = fx.failures(spark, d).select("failure_id", (F.col("t_us") - 10 * MINUTE).alias("low"), F.col("t_us").alias("high"))
    return interval_join(fx.planted_log(spark, d).select("event_id", "ts_us"), "ts_us", spans, "low", "high", 10 * MINUTE, "newer").select("failure_id", "event_id")


@query("join_interval_overlap", f"{FAIL}, w as (select event_id, ts_us - 300000000 as a, ts_us as b from ev) select distinct event_id from w join fl on a <= t_us + 60000000 and b >= t_us - 60000000")
def join_interval_overlap(spark, d):
    return touching(spark, d, events(spark, d))


def touching(spark, d, ev):
    # a window of five minutes touches a span exactly if its end lies within the span, made longer by five minutes
    ends = ev.select("event_id", "ts_us")
    spans = fx.failures(spark, d).select((F.col("t_us") - MINUTE).alias("low"), (F.col("t_us") + 6 * MINUTE).alias("high"))
    return interval_join(ends, "ts_us", spans, "low", "high", 10 * MINUTE, "both", "left_semi").select("event_id")


@query("join_asof", f"{FAIL} select event_id, failure_id from ev asof left join fl on ev.ts_us >= fl.t_us")
def join_asof(spark, d):
    e = events(spark, d).select("ts_us", "event_id", F.lit(None).cast("long").alias("failure_id"))
    f = fx.failures(spark, d).select(F.col("t_us").alias("ts_us"), F.lit(None).cast("long").alias("event_id"), "failure_id")
    # a failure's number never falls in time, so "the last one so far" is a running maximum: by days, then across days
    both = e.union(f).withColumn("day", F.floor(F.col("ts_us") / (1440 * MINUTE)))
    ends = both.groupBy("day").agg(F.max("failure_id").alias("m"))
    before = ends.select("day", F.max("m").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)).alias("before"))
    inside = F.max("failure_id").over(Window.partitionBy("day").orderBy("ts_us").rangeBetween(Window.unboundedPreceding, 0))
    return both.withColumn("in", inside).join(F.broadcast(before), "day").where("event_id is not null").select("event_id", F.coalesce("in", "before").alias("failure_id"))


@query("join_band", f"{BASE} select a.event_id as a, b.event_id as b from ev a join ev b on a.event_id < b.event_id and abs(a.ts_us - b.ts_us) < 5000000")
def join_band(spark, d):
    e = events(spark, d).select("event_id", "ts_us", F.floor(F.col("ts_us") / 5_000_000).alias("w"))
    x = e.select(F.col("event_id").alias("a"), F.col("ts_us").alias("ta"), "w")
    y = e.select(F.col("event_id").alias("b"), F.col("ts_us").alias("tb"), F.explode(F.array(F.col("w") - 1, F.col("w"), F.col("w") + 1)).alias("w"))
    return x.join(y, "w").where((F.col("a") < F.col("b")) & (F.abs(F.col("ta") - F.col("tb")) < 5_000_000)).select("a", "b")


@query("join_self", "with m as (select a.l_partkey % 50 as i, a.l_suppkey % 50 as j, sum(l_linenumber) as v from lineitem a group by all) select least(i, j) as i, greatest(i, j) as j, sum(v)::bigint as v from m group by 1, 2")
def join_self(spark, d):
    m = table(spark, d, "lineitem").groupBy((F.col("l_partkey") % 50).alias("i"), (F.col("l_suppkey") % 50).alias("j")).agg(F.sum("l_linenumber").alias("v"))
    return m.groupBy(F.least("i", "j").alias("i"), F.greatest("i", "j").alias("j")).agg(F.sum("v").alias("v"))


@query("join_lateral", "select n_nationkey, c_custkey from nation, lateral (select c_custkey from customer where c_nationkey = n_nationkey order by c_acctbal desc, c_custkey limit 1)")
def join_lateral(spark, d):
    n, c = table(spark, d, "nation").select("n_nationkey"), table(spark, d, "customer")
    top = c.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(1).select("c_custkey")
    return n.lateralJoin(top)


@query("join_skewed", "select event_type, count(*) as n, sum(w)::bigint as w from events join (select event_type, count(*) as w from events group by 1) using (event_type) group by 1")
def join_skewed(spark, d):
    """The hot side is salted, the other copied once per salt."""
    e = table(spark, d, "events").select("event_type", (F.col("event_id") % 8).alias("salt"))
    w = table(spark, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("w")).withColumn("salt", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(7).cast("long"))))
    part = e.join(w, ["event_type", "salt"]).groupBy("event_type", "salt").agg(F.count(F.lit(1)).alias("n"), F.sum("w").alias("w"))
    return part.groupBy("event_type").agg(F.sum("n").alias("n"), F.sum("w").alias("w"))


# ---------------------------------------------------------------- aggregations


@query("agg_basic", "select event_type, count(*) as n, round(sum(value), 3) as s, round(avg(value), 6) as m, min(value) as low, max(value) as high from events group by 1")
def agg_basic(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 3).alias("s"), F.round(F.avg("value"), 6).alias("m"), F.min("value").alias("low"), F.max("value").alias("high"))


@query("agg_conditional", "select event_type, count(*) filter (value > 250) as slow, sum((value > 100)::int)::bigint as late from events group by 1")
def agg_conditional(spark, d):
    table(spark, d, "events").createOrReplaceTempView("_logsift_events")
    return spark.sql("select event_type, count(*) filter (where value > 250) as slow, sum(cast(value > 100 as bigint)) as late from _logsift_events group by 1")


@query("agg_distinct", f"{TEXT} select count(distinct msg) as raw, count(distinct event_type) as types, count(distinct component) as components from tx")
def agg_distinct(spark, d):
    return fx.error_text(spark, d).agg(F.count_distinct("msg").alias("raw"), F.count_distinct("event_type").alias("types"), F.count_distinct("component").alias("components"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark, d):
    x = fx.error_text(spark, d)
    return x.agg(F.count_distinct("msg").alias("exact"), F.approx_count_distinct("msg", 0.02).alias("approx"), F.hll_sketch_estimate(F.hll_sketch_agg("msg")).alias("sketch"))


@query("agg_percentile", "select event_type, round(quantile_cont(value, 0.5), 6) as p50, round(quantile_cont(value, 0.99), 6) as p99 from events group by 1")
def agg_percentile(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("p50"), F.round(F.percentile("value", 0.99), 6).alias("p99"))


@query("agg_percentile_approx")
def agg_percentile_approx(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.percentile_approx("value", 0.99, 10000).alias("p99"), F.percentile("value", 0.99).alias("exact"))


@query("agg_stats", "select round(var_samp(value), 4) as v, round(stddev_pop(value), 4) as s, round(corr(value, user_id), 6) as c, round(skewness(value), 2) as k from events")
def agg_stats(spark, d):
    # Spark's skewness is of the population, the sample's is larger by sqrt(n (n - 1)) / (n - 2)
    n = F.count(F.lit(1))
    return table(spark, d, "events").agg(F.round(F.var_samp("value"), 4).alias("v"), F.round(F.stddev_pop("value"), 4).alias("s"), F.round(F.corr("value", "user_id"), 6).alias("c"), F.round(F.skewness("value") * F.sqrt(n * (n - 1)) / (n - 2), 2).alias("k"))


@query("agg_minmax_by", f"{TEXT} select component, arg_min(msg, event_id) as first_msg, arg_max(msg, event_id) as last_msg from tx group by 1")
def agg_minmax_by(spark, d):
    return fx.error_text(spark, d).groupBy("component").agg(F.min_by("msg", "event_id").alias("first_msg"), F.max_by("msg", "event_id").alias("last_msg"))


@query("agg_mode", f"{LOG}, c as (select sym, count(*) as n from el group by 1) select min(sym) as sym from c where n = (select max(n) from c)")
def agg_mode(spark, d):
    return fx.error_log(spark, d).agg(F.mode("sym", True).alias("sym"))


@query("agg_collect", f"{LOG} select event_id // 1000 as g, string_agg(sym::varchar, '-' order by event_id) as syms from el group by 1")
def agg_collect(spark, d):
    got = fx.error_log(spark, d).groupBy(F.floor(F.col("event_id") / 1000).alias("g")).agg(F.array_sort(F.collect_list(F.struct("event_id", "sym"))).alias("x"))
    return got.select("g", F.array_join(F.transform("x", lambda e: e["sym"].cast("string")), "-").alias("syms"))


@query("agg_listagg", "select event_type, string_agg(distinct (user_id % 5)::varchar, ',' order by (user_id % 5)::varchar) as users from events group by 1")
def agg_listagg(spark, d):
    table(spark, d, "events").select("event_type", (F.col("user_id") % 5).cast("string").alias("u")).createOrReplaceTempView("_logsift_users")
    return spark.sql("select event_type, listagg(distinct u, ',') within group (order by u) as users from _logsift_users group by 1")


@query("agg_bool", "select user_id, bool_and(value <= 250) as calm, bool_or(event_type = 'error') as errors from events group by 1")
def agg_bool(spark, d):
    return table(spark, d, "events").groupBy("user_id").agg(F.bool_and(F.col("value") <= 250).alias("calm"), F.bool_or(F.col("event_type") == "error").alias("errors"))


@query("agg_having", f"{LOG} select sym, count(*) as n from el group by 1 having count(*) >= 400")
def agg_having(spark, d):
    return fx.error_log(spark, d).groupBy("sym").agg(F.count(F.lit(1)).alias("n")).where("n >= 400")


_BY_DAY = f"{BASE}, x as (select event_type, ts_us // 604800000000 as week from ev)"


def by_week(spark, d):
    return events(spark, d).select("event_type", F.floor(F.col("ts_us") / 604_800_000_000).alias("week"))


@query("agg_rollup", f"{_BY_DAY} select event_type, week, count(*) as n from x group by rollup (event_type, week)")
def agg_rollup(spark, d):
    return by_week(spark, d).rollup("event_type", "week").agg(F.count(F.lit(1)).alias("n"))


@query("agg_cube", f"{_BY_DAY} select event_type, week, count(*) as n, grouping_id(event_type, week) as g from x group by cube (event_type, week)")
def agg_cube(spark, d):
    return by_week(spark, d).cube("event_type", "week").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("g"))


@query("agg_grouping_sets", f"{_BY_DAY} select event_type, week, count(*) as n from x group by grouping sets ((event_type), (week))")
def agg_grouping_sets(spark, d):
    return by_week(spark, d).groupingSets([["event_type"], ["week"]], "event_type", "week").agg(F.count(F.lit(1)).alias("n"))


@query("agg_pivot", f"{_BY_DAY} select week, count(*) filter (event_type = 'click') as click, count(*) filter (event_type = 'error') as error from x group by 1")
def agg_pivot(spark, d):
    got = by_week(spark, d).groupBy("week").pivot("event_type", ["click", "error"]).agg(F.count(F.lit(1)))
    return got.select("week", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("error", F.lit(0)).alias("error"))


@query("agg_unpivot", f"{_BY_DAY}, p as (select week, count(*) filter (event_type = 'click') as click, count(*) filter (event_type = 'error') as error from x group by 1) select week, 'click' as kind, click as n from p union all select week, 'error', error from p")
def agg_unpivot(spark, d):
    return agg_pivot(spark, d).unpivot(["week"], ["click", "error"], "kind", "n")


@query("agg_histogram", "select least(11, greatest(0, floor(value / 50) + 1))::bigint as bin, count(*) as n from events group by 1")
def agg_histogram(spark, d):
    return table(spark, d, "events").groupBy(F.width_bucket("value", F.lit(0.0), F.lit(500.0), F.lit(10)).alias("bin")).agg(F.count(F.lit(1)).alias("n"))


@query("agg_sketch_cms")
def agg_sketch_cms(spark, d):
    return fx.error_log(spark, d).agg(F.length(F.count_min_sketch("sym", F.lit(0.01), F.lit(0.95), F.lit(1))).alias("n_bytes"))


@query("agg_two_phase", f"{LOG} select sym, count(*) as n from el group by 1")
def agg_two_phase(spark, d):
    part = fx.error_log(spark, d).groupBy("sym", (F.col("event_id") % 16).alias("salt")).agg(F.count(F.lit(1)).alias("n"))
    return part.groupBy("sym").agg(F.sum("n").alias("n"))


# ---------------------------------------------------------------- windows, sorting, sets

_PRICE = "partition by o_custkey order by o_totalprice desc, o_orderkey"


def _ranking(name: str, make, sql: str):
    @query(f"win_{name}", f"select o_orderkey, {sql} as r from orders")
    def win(spark, d):
        return table(spark, d, "orders").select("o_orderkey", make(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")).alias("r"))


for _name, _make, _sql in (
    ("row_number", lambda w: F.row_number().over(w), f"row_number() over ({_PRICE})"), ("rank", lambda w: F.rank().over(w), f"rank() over ({_PRICE})"),
    ("dense_rank", lambda w: F.dense_rank().over(w), f"dense_rank() over ({_PRICE})"), ("percent_rank", lambda w: F.round(F.percent_rank().over(w), 6), f"round(percent_rank() over ({_PRICE}), 6)"),
    ("ntile", lambda w: F.ntile(4).over(w), f"ntile(4) over ({_PRICE})"), ("cume_dist", lambda w: F.round(F.cume_dist().over(w), 6), f"round(cume_dist() over ({_PRICE}), 6)"),
):
    _ranking(_name, _make, _sql)


def user_window():
    return Window.partitionBy("user_id").orderBy("ts_us", "event_id")


_USER = "partition by user_id order by ts_us, event_id"


@query("win_lag_lead", f"{BASE} select event_id, ts_us - lag(ts_us) over w as before, lead(ts_us) over w - ts_us as after from ev window w as ({_USER})")
def win_lag_lead(spark, d):
    w = user_window()
    return events(spark, d).select("event_id", (F.col("ts_us") - F.lag("ts_us").over(w)).alias("before"), (F.lead("ts_us").over(w) - F.col("ts_us")).alias("after"))


@query("win_first_last_nth", f"{BASE} select event_id, first_value(event_type) over w as a, last_value(event_type) over w as b, nth_value(event_type, 2) over w as c from ev window w as ({_USER} rows between unbounded preceding and unbounded following)")
def win_first_last_nth(spark, d):
    w = user_window().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return events(spark, d).select("event_id", F.first_value("event_type").over(w).alias("a"), F.last_value("event_type").over(w).alias("b"), F.nth_value("event_type", 2).over(w).alias("c"))


@query("win_running", f"{BASE} select event_id, sum((value > 100)::int) over ({_USER} rows unbounded preceding)::bigint as slow from ev")
def win_running(spark, d):
    w = user_window().rowsBetween(Window.unboundedPreceding, 0)
    return events(spark, d).select("event_id", F.sum((F.col("value") > 100).cast("long")).over(w).alias("slow"))


@query("win_rows_frame", f"{BASE} select event_id, round(avg(value) over ({_USER} rows between 4 preceding and current row), 6) as m from ev")
def win_rows_frame(spark, d):
    return events(spark, d).select("event_id", F.round(F.avg("value").over(user_window().rowsBetween(-4, 0)), 6).alias("m"))


@query("win_range_frame", f"{BASE} select event_id, count(*) over (partition by user_id order by ts_us range between 300000000 preceding and current row) as n from ev")
def win_range_frame(spark, d):
    return events(spark, d).select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy("ts_us").rangeBetween(-5 * MINUTE, 0)).alias("n"))


@query("win_islands", f"{BASE}, g as (select *, coalesce((ts_us - lag(ts_us) over ({_USER}) >= 3600000000)::int, 1) as f from ev) select event_id, sum(f) over ({_USER} rows unbounded preceding)::bigint as island from g")
def win_islands(spark, d):
    w = user_window()
    e = events(spark, d).withColumn("f", F.coalesce((F.col("ts_us") - F.lag("ts_us").over(w) >= 60 * MINUTE).cast("long"), F.lit(1)))
    return e.select("event_id", F.sum("f").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("island"))


@query("win_global_two_phase", f"{BASE} select event_id, sum(user_id) over (order by ts_us, event_id rows unbounded preceding)::bigint as s from ev")
def win_global_two_phase(spark, d):
    return ordered_cumsum(events(spark, d), "ts_us", "user_id", "s", ("event_id",)).select("event_id", "s")


@query("win_ratio_total", f"{LOG} select sym, round(count(*) / sum(count(*)) over (), 6) as p from el group by sym")
def win_ratio_total(spark, d):
    return noise.prior(fx.error_log(spark, d)).select("sym", F.round("p0", 6).alias("p"))


@query("sort_global", f"{BASE} select event_id, ts_us from ev order by ts_us, event_id")
def sort_global(spark, d):
    return events(spark, d).select("event_id", "ts_us").orderBy("ts_us", "event_id")


@query("sort_nulls", "select user_id, nullif(user_id % 10, 4) as k from events order by k nulls last, user_id")
def sort_nulls(spark, d):
    return table(spark, d, "events").select("user_id", F.nullif(F.col("user_id") % 10, F.lit(4)).alias("k")).orderBy(F.col("k").asc_nulls_last(), "user_id")


@query("sort_within", "select event_id, user_id from events")
def sort_within(spark, d):
    return table(spark, d, "events").select("event_id", "user_id").repartitionByRange("user_id").sortWithinPartitions("user_id", "event_id")


@query("limit_topk", "select event_id, value from events order by value desc, event_id limit 10")
def limit_topk(spark, d):
    return table(spark, d, "events").select("event_id", "value").orderBy(F.desc("value"), "event_id").limit(10)


@query("limit_offset", "select event_id from events order by event_id limit 20 offset 40")
def limit_offset(spark, d):
    return table(spark, d, "events").select("event_id").orderBy("event_id").offset(40).limit(20)


@query("topk_group", "select event_type, event_id from (select *, row_number() over (partition by event_type order by value desc, event_id) as r from events) where r <= 3")
def topk_group(spark, d):
    r = F.row_number().over(Window.partitionBy("event_type").orderBy(F.desc("value"), "event_id"))
    return table(spark, d, "events").withColumn("r", r).where("r <= 3").select("event_type", "event_id")


@query("sample_hash", "select event_id from events where (event_id * 2654435761) % 1000 < 100")
def sample_hash(spark, d):
    return sequences.sample_anchors(table(spark, d, "events").select("event_id"), 0.1)


_A = "(select event_type as k, user_id % 20 as u from events where event_id % 2 = 0)"
_B = "(select event_type as k, user_id % 20 as u from events where event_id % 3 = 0)"


def _set(name: str, make, sql: str):
    @query(f"set_{name}", sql)
    def op(spark, d):
        e = table(spark, d, "events").select("event_id", F.col("event_type").alias("k"), (F.col("user_id") % 20).alias("u"))
        return make(e.where("event_id % 2 = 0").select("k", "u"), e.where("event_id % 3 = 0").select("k", "u"))


for _name, _make, _sql in (
    ("union", lambda a, b: a.union(b), f"select * from {_A} union all select * from {_B}"), ("union_by_name", lambda a, b: a.unionByName(b.select("u", "k")), f"select * from {_A} union all by name select u, k from {_B}"),
    ("intersect", lambda a, b: a.intersect(b), f"select * from {_A} intersect select * from {_B}"), ("intersect_all", lambda a, b: a.intersectAll(b), f"select * from {_A} intersect all select * from {_B}"),
    ("except", lambda a, b: a.subtract(b.where("u < 10")), f"select * from {_A} except select * from {_B} where u < 10"), ("except_all", lambda a, b: a.exceptAll(b), f"select * from {_A} except all select * from {_B}"),
    ("distinct", lambda a, b: a.distinct(), f"select distinct * from {_A}"),
):
    _set(_name, _make, _sql)


@query("dedupe", f"{TEXT} select distinct event_type, component from tx")
def dedupe(spark, d):
    return fx.error_text(spark, d).select("event_type", "component").dropDuplicates(["event_type", "component"])


# ---------------------------------------------------------------- scalar functions


@query("fn_string", f"""{TEXT} select event_id, lower(trim('  ' || msg || ' ')) as a, lpad(component::varchar, 4, '0') as b, substr(msg, 3, 5) as c, split_part(msg, ' ', 2) as d,
translate(msg, 'abc', 'xyz') as e, instr(msg, ':') as f, printf('%05d', event_id) as g, concat_ws('|', event_type, component) as h from tx""")
def fn_string(spark, d):
    return fx.error_text(spark, d).select(
        "event_id", F.lower(F.trim(F.concat(F.lit("  "), "msg", F.lit(" ")))).alias("a"), F.lpad(F.col("component").cast("string"), 4, "0").alias("b"), F.substring("msg", 3, 5).alias("c"),
        F.element_at(F.split("msg", " "), 2).alias("d"), F.translate("msg", "abc", "xyz").alias("e"), F.instr("msg", ":").alias("f"), F.format_string("%05d", "event_id").alias("g"), F.concat_ws("|", "event_type", F.col("component").cast("string")).alias("h"),
    )


@query("fn_regex", f"{TEXT} select event_id, regexp_replace(msg, '[0-9]+', '#', 'g') as a, regexp_extract(msg, 'code ([0-9]+)', 1) as b, array_to_string(regexp_extract_all(msg, '[0-9]+'), ',') as c, len(regexp_extract_all(msg, '[0-9]+')) as n from tx")
def fn_regex(spark, d):
    x = fx.error_text(spark, d)
    return x.select("event_id", F.regexp_replace("msg", "[0-9]+", "#").alias("a"), F.regexp_extract("msg", "code ([0-9]+)", 1).alias("b"), F.array_join(F.regexp_extract_all("msg", F.lit("([0-9]+)"), F.lit(1)), ",").alias("c"), F.regexp_count("msg", F.lit("[0-9]+")).alias("n"))


@query("fn_distance", "with m as (select distinct p_name as s from part) select s, levenshtein(s, 'blue bolt') as full_distance, case when levenshtein(s, 'blue bolt') <= 4 then levenshtein(s, 'blue bolt') else -1 end as bounded from m")
def fn_distance(spark, d):
    m = table(spark, d, "part").select(F.col("p_name").alias("s")).distinct()
    return m.select("s", F.levenshtein("s", F.lit("blue bolt")).alias("full_distance"), F.levenshtein("s", F.lit("blue bolt"), 4).alias("bounded"))


@query("fn_qgrams", "with m as (select distinct p_name as s from part), g as (select s, '##' || s || '##' as p from m) select s, count(distinct substr(p, k, 3)) as n from (select s, p, unnest(range(1, length(p) - 1)) as k from g) group by 1")
def fn_qgrams(spark, d):
    m = table(spark, d, "part").select(F.col("p_name").alias("s")).distinct()
    return m.select("s", F.size(editdist.q_grams("s")).cast("long").alias("n"))


@query("fn_hash", "select page_id, md5(url) as m, sha256(url) as s from pages where url is not null")
def fn_hash(spark, d):
    return table(spark, d, "pages").where("url is not null").select("page_id", F.md5("url").alias("m"), F.sha2("url", 256).alias("s"))


@query("fn_hash_spark")
def fn_hash_spark(spark, d):
    return table(spark, d, "pages").select("page_id", F.xxhash64("url").alias("x"), F.crc32("url").alias("c"))


@query("fn_date", f"{BASE} select event_id, strftime(date_trunc('hour', ts), '%Y-%m-%d %H') as h, extract(isodow from ts)::int as dow, date_diff('day', date '2024-01-01', ts::date) as days, strftime(ts + interval 90 minute, '%H:%M') as later, ts_us from ev")
def fn_date(spark, d):
    e = events(spark, d)
    return e.select(
        "event_id", F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH").alias("h"), (F.weekday("ts") + 1).alias("dow"), F.datediff(F.col("ts").cast("date"), F.lit("2024-01-01").cast("date")).cast("long").alias("days"),
        F.date_format(F.col("ts") + F.expr("interval 90 minutes"), "HH:mm").alias("later"), "ts_us",
    )


@query("fn_window_time", f"{BASE} select (ts_us // 300000000) * 300000000 as start_us, count(*) as n from ev group by 1")
def fn_window_time(spark, d):
    w = events(spark, d).withColumn("at", F.timestamp_micros("ts_us")).groupBy(F.window("at", "5 minutes")).agg(F.count(F.lit(1)).alias("n"))
    return w.select(F.unix_micros("window.start").alias("start_us"), "n")


@query("fn_math", "select event_id, round(sqrt(value), 6) as a, round(ln(value + 1), 6) as b, round(exp(-value / 100), 6) as c, floor(value)::bigint as d, ceil(value)::bigint as e, greatest(value, 50) as f, user_id % 7 as g, round(value / nullif(user_id % 3, 0), 6) as h from events where value >= 0")
def fn_math(spark, d):
    v = F.col("value")
    return table(spark, d, "events").where("value >= 0").select(
        "event_id", F.round(F.sqrt(v), 6).alias("a"), F.round(F.log(v + 1), 6).alias("b"), F.round(F.exp(-v / 100), 6).alias("c"), F.floor(v).alias("d"), F.ceil(v).alias("e"), F.greatest(v, F.lit(50.0)).alias("f"),
        F.pmod("user_id", F.lit(7)).alias("g"), F.round(F.try_divide(v, F.col("user_id") % 3), 6).alias("h"),
    )


@query("fn_logsumexp", "select user_id, round(ln(sum(exp(value / 100))), 5) as x from events group by 1")
def fn_logsumexp(spark, d):
    from .operators.predict import log_sum_exp

    return table(spark, d, "events").groupBy("user_id").agg(F.collect_list(F.col("value") / 100).alias("v")).select("user_id", F.round(log_sum_exp("v"), 5).alias("x"))


@query("fn_array", f"""{TEXT}, w as (select event_id, string_split(msg, ' ') as w from tx) select event_id, len(w)::int as n, array_to_string(list_transform(w, lambda x: upper(x)), ' ') as up, array_to_string(list_filter(w, lambda x: length(x) > 4), ' ') as long_words,
list_sum(list_transform(w, lambda x: length(x)))::bigint as letters, array_to_string(w[2:3], ' ') as part, coalesce(list_position(w, 'code'), 0)::bigint as at from w""")
def fn_array(spark, d):
    w = fx.error_text(spark, d).select("event_id", F.split("msg", " ").alias("w"))
    return w.select(
        "event_id", F.size("w").alias("n"), F.array_join(F.transform("w", lambda x: F.upper(x)), " ").alias("up"), F.array_join(F.filter("w", lambda x: F.length(x) > 4), " ").alias("long_words"),
        F.aggregate("w", F.lit(0).cast("long"), lambda a, x: a + F.length(x)).alias("letters"), F.array_join(F.slice("w", 2, 2), " ").alias("part"), F.array_position("w", "code").alias("at"),
    )


@query("fn_map", f"{TEXT} select event_id, upper(event_type) as src, 3 as n, lower(to_hex(event_id)) as id from tx")
def fn_map(spark, d):
    x = fx.error_text(spark, d).select("event_id", F.concat(F.lit("src="), "event_type", F.lit(" sev=minor id="), F.lower(F.hex("event_id"))).alias("s"))
    m = F.str_to_map("s", F.lit(" "), F.lit("="))
    up = F.transform_values(F.map_filter(m, lambda k, v: k == "src"), lambda k, v: F.upper(v))
    return x.select("event_id", F.element_at(up, "src").alias("src"), F.size(F.map_keys(m)).alias("n"), F.element_at(m, "id").alias("id"))


@query("fn_json", f"{BASE} select event_id, k, k as k2, k + 1 as k3 from ev")
def fn_json(spark, d):
    p = table(spark, d, "events")
    typed = F.from_json("props", "k int")
    return p.select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k"), typed["k"].alias("k2"), (F.variant_get(F.parse_json("props"), "$.k", "int") + 1).alias("k3"))


@query("fn_vector", "select a.vec_id, round(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda x: x[1]::double * x[2]::double)), 4) as dot from embeddings a, (select embedding from embeddings order by vec_id limit 1) b")
def fn_vector(spark, d):
    e = table(spark, d, "embeddings")
    one = e.orderBy("vec_id").limit(1).select(F.col("embedding").alias("b"))
    dot = F.aggregate(F.zip_with("embedding", "b", lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda a, x: a + x)
    return e.crossJoin(F.broadcast(one)).select("vec_id", F.round(dot, 4).alias("dot"))


# ---------------------------------------------------------------- subqueries


def _sql(name: str, text: str, tables: tuple, spark_text: str | None = None):
    @query(name, text)
    def sub(spark, d):
        body = spark_text or text
        for n in tables:
            table(spark, d, n).createOrReplaceTempView(f"_logsift_{n}")
            body = body.replace(f"<{n}>", f"_logsift_{n}")
        return spark.sql(body)


def _both(name: str, text: str, *tables: str):
    plain = text
    for n in tables:
        plain = plain.replace(f"<{n}>", n)
    _sql(name, plain, tables, text)


_both("sub_scalar", "select o_orderkey from <orders> where o_totalprice > (select avg(o_totalprice) from <orders>)", "orders")
_both("sub_exists", "select c_custkey from <customer> c where exists (select 1 from <orders> o where o.o_custkey = c.c_custkey)", "customer", "orders")
_both("sub_in", "select n_name from <nation> where n_nationkey in (select c_nationkey from <customer> where c_acctbal > 9000)", "nation", "customer")
_both("sub_correlated", "select o_orderkey from <orders> o where o_totalprice = (select max(o_totalprice) from <orders> p where p.o_custkey = o.o_custkey)", "orders")
_both("cte", "with big as (select o_custkey, count(*) as n from <orders> group by o_custkey) select n, count(*) as customers from big group by n", "orders")
_both("cte_recursive", """with recursive q as (select cast(l_quantity as int) as n, count(*) as n_lines from <lineitem> where l_quantity between 1 and 12 and l_quantity = floor(l_quantity) group by 1),
r(n, f, n_lines) as (select n, cast(n as bigint), cast(n_lines as bigint) from q where n = 1 union all select q.n, r.f * q.n, r.n_lines + q.n_lines from r join q on q.n = r.n + 1)
select n, f, n_lines from r""", "lineitem")


# ---------------------------------------------------------------- functions in Python and SQL


@query("sql_functions", f"{TEXT} select event_id, regexp_replace(regexp_replace(msg, '[0-9]{{1,3}}([.][0-9]{{1,3}}){{3}}', 'xx', 'g'), '[0-9]+', 'xx', 'g') as masked, round((component - 100 * 0.05) / sqrt(100 * 0.05), 6) as x, levenshtein(event_type, 'error') <= 3 as near from tx")
def sql_functions(spark, d):
    sqlfuncs.register(spark)
    fx.error_text(spark, d).createOrReplaceTempView("_logsift_text")
    return spark.sql("select event_id, mask_message(msg) as masked, round(chi_stat(component, 100, 0.05), 6) as x, edit_within(event_type, 'error', 3) as near from _logsift_text")


@query("sql_views", f"{FAIL}, {fx.SQL_BURST} select (select count(*) from ev) as calls, (select count(*) from fl) as failed, (select count(*) from bl) as reports")
def sql_views(spark, d):
    sqlfuncs.register_views(spark, d)
    return spark.sql("select (select count(*) from call_log) as calls, (select count(*) from failures) as failed, (select count(*) from burst_log) as reports")


@query("udtf_segments", "with m as (select distinct p_name as s from part), c as (select s, length(s) as n, unnest(range(0, 3)) as i from m) select s, i::int as seg_no, substr(s, (i * (n // 3) + greatest(0, i - (3 - n % 3)))::int + 1, (n // 3 + (i >= 3 - n % 3)::int)::int) as seg from c")
def udtf_segments(spark, d):
    spark.udtf.register("logsift_segments", sqlfuncs.Segments)
    table(spark, d, "part").select(F.col("p_name").alias("s")).distinct().createOrReplaceTempView("_logsift_names")
    return spark.sql("select s, seg_no, seg from _logsift_names, lateral logsift_segments(s, 2)")


@query("udf_scalar_arrow")
def udf_scalar_arrow(spark, d):
    from .workloads import coded_planted, fixed_model

    model = fixed_model()

    def ll(e: pd.Series) -> pd.Series:
        return pd.Series([hsmm.log_likelihood(model, *hsmm.arrays_of(x)) for x in e])

    ll.__annotations__ = {"e": pd.Series, "return": pd.Series}
    score = F.pandas_udf(ll, "double")
    return coded_planted(spark, d).select("seq_id", F.round(score("events"), 5).alias("loglik"))


@query("udf_map_arrow")
def udf_map_arrow(spark, d):
    from .workloads import hsmm_train_each

    return hsmm_train_each(spark, d)


@query("udf_grouped")
def udf_grouped(spark, d):
    from .workloads import banner

    return banner(spark, d)


@query("udf_cogroup")
def udf_cogroup(spark, d):
    """Each group's sequences with its rules, in one call: events that pass, by group."""
    from .workloads import stat_of, windowed

    rules = noise.rules(stat_of(spark, d), 3.0)

    def both(seqs: pd.DataFrame, r: pd.DataFrame) -> pd.DataFrame:
        ok = set(zip(r.loc[r["passes"], "win"], r.loc[r["passes"], "sym"]))
        kept = sum((w, s) in ok for w, s in zip(seqs["win"], seqs["sym"]))
        return pd.DataFrame({"group_id": [int(seqs["group_id"].iloc[0])] if len(seqs) else [], "n": [len(seqs)] if len(seqs) else [], "kept": [kept] if len(seqs) else []})

    return windowed(spark, d).groupBy("group_id").cogroup(rules.groupBy("group_id")).applyInPandas(both, "group_id long, n long, kept long")


@query("udaf_max_f", "with g as (select quality, toxic, count(*) as n from labels group by all), t as (select quality as theta, (select sum(n * toxic) from g h where h.quality >= g.quality) as tp, (select sum(n) from g h where h.quality >= g.quality) as w, (select sum(n * toxic) from g) as total from g group by quality), f as (select 2 * (tp / w) * (tp / total) / (tp / w + tp / total) as f from t where tp > 0) select round(max(f), 6) as f from f")
def udaf_max_f(spark, d):
    return table(spark, d, "labels").agg(sqlfuncs.max_f_udaf()(F.col("quality").cast("double"), F.col("toxic")).alias("f")).select(F.round("f", 6).alias("f"))


@query("persisted", f"{LOG} select 'all' as part, count(*) as n from el union all select 'even', count(*) from el where sym % 2 = 0")
def persisted(spark, d):
    """A table that two consumers read is written once to the shared folder."""
    log = stored(fx.error_log(spark, d), "log")
    n = F.count(F.lit(1)).alias("n")
    return log.agg(n).select(F.lit("all").alias("part"), "n").union(log.where("sym % 2 = 0").agg(n).select(F.lit("even"), "n"))


@query("masked_keep", f"{TEXT} select event_id, regexp_replace(msg, '(code [0-9]+)|[0-9]+', '\\1', 'g') as masked from tx")
def masked_keep(spark, d):
    """Numbers go, those after the word code stay."""
    rules = [mask.rule("number", r"\d+", "")]
    return fx.error_text(spark, d).select("event_id", mask.mask("msg", rules, keep=[r"code \d+"]).alias("masked"))
