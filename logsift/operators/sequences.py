"""Failure and non-failure sequences."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scale import interval_join, numbered

MINUTE = 60_000_000
LEAD, WINDOW_US, MARGIN = 5 * MINUTE, 5 * MINUTE, 20 * MINUTE
#: Failures and merged bans are few; beyond this number they are joined by their buckets without broadcast.
BROADCAST_LIMIT = 200_000


def failure_sequences(log: DataFrame, found: DataFrame, lead: int = LEAD, window: int = WINDOW_US, keep_empty: bool = False) -> DataFrame:
    """seq_id (the failure), t_us, event_id, ts_us, age_us, sym of events with lead < age <= lead + window. keep_empty: failures without events too."""
    spans = found.select(F.col("failure_id").alias("seq_id"), "t_us", (F.col("t_us") - lead - window).alias("_low"), (F.col("t_us") - lead).alias("_high"))
    got = interval_join(log.select("event_id", "ts_us", "sym"), "ts_us", spans, "_low", "_high", max(window, 1), "older")
    got = got.select("seq_id", "t_us", "event_id", "ts_us", (F.col("t_us") - F.col("ts_us")).alias("age_us"), "sym")
    if not keep_empty:
        return got
    return spans.select("seq_id", "t_us").join(got.drop("t_us"), "seq_id", "left")


def ban_intervals(found: DataFrame, margin: int = MARGIN) -> DataFrame:
    """low_us, high_us: merged closed intervals around failures."""
    f = found.select((F.col("t_us") - margin).alias("low"), (F.col("t_us") + margin).alias("high"))
    order = Window.orderBy("low", "high")
    reach = F.max("high").over(order.rowsBetween(Window.unboundedPreceding, -1))
    f = f.withColumn("_new", F.coalesce((F.col("low") > reach).cast("int"), F.lit(1)))
    f = f.withColumn("_run", F.sum("_new").over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow)))
    return f.groupBy("_run").agg(F.min("low").alias("low_us"), F.max("high").alias("high_us")).select("low_us", "high_us")


def sample_anchors(anchors: DataFrame, rate: float = 1.0, seed: int = 0) -> DataFrame:
    """A selection by a multiplicative hash of event_id, the same in every run."""
    return anchors if rate >= 1 else anchors.where(F.pmod((F.pmod("event_id", F.lit(1000)) + seed) * F.lit(2654435761), F.lit(1000)) < round(rate * 1000))


def nonfailure_anchors(log: DataFrame, found: DataFrame, window: int = WINDOW_US, margin: int = MARGIN, ban: str = "window", rate: float = 1.0, whole_from_us: int | None = None) -> DataFrame:
    """event_id, ts_us of events at which a prediction outside all bans ends. ban: window (all of it must be clear) or anchor (its end). From whole_from_us on all are taken, whatever the rate."""
    every = log.select("event_id", "ts_us")
    anchors = sample_anchors(every, rate)
    if whole_from_us is not None:
        anchors = sample_anchors(every.where(F.col("ts_us") < whole_from_us), rate).union(every.where(F.col("ts_us") >= whole_from_us))
    bans = ban_intervals(found, margin)
    # the window [t - window, t] misses [low, high] unless low <= t <= high + window
    bans = bans.select("low_us", (F.col("high_us") + (window if ban == "window" else 0)).alias("end_us"))
    return interval_join(anchors, "ts_us", bans, "low_us", "end_us", margin * 2 or MINUTE, "both", "left_anti")


def nonfailure_sequences(log: DataFrame, found: DataFrame, window: int = WINDOW_US, margin: int = MARGIN, ban: str = "window", rate: float = 1.0, whole_from_us: int | None = None) -> DataFrame:
    """seq_id (the anchor event), t_us, event_id, ts_us, age_us, sym with 0 <= age < window. Anchors are sampled (before whole_from_us, if given) before events are joined to them."""
    a = nonfailure_anchors(log, found, window, margin, ban, rate, whole_from_us)
    spans = a.select(F.col("event_id").alias("seq_id"), F.col("ts_us").alias("t_us"), (F.col("ts_us") - window).alias("_low"))
    got = interval_join(log.select("event_id", "ts_us", "sym"), "ts_us", spans, "_low", "t_us", window, "newer")
    return got.select("seq_id", "t_us", "event_id", "ts_us", (F.col("t_us") - F.col("ts_us")).alias("age_us"), "sym")


def pack(seqs: DataFrame, max_len: int | None = None) -> DataFrame:
    """seq_id, events: array of (ts_us, event_id, sym) in time order. max_len keeps the latest, against storms that make rows too large."""
    events = F.sort_array(F.collect_list(F.struct("ts_us", "event_id", "sym")))
    if max_len:
        rank = F.row_number().over(Window.partitionBy("seq_id").orderBy(F.desc("ts_us"), F.desc("event_id")))
        seqs = seqs.withColumn("_r", rank).where(F.col("_r") <= max_len)
    return seqs.where("event_id is not null").groupBy("seq_id").agg(events.alias("events"))


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("seq_id", F.posexplode("events").alias("pos", "e")).select("seq_id", "pos", "e.*")


def stats(seqs: DataFrame) -> DataFrame:
    """n_seq, mean_len, root_len (of non-empty sequences), mean_delay_us between consecutive events."""
    gap = F.col("ts_us") - F.lag("ts_us").over(Window.partitionBy("seq_id").orderBy("ts_us", "event_id"))
    per = seqs.where("event_id is not null").withColumn("_gap", gap).groupBy("seq_id").agg(F.count(F.lit(1)).alias("n"), F.sum("_gap").alias("g"), F.count("_gap").alias("k"))
    return per.agg(F.count(F.lit(1)).alias("n_seq"), F.avg("n").alias("mean_len"), F.sqrt(F.avg("n")).alias("root_len"), F.try_divide(F.sum("g"), F.sum("k")).alias("mean_delay_us"))


def codebook(seqs: DataFrame, symbol: str = "sym") -> DataFrame:
    """sym, code: symbols numbered from 0 in order."""
    return numbered(seqs.where(F.col(symbol).isNotNull()), symbol, "code").select(symbol, (F.col("code") - 1).cast("int").alias("code"))


def split(seqs: DataFrame, t_cut_us: int) -> tuple[DataFrame, DataFrame]:
    """(train, test) by the sequence's time."""
    return seqs.where(F.col("t_us") < t_cut_us), seqs.where(F.col("t_us") >= t_cut_us)
