"""The methods on streams. Each takes a streaming DataFrame with an event time column `at` (timestamp) and returns one."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.stateful_processor import StatefulProcessor, StatefulProcessorHandle

from ..operators import hsmm, slabs


def availability(calls: DataFrame, limit_ms: float = 250.0, delay: str = "10 minutes") -> DataFrame:
    """start, n, slow of each five minutes, once the watermark has passed them."""
    w = calls.withWatermark("at", delay).groupBy(F.window("at", "5 minutes"))
    got = w.agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("response_ms") > limit_ms).cast("long")).alias("slow"))
    return got.select(F.col("window.start").alias("start"), "n", "slow")


def error_counts(log: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """start, sym, n of windows of five minutes that begin every minute."""
    got = log.withWatermark("at", delay).groupBy(F.window("at", "5 minutes", "1 minute"), "sym").agg(F.count(F.lit(1)).alias("n"))
    return got.select(F.col("window.start").alias("start"), "sym", "n")


def tupling(log: DataFrame, eps_us: int, key: str, delay: str = "10 minutes") -> DataFrame:
    """key, start_us, n of each tuple of a key (the system a log is of). The session window joins at its gap, so the gap is a microsecond less than eps."""
    got = log.withWatermark("at", delay).groupBy(key, F.session_window("at", F.lit(f"{eps_us - 1} microseconds"))).agg(F.min("ts_us").alias("start_us"), F.count(F.lit(1)).alias("n"))
    return got.select(key, "start_us", "n")


def dedupe(log: DataFrame, keys: list[str], delay: str = "10 minutes") -> DataFrame:
    return log.withWatermark("at", delay).dropDuplicatesWithinWatermark(keys)


def stamped(log: DataFrame, ids: DataFrame, masked: str = "masked") -> DataFrame:
    """Error IDs of a static dictionary on a stream of messages."""
    return log.join(F.broadcast(ids.select(masked, "error_id")), masked, "left")


def matched(warnings: DataFrame, failures: DataFrame, key: str, lead_s: int, period_s: int, delay: str = "10 minutes") -> DataFrame:
    """warning_id, failure_id of warnings at `at` with a failure (failed_at) of the same key within (at + lead, at + lead + period]."""
    # keys are few, so time is part of the key: a failure has one bucket of a period's width, a warning those that its period touches
    bucket = lambda at, s=0: F.floor((F.unix_micros(at) + s * 1_000_000) / F.lit(period_s * 1_000_000))
    w = warnings.withWatermark("at", delay).withColumn("_bucket", F.explode(F.sequence(bucket("at", lead_s), bucket("at", lead_s + period_s))))
    f = failures.withWatermark("failed_at", delay).withColumn("_bucket", bucket("failed_at"))
    near = (w[key] == f[key]) & (w["_bucket"] == f["_bucket"]) & F.expr(f"failed_at > at + interval {lead_s} seconds and failed_at <= at + interval {lead_s + period_s} seconds")
    return w.join(f, near).select("warning_id", "failure_id")


class OnlinePredictor(StatefulProcessor):
    """Scores the data window at every error: state per key is the events younger than the window, and (timers) is dropped once the watermark has passed it.

    Rules and models come along as plain values: they are a few rows per group. Late events are put where they belong as long as the window holds them.
    """

    def __init__(self, models: dict, rules: dict, codes: dict, window_us: int, lead_us: int, length_us: int, timers: bool = False):
        self.models, self.rules, self.codes, self.timers = models, rules, codes, timers
        self.window_us, self.lead_us, self.length_us = window_us, lead_us, length_us
        self.count = -(-window_us // length_us)
        self.passing = {g: rules.get(g) for g in models}  # a group without rules keeps every symbol

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.events = handle.getListState("events", "ts_us long, event_id long, sym int")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        kept = [(int(r[0]), int(r[1]), int(r[2])) for r in self.events.get()]
        frames = [pdf[["ts_us", "event_id", "sym"]].astype("int64") for pdf in rows]
        new = pd.concat([*frames, pd.DataFrame([], columns=["ts_us", "event_id", "sym"], dtype="int64")]).sort_values(["ts_us", "event_id", "sym"], ignore_index=True)
        every = pd.concat([pd.DataFrame(kept, columns=["ts_us", "event_id", "sym"], dtype="int64"), new]).drop_duplicates().sort_values(["ts_us", "event_id", "sym"], ignore_index=True)
        ts, sym, now = (x.to_numpy(np.int64) for x in (every["ts_us"], every["sym"], new["ts_us"]))
        # a window ends with the event itself, so later ones of its moment are not in it
        place = pd.Series(np.arange(1, len(every) + 1), index=pd.MultiIndex.from_frame(every[["ts_us", "event_id"]]))
        end = place.groupby(level=[0, 1]).max().reindex(pd.MultiIndex.from_frame(new[["ts_us", "event_id"]])).to_numpy(np.int64)
        if len(every):
            last = int(ts[-1])
            self.events.put([tuple(e) for e in every[ts > last - self.window_us].itertuples(index=False, name=None)])
            if self.timers:
                for old in self.handle.listTimers():
                    self.handle.deleteTimer(old)
                self.handle.registerTimer((last + self.window_us) // 1000 + 1)
        yield pd.DataFrame({"key": [key[0]] * len(new), "event_id": new["event_id"], "ts_us": now, "score": self.scores(ts, sym, now, end)}, columns=["key", "event_id", "ts_us", "score"])

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        """The watermark has left the window of the key's last event behind: nothing of its state can matter again."""
        self.events.clear()
        yield pd.DataFrame([], columns=["key", "event_id", "ts_us", "score"])

    def scores(self, ts: np.ndarray, sym: np.ndarray, now: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Of the windows that end at `now`, with the first `end` of the events in order: the largest gain of a group, 0 where no filter leaves anything."""
        begin = np.searchsorted(ts, now - self.window_us, "right")
        return slabs.best(slabs.gains(ts, sym, slabs.coding(self.codes)(sym), now, begin, end, self.models, self.passing, self.length_us, self.count), "max")

    def close(self) -> None:
        pass


def predict(log: DataFrame, key: str, models: dict, rules: dict, codes: dict, window_us: int = 300_000_000, lead_us: int = 300_000_000, length_us: int = 50_000_000, delay: str | None = None) -> DataFrame:
    """key, event_id, ts_us, score at every error of a stream (or of a table). Needs the RocksDB state store on streams. delay: of the watermark on `at`, by which idle keys lose their state."""
    log = log.withWatermark("at", delay) if delay else log
    processor = OnlinePredictor(models, rules, codes, window_us, lead_us, length_us, timers=bool(delay))
    kind = f"key {log.schema[key].dataType.simpleString()}, event_id long, ts_us long, score double"
    return log.groupBy(key).transformWithStateInPandas(statefulProcessor=processor, outputStructType=kind, outputMode="append", timeMode="EventTime" if delay else "None")


def learnt(models: DataFrame, rules: DataFrame, codes: DataFrame) -> tuple[dict, dict, dict]:
    """What `predict` takes along, from tables of the batch methods: a few rows a group, and a row a symbol."""
    passing: dict = {}
    for r in rules.where("passes").select("group_id", "win", "sym").collect():
        passing.setdefault(r["group_id"], set()).add((r["win"], r["sym"]))
    of = {r["model_id"]: hsmm.from_row(r.asDict()) for r in models.collect()}
    for g in of:
        passing.setdefault(g, set())
    return of, passing, {r["sym"]: r["code"] for r in codes.collect()}
