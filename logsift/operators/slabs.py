"""Sequences of a log that end at many anchors, without a row for each anchor and event.

A slab is a bucket of time, some windows wide, with its anchors and the events of
itself and of the window before it. The window of an anchor is a slice of its slab's
events, so rows grow with the log and not with its square, and anchors whose slices
are equal are worked on once.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scale import bucket_of, spread
from . import hsmm, noise, predict

#: Events of all windows that are expanded at a time.
EXPANDED = 1 << 21
#: Windows in a slab's bucket.
WINDOWS = 12


def slabs(log: DataFrame, anchors: DataFrame, window: int) -> DataFrame:
    """bucket, events (ts_us, sym, n), anchors. anchors: seq_id, now_us, label, train (boolean); the window of each is (now_us - window, now_us]. Those without any event near are gone."""
    width = WINDOWS * window
    a = anchors.select(bucket_of("now_us", width).alias("bucket"), F.struct("now_us", "seq_id", "label", "train").alias("a"))
    a = a.groupBy("bucket").agg(F.collect_list("a").alias("anchors"))
    e = log.where("sym is not null").groupBy("ts_us", F.col("sym").cast("int").alias("sym")).agg(F.count(F.lit(1)).alias("n"))
    b, later = bucket_of("ts_us", width), F.floor((F.col("ts_us") + window) / F.lit(width)).cast("long")
    e = e.select(F.explode(F.array_distinct(F.array(b, later))).alias("bucket"), F.struct("ts_us", "sym", "n").alias("e"))
    e = e.groupBy("bucket").agg(F.collect_list("e").alias("events"))
    return spread(a.join(e, "bucket"), "bucket")


class Slab:
    """One row as arrays: ts and sym of each event in order of time; now, seq_id, label, train of each anchor."""

    def __init__(self, events, anchors, window: int):
        of = lambda x, k: pc.struct_field(x, k).to_numpy(zero_copy_only=False)
        ts, sym, n = (of(events, k) for k in ("ts_us", "sym", "n"))
        by = np.lexsort((sym, ts))
        self.ts, self.sym = (np.repeat(x[by].astype(np.int64), n[by]) for x in (ts, sym))
        self.now, self.seq_id, self.label = (of(anchors, k).astype(np.int64) for k in ("now_us", "seq_id", "label"))
        self.train, self.window = of(anchors, "train").astype(bool), window

    def slices(self, now: np.ndarray, ts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where the windows that end at `now` begin and end in ts."""
        return np.searchsorted(ts, now - self.window, "right"), np.searchsorted(ts, now, "right")

    def normal(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(begin, end, number) of the different windows of training anchors of label 0."""
        now, n = np.unique(self.now[self.train & (self.label == 0)], return_counts=True)
        lo, hi = self.slices(now, self.ts)
        some = hi > lo
        return lo[some], hi[some], n[some]


def each_slab(batches, window: int):
    for batch in batches:
        (ea, events), (aa, anchors) = hsmm.flat(batch["events"]), hsmm.flat(batch["anchors"])
        for k in range(len(batch)):
            yield Slab(events.slice(ea[k], ea[k + 1] - ea[k]), anchors.slice(aa[k], aa[k + 1] - aa[k]), window)


def normal_counts(made: DataFrame, window: int) -> DataFrame:
    """sym, n: events of each symbol in all training windows of label 0; with sym null: delay_us, steps, the sum and number of their delays (a window of one event has one of 0)."""

    def run(batches):
        count, delay, steps = {}, 0, 0
        for x in each_slab(batches, window):
            lo, hi, n = x.normal()
            if not len(lo):
                continue
            cover = np.cumsum(np.bincount(lo, n, len(x.ts) + 1) - np.bincount(hi, n, len(x.ts) + 1))[:-1]
            kinds, column = np.unique(x.sym, return_inverse=True)
            for s, c in zip(kinds, np.bincount(column, cover)):
                count[int(s)] = count.get(int(s), 0) + int(round(c))
            delay += int(((x.ts[hi - 1] - x.ts[lo]) * n).sum())
            steps += int((np.maximum(hi - lo - 1, 1) * n).sum())
        rows = [(s, c, 0, 0) for s, c in count.items() if c] + [(None, 0, delay, steps)]
        yield pa.RecordBatch.from_arrays([pa.array(x, k) for x, k in zip(zip(*rows), (pa.int32(), pa.int64(), pa.int64(), pa.int64()))], ["sym", "n", "delay_us", "steps"])

    got = made.select("events", "anchors").mapInArrow(run, "sym int, n long, delay_us long, steps long")
    return got.groupBy("sym").agg(*[F.sum(k).alias(k) for k in ("n", "delay_us", "steps")])


def coding(codes: dict):
    """sym to code, -1 outside, of arrays."""
    known = np.array(sorted(codes), np.int64)
    value = np.array([codes[k] for k in known.tolist()], np.int64)

    def of(sym: np.ndarray) -> np.ndarray:
        at = np.minimum(np.searchsorted(known, sym), len(known) - 1)
        return np.where(known[at] == sym, value[at], -1) if len(known) else np.full(len(sym), -1)

    return of


def sequence(ts: np.ndarray, code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    seconds = ts / 1e6
    return np.diff(seconds, prepend=seconds[:1]), code


class Normal:
    """The training windows of label 0, for hsmm.train_groups: what they add to the sums of its rounds, as the group NONFAILURE."""

    group = predict.NONFAILURE

    def __init__(self, made: DataFrame, window: int, codes: dict, delay_us: int, steps: int):
        self.made, self.window, self.codes, self.delay_us, self.steps = made, window, codes, delay_us, steps

    def sums(self, now, grid) -> DataFrame:
        """g, k, v. now: the models, broadcast."""
        window, codes, group = self.window, self.codes, self.group

        def run(batches):
            code, m, total = coding(codes), hsmm.models_by_group(now.value)[group], None
            for x in each_slab(batches, window):
                lo, hi, n = x.normal()
                c, ends = code(x.sym), np.cumsum(hi - lo)
                for part in np.split(np.arange(len(lo)), np.searchsorted(ends, np.arange(EXPANDED, ends[-1] if len(ends) else 0, EXPANDED))):
                    got = hsmm.sums_of(m, [sequence(x.ts[lo[k] : hi[k]], c[lo[k] : hi[k]]) for k in part], grid, n[part])
                    if got is not None:
                        total = got if total is None else total + got
            yield from hsmm.sum_rows({} if total is None else {group: total})

        return self.made.select("events", "anchors").mapInArrow(run, hsmm.SUMS)


def filtered(ts: np.ndarray, sym: np.ndarray, passing: set | None, now: np.ndarray, lo: np.ndarray, hi: np.ndarray, length: int, count: int):
    """Ragged (number of events of each window, index of each event into ts). passing: (win, sym) of events that are kept, or none for all."""
    if passing is None:
        some = np.arange(len(ts))
    else:
        some = np.flatnonzero(np.isin(sym, np.array(sorted({s for _, s in passing}), np.int64)))
        kinds, column = np.unique(sym[some], return_inverse=True)
        table = np.array([[(w, int(s)) in passing for s in kinds] for w in range(count)], bool).reshape(count, len(kinds))
    lo, hi = np.searchsorted(some, lo), np.searchsorted(some, hi)
    size = hi - lo
    row = np.repeat(np.arange(len(now)), size)
    at = np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size) + lo[row]
    if passing is not None:
        win = (now[row] - ts[some][at]) // length
        keep = (win < count) & table[np.minimum(win, count - 1), column[at]] if len(kinds) else np.zeros(len(at), bool)
        row, at = row[keep], at[keep]
    return np.bincount(row, minlength=len(now)), some[at]


def repeats(size: np.ndarray, at: np.ndarray) -> np.ndarray:
    """For each of ragged rows, the first of the run of equal rows that it is in."""
    same = np.concatenate([[False], size[1:] == size[:-1]])
    row = np.repeat(np.arange(len(size)), size)
    mine = np.flatnonzero(same[row])
    differs = np.bincount(row[mine], at[mine] != at[mine - size[row[mine]]], len(size)) > 0
    return np.maximum.accumulate(np.where(same & ~differs, 0, np.arange(len(size))))


def gains(ts: np.ndarray, sym: np.ndarray, code: np.ndarray, now: np.ndarray, lo: np.ndarray, hi: np.ndarray, models: dict, passing: dict | None, length: int, count: int) -> np.ndarray:
    """[anchor, group]: log-likelihood of each window, events lo to hi as of `now`, filtered for a group, under its model less that under the non-failure one; nan where nothing is left.

    passing: of each group, or none for all.
    """
    groups, normal = sorted(g for g in models if g != predict.NONFAILURE), models[predict.NONFAILURE]
    out = np.full((len(now), len(groups)), np.nan)
    ends = np.cumsum(hi - lo)
    for part in np.split(np.arange(len(now)), np.searchsorted(ends, np.arange(EXPANDED, ends[-1] if len(ends) else 0, EXPANDED))):
        if not len(part):
            continue
        # without a filter all groups see the same
        for which in [groups] if passing is None else [[g] for g in groups]:
            size, at = filtered(ts, sym, None if passing is None else passing.get(which[0], set()), now[part], lo[part], hi[part], length, count)
            first = repeats(size, at)
            mine = np.flatnonzero((first == np.arange(len(part))) & (size > 0))
            end = np.cumsum(size)
            ll = hsmm.log_likelihood_grid([models[g] for g in which] + [normal], [sequence(ts[i], code[i]) for i in (at[end[k] - size[k] : end[k]] for k in mine)])
            own = np.full((len(part), len(which)), np.nan)
            own[mine] = ll[:, :-1] - ll[:, -1:]
            out[np.ix_(part, [groups.index(g) for g in which])] = own[first]
    return out


def best(gain: np.ndarray, mode: str) -> np.ndarray:
    """Scores from gains: the largest, or the log of the sum of exponentials (mixture); 0 where no group has one."""
    some = ~np.isnan(gain).all(axis=1)
    out, g = np.zeros(len(gain)), np.where(np.isnan(gain[some]), -np.inf, gain[some])
    top = g.max(axis=1) if g.size else np.zeros(len(g))
    out[some] = top + np.log(np.exp(g - top[:, None]).sum(axis=1)) if mode == "mixture" else top
    return out


def scores(made: DataFrame, window: int, codes: dict, models: dict, passing: dict | None, mode: str = "max", length: int = noise.LENGTH, count: int = noise.COUNT) -> DataFrame:
    """seq_id, label, score of the anchors that are not for training and have events; see predict.score."""
    shared = made.sparkSession.sparkContext.broadcast((codes, models, passing))

    def run(batches):
        codes, models, passing = shared.value
        code = coding(codes)
        for x in each_slab(batches, window):
            test = np.flatnonzero(~x.train)
            now, of = np.unique(x.now[test], return_inverse=True)
            lo, hi = x.slices(now, x.ts)
            if not len(now):
                continue
            score, keep = best(gains(x.ts, x.sym, code(x.sym), now, lo, hi, models, passing, length, count), mode)[of], (hi > lo)[of]
            yield pa.RecordBatch.from_arrays([pa.array(x.seq_id[test][keep]), pa.array(x.label[test][keep].astype(np.int32)), pa.array(score[keep])], ["seq_id", "label", "score"])

    return made.select("events", "anchors").mapInArrow(run, "seq_id long, label int, score double")
