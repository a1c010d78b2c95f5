"""Dissimilarity of failure sequences from likelihoods under each other's models."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scale import block_pairs
from ..plans.scratch import stored
from . import hsmm

BLOCK = 64


def block_of(key: str, block: int):
    """The first number of the block that holds a number; in whole numbers, since ids may be beyond what a double tells apart."""
    return F.col(key) - F.pmod(F.col(key), F.lit(block))


def block_for(packed: DataFrame) -> int:
    """Sequences in a block: more if there are many, since each pair of blocks has work of its own, but so few that all tasks have several pairs."""
    return BLOCK * min(4, max(1, packed.count() // (16 * BLOCK)))


def loglik_matrix(packed: DataFrame, models: DataFrame, block: int | None = None, normalize: str | None = None) -> DataFrame:
    """i, j, loglik of sequence i under the model of sequence j.

    Both sides are dealt to blocks of about that many rows and only blocks meet, so a task holds two blocks, whatever the number of sequences. per_event divides by length.
    """
    block = block or block_for(packed)
    s = packed.select(F.col("seq_id").alias("i"), "events").groupBy(block_of("i", block).alias("bi")).agg(F.collect_list(F.struct("i", "events")).alias("left"))
    m = models.groupBy(block_of("model_id", block).alias("bj")).agg(F.collect_list(F.struct(*models.columns)).alias("right"))

    def each(left, right):
        return grid_rows(left[0], right[0], under(left[1], right[1], normalize), "loglik")

    sides = lambda x: (numbers(x, "i"), hsmm.sequences_of(pc.struct_field(x, "events"))), lambda x: (numbers(x, "model_id"), hsmm.models_of(x))
    return block_pairs(s, m).select("bi", "bj", "left", "right").mapInArrow(met(each, *sides), "i long, j long, loglik double")


def dissimilarities(packed: DataFrame, models: DataFrame, block: int | None = None, normalize: str | None = None) -> DataFrame:
    """i < j, d: symmetrise of loglik_matrix. Two blocks meet once, each with sequences and models, so both directions of a pair come from one task and no pair is shuffled."""
    block = block or block_for(packed)
    m = models.select("model_id", F.struct(*models.columns).alias("model"))
    s = packed.select(F.col("seq_id").alias("i"), "events").join(m, F.col("i") == F.col("model_id")).select("i", "events", "model")
    s = s.groupBy(block_of("i", block).alias("bi")).agg(F.collect_list(F.struct("i", "events", "model")).alias("left"))

    def each(left, right):
        there = under(left[1], right[2], normalize)
        back = there if left is right else under(right[1], left[2], normalize)
        return pair_rows(left[0], right[0], there, back)

    side = lambda x: (numbers(x, "i"), hsmm.sequences_of(pc.struct_field(x, "events")), hsmm.models_of(pc.struct_field(x, "model")))
    return once(s, block).mapInArrow(met(each, side), "i long, j long, d double")


def under(data: list, models: list, normalize: str | None) -> np.ndarray:
    size = np.array([len(y) for _, y in data]) if normalize == "per_event" else np.ones(len(data))
    return hsmm.log_likelihood_grid(models, data) / size[:, None]


def numbers(rows, name: str) -> np.ndarray:
    return pc.struct_field(rows, name).to_numpy(zero_copy_only=False).astype(np.int64)


#: Blocks that a task keeps read, since it meets each of them many times.
KEPT = 24


def met(each, left, right=None):
    """For mapInArrow over bi, bj, left, right: each of what `left` reads of the rows in a block on the left, and `right` (left, if none) of those in one on the right, for all pairs of blocks."""

    def run(batches):
        kept: dict = {}

        def read(make, side, number, rows, ends, k):
            key = (side, number)
            if key not in kept:
                if len(kept) >= KEPT:
                    del kept[next(iter(kept))]
                kept[key] = make(rows.slice(ends[k], ends[k + 1] - ends[k]))
            return kept[key]

        for batch in batches:
            (la, x), (ra, y) = hsmm.flat(batch["left"]), hsmm.flat(batch["right"])
            for k, (i, j) in enumerate(zip(batch["bi"].to_pylist(), batch["bj"].to_pylist())):
                yield each(read(left, 0, i, x, la, k), read(right or left, int(right is not None), j, y, ra, k))

    return run


def grid_rows(i: np.ndarray, j: np.ndarray, value: np.ndarray, name: str) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.repeat(i, len(j))), pa.array(np.tile(j, len(i))), pa.array(value.ravel())], ["i", "j", name])


def pair_rows(i: np.ndarray, j: np.ndarray, there: np.ndarray, back: np.ndarray) -> pa.RecordBatch:
    """i < j, d of two blocks (or of one with itself), from both directions' likelihoods."""
    d, (a, b) = np.abs((there + back.T) / 2), np.broadcast_arrays(i[:, None], j[None, :])
    keep = a < b if np.isin(i[:1], j).any() else np.ones(d.shape, bool)
    return pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)[keep]), pa.array(np.maximum(a, b)[keep]), pa.array(d[keep])], ["i", "j", "d"])


def once(blocks: DataFrame, block: int) -> DataFrame:
    """bi, bj, left, right: every two blocks (bi, left) once, and each with itself. Which of the two is on the left goes by the sum of their numbers, so that all ranges have as much to do."""
    got = block_pairs(blocks, blocks.select(F.col("bi").alias("bj"), F.col("left").alias("right")))
    even = F.pmod(F.expr(f"bi div {block} - bj div {block}"), F.lit(2)) == 0
    return got.where((F.col("bi") == F.col("bj")) | ((F.col("bi") < F.col("bj")) == even)).select("bi", "bj", "left", "right")


def step_counts(seqs: DataFrame, block: int) -> DataFrame:
    """bi, left: blocks of sequences (long form: seq_id, event_id, ts_us, sym) as their counts n of steps (a, b), each with its share p of the steps from a."""
    order = Window.partitionBy("seq_id").orderBy("ts_us", "event_id")
    steps = seqs.where("event_id is not null").select(F.col("seq_id").alias("i"), F.coalesce(F.lag("sym").over(order), F.lit(-1)).cast("long").alias("a"), F.col("sym").cast("long").alias("b"))
    n = steps.groupBy("i", "a", "b").agg(F.count(F.lit(1)).alias("n"))
    n = n.withColumn("p", F.col("n") / F.sum("n").over(Window.partitionBy("i", "a")))
    n = n.groupBy("i").agg(F.collect_list(F.struct("a", "b", "n", "p")).alias("steps"))
    return stored(n.groupBy(block_of("i", block).alias("bi")).agg(F.collect_list(F.struct("i", "steps")).alias("left")), "steps")


@dataclass
class Chains:
    """Sequences of a block as steps: which row has each, its (a, b) as one number among those of the block (`steps`, ascending), its count, and the log of its share, from the background's on."""

    ids: np.ndarray
    row: np.ndarray
    at: np.ndarray
    steps: np.ndarray
    count: np.ndarray
    gain: np.ndarray
    total: np.ndarray


def chains_of(rows, weight: float, z: int) -> Chains:
    ends, x = hsmm.flat(pc.struct_field(rows, "steps"))
    a, b, n, p = (pc.struct_field(x, k).to_numpy(zero_copy_only=False) for k in ("a", "b", "n", "p"))
    row = np.repeat(np.arange(len(rows)), np.diff(ends))
    pairs = np.empty(len(a), [("a", np.int64), ("b", np.int64)])
    pairs["a"], pairs["b"] = a, b
    steps, at = np.unique(pairs, return_inverse=True)
    total = np.bincount(row, n, len(rows))
    return Chains(numbers(rows, "i"), row, at.reshape(-1), steps, n.astype(float), np.log((1 - weight) * p + weight / z) - np.log(weight / z), total)


def under_chains(left: Chains, right: Chains, weight: float, z: int) -> np.ndarray:
    """[sequence, chain]: each step has the background's log, and one product of counts and gains adds what chains on the right have more for their own steps. Only steps of both sides get a column."""
    both, mine, theirs = np.intersect1d(left.steps, right.steps, assume_unique=True, return_indices=True)
    counts, gains = np.zeros((len(left.ids), len(both))), np.zeros((len(both), len(right.ids)))
    for side, of, value, out in ((left, mine, left.count, counts), (right, theirs, right.gain, gains.T)):
        column = np.full(len(side.steps), -1)
        column[of] = np.arange(len(both))
        at = column[side.at]
        out[side.row[at >= 0], at[at >= 0]] = value[at >= 0]
    return counts @ gains + (left.total * np.log(weight / z))[:, None]


def markov_matrix(seqs: DataFrame, weight: float = 0.25, block: int = 4 * BLOCK) -> DataFrame:
    """i, j, loglik of sequence i (long form: seq_id, event_id, ts_us, sym) under the first-order chain of sequence j, each with a uniform background of that weight.

    A sequence is its counts of steps. Blocks of sequences meet blocks of chains, as in loglik_matrix, so nothing is shuffled but the counts, however long sequences are.
    """
    n = step_counts(seqs, block)
    z = seqs.agg(F.count_distinct("sym")).first()[0]  # one number

    def each(left, right):
        return grid_rows(left.ids, right.ids, under_chains(left, right, weight, z), "loglik")

    pairs = block_pairs(n, n.select(F.col("bi").alias("bj"), F.col("left").alias("right")))
    return pairs.select("bi", "bj", "left", "right").mapInArrow(met(each, lambda x: chains_of(x, weight, z)), "i long, j long, loglik double")


def markov_dissimilarities(seqs: DataFrame, weight: float = 0.25, block: int = 4 * BLOCK) -> DataFrame:
    """i < j, d: symmetrise of markov_matrix, without a shuffle of pairs."""
    n = step_counts(seqs, block)
    z = seqs.agg(F.count_distinct("sym")).first()[0]  # one number

    def each(left, right):
        there = under_chains(left, right, weight, z)
        return pair_rows(left.ids, right.ids, there, there if left is right else under_chains(right, left, weight, z))

    return once(n, block).mapInArrow(met(each, lambda x: chains_of(x, weight, z)), "i long, j long, d double")


def symmetrise(loglik: DataFrame) -> DataFrame:
    """i < j, d: absolute value of the mean of both directions; one aggregation, no self-join."""
    return loglik.where("i <> j").groupBy(F.least("i", "j").alias("i"), F.greatest("i", "j").alias("j")).agg(F.abs(F.avg("loglik")).alias("d"))


def diagonal(loglik: DataFrame) -> DataFrame:
    """i, d of a sequence under its own model: not 0, and not used by the clustering."""
    return loglik.where("i = j").select("i", F.abs("loglik").alias("d"))


def own_model_rank(loglik: DataFrame) -> DataFrame:
    """i, better: how many models of other sequences give sequence i a higher likelihood than its own does."""
    own = loglik.where("i = j").select("i", F.col("loglik").alias("own"))
    return loglik.join(own, "i").groupBy("i").agg(F.count_if((F.col("i") != F.col("j")) & (F.col("loglik") > F.col("own") + 1e-9)).alias("better"))
