"""Failure prediction: group models against the non-failure model."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.scale import spread
from . import hsmm

NONFAILURE = 0


def score(filtered: DataFrame, plain: DataFrame, models: DataFrame, mode: str = "max", weights: DataFrame | None = None) -> DataFrame:
    """seq_id, score, group_id. Per group: log-likelihood of the sequence filtered for it under the group's model, minus that under the non-failure model.

    filtered: seq_id, group_id, events; plain: seq_id, events; models: model_id = group_id, and NONFAILURE. mode: max (best group) or mixture (weights: group_id, weight).
    Both models see the filtered sequence; one whose filters leave nothing has the score 0.
    """
    rows = {r["model_id"]: r.asDict() for r in models.collect()}  # one row a group
    shared = plain.sparkSession.sparkContext.broadcast(rows)

    def each(batches):
        now = {k: hsmm.from_row(r) for k, r in shared.value.items()}
        for pdf in batches:
            data = [hsmm.arrays_of(e) for e in pdf["events"]]
            gain, group = -hsmm.log_likelihoods(now[NONFAILURE], data), pdf["group_id"].to_numpy()
            for g in np.unique(group):
                mine = np.flatnonzero(group == g)
                gain[mine] += hsmm.log_likelihoods(now[g], [data[k] for k in mine])
            yield pd.DataFrame({"seq_id": pdf["seq_id"], "group_id": group, "gain": gain, "n": [len(y) for _, y in data]})

    got = filtered.select("seq_id", "group_id", "events").mapInPandas(each, "seq_id long, group_id long, gain double, n int")
    if mode == "mixture":
        w = weights if weights is not None else models.where(F.col("model_id") != NONFAILURE).select(F.col("model_id").alias("group_id"), F.lit(1.0).alias("weight"))
        z = got.join(F.broadcast(w), "group_id").withColumn("z", F.col("gain") + F.log("weight"))
        best = z.groupBy("seq_id").agg(F.collect_list("z").alias("zs"), F.max_by("group_id", "z").alias("group_id"))  # as many as groups
        best = best.select("seq_id", log_sum_exp("zs").alias("score"), "group_id")
    else:
        best = got.groupBy("seq_id").agg(F.max("gain").alias("score"), F.max_by("group_id", F.struct("gain", -F.col("group_id"))).alias("group_id"))
    return plain.select("seq_id").join(best, "seq_id", "left").select("seq_id", F.coalesce("score", F.lit(0.0)).alias("score"), "group_id")


def log_sum_exp(column):
    """Stable log of the sum of exponentials of an array."""
    top = F.array_max(column)
    return top + F.log(F.aggregate(column, F.lit(0.0), lambda a, x: a + F.exp(x - top)))


def warn(scores: DataFrame, theta: float) -> DataFrame:
    return scores.withColumn("warning", F.col("score") >= theta)


def nearest_reference(packed: DataFrame, models: DataFrame, causes: DataFrame | None = None) -> DataFrame:
    """seq_id, reference, loglik (and cause) of the model of another sequence that likes each sequence best; of equal ones, the one of the smallest id. A batch of sequences goes through many models at once."""
    rows = [r.asDict() for r in models.orderBy("model_id").collect()]
    shared = packed.sparkSession.sparkContext.broadcast(rows)

    def run(batches):
        now = [(r["model_id"], hsmm.from_row(r)) for r in shared.value]
        for pdf in batches:
            ids, data = pdf["seq_id"].to_numpy(), [hsmm.arrays_of(e) for e in pdf["events"]]
            best, which = np.full(len(ids), -np.inf), np.full(len(ids), None, object)
            for first in range(0, len(now), 64):
                part = now[first : first + 64]
                for (i, _), ll in zip(part, hsmm.log_likelihood_grid([m for _, m in part], data).T):
                    ll = np.where(ids == i, -np.inf, ll)
                    which[ll > best] = i
                    best = np.maximum(best, ll)
            yield pd.DataFrame({"seq_id": ids, "reference": which, "loglik": best}).astype({"reference": "Int64"})

    got = spread(packed.select("seq_id", "events"), "seq_id").mapInPandas(run, "seq_id long, reference long, loglik double")
    return got if causes is None else got.join(F.broadcast(causes.select(F.col("seq_id").alias("reference"), "cause")), "reference", "left")
