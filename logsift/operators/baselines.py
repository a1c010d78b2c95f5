"""Other predictors, and the whole chain with parts left out."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scale import interval_join
from ..plans.scratch import stored
from . import cluster, dissim, hsmm, metrics, noise, sequences, slabs


#: Sequences of failures are numbered from here.
FAILURES_FROM = -(2**62)


def count_rule(seqs: DataFrame) -> DataFrame:
    """seq_id, label, score: number of events in the window."""
    return seqs.groupBy("seq_id", "label").agg(F.count("event_id").cast("double").alias("score"))


def symbol_set(train: DataFrame, test: DataFrame) -> DataFrame:
    """seq_id, label, score: sum, over the distinct symbols present, of the smoothed log ratio of failure to non-failure sequences that have them."""
    total = train.groupBy("label").agg(F.count_distinct("seq_id").alias("n"))
    n1 = total.agg(F.sum(F.when(F.col("label") == 1, F.col("n")).otherwise(0)).alias("n1"), F.sum(F.when(F.col("label") == 0, F.col("n")).otherwise(0)).alias("n0"))
    have = train.where("sym is not null").select("label", "seq_id", "sym").distinct().groupBy("sym").agg(F.count_if(F.col("label") == 1).alias("k1"), F.count_if(F.col("label") == 0).alias("k0"))
    ratio = have.crossJoin(F.broadcast(n1)).select("sym", (F.log((F.col("k1") + 1) / (F.col("n1") + 2)) - F.log((F.col("k0") + 1) / (F.col("n0") + 2))).alias("w"))
    got = test.select("seq_id", "label", "sym").distinct().join(F.broadcast(ratio), "sym", "left")
    return got.groupBy("seq_id", "label").agg(F.coalesce(F.sum("w"), F.lit(0.0)).alias("score"))


def base_rate(anchors: DataFrame, found: DataFrame, lead: int, period: int) -> DataFrame:
    """event_id, label, score: minus the seconds since the last failure that was known at the anchor; label: a failure comes within (lead, lead + period]."""
    both = anchors.select("event_id", "ts_us", F.lit(None).cast("long").alias("f")).union(found.select(F.lit(None).cast("long"), "t_us", F.col("t_us")))
    # failures are few, so each day gets the last one before it and is a partition of its own
    day = F.floor(F.col("ts_us") / 86_400_000_000)
    both = both.withColumn("day", day)
    ends = both.groupBy("day").agg(F.max("f").alias("m"))
    prior = ends.select("day", F.last("m", ignorenulls=True).over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)).alias("prior"))
    order = Window.partitionBy("day").orderBy("ts_us", F.col("event_id").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    got = both.join(F.broadcast(prior), "day").withColumn("last", F.coalesce(F.last("f", ignorenulls=True).over(order), "prior")).where("event_id is not null")
    spans = found.select((F.col("t_us") - lead - period).alias("_low"), (F.col("t_us") - lead).alias("_high"))
    hit = interval_join(anchors.select("event_id", "ts_us"), "ts_us", spans, "_low", "_high", max(1, period), "older").select("event_id").distinct().withColumn("_y", F.lit(1))
    return got.join(hit, "event_id", "left").select("event_id", F.coalesce("_y", F.lit(0)).alias("label"), F.coalesce(-(F.col("ts_us") - F.col("last")) / 1e6, F.lit(-1e12)).alias("score"))


def markov_score(train: DataFrame, test: DataFrame, weight: float = 0.25) -> DataFrame:
    """seq_id, label, score: log-likelihood ratio of first-order chains over symbols, each with a uniform background of that weight."""
    order = Window.partitionBy("seq_id").orderBy("ts_us", "event_id")
    steps = lambda d: d.where("sym is not null").select("seq_id", "label", F.coalesce(F.lag("sym").over(order), F.lit(-1)).alias("a"), F.col("sym").alias("b"))
    n = steps(train).groupBy("label", "a", "b").agg(F.count(F.lit(1)).alias("n"))
    p = n.select("label", "a", "b", (F.col("n") / F.sum("n").over(Window.partitionBy("label", "a"))).alias("p"))
    p = p.groupBy("a", "b").agg(F.max(F.when(F.col("label") == 1, F.col("p"))).alias("p1"), F.max(F.when(F.col("label") == 0, F.col("p"))).alias("p0"))
    size = train.agg(F.count_distinct("sym").alias("size"))
    q = F.lit(weight) / F.col("size")
    gain = F.log((1 - weight) * F.coalesce("p1", F.lit(0.0)) + q) - F.log((1 - weight) * F.coalesce("p0", F.lit(0.0)) + q)
    got = steps(test).join(F.broadcast(p), ["a", "b"], "left").crossJoin(F.broadcast(size)).groupBy("seq_id", "label").agg(F.sum(gain).alias("score"))
    return test.select("seq_id", "label").distinct().join(got, ["seq_id", "label"], "left").select("seq_id", "label", F.coalesce("score", F.lit(0.0)).alias("score"))


class Prepared:
    """What all variants of the chain share, each part made once: sequences of both halves, codebook, and groups of the training failures."""

    def __init__(self, log: DataFrame, found: DataFrame, t_cut_us: int, lead: int = sequences.LEAD, window: int = sequences.WINDOW_US, margin: int = sequences.MARGIN, rate: float = 0.05,
                 k: int = 2, n_states: int = 3, iters: int = 8, method: str = "ward"):
        fail = sequences.failure_sequences(log, found, lead, window).withColumn("label", F.lit(1))
        # failures are numbered apart from the events that non-failure sequences are named by
        fail = fail.withColumn("seq_id", F.lit(FAILURES_FROM) + F.col("seq_id"))
        # non-failure windows are aged as if the failure came a lead time after their anchor
        non = sequences.nonfailure_sequences(log, found, window, margin, "window", rate, t_cut_us).withColumn("age_us", F.col("age_us") + lead + 1).withColumn("label", F.lit(0))
        #: Sequences in long form; those of label 0 are not made by the chain, which has them as slabs.
        self.train, self.test = sequences.split(fail.union(non.select(*fail.columns)), t_cut_us)
        self.failed = stored(fail.where(F.col("t_us") < t_cut_us), "chain")
        late = F.col("t_us") >= t_cut_us
        ends = found.where(late).select((F.lit(FAILURES_FROM) + F.col("failure_id")).alias("seq_id"), (F.col("t_us") - lead - 1).alias("now_us"), F.lit(1).alias("label"), F.lit(False).alias("train"))
        calm = sequences.nonfailure_anchors(log, found, window, margin, "window", rate, t_cut_us)
        calm = calm.select(F.col("event_id").alias("seq_id"), F.col("ts_us").alias("now_us"), F.lit(0).alias("label"), (F.col("ts_us") < t_cut_us).alias("train"))
        self.slabs, self.window, self.lead = stored(slabs.slabs(log, ends.union(calm), window), "slabs"), window, lead
        counts = stored(slabs.normal_counts(self.slabs, window), "counts")
        self.normal, sums = counts.where("sym is not null"), counts.where("sym is null").select("delay_us", "steps").first()
        self.delays = tuple(sums) if sums else (0, 0)
        self.codes = stored(sequences.codebook(self.failed.select("sym").union(self.normal.select("sym"))), "codes")
        self.code_of = {r["sym"]: r["code"] for r in self.codes.collect()}  # a row a symbol
        self.n_symbols = len(self.code_of)
        self.how, self._groups = {"k": k, "n_states": n_states, "iters": iters, "method": method}, None

    def groups(self) -> DataFrame:
        """seq_id, group_id of the training failures: small models, dissimilarities, clustering."""
        if self._groups is None:
            packed = stored(hsmm.coded(self.failed.drop("label"), self.codes), "packed")
            models = stored(hsmm.train_each(packed, self.how["n_states"], self.n_symbols, self.how["iters"]), "small")
            d = stored(dissim.dissimilarities(packed, models, normalize="per_event"), "d")
            self._groups = stored(cluster.cut(cluster.agnes(d, self.how["method"]), self.how["k"]), "groups")
        return self._groups


def sized(df: DataFrame) -> DataFrame:
    """df with a broadcast hint if its stored rows are few enough; else Spark joins it as it sees fit."""
    return F.broadcast(df) if df.limit(sequences.BROADCAST_LIMIT + 1).count() <= sequences.BROADCAST_LIMIT else df


def rules_and_models(data: Prepared, groups: DataFrame, filter: bool = True, c: float = 3.0, group_states: int = 4, iters: int = 8) -> tuple[DataFrame | None, DataFrame]:
    """(rules of the noise filter, or none; a model a group and one of non-failure), both stored, learnt in the training half."""
    mine, rule_rows = data.failed.join(sized(groups), "seq_id"), None
    if filter:
        aligned = noise.windows(mine, lead=data.lead)
        rule_rows = stored(noise.rules(noise.statistic(aligned, noise.prior(mine, "all", counted=data.normal)), c), "rules")
        mine = noise.apply(aligned, rule_rows)
    packed = hsmm.coded(mine.select("seq_id", "event_id", "ts_us", "sym", "group_id"), data.codes)
    normal = slabs.Normal(data.slabs, data.window, data.code_of, *data.delays)
    return rule_rows, stored(hsmm.train_groups(packed, group_states, data.n_symbols, iters, more=normal), "models")


def variant(data: Prepared, group: bool = True, filter: bool = True, c: float = 3.0, group_states: int = 4, iters: int = 8, mode: str = "max") -> DataFrame:
    """seq_id, label, score of the test sequences. Groups, rules and models are learnt in the training half only; group and filter are the two steps an ablation leaves out."""
    groups = data.groups() if group else stored(data.failed.select("seq_id").distinct().withColumn("group_id", F.lit(1).cast("long")), "one_group")
    rule_rows, trained = rules_and_models(data, groups, filter, c, group_states, iters)
    models = {r["model_id"]: hsmm.from_row(r.asDict()) for r in trained.collect()}  # one row a group
    passing = None
    if filter:
        passing = {}
        for r in rule_rows.where("passes").select("group_id", "win", "sym").collect():  # a few rows a group
            passing.setdefault(r["group_id"], set()).add((r["win"], r["sym"]))
    return slabs.scores(data.slabs, data.window, data.code_of, models, passing, mode)


def run(log: DataFrame, found: DataFrame, t_cut_us: int, group: bool = True, filter: bool = True, c: float = 3.0, group_states: int = 4, iters: int = 8, mode: str = "max", **how) -> DataFrame:
    """seq_id (of failure f: FAILURES_FROM + f), label, score of the chain with or without its two steps; see Prepared and variant.
    rate thins the non-failure sequences of training only; each anchor from t_cut_us on is scored."""
    return variant(Prepared(log, found, t_cut_us, iters=iters, **how), group, filter, c, group_states, iters, mode)


VARIANTS = {"full": (True, True), "no_grouping": (False, True), "no_filtering": (True, False), "neither": (False, False)}


def ablation(log: DataFrame, found: DataFrame, t_cut_us: int, variants: Sequence[str] = tuple(VARIANTS), c: float = 3.0, group_states: int = 4, iters: int = 8, **how) -> DataFrame:
    """variant, f, quality: largest F-measure of the chain and of those that leave a step out; what they share is made once."""
    data, out = Prepared(log, found, t_cut_us, iters=iters, **how), None
    for v in variants:
        s = stored(variant(data, *VARIANTS[v], c, group_states, iters), v)
        row = metrics.max_f(s).select(F.lit(v).alias("variant"), "f")
        out = row if out is None else out.union(row)
    return metrics.relative_quality(out)
