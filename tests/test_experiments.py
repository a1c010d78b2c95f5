"""The experiments show what is reported of them: which variant wins, how measures move with parameters."""

import pytest
from pyspark.sql import functions as F

from logsift import fixtures as fx
from logsift import registry
from logsift import workloads as w
from logsift.operators import baselines, metrics, parse
from logsift.plans.scratch import new_path, stored
from logsift.sources import io

registry.load()
MIDDLE = "/root/testdata/sf0.01"


def run(spark, name, d=MIDDLE):
    return registry.QUERIES[name](spark, d).collect()


def test_each_step_left_out_costs_quality(spark):
    f = {r["variant"]: r["f"] for r in run(spark, "ablation")}
    assert f["full"] > f["no_grouping"] > f["no_filtering"] > 0 and f["full"] > f["neither"]
    assert f["full"] > 0.6


def test_predictors_score_every_test_anchor(spark):
    data = baselines.Prepared(fx.hard_log(spark, MIDDLE), fx.failures(spark, MIDDLE), w.CUT_US, rate=0.2)
    want = {r["seq_id"]: r["label"] for r in data.test.select("seq_id", "label").distinct().collect()}
    found = fx.failures(spark, MIDDLE).where(F.col("t_us") >= w.CUT_US).count()
    assert sum(want.values()) == found
    best = {}
    for name in ("predictor", "predictor_mixture"):
        got = stored(registry.QUERIES[name](spark, MIDDLE), name)
        assert {r["seq_id"]: r["label"] for r in got.collect()} == want
        best[name] = metrics.max_f(got).first()["f"]
    assert min(best.values()) > 0.5


def test_chain_from_text_beats_guessing(spark):
    f = {r["variant"]: r["f"] for r in run(spark, "whole_chain")}
    assert f["full"] > 0.6 and f["full"] > f["no_tupling"] and f.keys() == {"full", "no_id_merging", "no_tupling"}


def test_text_gives_back_the_log(spark, small):
    log, text = fx.hard_log(spark, small), w.text_log(spark, small)
    a, b = (sorted(r["n"] for r in x.groupBy("sym").agg(F.count(F.lit(1)).alias("n")).collect()) for x in (log, text))
    assert len(a) == len(b) and all(abs(x - y) <= 3 for x, y in zip(a, b))


@pytest.mark.parametrize("how", [{}, {"span_us": None, "size_bytes": 30_000}, {"size_bytes": 20_000}])
def test_rotation_by_span_size_and_both(spark, small, how):
    path = new_path(spark, "ring")
    io.write_rotated(fx.error_text(spark, small), path, n_files=5, **how)
    lines = io.read_rotated(spark, path)
    assert lines.select("file").distinct().count() <= 5 and lines.where("line_no > 0").count() > 0
    got = parse.to_columns(parse.assemble_records(lines)).select("ts_us", "message").collect()
    want = fx.error_text(spark, small).select("ts_us", "msg").collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want))


def test_states_and_background(spark):
    states = {r["n_states"]: r for r in run(spark, "states_sweep")}
    assert sorted(states) == [2, 3, 5, 10, 20, 50]
    need = w.min_states(spark, MIDDLE).first()["n_states"]
    assert all(r["coefficient"] > 0.7 and r["purity"] > 0.9 for n, r in states.items() if n >= need)
    ward = {r["weight"]: r["coefficient"] for r in run(spark, "background_sweep") if r["method"] == "ward"}
    assert len(ward) == 7 and ward[0.25] > ward[0.95]
    assert max(abs(ward[x] - ward[0.25]) for x in (0.05, 0.1, 0.5)) < 0.15  # a small effect in a reasonable range


def test_methods_of_clustering(spark):
    c = {r["method"]: r["coefficient"] for r in run(spark, "cluster_methods")}
    assert c.keys() == {"average", "complete", "single", "ward", "diana"}
    assert max(c, key=c.get) == "ward" and min(c[k] for k in ("average", "complete", "ward")) > c["single"]


@pytest.mark.parametrize("name", ["hsmm_train_each", "hsmm_train_groups"])
def test_training_raises_the_likelihood(spark, name, small):
    rows = run(spark, name, small)
    assert rows and all(r["trained"] > r["untrained"] for r in rows) and all(r["trained"] <= 0 for r in rows)


def test_online_scores_by_learnt_rules(spark):
    got = {r["event_id"]: r["score"] for r in run(spark, "st_state")}
    log = fx.hard_log(spark, MIDDLE).where(F.col("ts_us") >= w.CUT_US)
    assert len(got) == log.count()
    # five minutes and more before a failure scores are high for the most part; a quiet log scores 0
    found = fx.failures(spark, MIDDLE).where(F.col("t_us") >= w.CUT_US).select("t_us").collect()
    rows = log.select("event_id", "ts_us").collect()
    before = [max((got[e] for e, t in rows if f - 330_000_000 <= t < f - 300_000_000), default=0.0) for (f,) in found]
    level = sorted(got.values())[int(len(got) * 0.9)]
    assert sum(x > level for x in before) > 0.5 * len([x for x in before if x])


def test_slabs_are_the_long_form_without_its_rows(spark, small):
    """Counts, trained models and scores of the windows of a slab's anchors, as from a row for each anchor and event; many anchors share a moment here."""
    from logsift.operators import hsmm, predict, slabs

    e = stored(fx.hard_log(spark, small).where("ts_us % 3 = 0").withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(2)))), "e")
    log = e.select((F.col("event_id") + F.col("k") * 10**6).alias("event_id"), F.expr("ts_us + k div 2 * 40000000").alias("ts_us"), "sym")
    data = baselines.Prepared(log, fx.failures(spark, small), w.CUT_US, rate=0.5)
    train, test = (stored(x, "x") for x in (data.train, data.test))
    normal = train.where("label = 0")
    assert sorted(map(tuple, data.normal.select("sym", "n").collect())) == sorted(map(tuple, normal.groupBy("sym").count().collect()))
    packed = hsmm.coded(train.select("seq_id", "event_id", "ts_us", "sym", F.col("label").cast("long").alias("group_id")), data.codes)
    more = slabs.Normal(data.slabs, data.window, data.code_of, *data.delays)
    a, b = ({r["model_id"]: hsmm.from_row(r.asDict()) for r in m.collect()} for m in (hsmm.train_groups(packed, 2, data.n_symbols, 3), hsmm.train_groups(packed.where("group_id = 1"), 2, data.n_symbols, 3, more=more)))
    assert a.keys() == b.keys() == {0, 1} and all(abs(getattr(a[g], k) - getattr(b[g], k)).max() < 1e-9 for g in a for k in ("pi", "p", "rate", "b"))
    a[2] = hsmm.init(2, data.n_symbols, "other")
    models = spark.createDataFrame([hsmm.to_row(g, m) for g, m in a.items()], hsmm.MODEL)
    rules = spark.createDataFrame([(g, win, s, 1.0, True) for g in (1, 2) for win in range(6) for s in range(0, 126) if (g + win + s) % 3], "group_id long, win int, sym int, x double, passes boolean")
    copies = test.crossJoin(spark.createDataFrame([(1,), (2,)], "group_id long"))
    for rows, passing in ((copies, None), (baselines.noise.apply(baselines.noise.windows(copies, lead=data.lead), rules), {g: {(r["win"], r["sym"]) for r in rules.collect() if r["group_id"] == g} for g in (1, 2)})):
        coded = stored(hsmm.coded(rows.select("seq_id", "event_id", "ts_us", "sym", "group_id"), data.codes), "coded")
        for mode in ("max", "mixture"):
            want = {r["seq_id"]: r["score"] for r in predict.score(coded, test.select("seq_id").distinct(), models, mode).collect()}
            got = {r["seq_id"]: r["score"] for r in slabs.scores(data.slabs, data.window, data.code_of, a, passing, mode).collect()}
            assert got.keys() == want.keys() and len(got) > 100 and max(abs(got[k] - want[k]) for k in want) < 1e-6
