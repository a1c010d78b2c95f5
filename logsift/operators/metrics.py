"""Measures: reductions, collisions and truncations, accuracy of predictions, quality of groups."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.scale import HOUR_US, interval_join, ordered_lag


def message_reduction(records: DataFrame, ids: DataFrame, raw: str = "msg", masked: str = "masked") -> DataFrame:
    """stage, n, vs_previous, vs_original: distinct messages of the three stages, with the reduction in per cent."""
    a = records.agg(F.count_distinct(raw).alias("n1"), F.count_distinct(masked).alias("n2"))
    return reduction_of(a.crossJoin(ids.agg(F.count_distinct("error_id").alias("n3"))))


def reduction_of(counts: DataFrame) -> DataFrame:
    """The rows of message_reduction from n1, n2, n3: how many messages, masked ones and IDs."""
    less = lambda x, y: 100 * (1 - F.col(y) / F.col(x))
    row = lambda stage, n, p, o: F.struct(F.lit(stage).alias("stage"), F.col(n).alias("n"), p.alias("vs_previous"), o.alias("vs_original"))
    rows = F.array(
        row("original", "n1", F.lit(None).cast("double"), F.lit(None).cast("double")),
        row("masked", "n2", less("n1", "n2"), less("n1", "n2")), row("ids", "n3", less("n2", "n3"), less("n1", "n3")),
    )
    return counts.select(F.explode(rows).alias("r")).select("r.*")


def id_separation(matrix: DataFrame) -> DataFrame:
    """max_inside, min_between, dark_share: largest distance within an ID, smallest between IDs, and the share of off-diagonal pairs of different IDs that lie no farther than the largest inside."""
    m = matrix.where("row_pos < col_pos")
    e = m.agg(F.max(F.when(F.col("same_id"), F.col("dist"))).alias("max_inside"), F.min(F.when(~F.col("same_id"), F.col("dist"))).alias("min_between"))
    d = m.where(~F.col("same_id")).crossJoin(F.broadcast(e)).agg(F.avg((F.col("dist") <= F.coalesce("max_inside", F.lit(0))).cast("double")).alias("dark_share"))
    return e.crossJoin(d)


def collisions(tupled: DataFrame, fault: str = "fault_id") -> DataFrame:
    """n_tuples, collided_tuples (more than one fault), shared_faults (share of faults that share a tuple)."""
    pairs = tupled.select("tuple_id", fault).distinct()
    pairs = pairs.withColumn("k", F.count(F.lit(1)).over(Window.partitionBy("tuple_id")))
    per = pairs.groupBy(fault).agg(F.max("k").alias("k"))
    t = pairs.groupBy("tuple_id").agg(F.max("k").alias("k")).agg(F.count(F.lit(1)).alias("n_tuples"), F.count_if(F.col("k") > 1).alias("collided_tuples"))
    return t.crossJoin(per.agg(F.avg((F.col("k") > 1).cast("double")).alias("shared_faults")))


def truncations(tupled: DataFrame, fault: str = "fault_id") -> DataFrame:
    """n_faults, truncated: faults whose reports are spread over more than one tuple."""
    per = tupled.groupBy(fault).agg(F.count_distinct("tuple_id").alias("k"))
    return per.agg(F.count(F.lit(1)).alias("n_faults"), F.count_if(F.col("k") > 1).alias("truncated"))


def tupling_tradeoff(df: DataFrame, grid: Sequence[int], fault: str = "fault_id", key: str = "ts_us", tie: Sequence[str] = (), width: int = HOUR_US) -> DataFrame:
    """eps_us, truncated (faults with a gap of at least eps between the first and last of their reports), joined (gaps below eps between reports of different faults).

    A fault is cut at eps if the largest gap inside its span reaches eps, so its largest gap tells for the whole grid.
    """
    g = ordered_lag(df.select(fault, key, *tie).withColumn("_me", F.struct(F.col(key).alias("t"), F.col(fault).alias("f"))), key, "_me", "_before", tie, (), width)
    g = g.select(fault, key, (F.col(key) - F.col("_before.t")).alias("gap"), (F.col("_before.f") != F.col(fault)).alias("border"))
    span = df.groupBy(F.col(fault).alias("_f")).agg(F.min(key).alias("_low"), F.max(key).alias("_high"))
    inside = interval_join(g.select(F.col(key), "gap"), key, span, "_low", "_high", width, "newer").where(F.col(key) > F.col("_low"))
    cut = inside.groupBy("_f").agg(F.max("gap").alias("cut")).agg(*[F.count_if(F.col("cut") >= e).alias(f"t{k}") for k, e in enumerate(grid)])
    join = g.where("border").agg(*[F.count_if(F.col("gap") < e).alias(f"j{k}") for k, e in enumerate(grid)])
    made = F.explode(F.array(*[F.struct(F.lit(int(e)).alias("eps_us"), F.col(f"t{k}").alias("truncated"), F.col(f"j{k}").alias("joined")) for k, e in enumerate(grid)]))
    return cut.crossJoin(join).select(made.alias("x")).select("x.*")


def availability_total(calls: DataFrame, limit_ms: float = 250.0) -> DataFrame:
    """Share of all requests that kept the limit."""
    return calls.agg(F.avg((F.col("response_ms") <= limit_ms).cast("double")).alias("availability"))


def base_rate(avail: DataFrame, max_frac: float = 1e-4) -> DataFrame:
    """n_intervals, failed, system_availability: share of intervals within the budget."""
    bad = F.col("slow") / F.col("n") > max_frac
    return avail.agg(F.count(F.lit(1)).alias("n_intervals"), F.count_if(bad).alias("failed"), F.avg((~bad).cast("double")).alias("system_availability"))


def confusion(scores: DataFrame, theta: float) -> DataFrame:
    """tp, fp, fn, tn, prec, rec of warnings score >= theta over all anchors (score, label)."""
    w, y = F.col("score") >= theta, F.col("label") == 1
    got = scores.agg(F.count_if(w & y).alias("tp"), F.count_if(w & ~y).alias("fp"), F.count_if(~w & y).alias("fn"), F.count_if(~w & ~y).alias("tn"))
    return got.select("*", F.try_divide("tp", F.col("tp") + F.col("fp")).alias("prec"), F.try_divide("tp", F.col("tp") + F.col("fn")).alias("rec"))


def f_measure(p, r):
    """Harmonic mean of precision and recall; 0 where both are 0."""
    return F.coalesce(F.try_divide(2 * p * r, p + r), F.lit(0.0))


def pr_curve(scores: DataFrame, ranges: int = 256) -> DataFrame:
    """theta, tp, fp, fn, prec, rec, f for every score as threshold (score, label).

    Equal scores are one row before anything is ordered. These are dealt to ranges cut at quantiles of the scores; sums run inside a range, and one row a range carries
    what is above it, so no task has more than its share of distinct scores.
    """
    scores = scores.where("score is not null").select("score", F.col("label").cast("long").alias("label"))
    cuts = sorted(set(scores.approxQuantile("score", [k / ranges for k in range(1, ranges)], 0.25 / ranges))) if ranges > 1 else []
    part = F.size(F.filter(F.array(*[F.lit(float(c)) for c in cuts]), lambda c: c <= F.col("score"))) if cuts else F.lit(0)
    g = scores.groupBy("score").agg(F.sum("label").alias("p"), F.count(F.lit(1)).alias("n")).withColumn("_part", part)
    whole = g.groupBy("_part").agg(F.sum("p").alias("sp"), F.sum("n").alias("sn"))
    above = Window.orderBy(F.desc("_part")).rowsBetween(Window.unboundedPreceding, -1)  # a row a range
    edge = whole.select("_part", F.coalesce(F.sum("sp").over(above), F.lit(0)).alias("p0"), F.coalesce(F.sum("sn").over(above), F.lit(0)).alias("n0"), F.sum("sp").over(Window.partitionBy()).alias("all"))
    down = Window.partitionBy("_part").orderBy(F.desc("score")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    g = g.join(F.broadcast(edge), "_part").select(F.col("score").alias("theta"), (F.col("p0") + F.sum("p").over(down)).alias("tp"), (F.col("n0") + F.sum("n").over(down)).alias("w"), "all")
    prec, rec = F.try_divide("tp", "w"), F.try_divide("tp", "all")
    return g.select("theta", "tp", (F.col("w") - F.col("tp")).alias("fp"), (F.col("all") - F.col("tp")).alias("fn"), prec.alias("prec"), rec.alias("rec"), f_measure(prec, rec).alias("f"))


def max_f(scores: DataFrame) -> DataFrame:
    """theta, prec, rec, f at the largest F-measure (ties: the largest threshold)."""
    return pr_curve(scores).orderBy(F.desc("f"), F.desc("theta")).limit(1).select("theta", "prec", "rec", "f")


def relative_quality(table: DataFrame, reference: str = "full") -> DataFrame:
    """variant, f, quality: F in per cent of the reference variant's."""
    ref = F.max(F.when(F.col("variant") == reference, F.col("f"))).over(Window.partitionBy())
    return table.select("variant", "f", (100 * F.try_divide(F.col("f"), ref)).alias("quality"))


def match_warnings(warnings: DataFrame, found: DataFrame, lead: int, period: int) -> DataFrame:
    """n_warnings, right_warnings, n_failures, predicted: a warning at t is right if a failure lies in (t + lead, t + lead + period]."""
    spans = warnings.select(F.col("warning_id"), (F.col("ts_us") + lead).alias("_low"), (F.col("ts_us") + lead + period).alias("_high"))
    hit = interval_join(found.select("failure_id", "t_us"), "t_us", spans, "_low", "_high", max(1, period), "newer")
    n = hit.agg(F.count_distinct("warning_id").alias("right_warnings"), F.count_distinct("failure_id").alias("predicted"))
    return warnings.agg(F.count(F.lit(1)).alias("n_warnings")).crossJoin(n).crossJoin(found.agg(F.count(F.lit(1)).alias("n_failures"))).select("n_warnings", "right_warnings", "n_failures", "predicted")


def purity(groups: DataFrame, truth: str = "truth") -> DataFrame:
    """Share of items in the most common class of their group (group_id, truth)."""
    cells = groups.groupBy("group_id", truth).agg(F.count(F.lit(1)).alias("n"))
    return cells.groupBy("group_id").agg(F.max("n").alias("m"), F.sum("n").alias("n")).agg((F.sum("m") / F.sum("n")).alias("purity"))


def adjusted_rand(groups: DataFrame, truth: str = "truth") -> DataFrame:
    """Agreement of two partitions, corrected for chance."""
    c2 = lambda x: x * (x - 1) / 2
    cells = groups.groupBy("group_id", truth).agg(F.count(F.lit(1)).alias("n"))
    a = cells.agg(F.sum(c2(F.col("n"))).alias("both"), F.sum("n").alias("all"))
    g = cells.groupBy("group_id").agg(F.sum("n").alias("n")).agg(F.sum(c2(F.col("n"))).alias("g"))
    t = cells.groupBy(truth).agg(F.sum("n").alias("n")).agg(F.sum(c2(F.col("n"))).alias("t"))
    expected = F.col("g") * F.col("t") / c2(F.col("all"))
    return a.crossJoin(g).crossJoin(t).select(F.coalesce(F.try_divide(F.col("both") - expected, (F.col("g") + F.col("t")) / 2 - expected), F.lit(1.0)).alias("ari"))
