"""Statistical noise filter: symbols that stand out in time windows before failures."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

SECOND = 1_000_000
LENGTH, COUNT, LEAD = 50 * SECOND, 6, 300 * SECOND


def align(seqs: DataFrame, found: DataFrame) -> DataFrame:
    """seqs with age_us before their failure, which is at 0."""
    return seqs.join(found.select(F.col("failure_id").alias("seq_id"), F.col("t_us").alias("_t")), "seq_id").withColumn("age_us", F.col("_t") - F.col("ts_us")).drop("_t")


def windows(seqs: DataFrame, length: int = LENGTH, step: int | None = None, lead: int = LEAD, count: int = COUNT, closed: str = "older") -> DataFrame:
    """One row per event and filter window it lies in: win k holds ages (lead + k step, lead + k step + length] (closed="recent": both ends mirrored)."""
    step = step or length
    a = F.col("age_us") - lead
    if closed == "recent":
        first, last = F.floor((a - length) / step) + 1, F.floor(a / step)
    else:
        first, last = F.ceil((a - length) / step), F.ceil(a / step) - 1
    first, last = F.greatest(F.lit(0), first).cast("long"), F.least(F.lit(count - 1), last).cast("long")
    if step >= length:
        inside = first <= last
        return seqs.where(inside).withColumn("win", first.cast("int"))
    return seqs.where(first <= last).withColumn("win", F.explode(F.sequence(first.cast("int"), last.cast("int"))))


def prior(seqs: DataFrame, scope: str = "all", nonfailure: DataFrame | None = None, counted: DataFrame | None = None) -> DataFrame:
    """sym, p0 (scope group: group_id, sym, p0). all: failure and non-failure sequences; failure: all groups together; group: each by itself. counted: sym, n of non-failure sequences in place of their rows."""
    by = ["group_id"] if scope == "group" else []
    rows = seqs.where("sym is not null").select(*by, "sym")
    if scope == "all" and nonfailure is not None:
        rows = rows.union(nonfailure.select("sym"))
    n = rows.groupBy(*by, "sym").agg(F.count(F.lit(1)).alias("n"))
    if scope == "all" and counted is not None:
        n = n.union(counted.select("sym", "n")).groupBy("sym").agg(F.sum("n").alias("n"))
    return n.select(*by, "sym", (F.col("n") / F.sum("n").over(Window.partitionBy(*by))).alias("p0"))


def statistic(windowed: DataFrame, p0: DataFrame, dense: bool = False, min_expected: float = 0.0) -> DataFrame:
    """group_id, win, sym, n_i, n, p0, x: the standardised difference of a symbol's count from its prior. dense: symbols that do not occur, too."""
    by = [c for c in ("group_id", "sym") if c in p0.columns]
    cells = windowed.groupBy("group_id", "win", "sym").agg(F.count(F.lit(1)).alias("n_i"))
    if dense:
        pairs = cells.select("group_id", "win").distinct()
        grid = pairs.join(p0, "group_id") if "group_id" in by else pairs.crossJoin(F.broadcast(p0))
        cells = grid.join(cells, ["group_id", "win", "sym"], "left").select("group_id", "win", "sym", F.coalesce("n_i", F.lit(0)).alias("n_i"), "p0")
    else:
        cells = cells.join(F.broadcast(p0), by)  # a row per symbol (and group)
    cells = cells.withColumn("n", F.sum("n_i").over(Window.partitionBy("group_id", "win")))
    expected = F.col("n") * F.col("p0")
    x = (F.col("n_i") - expected) / F.sqrt(expected)
    got = cells.select("group_id", "win", "sym", "n_i", "n", "p0", x.alias("x"))
    return got.where(F.col("n") * F.col("p0") >= min_expected) if min_expected else got


def check(dense: DataFrame) -> DataFrame:
    """group_id, win, weighted_sum (always 0), sum_x2, pearson (equal to sum_x2)."""
    e = F.col("n") * F.col("p0")
    return dense.groupBy("group_id", "win").agg(F.sum(F.sqrt("p0") * F.col("x")).alias("weighted_sum"), F.sum(F.col("x") * F.col("x")).alias("sum_x2"), F.sum((F.col("n_i") - e) * (F.col("n_i") - e) / e).alias("pearson"))


def rules(stat: DataFrame, c: float) -> DataFrame:
    """group_id, win, sym, x, passes."""
    return stat.select("group_id", "win", "sym", "x", (F.col("x") >= c).alias("passes"))


def apply(windowed: DataFrame, rule_rows: DataFrame, combine: str = "any") -> DataFrame:
    """Events (once each) that pass: in any of their windows, or in all."""
    r = rule_rows.where("passes").select("group_id", "win", "sym", F.lit(1).alias("_ok"))
    keep = [c for c in windowed.columns if c != "win"]
    if combine == "any":
        return windowed.join(F.broadcast(r.drop("_ok")), ["group_id", "win", "sym"], "left_semi").select(*keep).distinct()
    got = windowed.join(F.broadcast(r), ["group_id", "win", "sym"], "left")
    return got.groupBy(*keep).agg(F.min(F.coalesce("_ok", F.lit(0))).alias("_all")).where("_all = 1").select(*keep)


def apply_online(seqs: DataFrame, rule_rows: DataFrame, now: str = "t_us", lead: int = LEAD, length: int = LENGTH, step: int | None = None, count: int = COUNT) -> DataFrame:
    """Filtered copies of running sequences, one per group, as if the failure came at now + lead."""
    groups = rule_rows.select("group_id").distinct()
    aged = seqs.withColumn("age_us", F.col(now) + lead - F.col("ts_us")).drop("group_id").crossJoin(F.broadcast(groups))
    # an event at now itself has the age of the lead; it belongs to the nearest window
    aged = aged.withColumn("age_us", F.greatest(F.col("age_us"), F.lit(lead + 1)))
    return apply(windows(aged, length, step, lead, count), rule_rows)


def sweep(windowed: DataFrame, stat: DataFrame, grid: Sequence[float], n_seq: DataFrame) -> DataFrame:
    """c, mean_len: mean length of filtered sequences for all thresholds in one pass; n_seq: one row with n_seq."""
    best = windowed.join(F.broadcast(stat.select("group_id", "win", "sym", "x")), ["group_id", "win", "sym"]).groupBy("seq_id", "event_id").agg(F.max("x").alias("x"))
    sums = best.agg(*[F.count_if(F.col("x") >= c).alias(f"c{k}") for k, c in enumerate(grid)])
    made = F.explode(F.array(*[F.struct(F.lit(float(c)).alias("c"), F.col(f"c{k}").alias("kept")) for k, c in enumerate(grid)]))
    return sums.select(made.alias("x")).select("x.*").crossJoin(F.broadcast(n_seq)).select("c", (F.col("kept") / F.col("n_seq")).alias("mean_len"))


def plateau_start(curve: DataFrame, flat: float = 0.05) -> DataFrame:
    """c, mean_len where the longest flat run strictly between the ends of the curve begins. Flat: the next point lies within `flat` times the top."""
    order = Window.orderBy("c")
    top = F.max("mean_len").over(Window.partitionBy())
    g = curve.select("c", "mean_len", top.alias("top"), F.lead("mean_len").over(order).alias("next"), F.lead("c").over(order).alias("c_next"))
    inside = (F.col("mean_len") < F.col("top") * (1 - flat)) & (F.col("mean_len") > F.col("top") * flat)
    g = g.withColumn("flat", F.coalesce(inside & (F.col("mean_len") - F.col("next") <= flat * F.col("top")), F.lit(False)))
    g = g.withColumn("run", F.sum((~F.col("flat")).cast("int")).over(order.rowsBetween(Window.unboundedPreceding, 0)))
    runs = g.where("flat").groupBy("run").agg(F.min("c").alias("c"), F.max("c_next").alias("end"), F.max_by("mean_len", -F.col("c")).alias("mean_len"))
    return runs.orderBy(F.desc(F.col("end") - F.col("c")), "c").limit(1).select("c", "mean_len")
