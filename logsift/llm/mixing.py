"""Mixing sources to target weights: a time-varying curriculum.

Each source has a weight schedule over training time 0..1, given as knots of a
piecewise linear function. Its integral is the source's cumulative demand; a
document whose words begin after x words of its source is due when the demand
reaches x, so its position is the inverse of the integral at x. Documents are
range-sorted by that position.

Shares: the mix has `budget` times all words; a source gets a share by weight, at
most `most` passes over itself, and what is above goes to the others by weight.
A source is taken in the order of md5(doc_id), pass after pass; whole documents
are taken while their middle lies within the target.

Prefix sums over a source never put a source in one task: documents are dealt to
ranges of md5 of about ROWS_A_RANGE, sums of the ranges are added up, and only the
documents of one range are sorted together.

Null texts have size 0; null sources are a source of their own, last in order;
null ids sort as the empty string; repeated rows are taken each; an empty table
gives no rows. Extra columns of any name are kept by `mixed`, ignored by `plan`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .scratch import stored

WORD = r"[^\x20\x09-\x0D]+"
ROWS_A_RANGE = 2000
#: Sources (about 100 bytes each) whose targets are sent to all executors; more are joined.
BROADCAST_SOURCES = 200_000
#: Weight at the knots of training time, by class of source (its rank modulo 3): falling, level, rising. Each has the mean 1.
KNOTS = (0.0, 0.5, 1.0)
SCHEDULES = ((1.5, 1.0, 0.5), (1.0, 1.0, 1.0), (0.5, 1.0, 1.5))


def size_of(text) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def invert_demand(share: Column, knots: tuple, heights: tuple) -> Column:
    """The time at which the integral of a piecewise linear schedule reaches share (0..1) of the whole."""
    area = [(b - a) * (u + v) / 2 for a, b, u, v in zip(knots, knots[1:], heights, heights[1:])]
    total, before, out = sum(area), 0.0, None
    for k, (a, b, u, v, part) in enumerate(zip(knots, knots[1:], heights, heights[1:], area)):
        left = share * total - F.lit(before)
        slope = (v - u) / (b - a)
        step = (F.sqrt(F.greatest(F.lit(0.0), u * u + 2 * slope * left)) - u) / slope if abs(slope) > 1e-12 else left / max(u, 1e-12)
        here = F.lit(float(a)) + F.least(F.greatest(step, F.lit(0.0)), F.lit(float(b - a)))
        before += part
        out = F.when(share * total <= before, here) if out is None else out.when(share * total <= before, here)
        last = here
    return out.otherwise(last)


def targets(docs: DataFrame, weights: tuple = (5, 2, 1), budget: float = 1.5, most: float = 2.0) -> DataFrame:
    """docs: source, size. One row per source: source, rank, n_docs, source_size, weight, target."""
    per = docs.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_docs"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    per = per.withColumn("rank", F.row_number().over(order) - 1)
    per = per.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("rank") % len(weights) + 1).cast("int")))
    # sources reach their cap in the order of cap / weight; the level is found where the next one no longer does
    per = per.withColumn("cap", F.lit(float(most)) * F.col("source_size"))
    by_level = Window.orderBy((F.col("cap") / F.col("weight")).asc(), F.col("rank").asc())
    whole = Window.partitionBy()
    per = per.withColumn("capped", F.coalesce(F.sum("cap").over(by_level.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
    per = per.withColumn("open", F.sum("weight").over(by_level.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
    per = per.withColumn("total", F.lit(float(budget)) * F.sum("source_size").over(whole))
    per = per.withColumn("level", (F.col("total") - F.col("capped")) / F.col("open"))
    # the first source, in that order, whose cap is above its level fixes the level of all that follow
    below = F.col("level") * F.col("weight") <= F.col("cap")
    per = per.withColumn("held", F.min(F.when(below, F.struct(F.col("cap") / F.col("weight"), F.col("rank"), F.col("level")))).over(whole))
    per = per.withColumn("target", F.when(F.col("held").isNull(), F.col("cap")).otherwise(F.least(F.col("cap"), F.col("weight") * F.col("held.level"))))
    return per.select("source", "rank", "n_docs", "source_size", "weight", "target")


def plan(docs: DataFrame, weights: tuple = (5, 2, 1), budget: float = 1.5, most: float = 2.0) -> DataFrame:
    """docs: doc_id, source, size. Adds source_size, target, passes (how often it is taken), taken, position (of the first pass, null if none)."""
    docs = docs.select("doc_id", "source", "size", F.coalesce(F.md5(F.col("doc_id").cast("string")), F.lit("")).alias("key"))
    docs = stored(docs, "sizes")  # texts are read once
    tg = stored(targets(docs, weights, budget, most).withColumn("same", F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n"))), "targets")
    tg = F.broadcast(tg) if tg.count() <= BROADCAST_SOURCES else tg
    docs = docs.withColumn("same", F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n"))).drop("source")
    docs = docs.join(tg, "same")
    spread = F.conv(F.substring("key", 1, 8), 16, 10).cast("double") / F.lit(2.0**32)
    docs = docs.withColumn("range", F.floor(F.coalesce(spread, F.lit(0.0)) * F.ceil(F.col("n_docs") / ROWS_A_RANGE)))
    sums = docs.groupBy("same", "range").agg(F.sum("size").alias("sum"))
    begin = F.sum("sum").over(Window.partitionBy("same").orderBy("range").rowsBetween(Window.unboundedPreceding, -1))
    sums = sums.select("same", "range", F.coalesce(begin, F.lit(0)).alias("begin"))
    docs = docs.join(sums, ["same", "range"])
    inside = F.sum("size").over(Window.partitionBy("same", "range").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    docs = docs.withColumn("x", F.col("begin") + inside - F.col("size"))
    # pass k begins at k * source_size; the document is taken in it if its middle lies below the target
    room = (F.col("target") - F.col("x") - F.col("size") / 2.0) / F.col("source_size")
    passes = F.when(F.col("source_size") > 0, F.least(F.lit(int(most)), F.greatest(F.lit(0), F.ceil(room)))).otherwise(F.lit(1)).cast("int")
    docs = docs.withColumn("passes", passes).withColumn("taken", F.col("passes") * F.col("size"))
    return docs.withColumn("position", position_of(F.lit(0))).drop("same", "range", "key", "begin")


def position_of(k: Column) -> Column:
    """Training position of pass k of a planned document."""
    share = F.when(F.col("target") > 0, F.least(F.lit(1.0), (F.col("x") + k * F.col("source_size")) / F.col("target"))).otherwise(F.lit(0.0))
    kind = F.col("rank") % len(SCHEDULES)
    out = F.when(kind == 0, invert_demand(share, KNOTS, SCHEDULES[0]))
    for n in range(1, len(SCHEDULES)):
        out = out.when(kind == n, invert_demand(share, KNOTS, SCHEDULES[n]))
    return out


def schedule(planned: DataFrame) -> DataFrame:
    """_row, pass, position, words of every document at every pass the plan takes, range-sorted by position: the order of training, without texts. planned: with a number _row of each row."""
    due = planned.where("passes > 0").select("_row", "doc_id", "size", F.posexplode(F.transform(F.sequence(F.lit(0), F.col("passes") - 1), position_of)).alias("pass", "position"))
    return due.repartitionByRange("position", "doc_id", "_row").sortWithinPartitions("position", "doc_id", "_row").select("_row", "pass", "position", F.col("size").alias("words"))


def mixed(docs: DataFrame, **how) -> DataFrame:
    """The rows of docs, each as often as the plan takes it, range-sorted by training position; the columns of docs."""
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("_row"), F.col("doc_id").alias("_id"))
    sized = docs.select("doc_id", "source", size_of(F.col("text")).alias("size"))
    placed = plan(sized, **how).where("passes > 0").select(F.col("doc_id").alias("_at"), F.posexplode(F.transform(F.sequence(F.lit(0), F.col("passes") - 1), position_of)).alias("_pass", "_position"))
    placed = placed.dropDuplicates(["_at", "_pass"])
    return rows.join(placed, F.col("_id").eqNullSafe(F.col("_at"))).repartitionByRange("_position", "_id").sortWithinPartitions("_position", "_id").select("_row.*")


def op8_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    planned = plan(docs.select("doc_id", "source", size_of(F.col("text")).alias("size")))
    planned = stored(planned.withColumn("_row", F.monotonically_increasing_id()), "plan")
    # what is taken is read from the mix as it was laid out in the order of training
    mix = stored(schedule(planned), "mix").groupBy("_row").agg(F.sum("words").alias("taken"), F.min("position").alias("due"))
    got = planned.drop("taken", "position").join(mix, "_row", "left")
    position = F.coalesce("due", position_of(F.lit(0)))  # of documents that are not taken: when their words would be due
    return got.select("doc_id", "size", "source_size", F.round("target", 3).alias("target"), F.coalesce("taken", F.lit(0)).cast("long").alias("taken"), F.round(position, 6).alias("position"))


def _sql_invert(share: str, kind: int) -> str:
    parts, before = [], 0.0
    h = SCHEDULES[kind]
    for a, b, u, v in zip(KNOTS, KNOTS[1:], h, h[1:]):
        slope, area = (v - u) / (b - a), (b - a) * (u + v) / 2
        left = f"({share} - {before})"
        step = f"(sqrt(greatest(0.0, {u * u}::double + {2 * slope}::double * {left})) - {u}) / ({slope}::double)" if slope else f"{left} / {u}"
        parts.append((before + area, f"{a} + least(greatest({step}, 0.0), {b - a})"))
        before += area
    return f"case when {share} <= {parts[0][0]} then {parts[0][1]} else {parts[1][1]} end"


ORACLE = f"""
with d as (
  select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0)::bigint as size, md5(doc_id::varchar) as key from documents),
s as (
  select source, sum(size)::double as source_size, row_number() over (order by source nulls last) - 1 as rank from d group by source),
w as (select *, [5.0, 2.0, 1.0][(rank % 3 + 1)::int]::double as weight, 2.0::double * source_size as cap from s),
l as (
  select *, (1.5::double * (select sum(source_size) from w)
             - coalesce((select sum(v.cap) from w v where v.cap / v.weight < w.cap / w.weight or (v.cap / v.weight = w.cap / w.weight and v.rank < w.rank)), 0))
           / (select sum(v.weight) from w v where v.cap / v.weight > w.cap / w.weight or (v.cap / v.weight = w.cap / w.weight and v.rank >= w.rank)) as level
  from w),
h as (select level from l where level * weight <= cap order by cap / weight, rank limit 1),
t as (select source, source_size, rank, least(cap, weight * (select level from h)) as target from l),
x as (
  select d.doc_id, d.size, t.source_size, t.target, t.rank,
    (sum(d.size) over (partition by d.source order by d.key, d.doc_id, d.size rows unbounded preceding) - d.size)::double as x
  from d join t on d.source is not distinct from t.source)
, y as (
select *, case when source_size > 0 then least(2, greatest(0, ceil((target - x - size / 2.0::double) / source_size)))::bigint else 1 end as passes,
  case when target > 0 then least(1.0::double, x / target) else 0.0::double end as share from x)
select doc_id, size, source_size::bigint as source_size, round(target, 3) as target, (passes * size)::bigint as taken,
  round(case when rank % 3 = 0 then {_sql_invert("share", 0)} when rank % 3 = 1 then {_sql_invert("share", 1)} else {_sql_invert("share", 2)} end, 6) as position
from y
"""
