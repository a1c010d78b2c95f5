"""MinHash near-duplicates, verified through odd sketches and then exactly.

Words are split at white space, A-Z lower-cased; a document's set is its distinct
runs of five words (fewer words: the one run). Documents are linked whose sets
have Jaccard similarity of at least 75 %.

1. One pass makes, per text, a key of its words, SAMPLES MinHash values, BANDS
   band keys of them, and the odd sketch: bit h(i, value i) of SKETCH bits is
   toggled for each sample, so the XOR of two sketches holds the symmetric
   difference of their samples and its population count tells the similarity.
2. Texts with the same words are one node, whatever their number and ids.
3. In each band bucket members are paired with its smallest id only. Pairs whose
   sketches are far below 75 % (UNLIKE) are dropped, the others are confirmed on
   their full sets, and linked nodes become components.
4. In buckets that still hold several components, members meet others by lot, in
   up to MEETINGS rounds that are linear in the members, while that finds links; then
   all pairs between different components are looked at, as a join whose condition is
   the sketch distance and an upper bound of the similarity from bit maps of the whole
   sets. A bucket of more than SIDE members is dealt to several tasks, SIDE members
   of one side to each. So no link is lost, and pairs inside a component are never
   made. Survivors are confirmed and added.

A pair at 75 % shares no band with probability (1 - 0.75**4)**32 < 1e-5, less
above; a linked pair falls below the sketch limit with about 1e-5 at 75 %, less above.

Null and empty texts, and texts of white space, have an empty set, are linked with
nothing and are their own component. Rows that repeat a doc_id and text are one
document and get the same answer; a doc_id with several texts is a node for each,
and each row gets the answer of its own text, whatever the order of rows. Null ids
take part in no link. An empty table gives no rows. Only doc_id and text are read.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytehash import Words, as_bytes, in_runs, mix
from .components import components
from .scratch import forget, stored

SHINGLE, PERCENT = 5, 75
BANDS, ROWS = 32, 4
SAMPLES = BANDS * ROWS
SKETCH = 1024
#: Linked pairs differ in 60 bits on average or fewer, with a deviation of 9; pairs of similarity one half in 113.
UNLIKE = 100
#: Bits of the maps of whole sets that bound a similarity in the last round.
MAP = 2048
#: Rounds in which members of a bucket meet by lot, in places of about SLOT members, before all pairs between its components are looked at.
MEETINGS, SLOT = 3, 8
#: Members of one side of a large bucket that a task holds against the other side.
SIDE = 4096
CHUNK = 1 << 18

_RANDOM = np.random.default_rng(75)
_FLIP = _RANDOM.integers(1, 2**63, SAMPLES, dtype=np.uint64)
_TIMES = _RANDOM.integers(1, 2**63, SAMPLES, dtype=np.uint64) | np.uint64(1)
_ORDER = np.arange(SAMPLES, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)

FEATURES = "doc_id long, raw long, n_shingles long, key binary, bands array<long>, sketch array<long>"


def min_hashes(shingles: np.ndarray) -> np.ndarray:
    out = np.full(SAMPLES, np.iinfo(np.uint64).max, np.uint64)
    for a in range(0, len(shingles), 4096):
        x = (shingles[a : a + 4096][None, :] ^ _FLIP[:, None]) * _TIMES[:, None]
        np.minimum(out, x.min(axis=1), out=out)
    return out


def odd_sketch(samples: np.ndarray) -> np.ndarray:
    """SKETCH parity bits as signed 64-bit integers."""
    bit = (mix(samples + _ORDER) % np.uint64(SKETCH)).astype(np.int64)
    return np.packbits(np.bincount(bit, minlength=SKETCH) & 1).view(np.int64)


def bit_map(shingles: np.ndarray) -> np.ndarray:
    """MAP bits, set where any shingle falls."""
    return np.packbits(np.bincount((shingles % np.uint64(MAP)).astype(np.int64), minlength=MAP) > 0).view(np.int64)


def estimate(differing: float) -> float:
    """Similarity that a number of differing sketch bits stands for."""
    share = min(differing / SKETCH * 2, 1 - 1e-9)
    return 1 + SKETCH / (4 * SAMPLES) * np.log(1 - share)


def band_keys(samples: np.ndarray) -> np.ndarray:
    h = np.arange(BANDS, dtype=np.uint64)
    for row in samples.reshape(BANDS, ROWS).T:
        h = mix(h * np.uint64(0x9E3779B97F4A7C15) + row)
    return h.view(np.int64)


def rows_of(docs: DataFrame) -> DataFrame:
    """doc_id, text, raw: a hash of the text as it is."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.xxhash64("text").alias("raw"))


def features(docs: DataFrame) -> DataFrame:
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            texts, ids, raw = as_bytes(batch.column("text")), batch.column("doc_id"), batch.column("raw")
            for part in in_runs([len(x) for x in texts], CHUNK):
                words = Words(texts[part])
                sizes, keys, bands, sketches = [], [], [], []
                for k, s in enumerate(words.shingles(SHINGLE)):
                    sizes.append(len(s))
                    if not len(s):
                        keys.append(None), bands.append(None), sketches.append(None)
                        continue
                    samples = min_hashes(s)
                    keys.append(hashlib.md5(b" ".join(texts[part][k].lower().split())).digest())
                    bands.append(band_keys(samples))
                    sketches.append(odd_sketch(samples))
                longs = pa.list_(pa.int64())
                yield pa.RecordBatch.from_arrays([ids[part.start : part.stop], raw[part.start : part.stop], pa.array(sizes, pa.int64()), pa.array(keys, pa.binary()), pa.array(bands, longs), pa.array(sketches, longs)], names=["doc_id", "raw", "n_shingles", "key", "bands", "sketch"])

    return rows_of(docs).mapInArrow(run, FEATURES)


def differing(x: str, y: str):
    """Bits in which two sketch columns differ."""
    return F.expr("+".join(f"bit_count({x}[{k}] ^ {y}[{k}])" for k in range(SKETCH // 64)))


def may_reach(nx: str, x: str, ny: str, y: str):
    """Whether two sets of nx and ny shingles with bit maps x and y can be similar enough. A bit that only one map has is a shingle that only one set has, so no linked pair is turned away."""
    only = lambda a, b: F.expr(f"aggregate(zip_with({a}, {b}, (p, q) -> bit_count(p & ~q)), 0, (s, v) -> s + v)")
    return 100 * (F.col(nx) - only(x, y)) >= PERCENT * (F.col(nx) + only(y, x))


def confirmed(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    """Those of pairs (a, b) whose full sets are similar enough. texts: doc_id, text."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            left, right = as_bytes(batch.column("left")), as_bytes(batch.column("right"))
            keep = np.zeros(batch.num_rows, bool)
            for part in in_runs([len(x) + len(y) for x, y in zip(left, right)], 1 << 20):
                # a text that occurs in many of these pairs is split into its set once
                at: dict[bytes, int] = {}
                for x in (*left[part], *right[part]):
                    at.setdefault(x, len(at))
                sets = Words(list(at)).shingles(SHINGLE)
                for k in range(part.start, part.stop):
                    a, b = sets[at[left[k]]], sets[at[right[k]]]
                    small, large = (a, b) if len(a) < len(b) else (b, a)
                    if 100 * len(small) < PERCENT * len(large):
                        continue
                    where = np.searchsorted(large, small)
                    both = int(np.count_nonzero(large[np.minimum(where, len(large) - 1)] == small))
                    keep[k] = 100 * both >= PERCENT * (len(a) + len(b) - both)
            yield batch.select(["a", "b"]).filter(pa.array(keep))

    t = texts.select(F.col("doc_id").alias("b"), F.col("text").alias("right"))
    u = texts.select(F.col("doc_id").alias("a"), F.col("text").alias("left"))
    return pairs.select("a", "b").join(t, "b").join(u, "a").select("a", "b", "left", "right").mapInArrow(run, "a long, b long")


def bit_maps(texts: DataFrame) -> DataFrame:
    """doc_id, bits of the set of each text."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            texts, ids = as_bytes(batch.column("text")), batch.column("doc_id")
            for part in in_runs([len(x) for x in texts], CHUNK):
                maps = [bit_map(x) for x in Words(texts[part]).shingles(SHINGLE)]
                yield pa.RecordBatch.from_arrays([ids[part.start : part.stop], pa.array(maps, pa.list_(pa.int64()))], names=["doc_id", "bits"])

    return texts.select("doc_id", "text").mapInArrow(run, "doc_id long, bits array<long>")


def slot(k: int):
    """Where a member of a bucket of n is in round k: one of about n / SLOT places."""
    return F.pmod(F.xxhash64("doc_id", F.lit(k)), F.ceil(F.col("n") / SLOT))


def classes(docs: DataFrame) -> DataFrame:
    """doc_id, n_shingles, component_id, kept; one row per row of docs."""
    seen = stored(features(docs), "features")
    same = seen.where("key is not null and doc_id is not null").groupBy("key").agg(F.min(F.struct("doc_id", "raw")).alias("r")).select("key", "r.*")
    # a node's id is the smallest doc_id of its texts; further texts of that doc_id get a negative number
    lead = same.groupBy("doc_id").agg(F.min("key").alias("lead"))
    of_its_own = F.xxhash64("key", "doc_id").bitwiseOR(F.lit(-(2**63)))
    same = stored(same.join(lead, "doc_id").select("key", "doc_id", "raw", F.when(F.col("key") == F.col("lead"), F.col("doc_id")).otherwise(of_its_own).alias("node")), "same")
    nodes = seen.join(same, ["key", "doc_id", "raw"]).dropDuplicates(["node"])
    nodes = stored(nodes.select(F.col("node").alias("doc_id"), "n_shingles", "bands", "sketch"), "nodes")

    buckets = nodes.select("doc_id", F.explode("bands").alias("bucket"))
    shared = stored(buckets.groupBy("bucket").agg(F.min("doc_id").alias("first"), F.max("doc_id").alias("last")).where("first < last").select("bucket", "first"), "buckets")
    members = stored(buckets.join(shared, "bucket"), "members")
    sketches = nodes.select(F.col("doc_id").alias("id"), "sketch")
    sizes_of = nodes.select("doc_id", "n_shingles", "sketch")

    def alike(pairs: DataFrame) -> DataFrame:
        x, y = sketches.toDF("a", "x"), sketches.toDF("b", "y")
        return pairs.join(x, "a").join(y, "b").where(differing("x", "y") < UNLIKE).select("a", "b")

    stars = members.where("doc_id <> first").select(F.col("first").alias("a"), F.col("doc_id").alias("b")).distinct()
    stars = stored(alike(stars), "stars")
    involved = members.select("doc_id").distinct()
    chosen = same.join(involved.withColumnRenamed("doc_id", "node"), "node", "left_semi").select("node", "doc_id", "raw")
    texts = rows_of(docs).join(chosen, ["doc_id", "raw"]).select(F.col("node").alias("doc_id"), "text").dropDuplicates(["doc_id"])
    texts = stored(texts, "texts")
    links = stored(confirmed(stars, texts), "links")

    part = components(links)
    tested, turn, last = stars, 0, False
    while not last:
        # what is left: members of buckets that hold several components
        labelled = members.join(part.withColumnRenamed("id", "doc_id"), "doc_id", "left").select("bucket", "doc_id", F.coalesce("component", "doc_id").alias("component"))
        sizes = labelled.groupBy("bucket").agg(F.min("component").alias("low"), F.max("component").alias("high"), F.count(F.lit(1)).alias("n")).where("low < high").select("bucket", "n")
        mixed = stored(labelled.join(sizes, "bucket").join(sizes_of, "doc_id"), f"mixed{turn}")
        if mixed.isEmpty():
            break
        last = turn >= MEETINGS
        met = stored((all_meet(mixed, texts) if last else meet_by_lot(mixed, turn)).distinct().join(tested, ["a", "b"], "left_anti"), f"met{turn}")
        forget(mixed)
        more = stored(confirmed(met, texts), f"links{turn}")
        tested = tested.union(met)
        if not more.isEmpty():
            links = links.union(more)
            part = components(links)
            turn += 1
        else:
            turn = MEETINGS

    # a component's id is the smallest doc_id of its texts; the sides with a row a component are stored, so that a large component's rows are dealt to several tasks
    part = stored(part.withColumnRenamed("id", "node"), "part")
    linked = stored(same.join(part, "node").select("key", "doc_id", "component"), "linked")
    smallest = stored(linked.groupBy("component").agg(F.min("doc_id").alias("component_id")), "smallest")
    alone = same.join(part, "node", "left_anti").select("key", F.col("doc_id").alias("component_id"))
    by_key = linked.join(smallest, "component").select("key", "component_id").union(alone)
    got = seen.select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.col("key")).alias("key")).join(by_key, "key", "left")
    own = F.coalesce("component_id", "doc_id")
    return got.select("doc_id", "n_shingles", own.alias("component_id"), F.col("doc_id").eqNullSafe(own).alias("kept"))


def meet_by_lot(mixed: DataFrame, turn: int) -> DataFrame:
    """Pairs a < b: each member with one other of its bucket, drawn by lot. Large groups become one component in a few such rounds."""
    y = mixed.select(F.col("bucket").alias("_bucket"), F.col("doc_id").alias("b"), F.col("component").alias("cb"), F.col("sketch").alias("y"), slot(turn).alias("_slot"))
    y = y.groupBy("_bucket", "_slot").agg(F.min_by(F.struct("b", "cb", "y"), F.xxhash64("b", F.lit(turn))).alias("one")).select("_bucket", "_slot", "one.*")
    x = mixed.select("bucket", F.col("doc_id").alias("a"), F.col("component").alias("ca"), F.col("sketch").alias("x"), slot(turn).alias("slot"))
    same = (F.col("bucket") == F.col("_bucket")) & (F.col("slot") == F.col("_slot"))
    return x.join(y, same & (F.col("ca") != F.col("cb")) & (differing("x", "y") < UNLIKE)).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))


def all_meet(mixed: DataFrame, texts: DataFrame) -> DataFrame:
    """Pairs a < b of a bucket, between different components, that sketches and bit maps do not rule out."""
    both = mixed.join(bit_maps(texts.join(mixed.select("doc_id").distinct(), "doc_id", "left_semi")), "doc_id")
    sides = F.ceil(F.col("n") / SIDE).cast("int")
    x = both.select("bucket", F.col("doc_id").alias("a"), F.col("component").alias("ca"), F.col("sketch").alias("x"), F.col("n_shingles").alias("na"), F.col("bits").alias("bx"), F.pmod(F.xxhash64("doc_id"), sides).cast("int").alias("side"))
    y = both.select(F.col("bucket").alias("_bucket"), F.col("doc_id").alias("b"), F.col("component").alias("cb"), F.col("sketch").alias("y"), F.col("n_shingles").alias("nb"), F.col("bits").alias("by"), F.explode(F.sequence(F.lit(0), sides - 1)).alias("_side"))
    same = (F.col("bucket") == F.col("_bucket")) & (F.col("side") == F.col("_side"))
    where = (F.col("ca") != F.col("cb")) & (F.col("a") < F.col("b")) & (differing("x", "y") < UNLIKE) & may_reach("na", "bx", "nb", "by")
    return x.join(y, same & where).select("a", "b")


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(spark.read.parquet(f"{sf_dir}/documents.parquet"))


ORACLE = r"""
with recursive d as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w
  from documents),
s as (
  select distinct doc_id, array_to_string(w[k:k + least(len(w), 5) - 1], ' ') as g
  from (select doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) as k from d where len(w) > 0)),
n as (select doc_id, count(*) as n from s group by doc_id),
rare as (select g from s group by g having count(*) > 1),
r as (select s.* from s join rare using (g)),
c as (select x.doc_id as a, y.doc_id as b, count(*) as both_ from r x join r y on x.g = y.g and x.doc_id < y.doc_id group by all),
e as (select a, b from c join n p on p.doc_id = a join n q on q.doc_id = b where 100 * both_ >= 75 * (p.n + q.n - both_)),
f as (select a, b from e union all select b, a from e),
walk as (select a as doc_id, b as reach from f union select w.doc_id, f.b from walk w join f on f.a = w.reach),
m as (select doc_id, min(reach) as low from walk group by doc_id)
select d.doc_id, coalesce(n.n, 0)::bigint as n_shingles, least(d.doc_id, coalesce(m.low, d.doc_id)) as component_id,
  d.doc_id <= coalesce(m.low, d.doc_id) as kept
from d left join n using (doc_id) left join m using (doc_id)
"""
