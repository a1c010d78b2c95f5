"""Integer error IDs for messages by Levenshtein distance.

Everything quadratic runs on the dictionary of distinct masked messages, never on
records. ``tau`` is an absolute number of edits, ``rho`` a share of the longer
message's length.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..plans.components import components
from ..plans.scale import numbered
from ..plans.scratch import stored

#: Up to this many distinct messages all pairs are compared; beyond, only those that share a segment.
BRUTE_LIMIT = 5000
#: Edges that one driver-side pass (leader, complete) may take; both are for dictionaries of a few thousand messages.
DRIVER_LIMIT = 200_000
#: Dictionary entries that are sent to all executors when records are stamped.
BROADCAST_LIMIT = 1_000_000


def dictionary(records: DataFrame, masked: str = "masked", raw: str = "msg", at: str = "ts_us") -> DataFrame:
    """masked, n_records, first_us, sample (the first raw message)."""
    return records.groupBy(F.col(masked).alias("masked")).agg(F.count(F.lit(1)).alias("n_records"), F.min(at).alias("first_us"), F.min_by(raw, F.struct(F.col(at), F.col(raw))).alias("sample"))


def pairs(messages: DataFrame, tau: int | None = 2, rho: float | None = None, strategy: str = "auto", recall: float = 0.99) -> DataFrame:
    """a, b, dist: pairs of distinct masked messages within the threshold, a < b.

    strategy: brute (all pairs), length (only of lengths within tau), segment (a pair within tau edits shares one of tau + 1 segments; none is lost),
    minhash (q-gram candidates; some may be lost), auto.
    """
    m = messages.select(F.col("masked")).where("masked is not null").distinct()
    if rho is not None:
        return _relative(m, rho)
    if strategy == "auto":
        strategy = "brute" if m.count() <= BRUTE_LIMIT else "segment"
    make = {"brute": _brute, "length": _length, "segment": _segment, "minhash": _minhash}[strategy]
    return make(m, tau) if strategy != "minhash" else make(m, tau, recall)


def _verified(candidates: DataFrame, tau: int) -> DataFrame:
    return candidates.withColumn("dist", F.expr(f"levenshtein(a, b, {int(tau)})")).where("dist >= 0").select("a", "b", "dist")


def _brute(m: DataFrame, tau: int) -> DataFrame:
    return _verified(m.select(F.col("masked").alias("a")).join(m.select(F.col("masked").alias("b")), F.col("a") < F.col("b")), tau)


def _length(m: DataFrame, tau: int) -> DataFrame:
    """Lengths are dealt to buckets tau + 1 wide; only a bucket and the next can hold a pair."""
    n = F.length("masked")
    bucket = F.floor(n / (tau + 1))
    x = m.select(F.col("masked").alias("x"), n.alias("nx"), bucket.alias("bucket"))
    y = m.select(F.col("masked").alias("y"), n.alias("ny"), F.explode(F.array(bucket, bucket + 1)).alias("bucket"))
    got = x.join(y, "bucket").where((F.abs(F.col("nx") - F.col("ny")) <= tau) & (F.col("x") != F.col("y")))
    return _verified(got.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct(), tau)


def _start(length: Column, i: Column, k: int) -> Column:
    """Where segment i of k begins in a string of that length: the last length % k segments are one longer."""
    base, rest = F.floor(length / k), length % k
    return (i * base + F.greatest(F.lit(0), i - (k - rest))).cast("int")


def _size(length: Column, i: Column, k: int) -> Column:
    return (F.floor(length / k) + F.when(i >= k - length % k, 1).otherwise(0)).cast("int")


def _segment(m: DataFrame, tau: int) -> DataFrame:
    near, _ = near_by_number(m, tau)
    return near.select("a", "b", "dist")


def near_by_number(m: DataFrame, tau: int) -> tuple[DataFrame, DataFrame]:
    """(ia, ib, a, b, dist of pairs within tau edits, a < b; id, masked) of distinct messages.

    Messages are cut into tau + 1 segments, one of which a pair within tau edits shares. Keys of segments and numbers of messages are shuffled, no texts; only messages of a candidate pair are read again.
    """
    m = stored(m.select(F.monotonically_increasing_id().alias("id"), "masked"), "messages")
    found = stored(_candidates(m, tau), "candidates")
    used = found.select(F.explode(F.array("ix", "iy")).alias("id")).distinct()
    used = F.broadcast(used) if used.limit(BROADCAST_LIMIT + 1).count() <= BROADCAST_LIMIT else used
    texts = stored(m.join(used, "id", "left_semi"), "texts")
    pairs = found.join(texts.toDF("ix", "x"), "ix").join(texts.toDF("iy", "y"), "iy")
    first = F.col("x") < F.col("y")
    pairs = pairs.select(F.when(first, F.col("ix")).otherwise(F.col("iy")).alias("ia"), F.when(first, F.col("iy")).otherwise(F.col("ix")).alias("ib"), F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
    return pairs.withColumn("dist", F.expr(f"levenshtein(a, b, {int(tau)})")).where("dist >= 0").select("ia", "ib", "a", "b", "dist"), m


def _candidates(m: DataFrame, tau: int) -> DataFrame:
    """ix < iy: numbers of messages that share a segment where tau edits can put it.

    Of edits that leave segment i as it is, i lie before it at most, or it is not the first such segment; tau - i lie after it, or it is not the last. So its shift is within i from its place
    counted from the front, and within tau - i from that counted from the end (twelve keys a message for two edits, not 45).
    """
    k = tau + 1
    m = m.withColumn("n", F.length("masked"))
    numbers, key = F.array(*[F.lit(i) for i in range(k)]), lambda text, begin, size: F.xxhash64("n", "i", F.substring(text, begin + 1, size))
    start, size = _start(F.col("n"), F.col("i"), k), _size(F.col("n"), F.col("i"), k)
    index = m.where(F.col("n") >= k).select("id", "masked", "n", F.explode(numbers).alias("i")).select(F.col("id").alias("ix"), key(F.col("masked"), start, size).alias("key"))
    probe = m.where(F.col("n") >= k).select("id", "masked", F.col("n").alias("ny"), F.explode(F.sequence(F.greatest(F.lit(k), F.col("n") - tau), F.col("n"))).alias("n"))
    more = F.col("ny") - F.col("n")
    low, high = F.greatest(-F.col("i"), more - (tau - F.col("i"))), F.least(F.col("i"), more + (tau - F.col("i")))
    probe = probe.select("id", "masked", "ny", "n", F.explode(numbers).alias("i")).where(low <= high)
    probe = probe.select("id", "masked", "ny", "n", "i", F.explode(F.sequence(low, high)).alias("s"))
    begin = start + F.col("s")
    probe = probe.where((begin >= 0) & (begin + size <= F.col("ny"))).select(F.col("id").alias("iy"), key(F.col("masked"), begin, size).alias("key"))
    got = index.join(probe, "key").where("ix <> iy").select("ix", "iy")
    # messages too short to be cut are compared with all that are near in length
    short = m.where(F.col("n") < k).select(F.col("id").alias("ix"))
    near = m.where(F.col("n") < k + tau).select(F.col("id").alias("iy"))
    got = got.union(short.join(near, F.col("ix") != F.col("iy")).select("ix", "iy"))
    return got.select(F.least("ix", "iy").alias("ix"), F.greatest("ix", "iy").alias("iy")).distinct()


def count_ids(messages: DataFrame, tau: int) -> DataFrame:
    """n2, n3: how many distinct messages, and how many IDs assign_ids gives them by transitive links, without naming the IDs: those of no edge, and the components of the others."""
    m = messages.select("masked").where("masked is not null").distinct()
    near, m = near_by_number(m, tau)
    part = components(near.select(F.col("ia").alias("a"), F.col("ib").alias("b")))
    linked = part.agg(F.count(F.lit(1)).alias("linked"), F.count_distinct("component").alias("groups"))
    return m.agg(F.count(F.lit(1)).alias("n2")).crossJoin(linked).select("n2", (F.col("n2") - F.col("linked") + F.col("groups")).alias("n3"))


def q_grams(column: str | Column, q: int = 3) -> Column:
    """Distinct q-grams of a padded message."""
    c = F.concat(F.lit("#" * (q - 1)), F.col(column) if isinstance(column, str) else column, F.lit("#" * (q - 1)))
    return F.array_distinct(F.transform(F.sequence(F.lit(1), F.length(c) - q + 1), lambda i: F.substring(c, i, q)))


def _minhash(m: DataFrame, tau: int, recall: float) -> DataFrame:
    from pyspark.ml.feature import HashingTF, MinHashLSH

    grams = m.withColumn("grams", q_grams("masked"))
    vectors = HashingTF(inputCol="grams", outputCol="v", binary=True, numFeatures=1 << 18).transform(grams)
    lsh = MinHashLSH(inputCol="v", outputCol="h", numHashTables=max(1, round(3 / (1 - recall + 0.05))), seed=7).fit(vectors)
    near = lsh.approxSimilarityJoin(vectors, vectors, 0.9).where("datasetA.masked < datasetB.masked")
    return _verified(near.select(F.col("datasetA.masked").alias("a"), F.col("datasetB.masked").alias("b")).distinct(), tau)


def _relative(m: DataFrame, rho: float) -> DataFrame:
    """Lengths are dealt to bands that grow by a fifth; a pair's threshold is verified with its own length."""
    n = F.length("masked")
    band = F.floor(F.log(F.greatest(n, F.lit(1))) / F.log(F.lit(1.2)))
    reach = 1 + int(-(math.log(max(1e-9, 1 - rho))) / math.log(1.2)) if rho < 1 else 10**6
    x = m.select(F.col("masked").alias("x"), band.alias("band"))
    y = m.select(F.col("masked").alias("y"), F.explode(F.sequence(band, band + min(reach, 60))).alias("band"))
    got = x.join(y, "band").where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    return got.withColumn("dist", F.levenshtein("a", "b")).where(F.col("dist") <= F.floor(F.lit(rho) * F.greatest(F.length("a"), F.length("b"))))


def assign_ids(messages: DataFrame, edges: DataFrame, link: str = "transitive") -> DataFrame:
    """masked, error_id: numbers from 1 in the order of each group's smallest message.

    link: transitive (connected by edges), leader (in order, each joins the first leader it has an edge with), complete (all pairs of a group have an edge).
    """
    m = messages.select("masked").where("masked is not null").distinct()
    if link == "transitive":
        roots = _transitive(m, edges)
    else:
        roots = _greedy(m, edges, link)
    return roots.join(numbered(roots, "root", "error_id"), "root").select("masked", "error_id")


def _transitive(m: DataFrame, edges: DataFrame) -> DataFrame:
    """masked, root. Up to DRIVER_LIMIT edges are joined up on the driver; more, in rounds on numbers of the messages."""
    edges = stored(edges.select("a", "b"), "near")
    found = edges.limit(DRIVER_LIMIT + 1).collect()
    if len(found) <= DRIVER_LIMIT:
        root: dict[str, str] = {}

        def top(x: str) -> str:
            while root.setdefault(x, x) != x:
                root[x] = x = root[root[x]]
            return x

        for r in found:
            x, y = sorted((top(r["a"]), top(r["b"])))
            root[y] = x
        known = m.sparkSession.createDataFrame([(x, top(x)) for x in root], "masked string, root string")
        return m.join(F.broadcast(known), "masked", "left").select("masked", F.coalesce("root", "masked").alias("root"))
    ids = stored(numbered(m, "masked", "id"), "messages")
    na, nb = ids.toDF("a", "ia"), ids.toDF("b", "ib")
    part = components(edges.join(na, "a").join(nb, "b").select(F.col("ia").alias("a"), F.col("ib").alias("b")))
    got = ids.join(part, "id", "left").select("masked", F.coalesce("component", "id").alias("root_id"))
    return got.join(ids.select(F.col("masked").alias("root"), F.col("id").alias("root_id")), "root_id").select("masked", "root")


def _greedy(m: DataFrame, edges: DataFrame, link: str) -> DataFrame:
    """Sequential by definition: dictionary and edges go to the driver, which their limits allow."""
    near: dict[str, set] = {}
    found = edges.select("a", "b").limit(DRIVER_LIMIT + 1).collect()
    words = sorted(r["masked"] for r in m.limit(DRIVER_LIMIT + 1).collect())
    if len(found) > DRIVER_LIMIT or len(words) > DRIVER_LIMIT:
        raise ValueError(f"link={link} takes at most {DRIVER_LIMIT} messages and edges; use transitive")
    for r in found:
        near.setdefault(r["a"], set()).add(r["b"])
        near.setdefault(r["b"], set()).add(r["a"])
    groups: list[list[str]] = []
    for w in words:
        mine = near.get(w, set())
        fits = (lambda g: g[0] in mine) if link == "leader" else (lambda g: all(x in mine for x in g))
        for g in groups:
            if fits(g):
                g.append(w)
                break
        else:
            groups.append([w])
    return m.sparkSession.createDataFrame([(w, g[0]) for g in groups for w in g], "masked string, root string")


def stamp(records: DataFrame, ids: DataFrame, masked: str = "masked") -> DataFrame:
    """records with error_id (null where the message is not in the dictionary)."""
    small = ids.limit(BROADCAST_LIMIT + 1).count() <= BROADCAST_LIMIT
    right = ids.select(F.col("masked").alias("_m"), "error_id")
    right = F.broadcast(right) if small else right.hint("shuffle_hash")
    return records.join(right, records[masked] == F.col("_m"), "left").drop("_m")


def lookup(unseen: DataFrame, ids: DataFrame, tau: int = 2, unknown: str = "new") -> DataFrame:
    """masked, error_id for messages that may be new: the nearest entry within tau edits (ties: the smallest id), else a new number (or null)."""
    u = unseen.select("masked").where("masked is not null").distinct()
    known = u.join(ids.select("masked", "error_id"), "masked")
    new = u.join(ids.select("masked"), "masked", "left_anti").withColumn("_new", F.lit(True))
    all_ = new.select("masked").union(ids.select("masked"))
    near = pairs(all_, tau, strategy="segment")
    both = near.union(near.select("b", "a", "dist")).toDF("masked", "entry", "dist")
    hit = both.join(new, "masked", "left_semi").join(ids.select(F.col("masked").alias("entry"), "error_id"), "entry")
    best = hit.groupBy("masked").agg(F.min(F.struct("dist", "error_id")).alias("best")).select("masked", "best.error_id")
    got = known.union(best)
    rest = new.select("masked").join(best.select("masked"), "masked", "left_anti")
    if unknown != "new":
        return got.union(rest.select("masked", F.lit(None).cast("long")))
    top = ids.agg(F.max("error_id").alias("top"))
    number = F.row_number().over(Window.orderBy("masked"))
    return got.union(rest.select("masked", number.alias("k")).crossJoin(F.broadcast(top)).select("masked", (F.col("k") + F.coalesce("top", F.lit(0))).cast("long")))


def sweep(messages: DataFrame, taus: Sequence[int]) -> DataFrame:
    """tau, n_ids: one pass of pairs at the largest threshold serves all."""
    edges = pairs(messages, max(taus))
    out = None
    for t in taus:
        n = assign_ids(messages, edges.where(F.col("dist") <= t)).agg(F.count_distinct("error_id").alias("n_ids")).select(F.lit(t).alias("tau"), "n_ids")
        out = n if out is None else out.union(n)
    return out


def similarity_matrix(ids: DataFrame, limit: int = 200) -> DataFrame:
    """row_pos, col_pos, dist, same_id of a selection of at most `limit` messages in the order of (error_id, masked): data of a similarity plot."""
    order = Window.orderBy("error_id", "masked")
    s = ids.select("masked", "error_id", F.row_number().over(order).alias("pos")).where(F.col("pos") <= limit)
    a, b = s.toDF("ma", "ia", "row_pos"), s.toDF("mb", "ib", "col_pos")
    return a.crossJoin(b).select("row_pos", "col_pos", F.levenshtein("ma", "mb").alias("dist"), (F.col("ia") == F.col("ib")).alias("same_id"))


def review_sample(ids: DataFrame, k: int = 3) -> DataFrame:
    """error_id, rank, masked: k messages of each ID to be checked by eye."""
    r = F.row_number().over(Window.partitionBy("error_id").orderBy("masked"))
    return ids.select("error_id", r.alias("rank"), "masked").where(F.col("rank") <= k)


def compare(messages: DataFrame, tau: int, spark: SparkSession | None = None) -> DataFrame:
    """strategy, n_pairs, n_lost of each way to find pairs."""
    exact = pairs(messages, tau, strategy="brute")
    out = None
    for name in ("brute", "length", "segment", "minhash"):
        got = pairs(messages, tau, strategy=name)
        row = got.agg(F.count(F.lit(1)).alias("n_pairs")).crossJoin(exact.join(got, ["a", "b"], "left_anti").agg(F.count(F.lit(1)).alias("n_lost")))
        row = row.select(F.lit(name).alias("strategy"), "n_pairs", "n_lost")
        out = row if out is None else out.union(row)
    return out
