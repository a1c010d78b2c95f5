"""Improbable-feature digests of texts.

Every WINDOW-byte window of a text has an entropy; how common that entropy is over
all documents ranks the window, rarest first. A window that is the leftmost
rarest of at least VOTES of the runs of NEAR positions around it is a feature.
Features go into a chain of Bloom filters of BITS bits and HASHES hashes, a new
filter after FULL features. The likeness of two digests is the mean, over the
filters of the shorter chain, of the best overlap with a filter of the other
chain, normalised so that what is expected by chance is 0 and one filter
containing the other is 1. Equal digests have likeness 1.

Texts shorter than WINDOW bytes have one feature, the whole text. Null and empty
texts have an empty digest, like only to an empty one (1; else 0). Repeated rows
have equal digests. An empty table gives no rows. Only doc_id and text are read,
so other columns do not clash; null doc_ids sort first.

The census of entropies is a pass over all documents that returns at most LEVELS
rows; it can be stored and given again, so that digests of several runs compare.
"""

from __future__ import annotations

import base64
import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytehash import as_bytes, in_runs, mix

WINDOW, NEAR, VOTES = 32, 32, 8
BITS, HASHES, FULL = 2048, 5, 160
LEVELS = 1001
CHUNK = 1 << 17

_C = np.arange(WINDOW + 1, dtype=np.float64)
_PART = np.where(_C > 0, _C * np.log2(np.maximum(_C, 1)), 0.0)
_ADD = np.round(np.diff(_PART, append=0) * 2**20).astype(np.int64)  # change of sum c log c when a count grows from c


def levels(raw: np.ndarray) -> np.ndarray:
    """Entropy of each window, by start, on a scale of LEVELS steps."""
    n = len(raw) - WINDOW + 1
    if n <= 0:
        return np.zeros(0, np.int16)
    before = np.zeros(len(raw), np.uint8)  # how often the byte occurs in the WINDOW - 1 before it
    after = np.zeros(len(raw), np.uint8)
    for k in range(1, WINDOW):
        same = (raw[k:] == raw[:-k]).view(np.uint8)
        before[k:] += same
        after[:-k] += same
    # the first window byte by byte, then one byte leaves and one enters
    start = _ADD[[int(np.count_nonzero(raw[:k] == raw[k])) for k in range(WINDOW)]].sum()
    step = _ADD[before[WINDOW:]] - _ADD[after[: n - 1]]
    total = np.empty(n, np.int64)
    total[0] = start
    total[1:] = start + np.cumsum(step)
    entropy = np.log2(WINDOW) - total / (WINDOW * 2.0**20)
    return np.clip(np.rint(entropy * ((LEVELS - 1) / np.log2(WINDOW))), 0, LEVELS - 1).astype(np.int16)


def census(docs: DataFrame) -> DataFrame:
    """level, n: windows of all documents by entropy."""

    def count(batches):
        import pyarrow as pa

        seen = np.zeros(LEVELS, np.int64)
        for batch in batches:
            texts = as_bytes(batch.column("text"))
            for run in in_runs([len(x) for x in texts], CHUNK):
                raw, inside = joined(texts[run])
                seen += np.bincount(levels(raw)[inside], minlength=LEVELS)
        found = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(found, pa.int32()), pa.array(seen[found], pa.int64())], names=["level", "n"])

    return docs.select("text").mapInArrow(count, "level int, n long").groupBy("level").agg(F.sum("n").alias("n"))


def ranks(counts: dict[int, int]) -> np.ndarray:
    """Rank of each entropy level: the rarest has 0; levels never seen come after all."""
    order = sorted(range(LEVELS), key=lambda x: (counts.get(x, 0) == 0, counts.get(x, 0), x))
    out = np.empty(LEVELS, np.int64)
    out[order] = np.arange(LEVELS)
    return out


def joined(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """The texts one after another, and the starts of windows that lie within one."""
    raw = np.frombuffer(b"".join(texts), np.uint8)
    size = np.array([len(x) for x in texts], np.int64)
    ends = np.cumsum(size)
    ok = np.zeros(len(raw) + 1, np.int32)
    for a, b in zip(ends - size, ends - WINDOW + 1):
        if b > a:
            ok[a] += 1
            ok[b] -= 1
    return raw, np.flatnonzero(np.cumsum(ok[:-1]))


def features(texts: list[bytes], rank: np.ndarray) -> list[np.ndarray]:
    """Sorted distinct 64-bit hashes of each text's features, in the order of their positions."""
    raw, inside = joined(texts)
    out: list[np.ndarray] = []
    size = np.array([len(x) for x in texts], np.int64)
    windows = np.maximum(size - WINDOW + 1, 0)
    # positions of all windows, one text after another, each padded so that runs do not cross
    first = np.cumsum(windows + NEAR) - (windows + NEAR)
    key = np.full(int((windows + NEAR).sum()), np.iinfo(np.int64).max, np.int64)
    if len(inside):
        slot = np.repeat(first - (np.cumsum(windows) - windows), windows) + np.arange(len(inside))
        key[slot] = (rank[levels(raw)[inside]] << 32) | slot
    least = key
    for k in range(NEAR.bit_length() - 1):  # minimum over runs of NEAR, by doubling
        shift = 1 << k
        least = np.minimum(least[:-shift], least[shift:]) if len(least) > shift else least[:0]
    if len(inside):
        mine = least[slot[slot < len(least)]]
        votes = np.bincount(mine & 0xFFFFFFFF, minlength=len(key))
        chosen = np.flatnonzero(votes[slot] >= np.minimum(VOTES, np.repeat(windows, windows)))
        at = inside[chosen]
        words = np.lib.stride_tricks.as_strided(raw, (len(raw) - 7, 8), (1, 1)) if len(raw) >= 8 else None
        h = np.zeros(len(at), np.uint64)
        for k in range(0, WINDOW, 8):
            h = mix(h * np.uint64(0x9E3779B97F4A7C15) + np.ascontiguousarray(words[at + k]).view("<u8").ravel())
        bounds = np.searchsorted(chosen, np.concatenate([[0], np.cumsum(windows)]))
    for k, text in enumerate(texts):
        if windows[k]:
            found = h[bounds[k] : bounds[k + 1]]
            keep = np.sort(np.unique(found, return_index=True)[1])
            out.append(found[keep])
        elif text:
            out.append(np.frombuffer(hashlib.sha1(text).digest()[:8], "<u8"))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def digest(found: np.ndarray) -> np.ndarray:
    """Chain of Bloom filters, one a row of bytes."""
    filters = np.zeros((-(-len(found) // FULL), BITS), np.uint8)
    if len(found):
        row = np.arange(len(found)) // FULL
        for k in range(HASHES):
            filters[row, ((found >> np.uint64(11 * k)) & np.uint64(BITS - 1)).astype(np.int64)] = 1
    return np.packbits(filters, axis=1)


def text_of(filters: np.ndarray) -> str:
    return base64.b64encode(filters.tobytes()).decode()


def of_text(text: str) -> np.ndarray:
    return np.frombuffer(base64.b64decode(text), np.uint8).reshape(-1, BITS // 8)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    if a.shape == b.shape and np.array_equal(a, b):
        return 1.0
    if not len(a) or not len(b):
        return 0.0
    if len(a) > len(b):
        a, b = b, a
    x, y = a.view("<u8"), b.view("<u8")
    nx, ny = (np.bitwise_count(v).sum(axis=1).astype(float) for v in (x, y))
    total = 0.0
    for k in range(len(x)):  # row by row: memory stays at one filter against the other chain
        both = np.bitwise_count(x[k] & y).sum(axis=1)
        chance, most = nx[k] * ny / BITS, np.minimum(nx[k], ny)
        total += max(0.0, float(((both - chance) / np.maximum(most - chance, 1e-9)).max()))
    return min(1.0, total / len(x))


def edited(text: str, following: str) -> str:
    """The last floor(n / 2) characters replaced by the first as many of the following text."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


OUT = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def in_slices(docs: DataFrame) -> DataFrame:
    """doc_id, text, slice, spare: documents in slices of doc_id order.

    Slices are cut at quantiles of the ids, so none gets more than its share. The first document of each slice is sent to the slice before as well (spare = true),
    and the very first one to the last: so each slice has the follower of each of its documents, and one row a slice is sent twice.
    """
    spark = docs.sparkSession
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    n = 4 * int(spark.conf.get("spark.sql.shuffle.partitions"))
    lowest = -(2**63)
    found = rows.select("doc_id").where("doc_id is not null").approxQuantile("doc_id", [k / n for k in range(1, n)], 0.2 / n)
    cuts = spark.sparkContext.broadcast(np.array(sorted({int(x) for x in found}), np.int64))

    @F.pandas_udf("int")
    def slice_of(ids: pd.Series) -> pd.Series:
        return pd.Series(np.searchsorted(cuts.value, ids.to_numpy(np.int64), side="right").astype(np.int32))

    low = F.coalesce("doc_id", F.lit(lowest))
    firsts = sorted((r["slice"], r["id"]) for r in rows.select(low.alias("id")).groupBy(slice_of("id").alias("slice")).agg(F.min("id").alias("id")).collect())  # a row a slice
    heads = spark.sparkContext.broadcast((np.array([x for _, x in firsts], np.int64), np.array([firsts[k - 1][0] for k in range(len(firsts))], np.int32)))

    @F.pandas_udf("int")
    def slice_before(ids: pd.Series) -> pd.Series:
        v = ids.to_numpy(np.int64)
        id_, prior = heads.value
        at = np.minimum(np.searchsorted(id_, v), len(id_) - 1)
        return pd.Series(np.where(id_[at] == v, prior[at], -1).astype(np.int32))

    to = F.filter(F.array(F.struct(slice_of(low).alias("slice"), F.lit(False).alias("spare")), F.struct(slice_before(low).alias("slice"), F.lit(True).alias("spare"))), lambda x: x["slice"] >= 0)
    dealt = rows.select("doc_id", "text", F.explode(to).alias("to")).select("doc_id", "text", "to.slice", "to.spare")
    return dealt.repartition("slice").sortWithinPartitions("slice", "spare", "doc_id", "text")


def fingerprints(docs: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """One row per document, with the likeness of its digest to that of its edited text and of the next document in doc_id order (after the last: the first)."""
    counts = {r["level"]: r["n"] for r in (census(docs) if known is None else known).collect()}  # at most LEVELS rows
    shared = docs.sparkSession.sparkContext.broadcast(ranks(counts))

    def work(chain: list, head, rank: np.ndarray):
        """Rows of all but the last of chain, which is their follower only; head: the digest of the first, if known."""
        import pyarrow as pa

        texts = [t for _, t in chain]
        changed = [edited(a, b) for a, b in zip(texts, texts[1:])]
        raw = [t.encode() for t in changed]
        own = [digest(x) for x in features([t.encode() for t in (texts if head is None else texts[1:])], rank)]
        own = own if head is None else [head, *own]
        new = [digest(x) for x in features(raw, rank)]
        made = [
            pa.array([i for i, _ in chain[:-1]], pa.int64()), pa.array([len(t) for t in texts[:-1]], pa.int64()), pa.array([hashlib.sha256(t).hexdigest() for t in raw]),
            pa.array([text_of(x) for x in own[:-1]]), pa.array([text_of(x) for x in new]),
            pa.array([likeness(a, b) for a, b in zip(own, new)], pa.float64()), pa.array([likeness(a, b) for a, b in zip(own, own[1:])], pa.float64()),
        ]
        return own[-1], pa.RecordBatch.from_arrays(made, names=[x.split()[0] for x in OUT.split(", ")])

    def run(batches):
        rank = shared.value
        chain, head, size, now, closed = [], None, 0, None, False
        for batch in batches:
            for slice_, spare, id_, text in zip(*(batch.column(c).to_pylist() for c in ("slice", "spare", "doc_id", "text"))):
                if slice_ != now:
                    chain, head, size, now, closed = [], None, 0, slice_, False
                if closed:
                    continue
                chain.append((id_, text))
                size += len(text)
                closed = spare
                if len(chain) > 1 and (closed or size > CHUNK):
                    head, out = work(chain, head, rank)
                    chain, size = chain[-1:], len(text)
                    yield out

    return in_slices(docs).mapInArrow(run, OUT)


def op1_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints(spark.read.parquet(f"{sf_dir}/documents.parquet"))
