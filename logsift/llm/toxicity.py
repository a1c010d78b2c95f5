"""Toxicity by compression distance.

Two zstandard dictionaries are trained by the library's trainer, one per class: the
ordinary one on windows of ordinary documents, the toxic one on contrasted toxic text,
which is what toxic documents say and ordinary ones hardly do (words whose beginnings
have a z statistic and a lift above fixed limits). Trained on plain toxic documents it
would hold the language both classes share; README has figures. The toxic dictionary
also holds the ordinary one's content, further away, so that ordinary words cost the
same with both; both are used by their content alone, since entropy tables of their
own would add noise of several bytes.

A window is WINDOW words between fixed marks that both dictionaries hold (zstandard
does not search the last bytes of an input, and the marks also pay for its fixed
headers). Its compression distance is its length with the ordinary dictionary minus
that with the toxic one. Counts of windows by distance threshold, and of all windows,
go into a logistic model that is calibrated on labelled documents kept out of the
dictionaries, with the classes weighted as they are in all training labels.

Learning reads a bounded sample: SAMPLE documents of each class, those with the
smallest hash of doc_id, except those of more than SAMPLE_CHARS characters; near copies
within the sample are used once. Scoring reads every whole text; no shuffle is made.

Null and empty texts have no windows and get the model's score for none. Without
labels of both classes all scores are the share of toxic labels (0 without any).
Repeated rows get the same score; an empty table gives no rows; only doc_id and
text are read, so other columns do not clash. A null doc_id is not held out, and
has no label.
"""

from __future__ import annotations

import math
import pickle
from collections import Counter

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytehash import Words, as_bytes, in_runs
from .near_duplicates import min_hashes

SAMPLE, SAMPLE_CHARS = 2500, 20_000
WINDOW = 3
#: Bytes of the ordinary dictionary and of what the toxic one adds; words of the trainer's ordinary samples, and how many it gets.
BASE, EXTRA = 4096, 1536
SAMPLE_WORDS, SAMPLE_WINDOWS = 8, 60_000
STEM = 5
LEVELS = (2, 3, 4, 5, 6, 8)
_MARKS = np.random.default_rng(5).integers(128, 255, 36, dtype=np.uint8).tobytes()
HEAD, TAIL = _MARKS[:24], _MARKS[24:]
#: Fixed values of zstandard's format: the offsets 1, 4, 8 that end a dictionary's header.
_REPEATED = b"\1\0\0\0\4\0\0\0\10\0\0\0"


def words_of(text: bytes) -> list[bytes]:
    return text.lower().split()


def stem(word: bytes) -> bytes:
    return b" " + word[:STEM] if len(word) >= STEM else b" " + word + b" "


def windows(text: bytes, size: int = WINDOW) -> list[bytes]:
    words = words_of(text)
    return [b" " + b" ".join(words[k : k + size]) + b" " for k in range(0, len(words), size)]


class Distance:
    """Compression distance of windows."""

    def __init__(self, ordinary: bytes, toxic: bytes):
        import zstandard as z

        how = z.ZstdCompressionParameters(
            min_match=4, strategy=z.STRATEGY_BTLAZY2, window_log=16, hash_log=14, chain_log=14, search_log=5, target_length=64,
            write_content_size=False, write_checksum=False, write_dict_id=False, format=z.FORMAT_ZSTD1_MAGICLESS,
        )
        both = []
        for content in (ordinary, toxic):
            d = z.ZstdCompressionDict(content, dict_type=z.DICT_TYPE_RAWCONTENT)
            d.precompute_compress(compression_params=how)
            both.append(z.ZstdCompressor(dict_data=d, compression_params=how).compress)
        self.ordinary, self.toxic = both

    def __call__(self, window: bytes) -> int:
        marked = HEAD + window + TAIL
        return len(self.ordinary(marked)) - len(self.toxic(marked))

    def profile(self, text: bytes) -> np.ndarray:
        """What the logistic model sees: log counts of all windows, and of those at each threshold."""
        found = windows(text)
        d = np.fromiter(map(self, found), np.int64, len(found))
        return np.log1p([len(found), *(int(np.count_nonzero(d >= k)) for k in LEVELS)])


def distinct_texts(texts: list[bytes]) -> list[bytes]:
    """The texts without near copies of earlier ones."""
    out, seen = [], set()
    sets = (s for part in in_runs([len(t) for t in texts], 1 << 18) for s in Words(texts[part]).shingles(3))
    for text, s in zip(texts, sets):
        keys = set(enumerate(min_hashes(s)[:8].tolist())) if len(s) else {text}
        if not keys & seen:
            out.append(text)
        seen |= keys
    return out


def telling(toxic: list[bytes], ordinary: list[bytes], z: float = 4.5, lift: float = 6.0) -> dict[bytes, float]:
    """Word beginnings that far more toxic than ordinary documents have, with their z statistic."""
    a, b = Counter(), Counter()
    for texts, count in ((toxic, a), (ordinary, b)):
        for t in texts:
            count.update({stem(w) for w in words_of(t)})
    na, nb, out = len(toxic), max(1, len(ordinary)), {}
    for g, k in a.items():
        p = (k + b[g]) / (na + nb)
        score = (k - na * p) / math.sqrt(na * p * (1 - p) * nb / (na + nb) + 1e-9)
        if k >= 2 and score > z and k / na > lift * (b[g] + 0.5) / nb:
            out[g] = score
    return out


def trained(samples: list[bytes], size: int) -> bytes:
    """Content of the dictionary of about that many bytes that zstandard's trainer makes of samples; of few samples, themselves."""
    import zstandard as z

    try:
        d = z.train_dictionary(size, samples, k=32, d=6).as_bytes()
    except z.ZstdError:  # too few samples for the trainer
        return b"".join(dict.fromkeys(samples))[-size:]
    start = d.find(_REPEATED)  # ends the header with the entropy tables
    return d[start + len(_REPEATED) :] if start >= 0 else d


def contrasted(toxic: list[bytes], ordinary: list[bytes]) -> list[bytes]:
    """Of each toxic text, the words that set toxic documents apart."""
    found = telling(toxic, ordinary)
    kept = (b"".join(b" " + w + b" " for w in words_of(t) if stem(w) in found) for t in toxic)
    return [t for t in kept if t]


def dictionaries(toxic: list[bytes], ordinary: list[bytes]) -> tuple[bytes, bytes]:
    """Contents of the ordinary and of the toxic dictionary."""
    plain = [w for t in ordinary for w in windows(t, SAMPLE_WORDS)]
    step = 1 + len(plain) // SAMPLE_WINDOWS
    base = HEAD + TAIL + trained(plain[::step], BASE)
    return base, base + trained(contrasted(toxic, ordinary), EXTRA) + b" "


def logistic(x: np.ndarray, y: np.ndarray, weight: np.ndarray, ridge: float = 1e-2) -> np.ndarray:
    """Weights of a logistic model with an intercept first, by Newton steps."""
    x = np.column_stack([np.ones(len(x)), x])
    w = np.zeros(x.shape[1])
    penalty = np.full(x.shape[1], ridge * weight.sum() / 100)
    penalty[0] = 1e-6
    for _ in range(60):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        slope = x.T @ (weight * (y - p)) - penalty * w
        curve = (x * (weight * p * (1 - p))[:, None]).T @ x + np.diag(penalty)
        step = np.linalg.solve(curve, slope)
        w = w + np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> dict:
    """The model as plain values. docs: doc_id, text; labels: doc_id, toxic."""
    labels = labels.where("doc_id is not null and toxic is not null").groupBy("doc_id").agg(F.max(F.col("toxic").cast("int")).alias("toxic"))
    labels = labels.where(F.crc32(F.col("doc_id").cast("string")) % 5 != 0)
    total = {r["toxic"]: r["n"] for r in labels.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    share = total.get(1, 0) / max(1, sum(total.values()))
    ids = None
    for k in (0, 1):
        part = labels.where(F.col("toxic") == k).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
        ids = part if ids is None else ids.union(part)
    rows = docs.select("doc_id", "text").where(F.length("text") <= SAMPLE_CHARS).join(F.broadcast(ids), "doc_id")
    rows = rows.select(F.xxhash64("doc_id").alias("h"), F.col("doc_id").cast("string").alias("id"), "text", "toxic")

    def learn(batches):
        import pyarrow as pa

        seen = sorted(r for b in batches for r in zip(*(b.column(c).to_pylist() for c in ("h", "id", "text", "toxic"))))
        model = learnt([[t.encode() for _, _, t, y in seen if y == k] for k in (0, 1)], share)
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(model)])], names=["model"])

    # at most 2 * sample rows, in one task; the driver gets the dictionaries and a few weights
    got = rows.coalesce(1).mapInArrow(learn, "model binary").collect()
    return pickle.loads(bytes(got[0]["model"])) if got else {"share": share}


def learnt(texts: list[list[bytes]], share: float) -> dict:
    """The model of ordinary texts [0] and toxic texts [1]."""
    both = [distinct_texts(x) for x in texts]
    if not both[0] or not both[1]:
        return {"share": share}
    cut = [x[: max(1, len(x) * 3 // 5)] for x in both]
    kept = [x[len(c) :] or x for x, c in zip(both, cut)]
    content = dictionaries(cut[1], cut[0])
    d = Distance(*content)
    x = np.array([d.profile(t) for k in (0, 1) for t in kept[k]])
    y = np.repeat([0.0, 1.0], [len(kept[0]), len(kept[1])])
    of = np.array([(1 - share) / len(kept[0]), share / len(kept[1])]) * len(y)
    return {"share": share, "content": content, "weights": logistic(x, y, of[y.astype(int)]).tolist()}


_DISTANCES: dict[tuple, Distance] = {}


def scorer(model: dict):
    if "weights" not in model:
        return lambda text: float(model["share"])
    key = model["content"]
    if key not in _DISTANCES:
        _DISTANCES.clear()
        _DISTANCES[key] = Distance(*key)  # one per Python worker
    d, w = _DISTANCES[key], np.array(model["weights"])
    return lambda text: float(1 / (1 + np.exp(-np.clip(w[0] + w[1:] @ d.profile(text), -30, 30))))


def scored(docs: DataFrame, model: dict, name: str = "score") -> DataFrame:
    """docs with a column of that name: the score of its text, 0 to 1."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    @F.arrow_udf("double")
    def score(text):
        import pyarrow as pa

        of = scorer(shared.value)
        return pa.array([of(t) for t in as_bytes(text)], pa.float64())

    return docs.withColumn(name, score(F.coalesce("text", F.lit(""))))


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    got = scored(docs.select("doc_id", "text"), fit(docs, labels))
    out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    return got.select("doc_id", out.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
