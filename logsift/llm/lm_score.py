"""Language-model scores of documents by subword lattice likelihood.

A text is its words (A-Z lower-cased) and one end. A word's probability sums over
all its segmentations into pieces of an existing vocabulary, whose scores are the
first weights and are re-estimated on all training words; every training word is one
more segmentation, the word as a whole, by its count: with n words of v kinds in
training, P(w) = (count(w) + v * pieces(w)) / (n + v). The forward recursion runs in
log space (lattice.py).

Passes over the texts:
 1. all documents: words with their counts in training documents (0: in others only),
    summed per task, then dealt by word and stored: a table that grows with the corpus.
    Pieces are re-estimated on it, and each word gets its log probability.
    The HOT most frequent words are broadcast; this list only saves shuffling, since
    the others get the same values by a join.
 2. all documents: every (document, word) that is not hot is a row, joined with the
    word's values and summed per document.
 3. all documents: the hot words' part of both scores.

Null and empty texts are one end. A null doc_id is never held out. Rows that
repeat a document get equal scores (sums over rows are divided by their number)
and count as often as they occur. Without training documents every count is 0.
An empty table gives no rows. Only doc_id and text are read.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bytehash import Words, as_bytes, in_runs
from .lattice import Lattice, Trie, existing_vocabulary, reestimate
from .scratch import stored

HOT = 65_536
#: The first weights of the pieces come from this many of the most frequent words; then from all.
FIRST = 16_384
HELD, HELD_BYTES = 400_000, 32 << 20  # distinct words, and bytes of words, that a task holds before it passes their counts on
CHUNK = 1 << 20
LN10 = float(np.log(10.0))


def vocabulary() -> str:
    from logsift import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def held_out(doc_id):
    return F.coalesce(F.crc32(doc_id.cast("string")) % 5 == 1, F.lit(False))


def _rows(docs: DataFrame) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", held_out(F.col("doc_id")).alias("out"))


def word_counts(docs: DataFrame) -> DataFrame:
    """h, word, n: every word with its count in training documents, stored."""
    names, schema = ["h", "word", "n"], "h long, word binary, n long"

    def merged(h, n, w):
        u, first, inverse = np.unique(h, return_index=True, return_inverse=True)
        return u, np.bincount(inverse, weights=n, minlength=len(u)).astype(np.int64), w[first]

    def made(h, n, w):
        import pyarrow as pa

        return pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(list(w), pa.binary()), pa.array(n)], names=names)

    def count(batches):
        none = np.zeros(0, np.uint64), np.zeros(0, np.int64), np.zeros(0, object)
        h, n, w = none
        size = 0
        for batch in batches:
            texts, train = as_bytes(batch.column("text")), ~np.array(batch.column("out").to_pylist(), bool)
            for part in in_runs([len(x) for x in texts], CHUNK):
                words = Words(texts[part])
                u, first, inverse = np.unique(words.hash, return_index=True, return_inverse=True)
                k = np.bincount(inverse, weights=train[part][words.text], minlength=len(u)).astype(np.int64)
                spelt = np.array([words.buf[a:b] for a, b in zip(words.start[first], words.end[first])] + [None], object)[:-1]
                size += int((words.end - words.start)[first].sum())
                h, n, w = np.concatenate([h, u]), np.concatenate([n, k]), np.concatenate([w, spelt])
            h, n, w = merged(h, n, w)
            if len(h) > HELD or size > HELD_BYTES:
                yield made(h, n, w)
                h, n, w = none
                size = 0
        yield made(h, n, w)

    got = _rows(docs).select("text", "out").mapInArrow(count, schema)
    return stored(got.groupBy("h").agg(F.min("word").alias("word"), F.sum("n").alias("n")).repartition("h"), "words")


def frequent(words: DataFrame, most: int = HOT) -> list[tuple]:
    """The rows of up to `most` words: all words of as many of the highest levels of frequency (eighths of a doubling) as have no more words together."""
    level = F.floor(F.log2("n") * 8)
    levels = sorted(((r["level"], r["k"]) for r in words.where("n > 0").groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("k")).collect()), reverse=True)  # 8 a doubling
    kept = [at for (at, _), total in zip(levels, np.cumsum([k for _, k in levels])) if total <= most]
    if not kept:
        return []
    return sorted((tuple(r) for r in words.where((F.col("n") > 0) & (level >= kept[-1])).collect()), key=lambda r: (-r[words.columns.index("n")], r[0]))  # at most `most` rows


def log_word(counts: np.ndarray, by_pieces: np.ndarray, v: int) -> np.ndarray:
    """Log of count + v * pieces, which is a word's probability times n + v."""
    with np.errstate(divide="ignore"):
        return np.logaddexp(np.log(counts), np.log(v) + by_pieces)


def expected_pieces(words: DataFrame, pieces, first, v: int) -> np.ndarray:
    """Expected counts of the pieces over all training words, each as far as it is not taken as a whole."""

    def run(batches):
        import pyarrow as pa

        lattice, expected = lattice_of(pieces.value, first.value), np.zeros(len(pieces.value))
        for batch in batches:
            spelt = [b" " + w for w in batch.column("word").to_pylist()]
            if spelt:
                counts, by_pieces = batch.column("n").to_numpy().astype(float), lattice.log_probability(spelt)
                lattice.log_probability(spelt, counts * np.exp(np.log(v) + by_pieces - log_word(counts, by_pieces, v)), expected)
        found = np.flatnonzero(expected > 1e-12)
        yield pa.RecordBatch.from_arrays([pa.array(found, pa.int64()), pa.array(expected[found])], names=["id", "value"])

    out = np.zeros(len(pieces.value))
    for r in words.where("n > 0").select("word", "n").mapInArrow(run, "id long, value double").groupBy("id").agg(F.sum("value").alias("v")).collect():  # at most a row a piece
        out[r["id"]] = r["v"]
    return out


_LATTICES: dict[int, tuple] = {}


def lattice_of(pieces: list[bytes], log_p: np.ndarray) -> Lattice:
    """The trie is built once per Python worker."""
    key = hash(tuple(pieces))
    if key not in _LATTICES:
        _LATTICES.clear()
        _LATTICES[key] = Trie(pieces)
    return Lattice(_LATTICES[key], log_p)


def with_values(words: DataFrame, pieces, log_p, v: int) -> DataFrame:
    """h, n, log: log_word of every word, stored."""

    def run(batches):
        import pyarrow as pa

        lattice = lattice_of(pieces.value, log_p.value)
        for batch in batches:
            spelt = [b" " + w for w in batch.column("word").to_pylist()]
            log = log_word(batch.column("n").to_numpy().astype(float), lattice.log_probability(spelt), v) if spelt else np.zeros(0)
            yield pa.RecordBatch.from_arrays([batch.column("h"), batch.column("n"), pa.array(log, pa.float64())], names=["h", "n", "log"])

    return stored(words.mapInArrow(run, "h long, n long, log double"), "values")


def key_of(doc_id, text: bytes) -> int:
    return int.from_bytes(hashlib.blake2b(text, digest_size=8, key=str(doc_id).encode()).digest(), "little", signed=True)


def find(hashes: np.ndarray, words: Words) -> tuple[np.ndarray, np.ndarray]:
    """Where each word is in sorted hashes, and whether it is."""
    if not len(hashes):
        return np.zeros(len(words.hash), np.int64), np.zeros(len(words.hash), bool)
    at = np.minimum(np.searchsorted(hashes, words.hash), len(hashes) - 1)
    return at, hashes[at] == words.hash


def spread(docs: DataFrame, hot) -> DataFrame:
    """h, doc, tf: each (document, word) that is not hot; and a row of the document itself, with tf 0 and its key for h."""

    def run(batches):
        import pyarrow as pa

        hashes = np.sort(hot.value[0])
        for batch in batches:
            texts, ids = as_bytes(batch.column("text")), batch.column("doc_id").to_pylist()
            keys = np.array([key_of(i, t) for i, t in zip(ids, texts)], np.int64)
            for part in in_runs([len(x) for x in texts], CHUNK):
                words, k = Words(texts[part]), keys[part]
                rare = ~find(hashes, words)[1]
                h, doc = words.hash[rare], words.text[rare]
                order = np.lexsort((h, doc))
                h, doc = h[order], doc[order]
                first = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])])) if len(h) else np.zeros(0, np.int64)
                tf = np.diff(np.concatenate([first, [len(h)]]))
                columns = np.concatenate([h[first].view(np.int64), k]), np.concatenate([k[doc[first]], k]), np.concatenate([tf, np.zeros(len(k), np.int64)])
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=["h", "doc", "tf"])

    return _rows(docs).mapInArrow(run, "h long, doc long, tf long")


def model(docs: DataFrame, path: str | None = None, most: int = HOT) -> tuple[dict, DataFrame]:
    """The model as plain values, and the values of all words, stored."""
    sc = docs.sparkSession.sparkContext
    pieces, log_p = existing_vocabulary(path or vocabulary())
    words = word_counts(docs)
    total = words.where("n > 0").agg(F.count(F.lit(1)).alias("v"), F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()
    ends = _rows(docs).where("not out").count()
    n, kinds = total["n"], total["v"]
    v = max(1, kinds)
    top = frequent(words, FIRST)
    for _ in range(3 if top else 0):  # the first weights, on the frequent words alone
        expected = np.zeros(len(pieces))
        lattice_of(pieces, log_p).log_probability([b" " + bytes(w) for _, w, _ in top], np.array([k for _, _, k in top], float), expected)
        log_p = reestimate(log_p, expected)
    shared = sc.broadcast(pieces)
    log_p = reestimate(log_p, expected_pieces(words, shared, sc.broadcast(log_p), v))
    values = with_values(words, shared, sc.broadcast(log_p), v)
    hot = frequent(values, most) if most else []
    p_end = (ends + 0.5) / (n + ends + 1)
    return {
        "pieces": pieces, "log_p": log_p, "hashes": np.array([h for h, _, _ in hot], np.int64), "counts": np.array([k for _, k, _ in hot], float), "log_hot": np.array([x for _, _, x in hot], float),
        "log_scale": float(np.log1p(-p_end) - np.log(n + v)), "log_end": float(np.log(p_end)), "ends": int(ends), "n": int(n + ends), "v": int(kinds + (ends > 0)), "words": int(n), "kinds": v,
    }, values


SCORED = "doc_id long, held_out boolean, key long, n_tokens long, known long, part double, score double"


def scored(docs: DataFrame, m: dict) -> DataFrame:
    """The hot words' part of each document's lattice score (log10) and base score, with the constants of all its words."""
    shared = docs.sparkSession.sparkContext.broadcast(m)

    def run(batches):
        import pyarrow as pa

        m = shared.value
        hashes = m["hashes"].view(np.uint64)
        order = np.argsort(hashes)
        hashes, log_hot = hashes[order], m["log_hot"][order]
        log_count = np.log10(m["counts"][order] + 0.5)
        is_known = m["counts"][order] > 0
        for batch in batches:
            texts, ids = as_bytes(batch.column("text")), batch.column("doc_id")
            for part in in_runs([len(x) for x in texts], CHUNK):
                words, n = Words(texts[part]), part.stop - part.start
                at, hot = find(hashes, words)
                score = np.bincount(words.text[hot], weights=log_hot[at[hot]], minlength=n)
                base = np.bincount(words.text[hot], weights=log_count[at[hot]], minlength=n)
                known = np.bincount(words.text[hot], weights=is_known[at[hot]], minlength=n).astype(np.int64)
                score = score + np.diff(words.first) * m["log_scale"] + m["log_end"]
                base = base + np.log10(m["ends"] + 0.5)
                tokens = np.diff(words.first) + 1
                keys = [key_of(i, t) for i, t in zip(ids[part.start : part.stop].to_pylist(), texts[part])]
                made = [ids[part.start : part.stop], batch.column("out")[part.start : part.stop], pa.array(keys, pa.int64()), pa.array(tokens, pa.int64()), pa.array(known + (m["ends"] > 0)), pa.array(base), pa.array(score / LN10)]
                yield pa.RecordBatch.from_arrays(made, names=[x.split()[0] for x in SCORED.split(", ")])

    return _rows(docs).mapInArrow(run, SCORED)


def score_documents(docs: DataFrame, path: str | None = None, most: int = HOT) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score; one row per row of docs."""
    m, values = model(docs, path, most)
    hot = docs.sparkSession.sparkContext.broadcast([m["hashes"].view(np.uint64)])
    tf = F.col("tf")
    rare = spread(docs, hot).join(values, "h", "left").groupBy(F.col("doc").alias("key")).agg(
        F.sum(F.when(F.col("n") > 0, tf)).alias("rare_known"), F.sum(tf * F.log10(F.col("n") + 0.5)).alias("rare_part"), (F.sum(tf * F.col("log")) / LN10).alias("rare_score"), F.count(F.when(tf == 0, True)).alias("rows")
    )
    got = scored(docs, {k: m[k] for k in ("hashes", "counts", "log_hot", "log_scale", "log_end", "ends")}).join(rare, "key", "left")
    rows = F.coalesce("rows", F.lit(1))
    below = float(np.log10(m["n"] + 0.5 * (m["v"] + 1)))
    return got.select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + F.coalesce(F.col("rare_known") / rows, F.lit(0))).cast("long").alias("n_known"), F.lit(m["n"]).cast("long").alias("train_tokens"),
        (F.col("part") + F.coalesce(F.col("rare_part") / rows, F.lit(0.0)) - F.col("n_tokens") * below).alias("base_score"),
        (F.col("score") + F.coalesce(F.col("rare_score") / rows, F.lit(0.0))).alias("score"),
    )


def op7_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
